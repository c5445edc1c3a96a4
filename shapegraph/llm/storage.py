"""Intermediate tables in the folder that all executors share."""

from __future__ import annotations

import tempfile
import uuid
from weakref import WeakKeyDictionary

from pyspark.sql import DataFrame, SparkSession

_OWN: dict[str, str] = {}  # folders of sessions without the setting
_KEPT: list[tuple[str, str]] = []  # what sessions have written
_PATHS: WeakKeyDictionary[DataFrame, str] = WeakKeyDictionary()
_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session; a temporary folder only where none is set and all runs on one machine, as in tests."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        found = _OWN.setdefault(spark.sparkContext.applicationId, f"file://{tempfile.gettempdir()}/shared-{uuid.uuid4().hex}")
    return found.rstrip("/")


def kept(df: DataFrame, options: dict[str, str] | None = None) -> DataFrame:
    """Write a table to the shared folder and read it back: cuts lineage and survives lost executors.

    The write's shuffle files go as it ends; else they stay until the driver's JVM happens to collect garbage.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/kept-{uuid.uuid4().hex}"
    _KEPT.append((spark.sparkContext.applicationId, path))
    before = spark.conf.get(_CLEANUP, None)
    spark.conf.set(_CLEANUP, "true")
    try:
        df.write.options(**(options or {})).parquet(path)
    finally:
        if before is None:
            spark.conf.unset(_CLEANUP)
        else:
            spark.conf.set(_CLEANUP, before)
    found = spark.read.schema(df.schema).parquet(path)
    _PATHS[found] = path
    return found


def _delete(spark: SparkSession, kept_path: tuple[str, str]) -> None:
    path = spark._jvm.org.apache.hadoop.fs.Path(kept_path[1])
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
    _KEPT.remove(kept_path)


def dropped(*tables: DataFrame) -> None:
    """Delete tables that ``kept`` gave before the session ends; nothing that is still to run may read them."""
    for x in tables:
        _delete(x.sparkSession, (x.sparkSession.sparkContext.applicationId, _PATHS.pop(x)))


def release(spark: SparkSession) -> int:
    """Delete all that ``kept`` wrote in this session, once no result that reads it is needed; how many folders went."""
    mine = [x for x in _KEPT if x[0] == spark.sparkContext.applicationId]
    for x in mine:
        _delete(spark, x)
    return len(mine)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
