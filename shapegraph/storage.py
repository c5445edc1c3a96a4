"""Tables kept in the folder that all executors share, and what a session has built."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable
from typing import Any

from pyspark.sql import DataFrame, SparkSession

_OWN: dict[str, str] = {}  # folders of sessions without the setting

_BUILT: dict[tuple, Any] = {}
_PATHS: list[tuple[str, str]] = []  # folders given out, by session


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session; a temporary folder only where none is set and all runs on one machine, as in tests."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        found = _OWN.setdefault(spark.sparkContext.applicationId, f"file://{tempfile.gettempdir()}/shared-{uuid.uuid4().hex}")
    return found.rstrip("/")


def fresh_path(spark: SparkSession, name: str) -> str:
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    _PATHS.append((spark.sparkContext.applicationId, path))
    return path


def kept(df: DataFrame, partition_by: tuple[str, ...] = ()) -> DataFrame:
    """Write a table to the shared folder and read it back: cuts lineage and survives lost executors."""
    spark, path = df.sparkSession, fresh_path(df.sparkSession, "kept")
    writer = df.write.partitionBy(*partition_by) if partition_by else df.write
    writer.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def once(spark: SparkSession, key: tuple, make: Callable[[], Any]) -> Any:
    """What ``make`` gives, made once for a session and key."""
    full = (spark.sparkContext.applicationId, *key)
    if full not in _BUILT:
        _BUILT[full] = make()
    return _BUILT[full]


def release(spark: SparkSession) -> int:
    """Forget what the session has built and delete its folders, once no result that reads them is needed; how many folders went."""
    app = spark.sparkContext.applicationId
    for key in [k for k in _BUILT if k[0] == app]:
        del _BUILT[key]
    mine = [x for x in _PATHS if x[0] == app]
    for x in mine:
        path = spark._jvm.org.apache.hadoop.fs.Path(x[1])
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
        _PATHS.remove(x)
    return len(mine)
