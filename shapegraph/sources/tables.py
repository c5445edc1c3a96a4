"""Readers of the given tables and writers of results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    if name not in TABLES:
        raise ValueError(f"no table {name}")
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def write(df: DataFrame, fmt: str, path: str, partition_by: tuple[str, ...] = (), mode: str = "errorifexists") -> None:
    """Write as parquet, orc, json or csv (with a header)."""
    writer = df.write.format(fmt).mode(mode)
    if fmt == "csv":
        writer = writer.option("header", True).option("escape", '"')
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def read_back(spark: SparkSession, fmt: str, path: str, schema) -> DataFrame:
    reader = spark.read.format(fmt).schema(schema)
    return (reader.option("header", True).option("escape", '"') if fmt == "csv" else reader).load(path)


def write_bucketed(df: DataFrame, name: str, path: str, key: str, buckets: int) -> None:
    """A table of the catalogue, bucketed and sorted by a key, so that joins on it need no shuffle."""
    df.repartition(buckets, key).write.bucketBy(buckets, key).sortBy(key).option("path", path).saveAsTable(name)


def write_ntriples(triples: DataFrame, path: str) -> None:
    """One line a triple; resources in angle brackets, literals quoted with escapes."""
    text = lambda c: F.regexp_replace(F.regexp_replace(F.regexp_replace(F.col(c), r"\\", r"\\\\\\\\"), "\n", r"\\\\n"), "\r", r"\\\\r")
    term = lambda c: F.when(F.col(c).startswith('"'), text(c)).otherwise(F.concat(F.lit("<"), text(c), F.lit(">")))
    triples.select(F.concat_ws(" ", term("s"), F.concat(F.lit("<"), F.col("p"), F.lit(">")), term("o"), F.lit(".")).alias("value")).write.text(path)


def read_ntriples(spark: SparkSession, path: str) -> DataFrame:
    """(s, p, o) of each line; comments and blank lines are skipped."""
    line = r'^(<[^>]*>|".*")\x20<([^>]*)>\x20(<[^>]*>|".*")\x20\.$'
    lines = spark.read.text(path).where(F.col("value").rlike(line))
    plain = lambda c: F.regexp_replace(F.regexp_replace(F.regexp_replace(c, r"(?<!\\)((?:\\\\)*)\\n", "$1\n"), r"(?<!\\)((?:\\\\)*)\\r", "$1\r"), r"\\\\", r"\\")
    term = lambda i: plain(F.regexp_replace(F.regexp_extract("value", line, i), "^<|>$", ""))
    return lines.select(term(1).alias("s"), F.regexp_extract("value", line, 2).alias("p"), term(3).alias("o"))
