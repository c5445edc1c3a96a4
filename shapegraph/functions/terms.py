"""Typed terms and their dictionary."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


MOST_LABELS = 100_000


def is_literal(term: Column) -> Column:
    return term.startswith('"')


def term_kind(term: Column) -> Column:
    """``lit`` for a literal, else the resource's kind."""
    return F.when(is_literal(term), F.lit("lit")).otherwise(F.substring_index(term, ":", 1))


def term_value(term: Column) -> Column:
    """The text of a literal, or a resource's key."""
    return F.when(is_literal(term), F.regexp_extract(term, '^"(?s:(.*))"(?:\\^\\^[a-z:]*)?$', 1)).otherwise(F.regexp_replace(term, "^[^:]*:", ""))


def literal_value(term: Column, kind: str) -> Column:
    """A literal's value as a type; null where it isn't one."""
    return F.when(is_literal(term), term_value(term).try_cast(kind))


def register(spark: SparkSession) -> None:
    """SQL functions term_kind(t), term_value(t) and block_signature(steps), as SQL expressions."""
    spark.sql("""create or replace temporary function block_signature(steps array<struct<step: string, block: string>>) returns string return md5(array_join(array_sort(array_distinct(transform(steps, x -> concat(x.step, '>', x.block)))), ','))""")
    spark.sql("""create or replace temporary function term_kind(t string) returns string return case when startswith(t, '"') then 'lit' else substring_index(t, ':', 1) end""")
    spark.sql("""create or replace temporary function term_value(t string) returns string return case when startswith(t, '"') then regexp_extract(t, '^"(.*)"', 1) else regexp_replace(t, '^[^:]*:', '') end""")


def encode(triples: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(triples of 64-bit ids and label numbers, dictionary of terms).

    An id is the term's hash, so no global numbering is needed. Labels are numbered in order; they are few, at most
    ``MOST_LABELS`` (an error says so otherwise), so their table may be broadcast.
    """
    names = sorted(r["p"] for r in triples.select("p").distinct().collect())
    if len(names) > MOST_LABELS:
        raise ValueError(f"{len(names)} labels; a graph has at most {MOST_LABELS}")
    labels = triples.sparkSession.createDataFrame(list(enumerate(names)), "p_id int, p string")
    terms = triples.select(F.col("s").alias("term")).union(triples.select("o")).distinct().select(F.xxhash64("term").alias("id"), "term")
    ids = triples.join(F.broadcast(labels), "p").select(F.xxhash64("s").alias("s"), F.col("p_id").alias("p"), F.xxhash64("o").alias("o"))
    return ids, terms


def decode(ids: DataFrame, terms: DataFrame, columns: list[str]) -> DataFrame:
    for c in columns:
        ids = ids.join(terms.select(F.col("id").alias(c), F.col("term").alias(f"_{c}")), c).drop(c).withColumnRenamed(f"_{c}", c)
    return ids
