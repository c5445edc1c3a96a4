"""The fold and the bounded sample that the two classifiers learn from."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def held_out(id_col: str = "doc_id") -> Column:
    """True for rows kept out of learning: crc32 of the id as text leaves 1 when divided by 3; a null id isn't held out."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 3 == 1, F.lit(False))


def training_rows(docs: DataFrame, labels: DataFrame, label: str, most: int, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(text, label) of at most ``most`` labelled rows outside the held-out fold, in the order of a hash of the id.

    The labels are cut to the bound first, so the join's side is bounded and may be broadcast.
    Labels other than 0 and 1, null labels and null ids are left out; an id labelled several times counts once.
    """
    chosen = labels.select(F.col(id_col).alias("label_id"), F.col(label).cast("int").alias("label"))
    chosen = chosen.where(F.col("label").isin(0, 1) & F.col("label_id").isNotNull() & ~held_out("label_id"))
    chosen = chosen.groupBy("label_id").agg(F.max("label").alias("label")).orderBy(F.xxhash64("label_id"), "label_id").limit(most)
    texts = docs.select(F.col(id_col).alias("label_id"), F.col(text).cast("string").alias("text"))
    return texts.join(F.broadcast(chosen), "label_id").select("text", "label")
