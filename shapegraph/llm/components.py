"""Connected components of an edge table, by alternating star contraction."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .storage import kept


def _forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Each batch of edges as the stars of its own components: (node, smallest node) edges only."""
    for batch in batches:
        parent: dict[int, int] = {}

        def root(x: int, parent: dict[int, int] = parent) -> int:
            while (up := parent.setdefault(x, x)) != x:
                parent[x] = parent.setdefault(up, up)
                x = up
            return x

        for u, v in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            a, b = root(u), root(v)
            if a != b:
                parent[max(a, b)] = min(a, b)
        stars = [(x, r) for x in parent if (r := root(x)) != x]
        yield pa.RecordBatch.from_arrays([pa.array([x for x, _ in stars], pa.int64()), pa.array([r for _, r in stars], pa.int64())], ["u", "v"])


def components(edges: DataFrame) -> DataFrame:
    """(node, component) for every node of the edges (u, v: long); a component is named by its smallest node.

    Every round writes its edges to the shared folder. A round first contracts each batch of edges to
    stars, then links the neighbours of every node to the smallest of them: first those above the node
    (large star), then those below it (small star). It ends when a round changes nothing, with every
    node beside its component's smallest node. Minima are partly aggregated before the shuffle, and
    they meet the edges by a join, which splits a hot node. The number of rounds grows with the logarithm of the nodes.
    """
    one_way = edges.where((F.col("u") != F.col("v")) & F.col("u").isNotNull() & F.col("v").isNotNull())
    one_way = one_way.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    now = kept(one_way.mapInArrow(_forest, "u long, v long").distinct())
    while True:
        up = now.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n"))
        top = now.select(F.col("v").alias("w")).distinct().join(now.select(F.col("u").alias("w")).distinct(), "w", "left_semi")
        state = up.agg(F.sum(F.col("n") - 1).alias("extra")).crossJoin(top.agg(F.count("*").alias("inner"))).first()
        if not (state["extra"] or 0) and not state["inner"]:
            return now.select(F.col("u").alias("node"), F.col("v").alias("component")).union(now.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
        both = now.union(now.select("v", "u"))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where(F.col("v") > F.col("u")).select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = kept(large.where("u != v").mapInArrow(_forest, "u long, v long").distinct())
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v"))
        now = kept(small.where("u != v").mapInArrow(_forest, "u long, v long").distinct())
