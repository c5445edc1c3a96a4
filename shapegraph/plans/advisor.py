"""Choosing the label scope from a workload."""

from __future__ import annotations

from collections import Counter

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import kept
from . import prune
from .query import PatternQuery
from .scope import LabelScope


def _all_of(workload: list[PatternQuery]) -> LabelScope:
    return LabelScope.all({p for q in workload for p in q.labels})


def directed_labels(workload: list[PatternQuery]) -> Counter:
    """How many queries have each (direction, label) in a prunable part, all labels allowed."""
    counts: Counter = Counter()
    for q in workload:
        own = {(direction, p) for t in prune.core(q, _all_of(workload)).trees for direction in ("forward", "backward") for p in t.labels(direction)}
        counts.update(own)
    return counts


def advise(workload: list[PatternQuery], min_support: int = 1) -> LabelScope:
    """Labels of prunable parts that at least ``min_support`` queries have, by direction."""
    found = [k for k, n in directed_labels(workload).items() if n >= min_support]
    return LabelScope.of((p for d, p in found if d == "forward"), (p for d, p in found if d == "backward"))


def canonical(tree: prune.Tree) -> str:
    """One text for all trees of the same shape and labels."""

    def below(v: str, atoms: tuple) -> str:
        parts = []
        for a in atoms:
            if v in a.ends:
                rest = tuple(x for x in atoms if x != a)
                child = a.o if a.s == v else a.s
                parts.append(f"{'+' if a.s == v else '-'}{a.p}{below(child, rest)}")
        return f"({','.join(sorted(parts))})" if parts else ""

    return below(tree.root, tree.atoms)


def prunable_parts(workload: list[PatternQuery]) -> Counter:
    """Queries with each prunable tree, as a canonical text."""
    counts: Counter = Counter()
    for q in workload:
        counts.update({canonical(t) for t in prune.core(q, _all_of(workload)).trees})
    return counts


def prunable_parts_table(spark: SparkSession, workload: list[PatternQuery]) -> DataFrame:
    rows = [(part, n) for part, n in sorted(prunable_parts(workload).items())]
    return spark.createDataFrame(rows, "part string, n_queries long")


def scope_table(spark: SparkSession, scope: LabelScope) -> DataFrame:
    rows = [(d, p) for d, labels in (("forward", scope.forward), ("backward", scope.backward)) for p in sorted(labels)]
    return spark.createDataFrame(rows, "direction string, label string")


def connected_sample(triples: DataFrame, percent: int, hops: int = 2) -> DataFrame:
    """Triples between the vertices within ``hops`` steps, either way, of a share of the vertices chosen by hash."""
    reached = triples.select(F.col("s").alias("v")).union(triples.select("o")).distinct().where(F.pmod(F.xxhash64("v"), F.lit(100)) < percent)
    for _ in range(hops):
        out = triples.join(reached.withColumnRenamed("v", "s"), "s", "left_semi").select(F.col("o").alias("v"))
        back = triples.join(reached.withColumnRenamed("v", "o"), "o", "left_semi").select(F.col("s").alias("v"))
        reached = kept(reached.unionAll(out).unionAll(back).distinct())
    return triples.join(reached.withColumnRenamed("v", "s"), "s", "left_semi").join(reached.withColumnRenamed("v", "o"), "o", "left_semi")


def advise_with_budget(workload: list[PatternQuery], triples: DataFrame, max_ratio: float, max_rounds: int = 3, percent: int = 100) -> LabelScope:
    """Adds the labels of prunable parts, most frequent first, while the measured index stays within ``max_ratio`` of the graph.

    Refinement only splits blocks, so an index of ``max_rounds`` rounds can refute a label early; only the stable one can admit it.
    The blocks of a wider scope split those of a narrower one, so refinement goes on from the last scope's blocks, to the same ones.
    """
    from ..operators import bisim, index_graph  # they need this package

    sample = triples if percent >= 100 else connected_sample(triples, percent)
    total = sample.count()
    scope, blocks = LabelScope.none(), None
    for (direction, p), _ in sorted(directed_labels(workload).items(), key=lambda kv: (-kv[1], kv[0][0] != "forward", kv[0])):
        wider = LabelScope(scope.forward | {p}, scope.backward) if direction == "forward" else LabelScope(scope.forward, scope.backward | {p})
        found = blocks
        for rounds in (max_rounds, None):
            last, found = found, bisim.refine(sample, wider, max_rounds=rounds, seed=found)
            same = last is not None and found.marked is last.marked  # nothing was split, so the index is the one that was measured
            if not total or not same and index_graph.size_between(sample, found, max_ratio * total) > max_ratio * total:
                break
            if found.stable:
                scope, blocks = wider, found
                break
    return scope


def tradeoff(spark: SparkSession, indexes: dict[str, object], workload: list[PatternQuery]) -> DataFrame:
    """For each named index: blocks, index edges, largest label in the index, largest edge group, and pruned atoms of the workload."""
    rows = []
    for name, index in indexes.items():
        m = index.edges.agg(F.count("*").alias("n"), F.max("n_edges").alias("d"), F.sum("n_edges").alias("e")).first()
        widest = index.edges.groupBy("p").count().agg(F.max("count").alias("m")).first()["m"]
        pruned = sum(len(prune.core(q, index.scope).order) for q in workload)
        rows.append((name, index.blocks.select("block").distinct().count(), m["n"], m["e"], int(widest), int(m["d"]), pruned))
    return spark.createDataFrame(rows, "scope string, n_blocks long, index_edges long, data_edges long, edgemaxidx long, edgemaxdata long, pruned_atoms long")
