"""Cost bounds and counts that need the index only, and the measures reported beside them."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import match_classes, shape_match
from ..operators.bisim import unstable
from ..operators.index_graph import ShapeIndex
from . import prune
from .planner import connected_order
from .query import PatternQuery


def label_counts(triples: DataFrame) -> DataFrame:
    return triples.groupBy("p").agg(F.count("*").alias("n_triples"), F.countDistinct("s").alias("n_subjects"), F.countDistinct("o").alias("n_objects"))


def index_measures(index: ShapeIndex) -> dict[str, int]:
    """edgemax (S7), edgemaxidx (S8), edgemaxdata (S9), the largest (label, subject block) group (S9b), edges of index and data."""
    by_label = index.edges.groupBy("p").agg(F.count("*").alias("k"), F.sum("n_edges").alias("n"))
    top = by_label.agg(F.max("n").alias("edgemax"), F.max("k").alias("edgemaxidx"), F.sum("k").alias("index_edges"), F.sum("n").alias("data_edges")).first()
    group = index.edges.groupBy("p", "s_block").agg(F.sum("n_edges").alias("n")).agg(F.max("n").alias("m")).first()["m"]
    data = index.edges.agg(F.max("n_edges").alias("m")).first()["m"]
    return {**{k: int(v or 0) for k, v in top.asDict().items()}, "edgemaxdata": int(data or 0), "largest_group": int(group or 0)}


def bounds(measures: dict[str, int], atoms: int, core: int, matches: int) -> tuple[float, float]:
    """log10 of edgemax^atoms, and of edgemaxidx^atoms + matches * edgemaxdata^core."""
    log = lambda x: math.log10(max(x, 1))
    a, b = atoms * log(measures["edgemaxidx"]), log(matches) + core * log(measures["edgemaxdata"])
    high, low = max(a, b), min(a, b)
    return atoms * log(measures["edgemax"]), high + math.log10(1 + 10 ** (low - high))


def query_costs(spark: SparkSession, index: ShapeIndex, workload: list[PatternQuery]) -> DataFrame:
    """A row for each query: atoms, core atoms, pruned share, matches on the core, and both bounds."""
    m, rows = index_measures(index), []
    for q in workload:
        p = prune.core(q, index.scope, index.max_depth)
        n = shape_match.match_core(p, index).count()
        standard, ours = bounds(m, len(q.atoms), len(p.core), n)
        rows.append((q.name, len(q.atoms), len(p.core), 1 - len(p.core) / len(q.atoms), n, round(standard, 4), round(ours, 4)))
    return spark.createDataFrame(rows, "query_id string, atoms long, core_atoms long, pruned_share double, n_matches long, log10_standard double, log10_shape_first double")


def rows_retrieved(spark: SparkSession, index: ShapeIndex, workload: list[PatternQuery]) -> DataFrame:
    """Triples that each query reads: all of its labels' tables, or only the matched groups of its core atoms; and joins of either."""
    sizes = {r["p"]: r["n"] for r in index.edges.groupBy("p").agg(F.sum("n_edges").alias("n")).collect()}
    rows = []
    for q in workload:
        p = prune.core(q, index.scope, index.max_depth)
        matches, ours = shape_match.match_core(p, index), 0
        for a in p.core:
            ends = [shape_match.column(q, v) for v in dict.fromkeys(a.ends)]
            pairs = matches.select(*ends).distinct().toDF(*(("s_block", "o_block") if len(ends) == 2 else ("s_block",)))
            hit = index.edges.where((F.col("p") == a.p) & (F.lit(True) if len(ends) == 2 else F.col("s_block") == F.col("o_block"))).join(pairs, pairs.columns)
            ours += int(hit.agg(F.sum("n_edges").alias("n")).first()["n"] or 0)
        rows.append((q.name, int(sum(sizes.get(a.p, 0) for a in q.atoms)), ours, len(q.atoms) - 1, max(0, len(p.core) - 1)))
    return spark.createDataFrame(rows, "query_id string, standard_rows long, shape_rows long, standard_joins long, shape_joins long")


def class_counts(spark: SparkSession, index: ShapeIndex, workload: list[PatternQuery]) -> DataFrame:
    """Match classes after each core atom, in connected order."""
    rows = []
    for q in workload:
        p = prune.core(q, index.scope, index.max_depth)
        order, matches = connected_order(p.core), shape_match.match_core(p, index)
        rows += [(q.name, i, str(order[i]), n) for i, n in enumerate(match_classes.class_counts(p, matches, order))]
    return spark.createDataFrame(rows, "query_id string, step int, atom string, n_classes long")


def work_by_strategy(spark: SparkSession, index: ShapeIndex, workload: list[PatternQuery]) -> DataFrame:
    """Retrievals and joins of the three strategies: match by match, class by class, set-wise."""
    rows = []
    for q in workload:
        p = prune.core(q, index.scope, index.max_depth)
        order, matches = connected_order(p.core), shape_match.match_core(p, index)
        n, classes, atoms = matches.count(), match_classes.class_counts(p, matches, order), len(order)
        rows.append((q.name, n, n * atoms, n * max(0, atoms - 1), sum(classes), sum(classes[1:]), atoms, max(0, atoms - 1)))
    return spark.createDataFrame(rows, "query_id string, n_matches long, per_match_retrievals long, per_match_joins long, class_retrievals long, class_joins long, setwise_retrievals long, setwise_joins long")


def block_quantiles(index: ShapeIndex) -> DataFrame:
    sizes = index.block_sizes()
    return sizes.agg(F.count("*").alias("n_blocks"), F.max("n_vertices").alias("largest"), F.min("n_vertices").alias("smallest"), F.percentile("n_vertices", 0.5).alias("middle"), F.percentile("n_vertices", 0.9).alias("ninth"), F.sum("n_vertices").alias("n_vertices"))


def index_ratio(spark: SparkSession, indexes: dict[str, ShapeIndex]) -> DataFrame:
    """Index edges against data edges of each index."""
    rows = []
    for name, index in indexes.items():
        r = index.edges.agg(F.count("*").alias("k"), F.sum("n_edges").alias("n")).first()
        rows.append((name, int(r["k"]), int(r["n"] or 0), round(r["k"] / max(1, r["n"] or 0), 6)))
    return spark.createDataFrame(rows, "name string, index_edges long, data_edges long, ratio double")


def index_vs_index(spark: SparkSession, indexes: dict[str, ShapeIndex]) -> DataFrame:
    """The first index's ratio to its data against the second's."""
    one, two = (r["ratio"] for r in sorted(index_ratio(spark, indexes).collect(), key=lambda r: list(indexes).index(r["name"])))
    return spark.createDataFrame([(one / two,)], "ratio double")


def bytes_of(spark: SparkSession, df: DataFrame) -> int:
    """Bytes of the files that a written table reads."""
    total, hadoop = 0, spark._jsc.hadoopConfiguration()
    for f in df.inputFiles():
        path = spark._jvm.org.apache.hadoop.fs.Path(f)
        total += path.getFileSystem(hadoop).getFileStatus(path).getLen()
    return total


def unstable_count(triples: DataFrame, index: ShapeIndex) -> DataFrame:
    return unstable(triples, index.blocks, index.scope).agg(F.count("*").alias("n_unstable"))


def speedup(baseline: dict[str, float], ours: dict[str, float]) -> dict[str, float]:
    """Baseline seconds over ours, by query and in total."""
    result = {k: baseline[k] / ours[k] for k in ours if k in baseline and ours[k] > 0}
    both = [k for k in ours if k in baseline]
    return result | {"total": sum(baseline[k] for k in both) / max(1e-9, sum(ours[k] for k in both))}
