"""The index graph over blocks, with counts on its edges, and the data laid out by it."""

from __future__ import annotations

import json
from dataclasses import dataclass, field
from typing import Any

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.scope import LabelScope
from ..storage import fresh_path, kept
from .bisim import Blocks, refine


def with_blocks(triples: DataFrame, blocks: DataFrame) -> DataFrame:
    """Triples with s_block and o_block."""
    of = lambda end: blocks.select(F.col("v").alias(end), F.col("block").alias(f"{end}_block")).hint("shuffle_hash")  # the triples aren't sorted
    return triples.join(of("s"), "s").join(of("o"), "o").select("s", "p", "o", "s_block", "o_block")


def edges_of(blocked: DataFrame) -> DataFrame:
    """(p, s_block, o_block, n_edges, n_s, n_o): an index edge for each pair of blocks with a data edge."""
    keys = ["p", "s_block", "o_block"]
    count = lambda end, name: blocked.groupBy(*keys, end).agg(F.count("*").alias("n")).groupBy(*keys).agg(F.sum("n").alias("n_edges"), F.count("*").alias(name))
    return count("s", "n_s").join(count("o", "n_o").drop("n_edges"), keys).select(*keys, "n_edges", "n_s", "n_o")


def _kinds(b: Blocks) -> dict[str, list[str]]:
    """Labels by the ends that lie in more than one block: 'so', 's', 'o' or ''."""
    found: dict[str, list[str]] = {"so": [], "s": [], "o": [], "": []}
    for p in sorted(b.profiles.rows):
        found["s" * (b.spread[f"+{p}"] > 1) + "o" * (b.spread[f"-{p}"] > 1)].append(p)
    return found


def _of_labels(triples: DataFrame, labels: list[str]) -> DataFrame:
    return triples.where(F.col("p").isin(*labels)) if labels else triples.limit(0)


def edges_between(triples: DataFrame, b: Blocks) -> DataFrame:
    """The index edges over blocks. Where all subjects or all objects of a label lie in one block, its triples aren't joined for them;
    where both do, the counts of the label and of its ends are those of the edge."""
    if b.profiles is None:
        return edges_of(with_blocks(triples, b.table))
    spark, own, kinds = triples.sparkSession, b.profiles, _kinds(b)
    single = [x for x, n in b.spread.items() if n == 1]
    alone: dict[str, tuple[str, int]] = {}  # the block and the number of a label's ends that share one
    if single:
        r = b.marked.agg(*(f for x in single for f in (F.min(F.when(own.bit(x) == 1, F.col("block"))), F.sum(own.bit(x))))).first()
        alone = {x: (r[2 * i], r[2 * i + 1]) for i, x in enumerate(single)}
    found = edges_of(with_blocks(_of_labels(triples, kinds["so"]), b.marked.where(own.has(d + p for p in kinds["so"] for d in "+-"))))
    for many, one, d in (("s", "o", "+"), ("o", "s", "-")):
        if not kinds[many]:
            continue
        there = b.marked.where(own.has(d + p for p in kinds[many]))
        block = there.select(F.col("v").alias(many), F.col("block").alias(f"{many}_block")).hint("shuffle_hash")  # the triples aren't sorted
        pairs = _of_labels(triples, kinds[many]).join(block, many).groupBy("p", f"{many}_block", one).agg(F.count("*").alias("n"))
        sums = pairs.groupBy("p", f"{many}_block").agg(F.sum("n").alias("n_edges"), F.count("*").alias(f"n_{one}"))
        sizes = there.groupBy(F.col("block").alias(f"{many}_block")).agg(F.array(*(F.struct(F.lit(p).alias("p"), F.sum(own.bit(d + p)).alias("n")) for p in kinds[many])).alias("n"))
        sizes = sizes.select(f"{many}_block", F.inline("n")).withColumnRenamed("n", f"n_{many}")  # an end's block is given by the end, so it counts once
        given = spark.createDataFrame([(p, alone[("-" if d == "+" else "+") + p][0]) for p in kinds[many]], f"p string, {one}_block string")
        found = found.unionAll(sums.join(sizes, ["p", f"{many}_block"]).join(F.broadcast(given), "p").select(*found.columns))
    rows = [(p, alone[f"+{p}"][0], alone[f"-{p}"][0], own.rows[p], alone[f"+{p}"][1], alone[f"-{p}"][1]) for p in kinds[""]]
    return found.unionAll(spark.createDataFrame(rows, "p string, s_block string, o_block string, n_edges long, n_s long, n_o long"))


def size_between(triples: DataFrame, b: Blocks, most: float) -> int:
    """How many index edges there are over blocks, or a smaller number above ``most`` if there are more than that.

    A label whose subjects, or objects, share one block has an edge for each block of its other ends, any label has as many at least.
    """
    if b.profiles is None:
        return with_blocks(triples, b.table).select("p", "s_block", "o_block").distinct().count()
    both = _kinds(b)["so"]
    least = sum(max(b.spread[f"+{p}"], b.spread[f"-{p}"]) for p in b.profiles.rows)
    if least > most or not both:
        return least
    joined = with_blocks(_of_labels(triples, both), b.marked.where(b.profiles.has(d + p for p in both for d in "+-")))
    return least - sum(max(b.spread[f"+{p}"], b.spread[f"-{p}"]) for p in both) + joined.select("p", "s_block", "o_block").distinct().count()


def write_shape(blocked: DataFrame, path: str, grouping: str = "block_property", files: int | None = None) -> None:
    """Triples grouped by (label, subject's block): a folder for each label, files clustered by block, then subject.

    ``grouping`` 'block' clusters whole blocks over all labels instead, in folders of ``bucket`` (a hash of the block).
    Blocks are never folders: there may be very many.
    """
    spark = blocked.sparkSession
    n = files or int(spark.conf.get("spark.sql.shuffle.partitions"))
    if grouping == "block_property":
        blocked.repartitionByRange(n, "p", "s_block", "s").sortWithinPartitions("p", "s_block", "s").write.partitionBy("p").parquet(path)
    elif grouping == "block":
        bucketed = blocked.withColumn("bucket", F.pmod(F.xxhash64("s_block"), F.lit(16)).cast("int"))
        bucketed.repartitionByRange(n, "bucket", "s_block", "p", "s").sortWithinPartitions("bucket", "s_block", "p", "s").write.partitionBy("bucket").parquet(path)
    else:
        raise ValueError(f"no grouping {grouping}")


LOCAL_EDGES = 100_000  # an index up to here is matched on the driver; a larger one by joins, to the same matches
_CONSTANTS = 100_000
LAYOUT = "s string, o string, s_block string, o_block string, p string"


class Late:
    """A field that may be given as a function, which is called when the field is first read."""

    def __set_name__(self, owner: type, name: str) -> None:
        self.name = f"_{name}"

    def __get__(self, own: Any, owner: type | None = None) -> Any:
        if own is None:
            raise AttributeError(self.name)  # no default
        if callable(own.__dict__[self.name]):
            own.__dict__[self.name] = own.__dict__[self.name]()
        return own.__dict__[self.name]

    def __set__(self, own: Any, value: Any) -> None:
        own.__dict__[self.name] = value


@dataclass(frozen=True, repr=False, eq=False)
class ShapeIndex:
    """Blocks, index edges and the laid-out triples of a graph for one scope. Edges and layout are made when first asked for."""

    scope: LabelScope
    blocks: DataFrame
    edges: DataFrame = Late()
    layout: DataFrame = Late()
    rounds: int
    stable: bool
    sizes: tuple[int, ...]
    unstable_labels: frozenset[str] = frozenset()  # labels of steps that a later append touched: not pruned
    memo: dict[str, Any] = field(init=False, default_factory=dict, repr=False, compare=False)  # what the driver has read of the index

    @staticmethod
    def build(triples: DataFrame, scope: LabelScope, **options) -> ShapeIndex:
        return ShapeIndex.over(triples, refine(triples, scope, **options))

    @staticmethod
    def over(triples: DataFrame, b: Blocks) -> ShapeIndex:
        spark = triples.sparkSession

        def layout() -> DataFrame:
            path = fresh_path(spark, "layout")
            write_shape(with_blocks(triples, b.table), path)
            return spark.read.schema(LAYOUT).parquet(path)

        return ShapeIndex(b.scope, b.table, lambda: kept(edges_between(triples, b)), layout, b.rounds, b.stable, b.sizes)

    @property
    def max_depth(self) -> int | None:
        """Trees up to this depth may be pruned: any if stable, else as many levels as rounds were run."""
        return None if self.stable else self.rounds

    def block_of(self, terms: list[str]) -> dict[str, str]:
        """The blocks of a query's constants; terms that the graph lacks are left out. Looked up once, up to ``_CONSTANTS`` of them."""
        known = self.memo.setdefault("constants", {})
        if len(known) > _CONSTANTS:
            known.clear()
        fresh = [t for t in terms if t not in known]
        if fresh:
            found = {r["v"]: r["block"] for r in self.blocks.where(F.col("v").isin(*fresh)).collect()}
            known.update({t: found.get(t) for t in fresh})
        return {t: known[t] for t in terms if known[t] is not None}

    def local_edges(self) -> dict[str, pd.DataFrame] | None:
        """The index edges of each label on the driver, read once, if there are at most ``LOCAL_EDGES``; else None."""
        if "edges" not in self.memo:
            found = self.edges.select("p", "s_block", "o_block", "n_edges", "n_s", "n_o").limit(LOCAL_EDGES + 1).toPandas()
            self.memo["edges"] = None if len(found) > LOCAL_EDGES else {p: own.drop(columns="p").reset_index(drop=True) for p, own in found.groupby("p")}
        return self.memo["edges"]

    def label_counts(self) -> dict[str, float]:
        """Data edges of each label, from the index alone."""
        if "labels" not in self.memo:
            self.memo["labels"] = {r["p"]: float(r["n"]) for r in self.edges.groupBy("p").agg(F.sum("n_edges").alias("n")).collect()}
        return self.memo["labels"]

    def block_sizes(self) -> DataFrame:
        return self.blocks.groupBy("block").agg(F.count("*").alias("n_vertices"))

    def members(self, blocks: DataFrame) -> DataFrame:
        """(v, block) of the vertices of some blocks (block)."""
        return self.blocks.join(blocks, "block", "left_semi")

    def retrieve(self, p: str, s_blocks: list[str] | None = None, o_blocks: list[str] | None = None, s: str | None = None, o: str | None = None) -> DataFrame:
        """(s, o, s_block, o_block) of one label: its folder only, row groups skipped by the blocks' range."""
        found = self.layout.where(F.col("p") == p)
        for column, values in (("s_block", s_blocks), ("o_block", o_blocks)):
            if values is not None:
                found = found.where(F.col(column).isin(*values)) if values else found.limit(0)
        for column, value in (("s", s), ("o", o)):
            if value is not None:
                found = found.where(F.col(column) == value)
        return found.select("s", "o", "s_block", "o_block")

    def describe(self) -> DataFrame:
        """(name, n_rows) of the index's tables."""
        parts = [df.select(F.lit(name).alias("name")) for name, df in (("blocks", self.blocks), ("edges", self.edges), ("layout", self.layout))]
        return parts[0].unionAll(parts[1]).unionAll(parts[2]).groupBy("name").agg(F.count("*").alias("n_rows"))

    def save(self, path: str) -> None:
        spark = self.blocks.sparkSession
        self.blocks.write.parquet(f"{path}/blocks")
        self.edges.write.parquet(f"{path}/edges")
        write_shape(self.layout.select("s", "p", "o", "s_block", "o_block"), f"{path}/layout")
        about = {"forward": sorted(self.scope.forward), "backward": sorted(self.scope.backward), "rounds": self.rounds, "stable": self.stable, "sizes": list(self.sizes), "unstable": sorted(self.unstable_labels)}
        spark.createDataFrame([(json.dumps(about),)], "value string").coalesce(1).write.text(f"{path}/manifest")

    @staticmethod
    def load(spark: SparkSession, path: str) -> ShapeIndex:
        about = json.loads(spark.read.text(f"{path}/manifest").first()["value"])
        layout = spark.read.schema(LAYOUT).parquet(f"{path}/layout")
        return ShapeIndex(LabelScope.of(about["forward"], about["backward"]), spark.read.parquet(f"{path}/blocks"), spark.read.parquet(f"{path}/edges"), layout, about["rounds"], about["stable"], tuple(about["sizes"]), frozenset(about["unstable"]))


def group_stats(blocked: DataFrame) -> DataFrame:
    """Rows of each physical group (p, s_block)."""
    return blocked.groupBy("p", "s_block").agg(F.count("*").alias("n_rows"), F.countDistinct("s").alias("n_subjects"))
