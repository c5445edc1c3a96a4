"""Mixing sources to target weights by Pfair scheduling.

A source's rows are cut into blocks of ``block`` rows. In a cycle of ``cycle`` slots a source with a share
of a slots owns the blocks 0..a-1; block k is released at floor(k * cycle / a) and due at
ceil((k + 1) * cycle / a). Each slot goes to the released block that is due first. Shares add up to the
cycle, so every deadline is met, and after any number of slots a source has had its share to within one block.

Every row is given out once. When a source has no block left, the phase ends there, and the weights of the
other sources are scaled up for the next phase; within a phase the bound holds for its weights.

The driver schedules from one row count a source. It makes no more slots than there are blocks, nor more than
one cycle a phase; executors repeat a cycle as often as its phase lasts, which gives one row a block. A row's
number within its source comes from buckets of about ``bucket_rows`` rows and their running counts, and rows meet their
blocks by (source, block), so a hot source is never in one task.

Defined results: rows of a null source are a source of their own; equal weights are given where a source
has no target or a target that isn't positive; repeated rows are each given out; an empty table gives no rows;
columns of the table are kept, those added are ``mix_slot`` and ``mix_order``.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

_NULL = "\x00null"


@dataclass(frozen=True)
class MixParams:
    block: int = 64
    cycle: int = 1000
    temperature: float = 0.5
    bucket_rows: int = 4_000


def _shares(weights: np.ndarray, cycle: int) -> np.ndarray:
    exact = weights / weights.sum() * cycle
    result = np.maximum(1, np.floor(exact).astype(np.int64))
    spare = cycle - int(result.sum())
    order = np.argsort(np.floor(exact) - exact, kind="stable")
    for at in range(0, spare, len(order)):
        result[order[: spare - at]] += 1
    if spare < 0:
        largest = [(-int(n), i) for i, n in enumerate(result)]
        heapq.heapify(largest)
        for _ in range(-spare):
            n, i = heapq.heappop(largest)
            result[i] += -1
            heapq.heappush(largest, (n + 1, i))
    return result


def shares(weights: dict[str, float], cycle: int) -> dict[str, int]:
    """Whole slots of a cycle by largest remainder, one at least."""
    names = sorted(weights)
    return dict(zip(names, _shares(np.array([weights[s] for s in names]), cycle).tolist(), strict=True))


def schedule(slots: dict[str, int]) -> Iterator[tuple[str, int]]:
    """(source, block) of each slot of one cycle, earliest deadline first among released blocks."""
    cycle = sum(slots.values())
    ready = [(-(-cycle // a), s, 0) for s, a in slots.items()]
    heapq.heapify(ready)
    later: list[tuple[int, int, str, int]] = []
    for t in range(cycle):
        while later and later[0][0] <= t:
            heapq.heappush(ready, heapq.heappop(later)[1:])
        _, s, k = heapq.heappop(ready)
        yield s, k
        k, a = k + 1, slots[s]
        if k < a:
            heapq.heappush(later, (k * cycle // a, -(-(k + 1) * cycle // a), s, k))


def phases(blocks: dict[str, int], weights: dict[str, float], cycle: int) -> Iterator[tuple[str, int, int, int, int, int]]:
    """(source, block, share, slot, cycle, times) of the slots: repetition r gives out block + r * share in slot + r * cycle."""
    left = {s: n for s, n in sorted(blocks.items()) if n}
    done, slot = dict.fromkeys(left, 0), 0
    while left:
        names = list(left)
        size = max(cycle, 4 * len(names))
        own = dict(zip(names, _shares(np.array([weights[s] for s in names]), size).tolist(), strict=True))
        whole = min(n // own[s] for s, n in left.items())
        given, more = dict.fromkeys(names, 0), True
        length = whole * size
        for t, (s, k) in enumerate(schedule(own)):
            more = more and given[s] < left[s] - whole * own[s]  # the last, partial cycle ends where a source has no block for its slot
            if more:
                given[s] += 1
                length += 1
            elif not whole:
                break
            yield s, done[s] + k, own[s], slot + t, size, whole + more
        slot += length
        for s in names:
            used = whole * own[s] + given[s]
            done[s] += used
            left[s] -= used
            if not left[s]:
                del left[s]


def target_weights(counts: dict[str, int], temperature: float) -> dict[str, float]:
    """Shares of the sources, flattened: proportional to rows ** temperature."""
    return {s: float(n) ** temperature for s, n in counts.items() if n}


def mixed(docs: DataFrame, weights: dict[str | None, float] | None = None, params: MixParams = MixParams(), source: str = "source", order: Column | None = None) -> DataFrame:
    """``docs`` with ``mix_slot`` (the block's slot) and ``mix_order`` (the row's place in the mix, by which to sort)."""
    spark, columns = docs.sparkSession, docs.columns
    rows = docs.select(*(F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(columns)))
    place = {c: f"c{i}" for i, c in enumerate(columns)}
    rows = rows.withColumn("_source", F.coalesce(F.col(place[source]).cast("string"), F.lit(_NULL)))
    plain = [F.col(place[c]) for c, kind in docs.dtypes if "map<" not in kind and "variant" not in kind]
    rows = rows.withColumn("_key", order if order is not None else F.xxhash64(*plain))
    counts = {r["_source"]: r["n"] for r in rows.groupBy("_source").agg(F.count("*").alias("n")).collect()}  # one row a source
    if weights is None:
        given = target_weights(counts, params.temperature)
    else:
        named = {(_NULL if s is None else s): w for s, w in weights.items() if w > 0}
        middle = sum(named.values()) / len(named) if named else 1.0
        given = {s: named.get(s, middle) for s in counts}
    plan = list(phases({s: -(-n // params.block) for s, n in counts.items()}, given, params.cycle))
    cells = [pa.array([x[k] for x in plan], pa.int64() if k else pa.string()) for k in range(6)]
    slots = spark.createDataFrame(pa.table(cells, ["_source", "_first", "_share", "_slot", "_cycle", "_times"]))
    slots = slots.repartition("_source", "_first").withColumn("_r", F.explode(F.sequence(F.lit(0).cast("long"), F.col("_times") - 1)))
    slots = slots.select("_source", (F.col("_first") + F.col("_r") * F.col("_share")).alias("_block"), (F.col("_slot") + F.col("_r") * F.col("_cycle")).alias("mix_slot"))

    buckets = max(1, -(-sum(counts.values()) // params.bucket_rows))
    rows = rows.withColumn("_bucket", F.pmod(F.xxhash64("_key"), F.lit(buckets)))
    per_bucket = rows.groupBy("_source", "_bucket").agg(F.count("*").alias("n"))
    before = Window.partitionBy("_source").orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    per_bucket = per_bucket.select("_source", "_bucket", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("_offset"))
    total_order = Window.partitionBy("_source", "_bucket").orderBy("_key", *plain)  # a task that runs again numbers rows alike
    rows = rows.withColumn("_row", F.row_number().over(total_order) - 1)
    rows = rows.join(per_bucket, ["_source", "_bucket"]).withColumn("_row", F.col("_row") + F.col("_offset"))
    rows = rows.withColumn("_block", F.expr(f"_row div {params.block}")).join(slots, ["_source", "_block"])
    order_in = F.col("mix_slot") * params.block + F.col("_row") % params.block
    return rows.select(*(F.col(place[c]).alias(c) for c in columns if c not in ("mix_slot", "mix_order")), F.col("mix_slot").cast("long").alias("mix_slot"), order_in.cast("long").alias("mix_order"))
