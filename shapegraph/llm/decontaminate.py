"""Benchmark decontamination by greedy string tiling.

Seeds are windows of ``seed`` tokens (runs of letters and digits, A-Z lower-cased). The benchmark's seeds
set bits of a table whose size is bounded; one walk over the documents gives the places of the windows whose
bit is set, and no text goes any further. The places join the benchmark's seeds; a bound on the tokens that
the shared seeds can cover drops most pairs of document and item. Each pair left is tiled from its places:
windows that follow each other in both are one common run of tokens, the longest run that overlaps no marked
token is marked, and so on down to the seed's length. A pair counts when the marked tokens reach
``coverage`` of the benchmark item, in whatever order its passages stand.

A passage that very many documents hold makes its seeds hot. Seeds with more than one in ``hot`` of all
places (so at most ``hot`` of them, whatever the size) are split over several tasks, the benchmark's side repeated.

Defined results: a null or empty text shares nothing; an item of fewer tokens than a seed can't be tested
and is never reported; repeated documents or items repeat their pairs; an empty table on either side gives
no pairs; a null doc_id is reported as null; other columns aren't read, whatever their names.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel
from .storage import kept


@dataclass(frozen=True)
class TilingParams:
    """``least_bits`` and ``most_bits`` are logarithms: the bit table has 64 bits a seed of the benchmark within them (32 MB at most)."""

    seed: int = 5
    coverage: float = 0.5
    least_bits: int = 20
    most_bits: int = 28
    hot: int = 4096


def tokens(buf: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the tokens of all rows, and where each row's begin."""
    low = kernel.lower_byte()[buf]
    member = ((low >= 97) & (low <= 122)) | ((low >= 48) & (low <= 57)) | (low >= 128)
    start, end, first = kernel.runs(member, offsets)
    return kernel.run_hashes(low, start, end), first


def common_runs(item_seed: np.ndarray, item_at: np.ndarray, doc_seed: np.ndarray, doc_at: np.ndarray, least: int, most: int = 1 << 20) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(length, start in item, start in doc) of the maximal common runs of tokens, from the places of equal windows.

    About ``most`` pairs of places are held at a time: where a text repeats itself, diagonals are taken band by band.
    """
    size = int(max(item_at.max(), doc_at.max())) + 2
    key = np.sort(doc_seed * size + doc_at)
    kinds = int(max(item_seed.max(), doc_seed.max())) + 1
    meetings = int((np.bincount(item_seed, minlength=kinds) * np.bincount(doc_seed, minlength=kinds)).sum())
    bands = np.linspace(-int(item_at.max()), int(doc_at.max()) + 1, max(1, -(-meetings // most)) + 1).astype(np.int64)
    for low, high in zip(bands[:-1], bands[1:], strict=True):
        a, b = (np.searchsorted(key, item_seed * size + np.clip(item_at + d, 0, size - 1)) for d in (low, high))
        count = b - a
        if not count.any():
            continue
        inner = np.arange(int(count.sum())) - np.repeat(np.cumsum(count) - count, count)
        i = np.repeat(item_at, count)
        diagonal = key[np.repeat(a, count) + inner] - np.repeat(item_seed * size, count) - i
        order = np.lexsort((i, diagonal))
        i, diagonal = i[order], diagonal[order]
        begin = np.flatnonzero(np.append(True, (diagonal[1:] != diagonal[:-1]) | (i[1:] != i[:-1] + 1)))
        yield np.diff(np.append(begin, len(i))) - 1 + least, i[begin], i[begin] + diagonal[begin]


def tiled(item_seed: np.ndarray, item_at: np.ndarray, doc_seed: np.ndarray, doc_at: np.ndarray, least: int) -> list[tuple[int, int, int]]:
    """(start in item, start in doc, length) of the tiles, longest first; among equals the earliest in item, then doc."""
    if not len(item_at) or not len(doc_at):
        return []
    heap = [(-int(n), int(i), int(j)) for runs in common_runs(item_seed, item_at, doc_seed, doc_at, least) for n, i, j in zip(*runs, strict=True)]
    heapq.heapify(heap)
    item_free, doc_free = (np.ones(int(at.max()) + least, dtype=bool) for at in (item_at, doc_at))
    found = []
    while heap:
        size, i, j = heapq.heappop(heap)
        size = -size
        free = item_free[i : i + size] & doc_free[j : j + size]
        if free.all():
            item_free[i : i + size] = doc_free[j : j + size] = False
            found.append((i, j, size))
            continue
        edge = np.flatnonzero(np.diff(np.concatenate([[False], free, [False]]).astype(np.int8)))
        for x, y in zip(edge[::2].tolist(), edge[1::2].tolist(), strict=True):
            if y - x >= least:
                heapq.heappush(heap, (-(y - x), i + x, j + x))
    return found


def tiles(item: np.ndarray, doc: np.ndarray, least: int) -> list[tuple[int, int, int]]:
    """``tiled`` for two sequences of token hashes."""
    a, b = kernel.window_hashes(item, least), kernel.window_hashes(doc, least)
    kinds = np.unique(np.concatenate([a, b]))
    return tiled(np.searchsorted(kinds, a), np.arange(len(a)), np.searchsorted(kinds, b), np.arange(len(b)), least)


def _seeds_of_items(items: DataFrame, params: TilingParams) -> DataFrame:
    """(item_id, n_tokens, seeds) of each item that has a seed."""

    def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            counts, seeds = [], []
            for _, _, buf, offsets in kernel.chunks(batch.column(1)):
                hashes, first = tokens(buf, offsets)
                for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True):
                    counts.append(b - a)
                    seeds.append(kernel.window_hashes(hashes[a:b], params.seed).view(np.int64))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(counts, pa.int64()), pa.array(seeds, pa.list_(pa.int64()))], ["item_id", "n_tokens", "seeds"])

    kind = items.schema["item_id"].dataType.simpleString()
    return items.mapInArrow(walk, f"item_id {kind}, n_tokens long, seeds array<long>").where(F.size("seeds") > 0)


def _bit_table(seeds: DataFrame, bits: int) -> np.ndarray:
    """Bits are set on the executors; at most 2**(bits - 6) words reach the driver, whatever the benchmark's size."""
    cell = F.col("seed").bitwiseAND(F.lit((1 << bits) - 1))
    words = seeds.select(F.shiftright(cell, 6).alias("word"), F.expr("shiftleft(1L, cast(seed & 63 as int))").alias("bit")).groupBy("word").agg(F.bit_or("bit").alias("set"))
    table = np.zeros(1 << (bits - 6), np.uint64)
    got = words.toArrow()
    table[got.column("word").to_numpy()] = got.column("set").to_numpy().view(np.uint64)
    return table


def _places(asked: DataFrame, table: np.ndarray, bits: int, seed: int) -> DataFrame:
    """(doc_id, row_key, places) of documents with a window whose bit is set; ``places`` has each such window's hash and its places."""
    shared = asked.sparkSession.sparkContext.broadcast(table)

    def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        marks, mask = shared.value, np.uint64((1 << bits) - 1)
        for batch in batches:
            for start, _, buf, offsets in kernel.chunks(batch.column(2)):
                hashes, first = tokens(buf, offsets)
                windows = kernel.window_hashes(hashes, seed)
                if not len(windows):
                    continue
                hit = np.flatnonzero((marks[((windows & mask) >> np.uint64(6)).astype(np.int64)] >> (windows & np.uint64(63))) & np.uint64(1))
                row = np.searchsorted(first, hit, "right") - 1
                whole = hit + seed <= first[row + 1]
                hit, row = hit[whole], row[whole]
                if not len(hit):
                    continue
                at, own = hit - first[row], windows[hit]
                order = np.lexsort((at, own, row))
                at, own, row = at[order], own[order], row[order]
                fresh = np.flatnonzero(np.append(True, (own[1:] != own[:-1]) | (row[1:] != row[:-1])))
                rows, bounds = np.unique(row[fresh], return_index=True)
                lists = pa.ListArray.from_arrays(np.append(fresh, len(at)).astype(np.int32), pa.array(at.astype(np.int32)))
                pairs = pa.StructArray.from_arrays([pa.array(own[fresh].view(np.int64)), lists], ["seed", "doc_at"])
                taken = batch.select([0, 1]).take(pa.array(start + rows))
                yield pa.RecordBatch.from_arrays([*taken.columns, pa.ListArray.from_arrays(np.append(bounds, len(fresh)).astype(np.int32), pairs)], ["doc_id", "row_key", "places"])

    kind = asked.schema["doc_id"].dataType.simpleString()
    return asked.mapInArrow(walk, f"doc_id {kind}, row_key long, places array<struct<seed: long, doc_at: array<int>>>")


def contaminated(docs: DataFrame, benchmark: DataFrame, params: TilingParams = TilingParams(), id_col: str = "doc_id", text: str = "text", item_col: str = "item_id", item_text: str = "text") -> DataFrame:
    """(doc_id, item_id, n_item_tokens, tiled_tokens, n_tiles, coverage, row_key) of each document and item whose tiles reach the coverage.

    ``row_key`` is a hash of doc_id and text, by which rows without an id can be told.
    """
    spark = docs.sparkSession
    items = kept(_seeds_of_items(benchmark.select(F.col(item_col).alias("item_id"), F.coalesce(F.col(item_text).cast("string"), F.lit("")).alias("text")), params).withColumn("item_key", F.monotonically_increasing_id()))
    seeds = items.select("item_key", "item_id", "n_tokens", F.posexplode("seeds").alias("place", "seed"))
    seeds = kept(seeds.groupBy("item_key", "seed").agg(F.first("item_id").alias("item_id"), F.first("n_tokens").alias("n_tokens"), F.collect_list("place").alias("item_at")))
    bits = min(params.most_bits, max(params.least_bits, (64 * seeds.count()).bit_length()))

    asked = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text).cast("string"), F.lit("")).alias("text"))
    near = _places(asked.select("doc_id", F.xxhash64("doc_id", "text").alias("row_key"), "text"), _bit_table(seeds, bits), bits, params.seed)
    near = kept(near.withColumn("row", F.monotonically_increasing_id()))
    each = near.select("row", F.inline("places"))
    total = near.agg(F.sum(F.size("places"))).first()[0] or 0
    often = each.groupBy("seed").agg(F.count("*").alias("n")).where(F.col("n") * params.hot > total)
    hot = spark.createDataFrame([(r["seed"], -(-r["n"] * params.hot // total)) for r in often.collect()], "seed long, splits long")  # at most params.hot rows
    split = lambda d: d.join(F.broadcast(hot), "seed", "left").withColumn("splits", F.coalesce("splits", F.lit(1)))
    dealt = split(each).select("seed", F.pmod(F.xxhash64("row"), F.col("splits")).alias("part"), "row", "doc_at")
    against = split(seeds).withColumn("part", F.explode(F.sequence(F.lit(0).cast("long"), F.col("splits") - 1))).drop("splits")
    pairs = dealt.join(against, ["seed", "part"]).groupBy("row", "item_key")
    pairs = pairs.agg(F.first("item_id").alias("item_id"), F.first("n_tokens").alias("n_tokens"), F.collect_list("doc_at").alias("doc_at"), F.collect_list("item_at").alias("item_at"))
    pairs = pairs.where(F.size(F.flatten("item_at")) * params.seed >= F.col("n_tokens") * params.coverage)

    def spread(column: pa.Array, row: int) -> tuple[np.ndarray, np.ndarray]:
        """Number of the seed and place of every window of one row."""
        lists = column[row].values
        at = lists.flatten().to_numpy(zero_copy_only=False).astype(np.int64)
        return np.repeat(np.arange(len(lists)), lists.value_lengths().to_numpy(zero_copy_only=False)), at

    def tile(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            covered, count = np.zeros(batch.num_rows, np.int64), np.zeros(batch.num_rows, np.int64)
            for r in range(batch.num_rows):
                found = tiled(*spread(batch.column("item_at"), r), *spread(batch.column("doc_at"), r), params.seed)
                covered[r], count[r] = sum(x[2] for x in found), len(found)
            size = batch.column("n_tokens").to_numpy()
            share = covered / np.maximum(size, 1)
            out = pa.RecordBatch.from_arrays([batch.column("row"), batch.column("item_id"), pa.array(size), pa.array(covered), pa.array(count), pa.array(share)], ["row", "item_id", "n_item_tokens", "tiled_tokens", "n_tiles", "coverage"])
            yield out.filter(pa.array(share >= params.coverage))

    kind = items.schema["item_id"].dataType.simpleString()
    covered_pairs = pairs.select("row", "item_id", "n_tokens", "doc_at", "item_at").mapInArrow(tile, f"row long, item_id {kind}, n_item_tokens long, tiled_tokens long, n_tiles long, coverage double")
    return covered_pairs.join(near.select("row", "doc_id", "row_key"), "row").select("doc_id", "item_id", "n_item_tokens", "tiled_tokens", "n_tiles", "coverage", "row_key")


def keep_clean(docs: DataFrame, benchmark: DataFrame, params: TilingParams = TilingParams()) -> DataFrame:
    """The rows of ``docs``, all columns, that no benchmark item is found in."""
    found = contaminated(docs, benchmark, params).select("row_key").distinct()
    safe = docs.select(F.xxhash64(F.col("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit(""))).alias("row_key"), F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("own"))
    return safe.join(found, "row_key", "left_anti").select("own.*")
