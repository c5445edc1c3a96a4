"""URL filters: path rules over a Bloom filter cascade of listed hosts.

The cascade gives exact membership for every key of the corpus. Level 0 encodes the listed keys; the keys of
the corpus that it lets through by mistake are encoded by level 1, the listed keys that level 1 lets
through by level 2, and so on until a level makes no mistake. A key is listed if the first level that
turns it down is an odd one, or if all levels are passed and the last is an even one. Levels are bit arrays
whose size follows the listed keys; they are broadcast when below ``most_bytes``, and judging needs no join. Where a
level would be larger, hosts are joined with the list instead, to the same verdicts.

Keys are a host and its parent domains. Defined results: a null url, or one without ://, has an empty host
and path, fits no rule and is allowed; repeated rows repeat their verdict; an empty table gives no rows;
other columns aren't read.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import kernel
from .storage import kept

# fixed values: (host, path, verdict) of the rules
RULES = (("org", "/", "allow"), ("example.org", "/es/", "block"), ("example.org", "/en/1", "block"), ("com", "/fr/", "allow"), ("com", "/de/", "block"))
# fixed values: the listed domains
LISTED = ("adult-x.example.net", "ads-track.example.com", "casino-win.example.com", "cheap-pills.example.com", "free-bets.example.com", "spam-farm.example.com", "spam-farm.example.org")


_SALTS = 32


@dataclass(frozen=True)
class CascadeParams:
    bits_per_key: int = 12
    hashes: int = 6
    most_levels: int = 30
    most_bytes: int = 64 << 20


@dataclass(frozen=True)
class Cascade:
    """``levels`` are bit arrays of 64-bit words, each with its seed as its place in the list."""

    levels: list[np.ndarray]
    hashes: int

    def has(self, keys: np.ndarray) -> np.ndarray:
        """Whether each key (a 64-bit hash) is listed; exact for keys of the corpus that the cascade was made over."""
        listed = np.zeros(len(keys), dtype=bool)
        open_ = np.arange(len(keys))
        for level, bits in enumerate(self.levels):
            passed = _passes(bits, keys[open_], level, self.hashes)
            listed[open_[~passed]] = level % 2 == 1
            open_ = open_[passed]
        listed[open_] = len(self.levels) % 2 == 1
        return listed


def _cells(keys: np.ndarray, level: int, hashes: int, bits: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        base = kernel.mix64(keys.astype(np.uint64) + np.uint64(level * 2 + 1) * np.uint64(0x9E3779B97F4A7C15))
        step = kernel.mix64(base) | np.uint64(1)
        return (base[:, None] + np.arange(hashes, dtype=np.uint64) * step[:, None]) % np.uint64(bits)


def _passes(words: np.ndarray, keys: np.ndarray, level: int, hashes: int) -> np.ndarray:
    cells = _cells(keys, level, hashes, 64 * len(words))
    return ((words[(cells >> np.uint64(6)).astype(np.int64)] >> (cells & np.uint64(63))) & np.uint64(1)).all(1)


def _encoded(keys: DataFrame, level: int, params: CascadeParams) -> np.ndarray | None:
    """The bit array of a set of keys, or None if it would be too large. Bits are set on the executors; what reaches the driver is the array."""
    count = keys.count()
    words = max(1, -(-count * params.bits_per_key // 64))
    if 8 * words > params.most_bytes:
        return None

    def cells(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = np.unique(_cells(batch.column(0).to_numpy().view(np.uint64), level, params.hashes, 64 * words)).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(found >> 6), pa.array(np.left_shift(np.int64(1), found & 63))], ["word", "bit"])

    got = keys.select("key").mapInArrow(cells, "word long, bit long").groupBy("word").agg(F.bit_or("bit").alias("bits")).toArrow()
    table = np.zeros(words, np.uint64)
    if got.num_rows:
        table[got.column("word").to_numpy()] = got.column("bits").to_numpy().view(np.uint64)
    return table


def build(universe: DataFrame, listed: DataFrame, params: CascadeParams = CascadeParams()) -> Cascade | None:
    """A cascade of ``listed`` (key: 64-bit hashes) over ``universe`` (key): exact for all keys of the universe. None if a level would be too large."""
    marked = universe.select("key").distinct().join(listed.select("key").distinct().withColumn("in_list", F.lit(True)), "key", "left")
    marked = kept(marked.select("key", F.coalesce("in_list", F.lit(False)).alias("in_list")))
    inside, outside = marked.where("in_list").select("key"), marked.where("not in_list").select("key")
    levels: list[np.ndarray] = []
    while not inside.isEmpty():
        level = len(levels)
        if level >= params.most_levels:
            raise RuntimeError("two keys can't be told apart by their hashes")
        bits = _encoded(inside, level, params)
        if bits is None:
            return None
        levels.append(bits)

        def mistaken(batches: Iterator[pa.RecordBatch], bits: np.ndarray = bits, level: int = level) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                yield batch.filter(pa.array(_passes(bits, batch.column(0).to_numpy().view(np.uint64), level, params.hashes)))

        inside, outside = kept(outside.mapInArrow(mistaken, "key long")), inside
    return Cascade(levels, params.hashes)


def host_of(url: Column) -> Column:
    """After the first :// up to /, ?, # or the end, A-Z lower-cased; empty without ://."""
    found = F.regexp_extract(F.coalesce(url, F.lit("")), r"^(?s:.*?)://([^/?#]*)", 1)
    return F.translate(found, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def path_of(url: Column) -> Column:
    return F.regexp_extract(F.coalesce(url, F.lit("")), r"^(?s:.*?)://[^/?#]*([^?#]*)", 1)


def domains(host: Column) -> Column:
    """The host and its parent domains; none for an empty host."""
    parts = F.split(host, r"\.", -1)
    every = F.transform(F.sequence(F.lit(1), F.size(parts)), lambda i: F.array_join(F.slice(parts, i, F.size(parts)), "."))
    return F.when(host != "", every).otherwise(F.array().cast("array<string>"))


def rule_of(host: Column, path: Column, rules: tuple[tuple[str, str, str], ...] = RULES) -> tuple[Column, Column]:
    """The longest rule that fits the host or a parent domain and the path's beginning, and its verdict; nulls if none does."""
    name, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for h, p, v in sorted(rules, key=lambda r: len(r[0] + r[1])):
        fits = ((host == h) | host.endswith(f".{h}")) & path.startswith(p)
        name, verdict = F.when(fits, F.lit(h + p)).otherwise(name), F.when(fits, F.lit(v)).otherwise(verdict)
    return name, verdict


def _joined(asked: DataFrame, listed: DataFrame) -> DataFrame:
    """``asked`` with the column ``listed``, by a join of its hosts; a host of very many pages meets its row in ``_SALTS`` tasks."""
    hosts = asked.select("host").distinct().withColumn("key", F.explode(F.transform(domains(F.col("host")), lambda d: F.xxhash64(d))))
    found = hosts.join(listed.select("key").distinct(), "key", "left_semi").select("host").distinct()
    found = found.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(_SALTS - 1)))).withColumn("listed", F.lit(True))
    salted = asked.withColumn("salt", F.pmod(F.xxhash64("page_id", "path"), F.lit(_SALTS)).cast("int"))
    return salted.join(found, ["host", "salt"], "left").withColumn("listed", F.coalesce("listed", F.lit(False)))


def judged(pages: DataFrame, listed: DataFrame, rules: tuple[tuple[str, str, str], ...] = RULES, params: CascadeParams = CascadeParams(), id_col: str = "page_id", url: str = "url") -> DataFrame:
    """(page_id, host, path, rule, verdict, listed) of each row; ``listed`` has a string column ``domain``."""
    asked = pages.select(F.col(id_col).alias("page_id"), host_of(F.col(url)).alias("host"), path_of(F.col(url)).alias("path"))
    universe = asked.select("host").distinct().select(F.explode(domains(F.col("host"))).alias("domain")).distinct().select(F.xxhash64("domain").alias("key"))
    keys = listed.select(F.xxhash64(F.lower("domain")).alias("key"))
    cascade = build(universe, keys, params)
    rule, verdict = rule_of(F.col("host"), F.col("path"), rules)
    final = F.coalesce("verdict", F.when(F.col("listed"), F.lit("block")).otherwise(F.lit("allow")))
    if cascade is None:
        ruled = _joined(asked, keys).select("page_id", "host", "path", rule.alias("rule"), verdict.alias("verdict"), "listed")
        return ruled.withColumn("verdict", final)
    shared = pages.sparkSession.sparkContext.broadcast(cascade)

    def look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = shared.value
        for batch in batches:
            keys = batch.column(5)
            if isinstance(keys, pa.ChunkedArray):
                keys = keys.combine_chunks()
            sizes = np.diff(keys.offsets.to_numpy())
            hit = held.has(keys.flatten().to_numpy().view(np.uint64))
            row = np.repeat(np.arange(len(sizes)), sizes)
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], pa.array(np.bincount(row[hit], minlength=len(sizes)) > 0)], ["page_id", "host", "path", "rule", "verdict", "listed"])

    keyed = asked.select("page_id", "host", "path", rule.alias("rule"), verdict.alias("verdict"), F.transform(domains(F.col("host")), lambda d: F.xxhash64(d)).alias("keys"))
    kind = asked.schema["page_id"].dataType.simpleString()
    found = keyed.mapInArrow(look, f"page_id {kind}, host string, path string, rule string, verdict string, listed boolean")
    return found.withColumn("verdict", final)
