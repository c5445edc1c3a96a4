"""N-gram Jaccard self join: near duplicates by the share of their distinct word shingles.

Rare-first prefix filtering. A first walk counts shingles into a table of 2**20 to 2**24 cells, by the number of
rows; the order (count of the shingle's cell, hash) is then the same for all documents and puts rare shingles
first. A cell also holds other shingles, but their number varies little from cell to cell, so a shingle
well above that variation is told from the rare ones at any size.
A second walk gives each document its set's fingerprint, a bitmap and its prefix. Prefixes meet on the
shingle, in one sorted shuffle. Length and positional filters go at the meeting, a bitmap bound and a
suffix filter before the exact check, and each pair is checked once.

Copies with equal sets are one class, so they are never paired with each other. Where a shingle is in the
prefix of many documents, not all pairs are made: the first round pairs each document with its neighbours
in size order and with the first one; the links found give components; a second round compares, block by
block, only documents of different components, by bitmaps, and sends on the pairs that may still link. Of a shingle's
documents the largest component is never compared with itself, so once the first round has joined nearly all,
the second one's work follows the few left out. A shingle whose cell is far above the usual one is dealt to
several tasks before its documents meet, about ``hot`` to each; all its documents then go to the second round.
No link between different components is lost, so components are exact. Links never leave a component, so
those of components with such shingles are counted there, block by block, from exact intersections of all
their classes; a task passes on counts, not pairs. In other components all links are checked pairs.

Sets are of 64-bit shingle hashes; classes are told apart by 128 bits and the size.

Defined results: a null or empty text, or one without words, has an empty set and links with nothing; a
text of fewer words than the shingle is one shingle of all its words; repeated rows with one doc_id are
one document; a row without a doc_id is returned with a null component and links nothing; an empty table
gives no rows; other columns aren't read.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel
from .components import components
from .storage import dropped, kept

BITMAP = 512
MOST_PARTS = 4096
_SIZE_BITS = 40
_SALTS = 16
_CELLS_PER_ROW = 1 << 14
_MARKS = 1 << 23, 1 << 27


@dataclass(frozen=True)
class JoinParams:
    """Two documents link from ``percent`` % of their union on. ``cells`` is the size of the count table (a power of 2;
    by the number of rows if 0); ``small_group`` documents with a shingle in their prefix are all paired; ``block``
    and ``block_shingles`` bound a task of the second round; ``hot`` postings of a shingle go to one task."""

    width: int = 5
    percent: int = 75
    cells: int = 0
    small_group: int = 8
    block: int = 1024
    block_shingles: int = 2_000_000
    hot: int = 2048

    def sized(self, n_rows: int) -> JoinParams:
        """With a count table that grows with the corpus, within bounds."""
        return self if self.cells else replace(self, cells=1 << min(24, max(20, n_rows.bit_length())))


def shingle_sets(buf: np.ndarray, offsets: np.ndarray, width: int) -> Iterator[np.ndarray]:
    """For each row, the sorted distinct shingle hashes of its words, A-Z lower-cased."""
    low = kernel.lower_byte()[buf]
    start, end, first = kernel.runs(kernel.word_byte()[low], offsets)
    words = kernel.run_hashes(low, start, end)
    windows = kernel.window_hashes(words, width)
    for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True):
        if b - a >= width:
            own = np.sort(windows[a : b - width + 1])
            keep = np.ones(len(own), dtype=bool)
            np.not_equal(own[1:], own[:-1], out=keep[1:])
            yield own[keep]
        elif b > a:
            yield np.array([kernel.sequence_hash(words[a:b])], np.uint64)
        else:
            yield np.zeros(0, np.uint64)


def count_table(docs: DataFrame, params: JoinParams) -> np.ndarray:
    """Documents with a shingle of each cell, over all documents; the table's size is bounded and it comes to the driver."""
    cells, mask = params.cells, np.uint64(params.cells - 1)
    width = min(_CELLS_PER_ROW, cells)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = np.zeros(cells, np.int64)
        for batch in batches:
            for _, _, buf, offsets in kernel.chunks(batch.column(0)):
                found = [(s & mask).astype(np.int64) for s in shingle_sets(buf, offsets, params.width)]
                np.add.at(table, np.concatenate(found), 1)
        rows = [(k, zlib.compress(part.tobytes(), 1)) for k in range(cells // width) if (part := table[k * width : (k + 1) * width]).any()]
        yield pa.RecordBatch.from_arrays([pa.array([k for k, _ in rows], pa.int32()), pa.array([x for _, x in rows], pa.binary())], ["part", "counts"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, np.ndarray] = {}
        for batch in batches:
            for k, x in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                part = np.frombuffer(zlib.decompress(x), np.int64)
                held[k] = held[k] + part if k in held else part
        yield pa.RecordBatch.from_arrays([pa.array(list(held), pa.int32()), pa.array([zlib.compress(x.tobytes(), 1) for x in held.values()], pa.binary())], ["part", "counts"])

    schema = "part int, counts binary"
    parts = docs.select(F.col("text")).mapInArrow(count, schema).repartition(cells // width, "part").mapInArrow(add, schema)
    table = np.zeros(cells, np.int64)
    for row in parts.toLocalIterator():
        table[row["part"] * width : (row["part"] + 1) * width] += np.frombuffer(zlib.decompress(row["counts"]), np.int64)
    return table


def prefix_length(size: int, percent: int) -> int:
    """So many first shingles that two sets over the threshold must share one of them."""
    return size - -(-percent * size // 100) + 1


def least_overlap(a: np.ndarray, b: np.ndarray, percent: int) -> np.ndarray:
    """The smallest intersection of sets of these sizes with 100 * intersection >= percent * union."""
    return -(-(percent * (a + b)) // (100 + percent))


def describe(docs: DataFrame, table: np.ndarray, params: JoinParams) -> DataFrame:
    """(doc_id, n_shingles, f1, f2, bitmap, prefix, parts) of each row; a task gives the prefix of equal sets once.

    ``parts`` deals the document's postings of hot shingles to tasks, counted from 1; it is 0 for others, and null if all are.
    A shingle's cell tells how hot it may be, so all documents agree on the number of its parts.
    """
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast(table.astype(np.float32))
    mask = np.uint64(params.cells - 1)
    usual = 2 * float(np.median(table[table > 0])) if table.any() else 0.0

    def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        order_of, given = shared.value, set()
        for batch in batches:
            ids, sizes, f1, f2, maps, prefixes, parts = batch.column(0), [], [], [], [], [], []
            known = ids.is_valid().to_pylist()
            i = 0
            for _, _, buf, offsets in kernel.chunks(batch.column(1)):
                for s in shingle_sets(buf, offsets, params.width):
                    sizes.append(len(s))
                    with np.errstate(over="ignore"):
                        a, b = int(kernel.mix64(s ^ np.uint64(0xA5A5A5A5A5A5A5A5)).sum(dtype=np.uint64)), int(kernel.mix64(s + np.uint64(0x1234567)).sum(dtype=np.uint64))
                    f1.append(a)
                    f2.append(b)
                    maps.append(np.packbits((np.bincount((s & np.uint64(BITMAP - 1)).astype(np.int64), minlength=BITMAP) & 1).astype(bool)).tobytes())
                    if len(s) and known[i] and (a, b) not in given:
                        if len(given) > 500_000:
                            given.clear()
                        given.add((a, b))
                        count = order_of[(s & mask).astype(np.int64)]
                        rank = np.argsort(count, kind="stable")[: prefix_length(len(s), params.percent)]
                        prefixes.append(s[rank].view(np.int64))
                        split = 1 + ((count[rank] - usual) / params.hot).astype(np.int64)
                        if split.max() > 1:
                            dealt = kernel.mix64(s[rank] ^ kernel.mix64(np.uint64(ids[i].as_py() & (2**64 - 1)))) % np.clip(split, 1, MOST_PARTS).astype(np.uint64)
                            parts.append(np.where(split > 1, dealt.astype(np.int64) + 1, 0).astype(np.int32))
                        else:
                            parts.append(None)
                    else:
                        prefixes.append(None)
                        parts.append(None)
                    i += 1
            yield pa.RecordBatch.from_arrays([ids, pa.array(sizes, pa.int64()), pa.array(np.array(f1, np.uint64).view(np.int64)), pa.array(np.array(f2, np.uint64).view(np.int64)), pa.array(maps, pa.binary()), pa.array(prefixes, pa.list_(pa.int64())), pa.array(parts, pa.list_(pa.int32()))], ["doc_id", "n_shingles", "f1", "f2", "bitmap", "prefix", "parts"])

    return docs.select("doc_id", "text").mapInArrow(walk, "doc_id long, n_shingles long, f1 long, f2 long, bitmap binary, prefix array<long>, parts array<int>")


def _meet(params: JoinParams):
    """Over rows (token, sized, doc_id, place) in that order: candidate pairs (kind 0), members of large groups (kind 1).

    ``sized`` has the part above the size. A task holds one (token, part) at a time.
    """

    def possible(size_a, size_b, place_a, place_b):
        small, large = np.minimum(size_a, size_b), np.maximum(size_a, size_b)
        rest = 1 + np.minimum(size_a - 1 - place_a, size_b - 1 - place_b)
        return (100 * small >= params.percent * large) & (rest >= least_overlap(size_a, size_b, params.percent))

    def rows(kind: int, a, b, token) -> pa.RecordBatch:
        low, high = (np.minimum(a, b), np.maximum(a, b)) if kind == 0 else (a, b)
        return pa.RecordBatch.from_arrays([pa.array(np.full(len(low), kind, np.int32)), pa.array(low), pa.array(high), pa.array(token)], ["kind", "a", "b", "token"])

    def within(token, sized, doc, place) -> Iterator[pa.RecordBatch]:
        part, size = sized >> _SIZE_BITS, sized & ((1 << _SIZE_BITS) - 1)
        cut = np.flatnonzero(np.append(True, (token[1:] != token[:-1]) | (part[1:] != part[:-1])))
        count = np.diff(np.append(cut, len(token)))
        number = np.repeat(np.arange(len(cut)), count)
        at = np.arange(len(token)) - cut[number]
        for d in range(1, params.small_group):
            i = np.flatnonzero((at >= d) & ((count[number] <= params.small_group) | (d == 1)))
            if not len(i):
                break
            j = i - d
            good = possible(size[i], size[j], place[i], place[j]) & (doc[i] != doc[j])
            if good.any():
                yield rows(0, doc[j[good]], doc[i[good]], np.zeros(int(good.sum()), np.int64))
        large = np.flatnonzero(count[number] > params.small_group)
        if len(large):
            head = cut[number[large]]
            size_of, own = count[number[large]], at[large]
            turned = (head + (own + size_of // k) % size_of for k in (3, 5, 7))  # spread partners join what neighbours in size don't
            for pivot in (head, head + size_of // 2, *turned):
                good = possible(size[large], size[pivot], place[large], place[pivot]) & (doc[large] != doc[pivot])
                yield rows(0, doc[pivot[good]], doc[large[good]], np.zeros(int(good.sum()), np.int64))
        large = np.flatnonzero((count[number] > params.small_group) | (part > 0))
        if len(large):
            yield rows(1, doc[large], place[large], token[large])

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list[np.ndarray]] = []
        for batch in batches:
            now = [batch.column(k).cast(pa.int64()).to_numpy(zero_copy_only=False) for k in range(4)]
            if not len(now[0]):
                continue
            same = (now[0] == now[0][-1]) & (now[1] >> _SIZE_BITS == now[1][-1] >> _SIZE_BITS)
            begins = int(np.argmax(same))  # where the batch's last group begins
            if held and not begins and held[-1][0][-1] == now[0][0] and held[-1][1][-1] >> _SIZE_BITS == now[1][0] >> _SIZE_BITS:
                held.append(now)
                continue
            whole = [np.concatenate([*(h[k] for h in held), now[k][:begins]]) for k in range(4)]
            if len(whole[0]):
                yield from within(*whole)
            held = [[x[begins:] for x in now]]
        if held:
            yield from within(*(np.concatenate([h[k] for h in held]) for k in range(4)))

    return meet


def suffix_bound(x: np.ndarray, y: np.ndarray, most: int, depth: int = 0) -> int:
    """A lower bound of the symmetric difference of two sorted arrays, by halving at a middle element; stops above ``most``."""
    if depth > 2 or not len(x) or not len(y):
        return abs(len(x) - len(y))
    middle = y[len(y) // 2]
    i, j = int(np.searchsorted(x, middle)), len(y) // 2
    same = int(i < len(x) and x[i] == middle)
    left, right = (x[:i], y[:j]), (x[i + same :], y[j + 1 :])
    bound = abs(len(left[0]) - len(left[1])) + abs(len(right[0]) - len(right[1])) + (1 - same)
    if bound > most:
        return bound
    near = suffix_bound(*left, most, depth + 1)
    return near + suffix_bound(*right, most - near, depth + 1) + (1 - same)


def linked(x: np.ndarray, y: np.ndarray, percent: int) -> bool:
    """Whether two sets reach the threshold: length and suffix filters, then the exact intersection."""
    if not len(x) or not len(y) or 100 * min(len(x), len(y)) < percent * max(len(x), len(y)):
        return False
    need = int(least_overlap(np.int64(len(x)), np.int64(len(y)), percent))
    spare = len(x) + len(y) - 2 * need
    if suffix_bound(x, y, spare) > spare:
        return False
    at = np.minimum(np.searchsorted(y, x), len(y) - 1)
    both = int((y[at] == x).sum())
    return 100 * both >= percent * (len(x) + len(y) - both)


def _packed(texts: pa.Array) -> pa.Array:
    """Each text as its length in 8 bytes and its compressed bytes; equal texts stay equal."""
    codec = pa.Codec("zstd")
    raws = (t.as_buffer() for t in kernel.strings(texts))
    return pa.array([raw.size.to_bytes(8, "little") + (codec.compress(raw, asbytes=True) if raw.size else b"") for raw in raws], pa.binary())


def _unpacked(packed: bytes) -> bytes:
    size = int.from_bytes(packed[:8], "little")
    return pa.Codec("zstd").decompress(packed[8:], decompressed_size=size, asbytes=True) if size else b""


def texts_of(ids: DataFrame, n: int, texts: DataFrame) -> DataFrame:
    """(doc_id, packed) of all rows with a doc_id of ``ids``, and of few others; ``n`` is about the number of ids.

    A bit table of 8 bits an id, within bounds, holds back most others at the scan; texts are compressed
    there, before they are shuffled, sorted or held.
    """
    cells = min(_MARKS[1], max(_MARKS[0], 1 << (8 * n).bit_length()))
    cell = F.pmod(F.xxhash64("doc_id"), F.lit(cells))
    words = ids.distinct().select(F.shiftright(cell, 6).alias("word"), cell.bitwiseAND(F.lit(63)).cast("int").alias("place"))
    words = words.select("word", F.expr("shiftleft(1L, place)").alias("bit")).groupBy("word").agg(F.bit_or("bit").alias("bits")).toArrow()
    marks = np.zeros(cells // 64, np.uint64)
    marks[words.column("word").to_numpy()] = words.column("bits").to_numpy().view(np.uint64)
    shared = texts.sparkSession.sparkContext.broadcast(marks)

    def marked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = batch.column(2).to_numpy()
            hit = (shared.value[at >> 6] >> (at & 63).astype(np.uint64)) & np.uint64(1)
            near = batch.filter(pa.array(hit == 1))
            yield pa.RecordBatch.from_arrays([near.column(0), _packed(near.column(1))], ["doc_id", "packed"])

    return texts.where("doc_id is not null").select("doc_id", "text", cell.alias("cell")).mapInArrow(marked, "doc_id long, packed binary")


def verified(pairs: DataFrame, texts: DataFrame, params: JoinParams) -> DataFrame:
    """The pairs (a, b), of a kept table, whose texts link. Only texts of documents in some pair are shuffled, once by
    their doc_id for both sides of the pairs, and once more beside each pair's other document."""
    wanted = pairs.select(F.col("a").alias("doc_id")).union(pairs.select("b"))
    held = texts_of(wanted, 2 * pairs.count(), texts).repartition("doc_id").distinct()

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets = _SetMemo(params.width)
        for batch in batches:
            a, b = (batch.column(k).to_pylist() for k in (0, 1))
            of_a, of_b = batch.column(2), batch.column(3)
            good = [linked(sets.of(i, of_a[k].as_py()), sets.of(j, of_b[k].as_py()), params.percent) for k, (i, j) in enumerate(zip(a, b, strict=True))]
            yield batch.select([0, 1]).filter(pa.array(good, pa.bool_()))

    named = lambda side: held.select(F.col("doc_id").alias(side), F.col("packed").alias(f"packed_{side}"))
    both = pairs.join(named("a"), "a").join(named("b"), "b").select("a", "b", "packed_a", "packed_b")
    return both.mapInArrow(check, "a long, b long").distinct()


class _SetMemo:
    """Sets of the packed texts met lately, by document; of bounded size."""

    def __init__(self, width: int, most: int = 2_000_000):
        self.width, self.most, self.held, self.size = width, most, {}, 0

    def of(self, doc: int, packed: bytes) -> np.ndarray:
        key = (doc, len(packed))
        found = self.held.get(key)
        if found is None or found[0] != packed:
            text = np.frombuffer(_unpacked(packed), np.uint8)
            own = next(shingle_sets(text, np.array([0, len(text)]), self.width))
            if self.size > self.most:
                self.held.clear()
                self.size = 0
            found = self.held[key] = (packed, own)
            self.size += len(own) + len(packed) // 8
        return found[1]


def _different(size_a, map_a, size_b, map_b, percent: int) -> np.ndarray:
    """True where bitmaps prove that sets don't link: bits that differ are at most the symmetric difference."""
    apart = np.bitwise_count(map_a ^ map_b).sum(-1, dtype=np.int64)
    return apart > size_a + size_b - 2 * least_overlap(size_a, size_b, percent)


def _maps(column: pa.Array) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), np.uint64).reshape(-1, BITMAP // 64)


def _bitmap_filter(params: JoinParams):
    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                size_a, size_b = batch.column(2).to_numpy(), batch.column(3).to_numpy()
                far = _different(size_a, _maps(batch.column(4)), size_b, _maps(batch.column(5)), params.percent)
                yield batch.select([0, 1]).filter(pa.array(~far))

    return keep


def _compare_blocks(params: JoinParams):
    """Over one (token, block i, block j): pairs of different components that the bounds leave."""

    def compare(table: pa.Table) -> pa.Table:
        doc, size, place, comp, block = (table.column(k).to_numpy() for k in ("rep", "size", "place", "comp", "block"))
        first, second = int(table.column("block_i")[0].as_py()), int(table.column("block_j")[0].as_py())
        maps = _maps(table.column("bitmap").combine_chunks())
        left = np.flatnonzero(block == first)
        right = left if first == second else np.flatnonzero(block == second)
        found: list[np.ndarray] = []
        for i in left.tolist():
            others = right[right > i] if first == second else right
            others = others[comp[others] != comp[i]]
            s = size[others]
            rest = 1 + np.minimum(size[i] - 1 - place[i], s - 1 - place[others])
            ok = (100 * np.minimum(s, size[i]) >= params.percent * np.maximum(s, size[i])) & (rest >= least_overlap(s, size[i], params.percent))
            others = others[ok]
            others = others[~_different(size[i], maps[i], size[others], maps[others], params.percent)]
            if len(others):
                found.append(np.column_stack([np.minimum(doc[i], doc[others]), np.maximum(doc[i], doc[others])]))
        pairs = np.concatenate(found) if found else np.zeros((0, 2), np.int64)
        return pa.table({"a": pairs[:, 0], "b": pairs[:, 1]})

    return compare


def _overlaps(left: list[np.ndarray], right: list[np.ndarray] | None, columns: int = 2048) -> np.ndarray:
    """Sizes of the intersections of each left with each right set (of the left ones where ``right`` is None)."""
    values, column = np.unique(np.concatenate([*left, *(right or [])]), return_inverse=True)
    row = np.repeat(np.arange(len(left) + len(right or [])), [len(s) for s in [*left, *(right or [])]])
    mine = row < len(left)
    n_left = np.bincount(column[mine], minlength=len(values))
    shared = n_left > 1 if right is None else (n_left > 0) & (np.bincount(column[~mine], minlength=len(values)) > 0)
    keep = shared[column]
    row, column = row[keep], (np.cumsum(shared) - 1)[column[keep]]
    order = np.argsort(column, kind="stable")
    row, column = row[order], column[order]
    both = np.zeros((len(left), len(left if right is None else right)), np.int64)
    for begin in range(0, int(shared.sum()), columns):
        a, b = np.searchsorted(column, [begin, begin + columns])
        held = np.zeros((len(left) + len(right or []), columns), np.float32)
        held[row[a:b], column[a:b] - begin] = 1
        both += np.rint(held[: len(left)] @ (held if right is None else held[len(left) :]).T).astype(np.int64)
    return both


def _count_links(params: JoinParams):
    """Over one (component, block i, block j): the links of each document with those of the other block."""

    def count(table: pa.Table) -> pa.Table:
        table = table.sort_by("rep")
        rep, block = table.column("rep").to_numpy(), table.column("block").to_numpy()
        first, second = int(table.column("block_i")[0].as_py()), int(table.column("block_j")[0].as_py())
        texts = pa.array([_unpacked(x) for x in table.column("packed").to_pylist()], pa.large_binary())
        sets = [s for _, _, buf, offsets in kernel.chunks(texts) for s in shingle_sets(buf, offsets, params.width)]
        left, right = np.flatnonzero(block == first), np.flatnonzero(block == second)
        if not len(left) or not len(right):
            return pa.table({"rep": pa.array([], pa.int64()), "n_links": pa.array([], pa.int64())})
        both = _overlaps([sets[i] for i in left], None if first == second else [sets[j] for j in right])
        size = np.array([len(s) for s in sets], np.int64)
        link = (both > 0) & (100 * both >= params.percent * (size[left][:, None] + size[right][None, :] - both)) & (rep[left][:, None] != rep[right][None, :])
        # rows with one doc_id are one document
        a, at_a = np.unique(rep[left], return_index=True)
        b, at_b = np.unique(rep[right], return_index=True)
        link = np.logical_or.reduceat(np.logical_or.reduceat(link, at_a, 0), at_b, 1)
        reps, counts = (a, link.sum(1)) if first == second else (np.concatenate([a, b]), np.concatenate([link.sum(1), link.sum(0)]))
        return pa.table({"rep": reps, "n_links": counts.astype(np.int64)})

    return count


def _degrees(members: DataFrame, member: DataFrame, sized: DataFrame, found: DataFrame, links: DataFrame, texts: DataFrame, params: JoinParams) -> DataFrame:
    """(rep, n_links) of all classes with links. ``found`` has the exact components, ``members`` the documents of large groups."""
    paired = links.select(F.col("a").alias("rep")).union(links.select("b")).groupBy("rep").agg(F.count("*").alias("n_links"))
    large = members.select(F.col("a").alias("doc_id")).distinct().join(member, "doc_id").select(F.col("rep").alias("node"))
    large = found.join(large.distinct(), "node", "left_semi").select("component").distinct()
    weighed = found.join(sized.select(F.col("rep").alias("node"), "n_shingles"), "node")
    counts = weighed.groupBy("component").agg(F.count("*").alias("n"), F.sum("n_shingles").alias("size")).where("n > 2").join(large, "component", "left_semi")  # two linked classes have one link
    blocks = F.ceil(F.greatest(F.col("n") / (params.block // 2), F.col("size") / params.block_shingles)).cast("int").alias("blocks")
    inner = kept(found.join(counts, "component").select(F.col("node").alias("rep"), "component", blocks))
    if not (n := inner.count()):
        return paired
    group = texts_of(inner.select(F.col("rep").alias("doc_id")), n, texts).withColumnRenamed("doc_id", "rep").join(inner, "rep").distinct()
    group = group.withColumn("block", F.pmod(F.xxhash64("rep"), F.col("blocks")).cast("int"))
    group = group.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    group = group.select("component", "rep", "packed", "block", F.least("block", "other").alias("block_i"), F.greatest("block", "other").alias("block_j"))
    counted = group.groupBy("component", "block_i", "block_j").applyInArrow(_count_links(params), "rep long, n_links long")
    counted = counted.groupBy("rep").agg(F.sum("n_links").alias("n_links"))
    return kept(paired.join(inner.select("rep"), "rep", "left_anti").union(counted))


def near_duplicates(docs: DataFrame, params: JoinParams = JoinParams(), id_col: str = "doc_id", text: str = "text", count_links: bool = True) -> DataFrame:
    """(doc_id, n_shingles, component_id, n_copies, n_links) of each row. component_id is the smallest doc_id reachable by links;
    n_copies counts documents with the same set; n_links counts all other classes that the row's class links with, and is left
    out without ``count_links``."""
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))
    params = params.sized(docs.count())
    table = count_table(texts, params)
    described = kept(describe(texts, table, params))
    rows = kept(described.select("doc_id", "n_shingles", "f1", "f2"))
    classes = described.where("doc_id is not null and n_shingles > 0").groupBy("f1", "f2", "n_shingles")
    classes = kept(classes.agg(F.min("doc_id").alias("rep"), F.countDistinct("doc_id").alias("n_copies"), F.first("bitmap").alias("bitmap")))
    member = kept(rows.where("doc_id is not null").select("doc_id", "f1", "f2", "n_shingles").distinct().join(classes.select("f1", "f2", "n_shingles", "rep"), ["f1", "f2", "n_shingles"]).select("doc_id", "rep").distinct())

    postings = described.where("prefix is not null").select(F.posexplode("prefix").alias("place", "token"), "doc_id", "n_shingles", "parts")
    part = F.coalesce(F.get("parts", F.col("place")), F.lit(0)).cast("long")
    postings = postings.select("token", (F.shiftleft(part, _SIZE_BITS) + F.col("n_shingles")).alias("sized"), "doc_id", "place")
    postings = postings.repartition("token", F.shiftright("sized", _SIZE_BITS)).sortWithinPartitions("token", "sized", "doc_id")
    met = kept(postings.mapInArrow(_meet(params), "kind int, a long, b long, token long"))
    dropped(described)

    sized = classes.select("rep", "n_shingles", "bitmap")
    side = lambda d, s: d.join(member.select(F.col("doc_id").alias(s), F.col("rep").alias(f"rep_{s}")), s)
    pairs = side(side(met.where("kind = 0").select("a", "b").distinct(), "a"), "b").where("rep_a != rep_b")
    pairs = pairs.select(F.least("rep_a", "rep_b").alias("a"), F.greatest("rep_a", "rep_b").alias("b")).distinct()
    pairs = pairs.join(sized.toDF("a", "size_a", "map_a"), "a").join(sized.toDF("b", "size_b", "map_b"), "b")
    pairs = kept(pairs.select("a", "b", "size_a", "size_b", "map_a", "map_b").mapInArrow(_bitmap_filter(params), "a long, b long"))
    links = kept(verified(pairs, texts, params))

    members = met.where("kind = 1")
    if not members.isEmpty():
        links = links.union(_across(members, member, sized, links, texts, params))
        links = kept(links.distinct())
    same_id = member.groupBy("doc_id").agg(F.min("rep").alias("u"), F.max("rep").alias("v")).where("u != v").select("u", "v")
    found = kept(components(links.toDF("u", "v").union(same_id)))
    named = classes.join(found.withColumnRenamed("node", "rep"), "rep", "left")
    n_links = []
    if count_links:
        named = named.join(_degrees(members, member, sized, found, links, texts, params), "rep", "left")
        n_links = [F.coalesce("n_links", F.lit(0)).alias("n_links")]
    named = named.select("f1", "f2", "n_shingles", F.coalesce("component", "rep").alias("component"), "n_copies", *n_links)
    answer = rows.select("doc_id", "f1", "f2", "n_shingles").join(named, ["f1", "f2", "n_shingles"], "left")
    lone = F.coalesce("component", "doc_id")
    return answer.select("doc_id", "n_shingles", F.when(F.col("doc_id").isNotNull(), lone).alias("component_id"), F.coalesce("n_copies", F.lit(1)).alias("n_copies"), *n_links)


def _across(members: DataFrame, member: DataFrame, sized: DataFrame, links: DataFrame, texts: DataFrame, params: JoinParams) -> DataFrame:
    """Links between different components within large groups: the exact second round.

    A group's documents outside its largest component meet each other and that component's, block by block;
    the largest component isn't compared with itself.
    """
    found = components(links.toDF("u", "v"))
    group = members.select("token", F.col("a").alias("doc_id"), F.col("b").alias("place")).join(member, "doc_id")
    group = group.groupBy("token", "rep").agg(F.min("place").alias("place")).join(found.withColumnRenamed("node", "rep"), "rep", "left")
    group = kept(group.select("token", "rep", "place", F.coalesce("component", "rep").alias("comp")))
    counts = group.groupBy("token", "comp").agg(F.count("*").alias("n")).groupBy("token")
    counts = counts.agg(F.sum("n").alias("n"), F.max(F.struct("n", "comp")).alias("most"), F.count("*").alias("kinds")).where("kinds > 1")
    blocks = lambda n: F.ceil(n / (params.block // 2)).cast("int")
    counts = counts.select("token", F.col("most.comp").alias("main"), blocks(F.col("n") - F.col("most.n")).alias("others"), blocks(F.col("most.n")).alias("mains"))
    counts = counts.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(_SALTS - 1))))  # a hot shingle's documents meet its row in several tasks
    group = group.withColumn("salt", F.pmod(F.xxhash64("rep"), F.lit(_SALTS)).cast("int")).join(counts, ["token", "salt"]).drop("salt")
    group = group.join(sized.select("rep", F.col("n_shingles").alias("size"), "bitmap"), "rep")
    out = F.col("comp") != F.col("main")
    spread = lambda n: F.pmod(F.xxhash64("rep", F.lit(1)), n).cast("int")
    group = group.withColumn("block", F.when(out, spread(F.col("others"))).otherwise(F.col("others") + spread(F.col("mains"))))
    group = group.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("others") - 1 + F.when(out, F.col("mains")).otherwise(0))))
    group = group.select("token", "rep", "size", "place", "comp", "bitmap", "block", F.least("block", "other").alias("block_i"), F.greatest("block", "other").alias("block_j"))
    pairs = group.groupBy("token", "block_i", "block_j").applyInArrow(_compare_blocks(params), "a long, b long").distinct()
    return verified(kept(pairs), texts, params)


def keep_one(docs: DataFrame, params: JoinParams = JoinParams()) -> DataFrame:
    """The rows of ``docs``, all columns, whose doc_id names its component; of repeated rows with one doc_id, one stays.
    Rows without a doc_id stay."""
    found = near_duplicates(docs, params, count_links=False).where("doc_id is not null and doc_id != component_id").select("doc_id").distinct()
    safe = docs.select("doc_id", F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("own"))
    named = safe.where("doc_id is not null").join(found, "doc_id", "left_anti")
    plain = [F.col(f"own.`{c}`") for c, kind in docs.dtypes if "map<" not in kind and "variant" not in kind]
    # of different rows with one doc_id the same one stays in every run; the order is that of a hash, then of the text
    first = named.groupBy("doc_id").agg(F.min_by("own", F.struct(F.xxhash64(*plain), F.coalesce("own.text", F.lit("")))).alias("own"))
    return first.select("own.*").union(docs.where("doc_id is null"))
