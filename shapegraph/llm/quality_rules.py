"""Rule-based document quality with a distribution-divergence verdict.

``base_counts`` takes the plain counts of each text. ``references`` gathers, over the whole corpus,
one histogram of character classes and one of common words for each language. ``judge`` measures the
Jensen-Shannon distance of a document's histograms to the nearest reference and rejects documents far
from all of them. Texts shorter than the guards, and documents whose own language has no reference, are not
judged by a distance, only by the base rules; their distances are given as 0.

Defined results: a null or empty text has no words, so its counts are 0 and it fails the base rule on
length; a null language takes no part in the references and has none; repeated rows give repeated results; an empty
table gives no rows; columns other than those asked for are not read.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import kernel

# fixed values: the character classes, in the order of the histogram
CLASSES = ("lower", "upper", "digit", "space", "newline", "comma_stop", "other_punctuation", "listed_symbol", "beyond_ascii")
SYMBOLS = b"#*$%&|<>"


@dataclass(frozen=True)
class Rules:
    """Limits of the rules. A document is judged by a histogram only from the guard's length on."""

    min_words: int = 20
    repeat_window: int = 8
    repeat_percent: int = 30
    common_words: int = 40
    guard_chars: int = 200
    guard_words: int = 50
    class_distance: float = 0.35
    word_distance: float = 0.80
    min_reference_docs: int = 20


def _class_table() -> np.ndarray:
    table = np.full(256, 6, np.uint8)
    table[ord("a") : ord("z") + 1], table[ord("A") : ord("Z") + 1], table[ord("0") : ord("9") + 1] = 0, 1, 2
    table[[0x20, 0x09, 0x0B, 0x0C, 0x0D]], table[0x0A] = 3, 4
    table[[ord(","), ord(".")]] = 5
    table[list(SYMBOLS)], table[128:] = 7, 8
    table[0x80:0xC0] = 255  # bytes within a character
    return table


def class_histograms(buf: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Characters of each class, by row."""
    kind, n = _class_table()[buf], len(offsets) - 1
    row = np.repeat(np.arange(n), np.diff(offsets))
    seen = kind != 255
    return np.bincount(row[seen] * len(CLASSES) + kind[seen], minlength=n * len(CLASSES)).reshape(n, -1)


def repeated_words(hashes: np.ndarray, first: np.ndarray, width: int) -> np.ndarray:
    """By row, how many words lie in a window of ``width`` words that the row holds twice or more."""
    n = len(first) - 1
    result, windows = np.zeros(n, np.int64), kernel.window_hashes(hashes, width)
    for i in range(n):
        count = int(first[i + 1] - first[i])
        if count <= width:
            continue
        own = windows[first[i] : first[i + 1] - width + 1]
        order = np.argsort(own, kind="stable")
        same = own[order][1:] == own[order][:-1]
        if not same.any():
            continue
        twice = np.zeros(len(own), dtype=bool)
        twice[order[1:][same]] = twice[order[:-1][same]] = True
        edge = np.zeros(count + 1, np.int64)
        at = np.flatnonzero(twice)
        np.add.at(edge, at, 1)
        np.add.at(edge, at + width, -1)
        result[i] = int((np.cumsum(edge[:-1]) > 0).sum())
    return result


def repeated_lines(buf: np.ndarray, offsets: np.ndarray, word_start: np.ndarray) -> np.ndarray:
    """By row, how many lines with a word equal an earlier line."""
    start, end, first = kernel.runs(buf != 0x0A, offsets)
    has_word = np.searchsorted(word_start, end) > np.searchsorted(word_start, start)
    hashes = kernel.run_hashes(buf, start[has_word], end[has_word])
    kept = np.zeros(len(start) + 1, np.int64)
    np.cumsum(has_word, out=kept[1:])
    first = kept[first]
    return np.array([b - a - len(np.unique(hashes[a:b])) if b - a > 1 else 0 for a, b in zip(first[:-1], first[1:], strict=True)], np.int64)


def _base(buf: np.ndarray, offsets: np.ndarray, rules: Rules) -> tuple[dict[str, np.ndarray], np.ndarray, np.ndarray]:
    start, end, first = kernel.runs(kernel.word_byte()[buf], offsets)
    hashes = kernel.run_hashes(buf, start, end)
    begins = (buf & 0xC0) != 0x80
    at = offsets.astype(np.int64)
    counts = {
        "n_words": np.diff(first),
        "word_chars": kernel.per_row(begins & kernel.word_byte()[buf], at),
        "n_symbols": kernel.per_row(np.isin(buf, np.frombuffer(SYMBOLS, np.uint8)), at),
        "n_dup_lines": repeated_lines(buf, offsets, start),
        "n_repeat_words": repeated_words(hashes, first, rules.repeat_window),
    }
    return counts, hashes, first


def _lowered(buf: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Start, end, row bounds and hashes of the runs of letters, lower-cased; words as the histograms take them."""
    low = kernel.lower_byte()[buf]
    letters = ((low >= 97) & (low <= 122)) | (low >= 128)
    start, end, first = kernel.runs(letters, offsets)
    return start, end, first, kernel.run_hashes(low, start, end)


def references(docs: DataFrame, rules: Rules = Rules(), lang: str = "lang", text: str = "text") -> list[dict]:
    """The reference of each language: class shares and the commonest words with their shares.

    Languages are few; what comes to the driver is ``common_words`` words and one histogram for each
    language with at least ``min_reference_docs`` documents.
    """
    width = len(CLASSES)

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        totals: dict[tuple[str, int], list] = {}
        tally: dict[str, list] = {}

        def flush() -> Iterator[pa.RecordBatch]:
            rows = [(k[0], k[1], v[0], v[1]) for k, v in totals.items()] + [(k, -1 - c, "", int(x)) for k, v in tally.items() for c, x in enumerate(v)]
            totals.clear()
            tally.clear()
            if rows:
                a, b, c, d = zip(*rows, strict=True)
                yield pa.RecordBatch.from_arrays([pa.array(a, pa.string()), pa.array(b, pa.int64()), pa.array(c, pa.string()), pa.array(d, pa.int64())], ["lang", "word_id", "word", "n"])

        for batch in batches:
            langs = np.array(batch.column(0).to_pylist(), dtype=object)
            for a, b, buf, offsets in kernel.chunks(batch.column(1)):
                start, end, first, hashes = _lowered(buf, offsets)
                shares = class_histograms(buf, offsets)
                row_of_word = np.repeat(np.arange(b - a), np.diff(first))
                for name in {x for x in langs[a:b] if x is not None}:
                    mine = langs[a:b] == name
                    gathered = tally.setdefault(name, [0] * (width + 1))
                    for c, x in enumerate([*shares[mine].sum(0), mine.sum()]):
                        gathered[c] += int(x)
                    at = np.flatnonzero(mine[row_of_word])
                    values, where, n = np.unique(hashes[at], return_index=True, return_counts=True)
                    for h, w, k in zip(values.view(np.int64).tolist(), at[where].tolist(), n.tolist(), strict=True):
                        if (got := totals.get((name, h))) is None:
                            totals[name, h] = [buf[start[w] : end[w]].tobytes().lower().decode("utf-8", "replace")[:200], k]
                        else:
                            got[1] += k
            if len(totals) > 200_000:
                yield from flush()
        yield from flush()

    gathered = docs.select(F.col(lang).cast("string").alias("lang"), F.col(text).cast("string").alias("text")).where(F.col("lang").isNotNull())
    counted = gathered.mapInArrow(gather, "lang string, word_id long, word string, n long").groupBy("lang", "word_id").agg(F.sum("n").alias("n"), F.min("word").alias("word"))
    kept_rows = counted.mapInArrow(_commonest(rules.common_words), "lang string, word_id long, n long, word string")
    ranked = kept_rows.withColumn("is_word", (F.col("word") != "").cast("int"))
    ranked = ranked.withColumn("rank", F.row_number().over(Window.partitionBy("lang", "is_word").orderBy(F.desc("n"), "word_id")))
    rows = ranked.where((F.col("is_word") == 0) | (F.col("rank") <= rules.common_words)).collect()
    result = []
    for name in sorted({r["lang"] for r in rows}):
        mine = [r for r in rows if r["lang"] == name]
        classes = np.zeros(width + 1)
        for r in mine:
            if not r["is_word"]:
                classes[-1 - r["word_id"]] = r["n"]
        words = sorted((r["word_id"], r["n"]) for r in mine if r["is_word"])
        if classes[-1] >= rules.min_reference_docs and classes[:-1].sum() and words:
            result.append({"lang": name, "classes": classes[:-1] / classes[:-1].sum(), "words": np.array([w for w, _ in words], np.int64), "shares": np.array([n for _, n in words], float) / sum(n for _, n in words)})
    return result


def _commonest(most: int):
    """Each task passes on the histogram rows and its ``most`` commonest words of each language, so no task gathers a vocabulary."""

    def top(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best: dict[str, list[tuple[int, int, str]]] = {}
        others: list[tuple[str, int, int, str]] = []
        for batch in batches:
            for lang, word_id, n, word in zip(*(batch.column(c).to_pylist() for c in range(4)), strict=True):
                if not word:
                    others.append((lang, word_id, n, word))
                    continue
                own = best.setdefault(lang, [])
                own.append((-n, word_id, word))
                if len(own) > 50 * most:
                    own[:] = heapq.nsmallest(most, own)
        rows = others + [(lang, word_id, -n, word) for lang, own in best.items() for n, word_id, word in heapq.nsmallest(most, own)]
        a, b, c, d = zip(*rows, strict=True) if rows else ((), (), (), ())
        yield pa.RecordBatch.from_arrays([pa.array(a, pa.string()), pa.array(b, pa.int64()), pa.array(c, pa.int64()), pa.array(d, pa.string())], ["lang", "word_id", "n", "word"])

    return top


def js_distance(p: np.ndarray, q: np.ndarray) -> np.ndarray:
    """The Jensen-Shannon distance (base 2, from 0 to 1) of each row of ``p`` to ``q``."""
    middle = (p + q) / 2
    with np.errstate(divide="ignore", invalid="ignore"):
        left = np.where(p > 0, p * np.log2(p / middle), 0).sum(-1)
        right = np.where(q > 0, q * np.log2(q / middle), 0).sum(-1)
    return np.sqrt(np.clip((left + right) / 2, 0, 1))


def judge(docs: DataFrame, refs: list[dict], rules: Rules = Rules(), id_col: str = "doc_id", text: str = "text", lang: str = "lang") -> DataFrame:
    """Counts, distances and verdict for each row; ``kept`` is false for a failed base rule or, in a language with a reference, a far histogram."""
    known = {r["lang"] for r in refs}

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n = batch.num_rows
            out = {k: np.zeros(n, np.int64) for k in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")}
            far_class, far_word = np.zeros(n), np.zeros(n)
            covered = np.fromiter((x in known for x in batch.column(2).to_pylist()), bool, n)
            for a, b, buf, offsets in kernel.chunks(batch.column(1)):
                counts, _, _ = _base(buf, offsets, rules)
                for k, v in counts.items():
                    out[k][a:b] = v
                own = covered[a:b]
                if not own.any():
                    continue
                shares = class_histograms(buf, offsets)
                size = shares.sum(1)
                p = shares / np.maximum(size, 1)[:, None]
                by_class = np.min([js_distance(p, r["classes"]) for r in refs], 0)
                far_class[a:b] = np.where(own & (size >= rules.guard_chars), by_class, 0)
                _, _, first, hashes = _lowered(buf, offsets)
                hashes, row, by_word = hashes.view(np.int64), np.repeat(np.arange(b - a), np.diff(first)), np.ones(b - a)
                for r in refs:
                    at = np.minimum(np.searchsorted(r["words"], hashes), len(r["words"]) - 1)
                    hit = r["words"][at] == hashes
                    found = np.bincount(row[hit] * len(r["words"]) + at[hit], minlength=(b - a) * len(r["words"])).reshape(b - a, -1)
                    total = found.sum(1)
                    by_word = np.minimum(by_word, np.where(total > 0, js_distance(found / np.maximum(total, 1)[:, None], r["shares"]), 1))
                far_word[a:b] = np.where(own & (np.diff(first) >= rules.guard_words), by_word, 0)
            failed = (out["n_words"] < rules.min_words) | (100 * out["n_repeat_words"] > rules.repeat_percent * out["n_words"])
            keep = ~failed & (far_class <= rules.class_distance) & (far_word <= rules.word_distance)
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(v) for v in out.values()), pa.array(failed), pa.array(keep), pa.array(far_class), pa.array(far_word)], ["doc_id", *out, "base_failed", "kept", "class_distance", "word_distance"])

    kind = docs.select(id_col).schema[0].dataType.simpleString()
    schema = f"doc_id {kind}, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, class_distance double, word_distance double"
    language = (F.col(lang) if lang in docs.columns else F.lit(None)).cast("string").alias("lang")
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text).cast("string").alias("text"), language).mapInArrow(score, schema)


def quality_rules(docs: DataFrame, rules: Rules = Rules()) -> DataFrame:
    """``judge`` against the references gathered from all of ``docs``."""
    return judge(docs, references(docs, rules) if "lang" in docs.columns else [], rules)
