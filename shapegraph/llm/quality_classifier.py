"""A quality classifier: histogram gradient-boosted trees over statistics of the whole text.

Inputs of a score are statistics of the text alone. Learning takes at most ``sample_rows`` labelled rows
(20,000 by default; a documented bound) outside the held-out fold; scoring walks every whole text.

Defined results: a null text scores as the empty text; with no usable labels every text scores 0.5;
repeated rows repeat their score; an empty table gives no rows; other columns aren't read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import boosting, kernel, labelled

SAMPLE_ROWS = 20_000
FEATURES = (
    "log_words", "log_chars", "mean_word", "long_words", "distinct_words", "top_word", "repeat_pairs", "upper", "digit", "non_ascii",
    "comma_stop", "bang", "question", "pipe", "symbols", "other_punct", "space", "line_words", "distinct_lines", "capital_starts",
    "plain_ends", "adjacent_equal", "sentence_words",
)


def features(buf: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """One row of ``FEATURES`` for each text; shares are of characters or words, 0 where there are none."""
    n = len(offsets) - 1
    start, end, first = kernel.runs(kernel.word_byte()[buf], offsets)
    hashes = kernel.run_hashes(buf, start, end)
    words = np.diff(first)
    count = np.maximum(words, 1)
    chars_before = kernel.code_points(buf, np.arange(len(buf) + 1))
    chars = np.diff(chars_before[offsets])
    size = np.maximum(chars, 1)
    histogram = np.bincount(np.repeat(np.arange(n), np.diff(offsets)) * 256 + buf, minlength=n * 256).reshape(n, 256)
    take = lambda *codes: histogram[:, list(codes)].sum(1)
    length = chars_before[end] - chars_before[start]
    row = np.repeat(np.arange(n), words)
    order = np.lexsort((hashes, row))
    r, h = row[order], hashes[order]
    fresh = np.ones(len(h), dtype=bool)
    fresh[1:] = (h[1:] != h[:-1]) | (r[1:] != r[:-1])
    begins = np.flatnonzero(fresh)
    times = np.diff(np.append(begins, len(h)))
    top = np.zeros(n)
    np.maximum.at(top, r[begins], times)
    distinct = np.bincount(r[begins], minlength=n)
    pairs = kernel.window_hashes(hashes, 2)
    whole = row[1:] == row[:-1] if len(row) else np.zeros(0, dtype=bool)
    pr, ph = row[:-1][whole] if len(row) else row, pairs[whole] if len(pairs) else pairs
    order = np.lexsort((ph, pr))
    again = (ph[order][1:] == ph[order][:-1]) & (pr[order][1:] == pr[order][:-1])
    repeat_pairs = np.bincount(pr[order][1:][again], minlength=n)
    equal = np.bincount(row[1:][whole & (hashes[1:] == hashes[:-1])], minlength=n) if len(row) else np.zeros(n)
    line_start, line_end, line_first = kernel.runs(buf != 0x0A, offsets)
    line_hash = kernel.run_hashes(buf, line_start, line_end)
    lines = np.diff(line_first)
    distinct_lines = np.array([len(np.unique(line_hash[a:b])) for a, b in zip(line_first[:-1], line_first[1:], strict=True)])
    lead, tail = buf[start], buf[end - 1]
    upper_lead = np.bincount(row[(lead >= 65) & (lead <= 90)], minlength=n)
    plain = ((tail | 0x20) >= 97) & ((tail | 0x20) <= 122) | (tail >= 128) | (tail == 0x2C) | (tail == 0x2E)
    plain_ends = np.bincount(row[plain], minlength=n)
    stops = np.bincount(row[(tail == 0x2E) | (tail == 0x21) | (tail == 0x3F)], minlength=n)
    symbols = take(*b"#*$%&<>@^~=+_")
    others = take(*b"\"'()-/:;[]{}\\`")
    return np.column_stack([
        np.log1p(words), np.log1p(chars), np.bincount(row, length, n) / count, np.bincount(row[length > 20], minlength=n) / count, distinct / count, top / count, repeat_pairs / count,
        histogram[:, 65:91].sum(1) / size, histogram[:, 48:58].sum(1) / size, histogram[:, 192:].sum(1) / size, take(*b",.") / size, take(*b"!") / size, take(*b"?") / size,
        take(*b"|") / size, symbols / size, others / size, take(0x20, *range(9, 14)) / size, words / np.maximum(lines, 1), distinct_lines / np.maximum(lines, 1), upper_lead / count,
        plain_ends / count, equal / count, words / np.maximum(stops, 1),
    ])


def train(docs: DataFrame, labels: DataFrame, label: str = "quality", sample_rows: int = SAMPLE_ROWS, params: boosting.TreeParams = boosting.TreeParams()) -> boosting.Forest:
    """Features of the bounded sample are taken on the executors; the trees grow on the driver from ``sample_rows`` short rows."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [features(buf, offsets) for _, _, buf, offsets in kernel.chunks(batch.column(0))]
            x = np.concatenate(found) if found else np.zeros((0, len(FEATURES)))
            yield pa.RecordBatch.from_arrays([pa.array(list(x), pa.list_(pa.float64())), batch.column(1)], ["x", "label"])

    table = labelled.training_rows(docs, labels, label, sample_rows).mapInArrow(rows, "x array<double>, label int").toArrow()
    if not table.num_rows:
        return boosting.fit(np.zeros((0, len(FEATURES))), np.zeros(0), params)
    x = table.column("x").combine_chunks().flatten().to_numpy().reshape(-1, len(FEATURES))
    y = table.column("label").to_numpy().astype(float)
    order = np.lexsort((*x.T, y))  # the same trees whatever order the rows came in
    return boosting.fit(x[order], y[order], params)


def classify(docs: DataFrame, forest: boosting.Forest, threshold: float = 0.5, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, held_out, score and predicted of each row."""

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [forest.score(features(buf, offsets)) for _, _, buf, offsets in kernel.chunks(batch.column(2))]
            s = np.concatenate(found) if found else np.zeros(0)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(s), pa.array((s >= threshold).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])

    asked = docs.select(F.col(id_col).alias("doc_id"), labelled.held_out(id_col).alias("held_out"), F.col(text).cast("string").alias("text"))
    return asked.mapInArrow(score, f"doc_id {asked.schema[0].dataType.simpleString()}, held_out boolean, score double, predicted int")


def keep_good(docs: DataFrame, forest: boosting.Forest, threshold: float = 0.5, text: str = "text") -> DataFrame:
    """The rows of ``docs``, all columns, whose text scores at least ``threshold``."""
    place = docs.columns.index(text)

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [forest.score(features(buf, offsets)) for _, _, buf, offsets in kernel.chunks(batch.column(place))]
            yield batch.filter(pa.array(np.concatenate(found) >= threshold if found else [], pa.bool_()))

    return docs.mapInArrow(keep, docs.schema)


def quality_scores(docs: DataFrame, labels: DataFrame) -> DataFrame:
    return classify(docs, train(docs, labels))
