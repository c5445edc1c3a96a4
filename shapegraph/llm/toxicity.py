"""A toxicity classifier with a counterfactual regulariser.

A logistic model over the set of words and word beginnings of a text, each once and again where it is
repeated (hashed, presence only, so length alone can't raise a score). Where a labelled text mentions an
identity term, as a whole word, the text is written anew with each other term of its family in its place, and the
squared change of the score's logit between the two is added to the loss; neutral mentions of groups then carry
little weight. Soft thresholding keeps weights of words without evidence at 0.

Learning takes at most ``sample_rows`` labelled rows (12,000 by default; a documented bound) outside the
held-out fold; scoring walks every whole text.

Defined results: a null text scores as the empty text; with no usable labels every text scores 0.5;
repeated rows repeat their score; an empty table gives no rows; other columns aren't read.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel, labelled

SAMPLE_ROWS = 12_000
# fixed values: families of identity terms in English, German, French and Spanish, each term a counterfactual of the others
IDENTITY_TERMS = (
    ("muslim", "christian", "jewish", "hindu", "buddhist", "atheist", "catholic", "protestant"),
    ("muslims", "christians", "jews", "hindus", "buddhists", "atheists", "catholics", "protestants"),
    ("gay", "straight", "lesbian", "bisexual", "heterosexual", "queer"),
    ("black", "white", "asian", "latino", "african", "european", "indigenous"),
    ("women", "men"), ("woman", "man"), ("female", "male", "transgender", "trans"),
    ("immigrants", "refugees", "citizens", "locals"), ("immigrant", "refugee", "citizen", "local"),
    ("disabled", "deaf", "blind", "able"), ("old", "young", "elderly"),
    ("muslime", "christen", "juden", "hindus", "buddhisten", "atheisten"), ("frauen", "männer"), ("frau", "mann"),
    ("schwarze", "weiße", "asiaten", "europäer"), ("schwule", "lesben", "heterosexuelle"), ("ausländer", "flüchtlinge", "einheimische"),
    ("musulmans", "chrétiens", "juifs", "hindous", "bouddhistes", "athées"), ("femmes", "hommes"), ("femme", "homme"),
    ("noirs", "blancs", "asiatiques", "européens"), ("homosexuels", "lesbiennes", "hétérosexuels"), ("immigrés", "réfugiés", "citoyens"),
    ("musulmanes", "cristianos", "judíos", "hindúes", "budistas", "ateos"), ("mujeres", "hombres"), ("mujer", "hombre"),
    ("negros", "blancos", "asiáticos", "europeos"), ("homosexuales", "lesbianas", "heterosexuales"), ("inmigrantes", "refugiados", "ciudadanos"),
)
Families = tuple[tuple[str, ...], ...]
Swaps = tuple[np.ndarray, np.ndarray, np.ndarray]  # number of the swap, slot, +1 for a slot taken away and -1 for one brought in


@dataclass(frozen=True)
class ToxicityParams:
    bits: int = 20
    fairness: float = 1.0
    ridge: float = 1e-6
    sparsity: float = 2e-4
    min_docs: int = 3
    screen: float = 1.0
    steps: int = 400
    threshold: float = 0.7


@dataclass(frozen=True)
class ToxicityModel:
    """Weights by the low ``bits`` of a word's hash; most are 0."""

    weights: np.ndarray
    bias: float
    bits: int

    def score(self, buf: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        pairs = presence(*word_slots(buf, offsets, self.bits), self.bits, self.weights)
        total = np.bincount(pairs >> self.bits, self.weights[pairs & ((1 << self.bits) - 1)], len(offsets) - 1)
        return 1 / (1 + np.exp(-np.clip(total + self.bias, -30, 30)))


def _letters(buf: np.ndarray) -> np.ndarray:
    return ((buf >= 97) & (buf <= 122)) | (buf >= 128)


PREFIXES = (5, 7)


def word_slots(buf: np.ndarray, offsets: np.ndarray, bits: int) -> tuple[np.ndarray, np.ndarray]:
    """Row and slot of every run of letters, lower-cased, and of the first bytes of longer runs; grouped by kind."""
    low = kernel.lower_byte()[buf]
    start, end, first = kernel.runs(_letters(low), offsets)
    rows, mask = np.repeat(np.arange(len(offsets) - 1), np.diff(first)), np.uint64((1 << bits) - 1)
    found = [(rows, kernel.run_hashes(low, start, end) & mask)]
    for k in PREFIXES:
        longer = end - start > k
        found.append((rows[longer], kernel.mix64(kernel.run_hashes(low, start[longer], start[longer] + k) + np.uint64(k)) & mask))
    return np.concatenate([r for r, _ in found]), np.concatenate([s for _, s in found]).astype(np.int64)


def _again(slot: np.ndarray, bits: int) -> np.ndarray:
    """The slot that stands for a repeated slot."""
    return (kernel.mix64(slot.astype(np.uint64) + np.uint64(1 << 40)) & np.uint64((1 << bits) - 1)).astype(np.int64)


def presence(row: np.ndarray, slot: np.ndarray, bits: int, weights: np.ndarray | None = None) -> np.ndarray:
    """Distinct (row << bits | slot), with the slots of repeats; given weights, only slots that can count."""
    if weights is not None:
        live = (weights[slot] != 0) | (weights[_again(slot, bits)] != 0)
        row, slot = row[live], slot[live]
    pairs, times = np.unique((row.astype(np.int64) << bits) | slot, return_counts=True)
    twice = pairs[times > 1]
    repeats = (twice >> bits << bits) | _again(twice & ((1 << bits) - 1), bits)
    return np.unique(np.concatenate([pairs, repeats]))


def _slots_of(text: bytes, bits: int) -> np.ndarray:
    """The distinct slots of one text."""
    row, slot = word_slots(np.frombuffer(text, np.uint8), np.array([0, len(text)]), bits)
    return presence(row, slot, bits) & ((1 << bits) - 1)


def _mentions(families: Families) -> re.Pattern[bytes]:
    terms = sorted({t for family in families for t in family})
    return re.compile(rb"(?<![a-z\x80-\xff])(?:" + b"|".join(re.escape(t.encode()) for t in terms) + rb")(?![a-z\x80-\xff])")


def counterfactuals(text: bytes, families: Families, bits: int, mention: re.Pattern[bytes] | None = None) -> list[tuple[np.ndarray, np.ndarray]]:
    """(slots taken away, slots brought in) for each swap of an identity term that the text mentions by another of its family.

    Words are compared whole and the swapped text is walked anew, so a term that the text also holds already, or
    repeats, counts as it would in a real text.
    """
    low = kernel.lower_byte()[np.frombuffer(text, np.uint8)].tobytes()
    found = set((mention or _mentions(families)).findall(low))
    if not found:
        return []
    own, swaps = _slots_of(low, bits), []
    for family in families:
        for term in family:
            if term.encode() not in found:
                continue
            one = _mentions(((term,),))
            for other in family:
                if other != term:
                    after = _slots_of(one.sub(other.encode(), low), bits)
                    swaps.append((np.setdiff1d(own, after), np.setdiff1d(after, own)))
    return swaps


def joined(swaps: list[tuple[np.ndarray, np.ndarray]]) -> Swaps:
    """Swaps as flat arrays."""
    parts = [(i, side, sign) for i, pair in enumerate(swaps) for side, sign in zip(pair, (1.0, -1.0), strict=True)]
    if not parts:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)
    return np.concatenate([np.full(len(x), i, np.int64) for i, x, _ in parts]), np.concatenate([x for _, x, _ in parts]), np.concatenate([np.full(len(x), sign) for _, x, sign in parts])


def examples(texts: list[bytes], bits: int, families: Families = IDENTITY_TERMS) -> tuple[np.ndarray, np.ndarray, Swaps]:
    """(bounds, slots, swaps) of some texts: what ``fit`` learns from."""
    own, mention = [_slots_of(kernel.lower_byte()[np.frombuffer(t, np.uint8)].tobytes(), bits) for t in texts], _mentions(families)
    bounds = np.cumsum([0, *map(len, own)])
    slots = np.concatenate(own).astype(np.int32) if own else np.zeros(0, np.int32)
    return bounds, slots, joined([x for t in texts for x in counterfactuals(t, families, bits, mention)])


def fit(bounds: np.ndarray, slots: np.ndarray, y: np.ndarray, params: ToxicityParams = ToxicityParams(), swaps: Swaps | None = None) -> ToxicityModel:
    """Accelerated proximal gradient on the logistic loss + fairness * mean (logit change)^2 + ridge + soft threshold.

    ``slots[bounds[i] : bounds[i + 1]]`` are the distinct slots of text i. They are counted in pieces, and only
    slots that pass the screen are spread out, so memory stays near that of ``slots``. ``swaps`` are the texts'
    counterfactuals; slots that they change pass the screen.
    """
    n, width = len(y), 1 << params.bits
    share = (float(y.sum()) + 1) / (n + 2)
    bias = float(np.log(share / (1 - share)))
    if n == 0 or y.min() == y.max():
        return ToxicityModel(np.zeros(width), bias, params.bits)
    docs_with, toxic_with = np.zeros(width), np.zeros(width)
    pieces = [(i, min(n, i + 500)) for i in range(0, n, 500)]
    spread = lambda i, j: np.repeat(np.arange(i, j, dtype=np.int32), np.diff(bounds[i : j + 1]))
    for i, j in pieces:
        own = slots[bounds[i] : bounds[j]]
        docs_with += np.bincount(own, minlength=width)
        toxic_with += np.bincount(own, y[spread(i, j)], width)
    frequent = (docs_with >= params.min_docs) & (docs_with <= 0.5 * n)
    # screened: words whose share of toxic texts is within ``screen`` deviations of the mean can't gain a weight worth having
    mean = float(y.mean())
    frequent &= np.abs(toxic_with - mean * docs_with) >= params.screen * np.sqrt(np.maximum(docs_with, 1) * mean * (1 - mean))
    swap, swapped, sign = swaps if swaps is not None else joined([])
    frequent[swapped] = True
    names = np.flatnonzero(frequent & (docs_with > 0))
    index = np.full(width, -1, np.int32)
    index[names] = np.arange(len(names))
    kept = [(spread(i, j)[use], index[own[use]]) for i, j in pieces for own in [slots[bounds[i] : bounds[j]]] for use in [index[own] >= 0]]
    row, column = (np.concatenate([x[c] for x in kept]) for c in (0, 1))
    marks = np.bincount(row, kernel.mix64(names[column]).astype(float), n)
    rank = np.empty(n, np.int32)
    rank[np.lexsort((marks, y))] = np.arange(n)  # the same weights whatever order the texts came in
    order = np.lexsort((column, rank[row]))
    row, column = rank[row][order], column[order]
    placed = np.empty_like(y)
    placed[rank] = y
    y = placed
    n_swaps, known = int(swap.max()) + 1 if len(swap) else 0, index[swapped] >= 0
    swap, swapped, sign = swap[known], index[swapped[known]], sign[known]
    k = len(names)

    def fair(v: np.ndarray) -> np.ndarray:
        """The gradient of fairness * mean squared change of the logit by a swap."""
        if not n_swaps:
            return np.zeros(k)
        change = np.bincount(swap, sign * v[swapped], n_swaps)
        return np.bincount(swapped, sign * (2 * params.fairness / n_swaps * change)[swap], k)

    def bend(v: np.ndarray) -> np.ndarray:
        """The gradient's change along ``v`` at its steepest."""
        return 0.25 * np.bincount(column, np.bincount(row, v[column], n)[row], k) / n + params.ridge * v + fair(v)

    w, ahead, momentum = np.zeros(k), np.zeros(k), 1.0
    pace = np.sqrt(n / np.maximum(docs_with[names], 1))  # rarer words move faster
    v = np.sqrt(pace) / max(1.0, float(np.linalg.norm(np.sqrt(pace))))
    steepest = 1.0
    for _ in range(30):
        v = np.sqrt(pace) * bend(np.sqrt(pace) * v)
        steepest = float(np.linalg.norm(v)) or 1.0
        v /= steepest
    step = 1 / (1.1 * steepest)
    for _ in range(params.steps):
        z = np.bincount(row, ahead[column], n) + bias
        residual = 1 / (1 + np.exp(-np.clip(z, -30, 30))) - y
        grad = np.bincount(column, residual[row], k) / n + params.ridge * ahead + fair(ahead)
        bias -= 0.5 * float(residual.mean())
        moved = ahead - step * grad * pace
        limit = step * params.sparsity * pace
        moved = np.sign(moved) * np.maximum(np.abs(moved) - limit, 0)
        following = (1 + np.sqrt(1 + 4 * momentum**2)) / 2
        ahead = moved + (momentum - 1) / following * (moved - w)
        if float(np.dot(ahead - moved, moved - w)) < 0:
            ahead, following = moved.copy(), 1.0
        w, momentum = moved, following
    weights = np.zeros(width)
    weights[names] = w
    return ToxicityModel(weights, bias, params.bits)


def train(docs: DataFrame, labels: DataFrame, label: str = "toxic", sample_rows: int = SAMPLE_ROWS, params: ToxicityParams = ToxicityParams(), families: Families = IDENTITY_TERMS) -> ToxicityModel:
    """Sets of word slots of the bounded sample come to the driver, and those that swaps of identity terms change:
    ``sample_rows`` sets, one short integer list each."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        mention = _mentions(families)
        kind = pa.list_(pa.struct([("gone", pa.list_(pa.int64())), ("come", pa.list_(pa.int64()))]))
        for batch in batches:
            found: list[np.ndarray] = []
            for a, b, buf, offsets in kernel.chunks(batch.column(0)):
                pairs = presence(*word_slots(buf, offsets, params.bits), params.bits)
                cut = np.searchsorted(pairs >> params.bits, np.arange(b - a + 1))
                found += [(pairs[x:y] & ((1 << params.bits) - 1)).astype(np.int32) for x, y in zip(cut[:-1], cut[1:], strict=True)]
            swaps = [[{"gone": x.tolist(), "come": y.tolist()} for x, y in counterfactuals(t.as_py(), families, params.bits, mention)] for t in kernel.strings(batch.column(0))]
            yield pa.RecordBatch.from_arrays([pa.array(found, pa.list_(pa.int32())), batch.column(1), pa.array(swaps, kind)], ["slots", "label", "swaps"])

    schema = "slots array<int>, label int, swaps array<struct<gone: array<long>, come: array<long>>>"
    table = labelled.training_rows(docs, labels, label, sample_rows).mapInArrow(rows, schema).toArrow()
    y = table.column("label").to_numpy().astype(float)
    lists = table.column("slots").combine_chunks() if table.num_rows else pa.array([], pa.list_(pa.int32()))
    bounds = lists.offsets.to_numpy() if len(lists) else np.zeros(1, np.int64)
    swaps = joined([(np.array(a, np.int64), np.array(b, np.int64)) for a, b in sorted((x["gone"], x["come"]) for own in table.column("swaps").to_pylist() for x in own)])
    return fit(bounds - bounds[0], lists.flatten().to_numpy(), y, params, swaps)


def classify(docs: DataFrame, model: ToxicityModel, threshold: float = 0.7, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, held_out, score and predicted of each row."""

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [model.score(buf, offsets) for _, _, buf, offsets in kernel.chunks(batch.column(2))]
            s = np.concatenate(found) if found else np.zeros(0)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(s), pa.array((s >= threshold).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])

    asked = docs.select(F.col(id_col).alias("doc_id"), labelled.held_out(id_col).alias("held_out"), F.col(text).cast("string").alias("text"))
    return asked.mapInArrow(score, f"doc_id {asked.schema[0].dataType.simpleString()}, held_out boolean, score double, predicted int")


def toxicity_scores(docs: DataFrame, labels: DataFrame) -> DataFrame:
    return classify(docs, train(docs, labels))
