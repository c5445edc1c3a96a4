"""Token counts by a linear longest-match automaton.

Each word is cut greedily into the longest pieces of a vocabulary. The pieces form a trie; every node has a
failure link, the node to go on from when no edge fits, and the number of pieces that are complete by then.
Walking a word's bytes and adding those numbers gives its count in linear time, and no piece is built.

A word is a maximal run of characters other than 0x20 and 0x09-0x0D. The walk begins with the bytes
``lead`` (a space, for byte-level vocabularies, where pieces that open a word begin with it). A word that
the vocabulary can't spell counts as one unknown token.

Defined results: a null or empty text has 0 words and 0 tokens; repeated rows repeat their counts; an empty
table gives no rows; other columns aren't read.
"""

from __future__ import annotations

import base64
import uuid
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel

VOCABULARY = "/opt/tokenizers/byte_bpe_50k.tiktoken"
MEMO = 400_000


def read_vocabulary(path: str = VOCABULARY) -> list[bytes]:
    """Pieces of a file with lines of base64 and rank. It is read on the driver."""
    with open(path, "rb") as lines:
        return [base64.b64decode(line.split()[0]) for line in lines if line.strip()]


class LongestMatch:
    """The automaton. ``edges`` maps node * 256 + byte to a node; node 0 opens a word, node ``inner`` goes on within it."""

    def __init__(self, opening: Iterable[bytes], inner: Iterable[bytes] | None = None):
        self.edges: dict[int, int] = {}
        self.final = [False, False]
        self.inner = 0 if inner is None else 1
        for root, pieces in ((0, opening), (1, inner or ())):
            for piece in pieces:
                self._add(root, piece)
        self._link()

    def _add(self, root: int, piece: bytes) -> None:
        node = root
        for byte in piece:
            node = self.edges.setdefault(node * 256 + byte, len(self.final))
            if node == len(self.final):
                self.final.append(False)
        if piece:
            self.final[node] = True

    def _link(self) -> None:
        children: dict[int, list[tuple[int, int]]] = {}
        for key, node in self.edges.items():
            children.setdefault(key >> 8, []).append((key & 255, node))
        self.link, self.popped = [-1] * len(self.final), [0] * len(self.final)
        level = [0, self.inner] if self.inner else [0]
        while level:
            following = []
            for parent in level:
                for byte, node in children.get(parent, ()):
                    following.append(node)
                    if self.final[node]:
                        self.link[node], self.popped[node] = self.inner, 1
                        continue
                    at, count = self.link[parent], self.popped[parent]
                    while at >= 0 and (to := self.edges.get(at * 256 + byte, -1)) < 0:
                        count += self.popped[at]
                        at = self.link[at]
                    if at >= 0:
                        self.link[node], self.popped[node] = to, count
            level = following

    def count(self, word: bytes) -> int:
        """Pieces of the word, or 1 where it can't be spelled."""
        edges, link, popped = self.edges, self.link, self.popped
        node = total = 0
        for byte in word:
            while (to := edges.get(node * 256 + byte, -1)) < 0:
                if link[node] < 0:
                    return 1
                total += popped[node]
                node = link[node]
            node = to
        while node not in (0, self.inner):
            if link[node] < 0:
                return 1
            total += popped[node]
            node = link[node]
        return total


class _Memo(dict):
    """Counts of the words met; emptied when full, so memory is bounded."""

    def __init__(self, automaton: LongestMatch, lead: bytes):
        super().__init__()
        self.automaton, self.lead = automaton, lead

    def __missing__(self, word: bytes) -> int:
        found = self.automaton.count(self.lead + word)
        if len(self) >= MEMO:
            self.clear()
        if len(word) <= 64:
            self[word] = found
        return found


_BUILT: dict[str, _Memo] = {}


def token_counts(docs: DataFrame, vocabulary: list[bytes] | None = None, inner: list[bytes] | None = None, lead: bytes = b" ", id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, n_words, n_tokens) of each row. The vocabulary (a fixed file) is broadcast."""
    shared = docs.sparkSession.sparkContext.broadcast((vocabulary if vocabulary is not None else read_vocabulary(), inner))
    key = uuid.uuid4().hex

    def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if key not in _BUILT:
            _BUILT.clear()
            _BUILT[key] = _Memo(LongestMatch(*shared.value), lead)
        count = _BUILT[key].__getitem__
        for batch in batches:
            words, total = [], []
            data, offsets = kernel.raw(batch.column(1))
            view = memoryview(data)
            for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True):
                own = bytes(view[a:b]).split()
                words.append(len(own))
                total.append(sum(map(count, own)))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(words, pa.int64()), pa.array(total, pa.int64())], ["doc_id", "n_words", "n_tokens"])

    asked = docs.select(F.col(id_col).alias("doc_id"), F.col(text).cast("string").alias("text"))
    return asked.mapInArrow(walk, f"doc_id {asked.schema[0].dataType.simpleString()}, n_words long, n_tokens long")
