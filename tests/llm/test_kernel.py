import re

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from shapegraph.llm import decontaminate, kernel, quality_rules, shingle_join
from shapegraph.llm.boosting import fit as fit_trees

WORD = re.compile(r"[^\x20\x09-\x0D]+")
TEXTS = st.lists(st.one_of(st.none(), st.text(alphabet="ab \n\t,.#éA\u2003", max_size=60)), max_size=8)


@settings(max_examples=150, deadline=None)
@given(TEXTS)
def test_base_counts_equal_brute_force(texts):
    rules = quality_rules.Rules()
    for a, b, buf, offsets in kernel.chunks(pa.array(texts, pa.string()), 16):
        counts, _, _ = quality_rules._base(buf, offsets, rules)
        for i, text in enumerate(texts[a:b]):
            text = text or ""
            words = WORD.findall(text)
            assert counts["n_words"][i] == len(words)
            assert counts["word_chars"][i] == sum(map(len, words))
            assert counts["n_symbols"][i] == len(re.findall(r"[#*$%&|<>]", text))
            seen, again = set(), 0
            for line in text.split("\n"):
                if WORD.search(line):
                    again += line in seen
                    seen.add(line)
            assert counts["n_dup_lines"][i] == again
            windows = [tuple(words[k : k + 8]) for k in range(len(words) - 7)]
            covered = {k + j for k, w in enumerate(windows) if windows.count(w) > 1 for j in range(8)}
            assert counts["n_repeat_words"][i] == len(covered)


@settings(max_examples=100, deadline=None)
@given(TEXTS)
def test_shingle_sets_have_the_right_size(texts):
    for a, b, buf, offsets in kernel.chunks(pa.array(texts, pa.string()), 16):
        for text, own in zip(texts[a:b], shingle_join.shingle_sets(buf, offsets, 5), strict=True):
            words = WORD.findall((text or "").replace("A", "a"))
            want = {tuple(words[k : k + 5]) for k in range(max(1, len(words) - 4))} if words else set()
            assert len(own) == len(want)


def test_long_words_and_null_columns():
    text = "x" * 5000 + " " + "x" * 5000 + " y"
    for _, _, buf, offsets in kernel.chunks(pa.array([text])):
        start, end, first = kernel.runs(kernel.word_byte()[buf], offsets)
        hashes = kernel.run_hashes(buf, start, end)
        assert list(first) == [0, 3] and hashes[0] == hashes[1] != hashes[2]
    assert [len(o) - 1 for _, _, _, o in kernel.chunks(pa.nulls(3))] == [3]
    assert list(kernel.chunks(pa.array([], pa.string()))) == []


@settings(max_examples=200, deadline=None)
@given(st.lists(st.integers(0, 40), unique=True), st.lists(st.integers(0, 40), unique=True))
def test_links_equal_exact_jaccard(x, y):
    a, b = np.array(sorted(x), np.uint64), np.array(sorted(y), np.uint64)
    both, union = len(set(x) & set(y)), len(set(x) | set(y))
    assert shingle_join.linked(a, b, 75) == (both > 0 and 100 * both >= 75 * union)


@settings(max_examples=200, deadline=None)
@given(st.lists(st.integers(0, 4), min_size=1, max_size=14), st.lists(st.integers(0, 4), max_size=40))
def test_tiles_are_common_disjoint_and_greedy(item, doc):
    a, b = kernel.mix64(np.array(item, np.uint64)), kernel.mix64(np.array(doc, np.uint64))
    found = decontaminate.tiles(a, b, 2)
    used_a, used_b = [0] * len(item), [0] * len(doc)
    for i, j, n in found:
        assert item[i : i + n] == doc[j : j + n] and n >= 2
        for k in range(n):
            used_a[i + k] += 1
            used_b[j + k] += 1
    assert max([0, *used_a, *used_b]) <= 1
    longest = max((n for i in range(len(item)) for j in range(len(doc)) for n in range(2, len(item) + 1) if i + n <= len(item) and item[i : i + n] == doc[j : j + n]), default=0)
    assert (found[0][2] if found else 0) == longest
    # nothing that is left unmarked on both sides still matches
    for i in range(len(item) - 1):
        for j in range(len(doc) - 1):
            assert used_a[i] or used_a[i + 1] or used_b[j] or used_b[j + 1] or item[i : i + 2] != doc[j : j + 2]


def test_trees_learn_and_survive_one_class():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(2000, 3))
    y = ((x[:, 0] > 0) ^ (x[:, 1] > 0.5)).astype(float)
    assert ((fit_trees(x, y).score(x) >= 0.5) == y).mean() > 0.97
    assert fit_trees(np.zeros((0, 3)), np.zeros(0)).score(np.zeros((2, 3))) == pytest.approx([0.5, 0.5])
    assert fit_trees(x, np.ones(2000)).score(x[:1])[0] > 0.99
