"""Data matching for all index matches at once.

A data vertex has one block, so a partial data match belongs to one match class, and classes never overlap.
The set-wise form joins all classes in one plan. Matches are the join of what each core atom may have, so a data
match whose atoms all have a pair of blocks that some match gives them has a match as a whole. What the join of the
data doesn't see to by itself is only that the roots of pruned trees lie in their blocks: that is filtered at one
scan for each root, before any join. Other pairs of blocks are filtered where that saves half of a scan or more. The
class-by-class form follows one class at a time; the match-by-match form joins for each match anew.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace
from functools import reduce
from itertools import islice

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.planner import Stats
from ..plans.prune import PrunedQuery
from ..plans.query import Atom, PatternQuery, is_constant
from ..storage import kept
from .index_graph import ShapeIndex
from .shape_match import column

SAVING = 0.5  # pairs of blocks are filtered at a scan if they leave at most this share
IN_LIST = 500  # blocks pushed to a scan as a list; more are joined


def value(q: PatternQuery, v: str) -> str:
    return f"v_{q.vertices.index(v)}"


def key(q: PatternQuery, atoms: list[Atom]) -> list[str]:
    """The class key of a set of atoms: block columns of its vertices."""
    return [column(q, v) for v in dict.fromkeys(v for a in atoms for v in a.ends)]


def _bound(q: PatternQuery, a: Atom, found: DataFrame) -> DataFrame:
    """Retrieved triples as value and block columns of an atom's ends."""
    for end, v in (("s", a.s), ("o", a.o)):
        if is_constant(v):
            found = found.where(F.col(end) == v)
    if a.s == a.o:
        return found.where("s = o").select(F.col("s").alias(value(q, a.s)), F.col("s_block").alias(column(q, a.s)))
    return found.select(F.col("s").alias(value(q, a.s)), F.col("o").alias(value(q, a.o)), F.col("s_block").alias(column(q, a.s)), F.col("o_block").alias(column(q, a.o)))


def _natural(left: DataFrame | None, right: DataFrame) -> DataFrame:
    """Classes are many plans in one job, so their joins merge: a broadcast table for each would fill the memory."""
    if left is None:
        return right
    shared = [c for c in left.columns if c in right.columns]
    return left.join(right.hint("merge"), shared) if shared else left.crossJoin(right)


Retrieve = Callable[..., DataFrame]


@dataclass(frozen=True)
class Pairs:
    """The pairs of blocks that the matches give an atom's ends. With ``whole`` triples are filtered by the pairs, else by the blocks of ``ends`` only."""

    rows: pd.DataFrame  # s_block, o_block
    share: float  # of the label's triples (with its constants) that the pairs leave
    stats: Stats  # of those triples
    whole: bool = True
    ends: tuple[str, ...] = ()

    @property
    def s_blocks(self) -> list[str]:
        return sorted(set(self.rows.s_block))

    @property
    def o_blocks(self) -> list[str]:
        return sorted(set(self.rows.o_block))


def pairs_of(p: PrunedQuery, matches: pd.DataFrame, index: ShapeIndex, a: Atom) -> Pairs:
    """From matches and index edges on the driver."""
    q, edges = p.query, index.local_edges()[a.p]
    rows = pd.DataFrame({"s_block": matches[column(q, a.s)], "o_block": matches[column(q, a.o)]}).drop_duplicates()
    hit = edges.merge(rows, on=["s_block", "o_block"])
    found = edges
    for end, v in (("s_block", a.s), ("o_block", a.o)):
        if is_constant(v):
            found = found[found[end].isin(rows[end])]
    ends = (float(hit.groupby(end)[n].max().sum()) for end, n in (("s_block", "n_s"), ("o_block", "n_o")))
    return Pairs(rows, 1.0 if len(hit) == len(found) else float(hit.n_edges.sum() / found.n_edges.sum()), Stats(float(hit.n_edges.sum()), *ends))


def filters(p: PrunedQuery, matches: pd.DataFrame, index: ShapeIndex) -> dict[Atom, Pairs]:
    """What is filtered at each core atom's scan: pairs of blocks where they leave at most half of it, and for each root of a pruned
    tree its blocks at the smallest scan that has it, unless an atom's whole pairs see to that."""
    found = {a: pairs_of(p, matches, index, a) for a in p.core}
    found = {a: replace(x, whole=x.share <= SAVING) for a, x in found.items()}
    for v in {stays for _, stays in p.order if any(stays in a.ends for a in p.core)}:
        own = [a for a in p.core if v in a.ends]
        if any(found[a].whole for a in own):
            continue
        least = min(own, key=lambda a: (found[a].stats.n, p.core.index(a)))
        end = "s_block" if least.s == v else "o_block"
        edges = index.local_edges()[least.p]
        if set(edges[end]) - set(found[least].rows[end]):
            found[least] = replace(found[least], ends=(*found[least].ends, end))
    return found


def _allowed(q: PatternQuery, a: Atom, matches: DataFrame, index: ShapeIndex, fetch: Retrieve, pairs: Pairs | None) -> DataFrame:
    """(s, o) of the triples of an atom whose pair of blocks is some class's."""
    consts = {end: v for end, v in (("s", a.s), ("o", a.o)) if is_constant(v)}
    if pairs is None:
        ends = {"s_block": column(q, a.s), "o_block": column(q, a.o)}
        wanted = matches.select(*(F.col(c).alias(end) for end, c in ends.items())).distinct()
        return fetch(a.p, **consts).join(wanted, ["s_block", "o_block"], "left_semi").select("s", "o")
    few = lambda blocks, end: blocks if (pairs.whole or end in pairs.ends) and len(blocks) <= IN_LIST else None
    spark, s_blocks, o_blocks = index.blocks.sparkSession, pairs.s_blocks, pairs.o_blocks
    found = fetch(a.p, few(s_blocks, "s_block"), few(o_blocks, "o_block"), **consts)
    if pairs.whole:
        if len(pairs.rows) < len(s_blocks) * len(o_blocks) or max(len(s_blocks), len(o_blocks)) > IN_LIST:
            table = spark.createDataFrame(pairs.rows, "s_block string, o_block string")
            found = found.join(F.broadcast(table), ["s_block", "o_block"], "left_semi")  # at most LOCAL_MATCHES short rows
        return found.select("s", "o")
    for end, blocks in (("s_block", s_blocks), ("o_block", o_blocks)):
        if end in pairs.ends and len(blocks) > IN_LIST:
            found = found.join(F.broadcast(spark.createDataFrame([(x,) for x in blocks], f"{end} string")), end, "left_semi")
    return found.select("s", "o")


def evaluate_setwise(p: PrunedQuery, matches: DataFrame, index: ShapeIndex, order: list[Atom], retrieve: Retrieve | None = None, pairs: dict[Atom, Pairs] | None = None, blocks: dict[str, list[str]] | None = None) -> DataFrame:
    """Distinct head bindings. ``pairs`` and ``blocks`` (of isolated vertices) come from matches that the driver holds; without
    them they are taken from ``matches`` by semi joins.

    An atom whose new vertices nobody asks for is a semi join. Columns that no later atom or the head needs are dropped.
    """
    q, partial = p.query, None
    fetch = retrieve or index.retrieve
    for i, a in enumerate(order):
        ends = [v for v in dict.fromkeys(a.ends) if not is_constant(v)]  # a constant is a filter, never a join key
        needed = {value(q, v) for b in order[i + 1 :] for v in b.ends} | {value(q, v) for v in q.distinguished}
        found = _allowed(q, a, matches, index, fetch, (pairs or {}).get(a))
        found = found.where("s = o") if a.s == a.o else found
        held = [] if partial is None else partial.columns
        found = found.select(*(F.col("s" if v == a.s else "o").alias(c) for v in ends if (c := value(q, v)) in needed or c in held))
        shared, fresh = [c for c in found.columns if c in held], [c for c in found.columns if c not in held]
        if not shared and not fresh:
            found = found.limit(1).select(F.lit(1).alias("_some"))
        if partial is None:
            partial = found
        elif shared:
            partial = partial.join(found, shared, "inner" if fresh else "left_semi")
        else:
            partial = partial.crossJoin(found)
        live = [c for c in partial.columns if c in needed]
        partial = partial.select(*live) if live else partial.limit(1).select(F.lit(1).alias("_some"))
    whole = partial is not None
    for v in p.isolated:
        if is_constant(v) or v not in q.distinguished:
            continue
        own = _members(index, matches, column(q, v), (blocks or {}).get(v)).select(F.col("v").alias(value(q, v)))
        partial = own if partial is None else partial.crossJoin(own)
    if partial is None:
        partial = matches.limit(1).select(F.lit(True).alias("yes"))
    gone = whole and any(v not in q.distinguished and not is_constant(v) for a in order for v in a.ends)
    return _head(q, partial, repeats=gone)


def _members(index: ShapeIndex, matches: DataFrame, name: str, blocks: list[str] | None) -> DataFrame:
    if blocks is not None and len(blocks) <= IN_LIST:
        return index.blocks.where(F.col("block").isin(*blocks))
    return index.members(matches.select(F.col(name).alias("block")).distinct())


def _head(q: PatternQuery, partial: DataFrame, repeats: bool = True) -> DataFrame:
    """The head's columns, distinct; triples and blocks are sets, so nothing repeats if no variable was projected away."""
    if not q.head:
        return partial.limit(1).select(F.lit(1).alias("yes"))
    found = partial.select(*(F.col(value(q, v)).alias(v) for v in q.head))
    return found.distinct() if repeats else found


def _batched(matches: DataFrame, most: int, answers: Callable[[list[dict]], list[DataFrame]]) -> DataFrame | None:
    """Distinct answers over batches of at most ``most`` matches; the answer of a full batch is written before the next is read."""
    rows, done = matches.toLocalIterator(), []
    while batch := [r.asDict() for r in islice(rows, most)]:
        found = reduce(DataFrame.unionByName, answers(batch)).distinct()
        done.append(kept(found) if len(batch) == most else found)
    return reduce(DataFrame.unionByName, done).distinct() if done else None


def evaluate(p: PrunedQuery, matches: DataFrame, index: ShapeIndex, order: list[Atom], max_classes: int = 50, drop_empty: bool = False) -> DataFrame:
    """Class by class: a new class fetches its triples once and extends its parent's table; ``max_classes`` matches at a time.

    ``drop_empty`` looks, in one job an atom, which classes have no partial match, and doesn't extend those.
    """
    found = _batched(matches, max_classes, lambda rows: _by_class(p, rows, matches, index, order, drop_empty))
    return _none(p.query, index) if found is None else found


def _by_class(p: PrunedQuery, rows: list[dict], matches: DataFrame, index: ShapeIndex, order: list[Atom], drop_empty: bool = False) -> list[DataFrame]:
    q = p.query
    classes: list[tuple[DataFrame | None, list[dict]]] = [(None, rows)]
    for a in order:
        following = []
        ends = [column(q, v) for v in dict.fromkeys(a.ends)]
        for table, own in classes:
            split: dict[tuple, list[dict]] = {}
            for r in own:
                split.setdefault(tuple(r[c] for c in ends), []).append(r)
            for pair, members in sorted(split.items()):
                fetched = index.retrieve(a.p, [pair[0]], [pair[-1]])
                following.append((_natural(table, _bound(q, a, fetched)), members))
        classes = following
        if drop_empty and a != order[-1] and len(classes) > 1:
            some = reduce(DataFrame.unionAll, [table.limit(1).select(F.lit(i).alias("number")) for i, (table, _) in enumerate(classes)])
            live = {r["number"] for r in some.collect()}
            classes = [c for i, c in enumerate(classes) if i in live] or classes[:1]
    parts = []
    for table, own in classes:
        for v in p.isolated:
            if v in q.distinguished or is_constant(v):
                blocks = sorted({r[column(q, v)] for r in own})
                found = index.blocks.where(F.col("block").isin(*blocks)).select(F.col("v").alias(value(q, v)), F.col("block").alias(column(q, v)))
                table = found if table is None else table.crossJoin(found)
        if table is None:
            table = matches.limit(1).select(F.lit(True).alias("yes"))
        elif len([v for v in p.isolated if v in q.distinguished]) > 1 or (p.core and any(v in q.distinguished for v in p.isolated)):
            names = [c for c in table.columns if c.startswith("b_")]
            table = table.join(matches.select(*names).distinct(), names, "left_semi")
        parts.append(_head(q, table))
    return parts


def per_match(p: PrunedQuery, matches: DataFrame, index: ShapeIndex, order: list[Atom], max_matches: int = 50) -> DataFrame:
    """Match by match, without sharing: the unoptimized strategy; ``max_matches`` matches at a time."""
    found = _batched(matches, max_matches, lambda rows: _each(p, rows, matches, index, order))
    return _none(p.query, index) if found is None else found


def _each(p: PrunedQuery, rows: list[dict], matches: DataFrame, index: ShapeIndex, order: list[Atom]) -> list[DataFrame]:
    q = p.query
    parts = []
    for r in rows:
        table = None
        for a in order:
            table = _natural(table, _bound(q, a, index.retrieve(a.p, [r[column(q, a.s)]], [r[column(q, a.o)]])))
        for v in p.isolated:
            if v in q.distinguished:
                found = index.blocks.where(F.col("block") == r[column(q, v)]).select(F.col("v").alias(value(q, v)))
                table = found if table is None else table.crossJoin(found)
        parts.append(_head(q, table if table is not None else matches.limit(1).select(F.lit(True).alias("yes"))))
    return parts


def _none(q: PatternQuery, index: ShapeIndex) -> DataFrame:
    return index.blocks.limit(0).select(*(F.col("v").alias(v) for v in q.head)) if q.head else index.blocks.limit(0).select(F.lit(1).alias("yes"))


def class_counts(p: PrunedQuery, matches: DataFrame, order: list[Atom]) -> list[int]:
    """Distinct class keys after each atom; no data is touched."""
    return [matches.select(*key(p.query, order[: i + 1])).distinct().count() for i in range(len(order))]
