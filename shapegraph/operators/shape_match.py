"""Matches of a query on the index graph.

A match gives every vertex of the query a block; its column is ``b_<k>`` for the query's k-th vertex.
Pruned trees only reduce: each pruned atom, leaves first, is a semi join at the vertex that stays.
"""

from __future__ import annotations

from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.planner import connected_order
from ..plans.prune import PrunedQuery
from ..plans.query import Atom, PatternQuery
from .index_graph import ShapeIndex


LOCAL_MATCHES = 100_000  # so many index matches are held by the driver; beyond, they are a table
_NO_EDGES = pd.DataFrame({"s_block": [], "o_block": []}, dtype=object)


def column(q: PatternQuery, v: str) -> str:
    return f"b_{q.vertices.index(v)}"


def _candidates(q: PatternQuery, a: Atom, index: ShapeIndex, bound: dict[str, str]) -> DataFrame:
    """Index edges of an atom's label, as block columns of its ends."""
    found = index.edges.where(F.col("p") == a.p)
    for end, v in (("s_block", a.s), ("o_block", a.o)):
        if v in bound:
            found = found.where(F.col(end) == bound[v])
    if a.s == a.o:
        return found.where("s_block = o_block").select(F.col("s_block").alias(column(q, a.s))).distinct()
    return found.select(F.col("s_block").alias(column(q, a.s)), F.col("o_block").alias(column(q, a.o))).distinct()


def _natural(left: DataFrame, right: DataFrame) -> DataFrame:
    shared = [c for c in left.columns if c in right.columns]
    return left.join(right, shared) if shared else left.crossJoin(right)


def match(q: PatternQuery, index: ShapeIndex, bind_constants: bool = True) -> DataFrame:
    """All matches, one column a query vertex, joined along the vertices of the query."""
    bound = index.block_of(list(q.constants)) if bind_constants else {}
    if bind_constants and len(bound) < len(q.constants):
        return index.edges.limit(0).select(*(F.col("s_block").alias(column(q, v)) for v in q.vertices))
    parts = [_candidates(q, a, index, bound) for a in connected_order(q.atoms)]
    return reduce(_natural, parts).select(*(column(q, v) for v in q.vertices)).distinct()


def match_core(p: PrunedQuery, index: ShapeIndex) -> DataFrame:
    """Distinct projections of the matches on the vertices that stay, without making the matches."""
    q, bound = p.query, index.block_of(list(p.query.constants))
    names = [column(q, v) for v in p.vertices]
    if len(bound) < len(q.constants):
        return index.edges.limit(0).select(*(F.col("s_block").alias(c) for c in names))
    allowed: dict[str, DataFrame] = {}
    for a, stays in p.order:
        leaf = a.o if a.s == stays else a.s
        edge = _candidates(q, a, index, bound)
        if leaf in allowed:
            edge = edge.join(allowed[leaf], column(q, leaf), "left_semi")
        mine = edge.select(column(q, stays)).distinct()
        allowed[stays] = mine if stays not in allowed else allowed[stays].join(mine, column(q, stays), "left_semi")
    parts = []
    for a in connected_order(p.core):
        edge = _candidates(q, a, index, bound)
        for v in dict.fromkeys(a.ends):
            if v in allowed:
                edge = edge.join(allowed[v], column(q, v), "left_semi")
        parts.append(edge)
    parts += [allowed[v] for v in p.isolated]
    return reduce(_natural, parts).select(*names).distinct()


def match_core_local(p: PrunedQuery, index: ShapeIndex) -> pd.DataFrame | None:
    """``match_core`` on the driver, over its copy of a small index; None if the index or a join on the way is too large for that."""
    edges, q = index.local_edges(), p.query
    if edges is None:
        return None
    bound, names = index.block_of(list(q.constants)), [column(q, v) for v in p.vertices]
    if len(bound) < len(q.constants):
        return pd.DataFrame({c: pd.Series(dtype=str) for c in names})

    def own(a: Atom) -> pd.DataFrame:
        found = edges.get(a.p, _NO_EDGES)
        for end, v in (("s_block", a.s), ("o_block", a.o)):
            if v in bound:
                found = found[found[end] == bound[v]]
        if a.s == a.o:
            return found.loc[found.s_block == found.o_block, ["s_block"]].set_axis([column(q, a.s)], axis=1)
        return found[["s_block", "o_block"]].set_axis([column(q, a.s), column(q, a.o)], axis=1)

    allowed: dict[str, set[str]] = {}
    for a, stays in p.order:
        leaf = a.o if a.s == stays else a.s
        edge = own(a)
        if leaf in allowed:
            edge = edge[edge[column(q, leaf)].isin(allowed[leaf])]
        mine = set(edge[column(q, stays)])
        allowed[stays] = mine & allowed.get(stays, mine)
    parts = []
    for a in connected_order(p.core):
        edge = own(a)
        for v in dict.fromkeys(a.ends):
            if v in allowed:
                edge = edge[edge[column(q, v)].isin(allowed[v])]
        parts.append(edge)
    parts += [pd.DataFrame({column(q, v): sorted(allowed[v])}, dtype=object) for v in p.isolated]
    found = parts[0]
    for part in parts[1:]:
        shared = [c for c in found.columns if c in part.columns]
        if _meetings(found, part, shared) > LOCAL_MATCHES:
            return None
        found = found.merge(part, on=shared) if shared else found.merge(part, how="cross")
    return found[names].drop_duplicates().reset_index(drop=True)


def _meetings(left: pd.DataFrame, right: pd.DataFrame, shared: list[str]) -> int:
    """Rows of the natural join."""
    if not shared:
        return len(left) * len(right)
    return int((left.groupby(shared).size() * right.groupby(shared).size()).sum())


def candidates(q: PatternQuery, index: ShapeIndex) -> dict[str, DataFrame]:
    """For each vertex a superset of its blocks: label edges met, then reduced once from either end of every atom."""
    bound = index.block_of(list(q.constants))
    edges = {a: _candidates(q, a, index, bound) for a in q.atoms}
    sets: dict[str, DataFrame] = {}
    for a in [*connected_order(q.atoms), *reversed(connected_order(q.atoms))]:
        for v in dict.fromkeys(a.ends):
            if v in sets:
                edges[a] = edges[a].join(sets[v], column(q, v), "left_semi")
        for v in dict.fromkeys(a.ends):
            sets[v] = edges[a].select(column(q, v)).distinct()
    return sets
