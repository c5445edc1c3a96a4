"""Coarsest stable refinement for a label scope: which vertices share their structure.

The two-way relation is a forward one on the altered graph, where an edge of a backward label is also
stepped in reverse. Which steps a vertex has is found once a graph, as bits, and is all that the first round looks at.
A later round gives each vertex the set of (step, neighbour's block) as two xor-folded 64-bit hashes of its distinct
members, so a hub is partly aggregated before the shuffle and no set is held; the new block is a hash of the old block
and those. It reads only the steps whose far ends were split in the round before: the old block already tells vertices
apart by the others. Every round that reads edges is written to the shared folder.
"""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.scope import LabelScope
from ..storage import kept, once

_BITS = 62  # bits of a column of profiles
_NAMES = 100_000  # names of up to so many blocks are sent to all tasks


@dataclass(frozen=True)
class Profiles:
    """The steps of each vertex: ``table`` is (v, m0, m1 ...), ``places`` has the column and bit of each step of the graph, +p of the
    subjects of p and -p of its objects; ``rows`` counts the triples of each label."""

    table: DataFrame
    places: dict[str, tuple[str, int]]
    rows: dict[str, int]

    @property
    def columns(self) -> list[str]:
        return self.table.columns[1:]

    def bit(self, step: str) -> Column:
        """1 where a vertex has the step, else 0."""
        column, place = self.places[step]
        return F.shiftright(column, place).bitwiseAND(1)

    def has(self, steps: Iterable[str]) -> Column:
        """Whether a vertex has one of the steps."""
        return reduce(Column.__or__, [F.col(c).bitwiseAND(F.lit(m).cast("long")) != 0 for c, m in self._masks(steps).items()], F.lit(False))

    def only(self, steps: Iterable[str]) -> list[Column]:
        """The columns with the bits of some steps alone."""
        return [F.col(c).bitwiseAND(F.lit(m).cast("long")) for c, m in self._masks(steps).items()]

    def _masks(self, steps: Iterable[str]) -> dict[str, int]:
        found: dict[str, int] = {}
        for c, place in (self.places[x] for x in steps):
            found[c] = found.get(c, 0) | 1 << place
        return found


def profiles(triples: DataFrame) -> Profiles:
    """Found once for a table of triples."""
    return once(triples.sparkSession, ("profiles", triples), lambda: _profiles(triples))


def _profiles(triples: DataFrame) -> Profiles:
    rows = {r["p"]: r["count"] for r in triples.groupBy("p").count().collect()}
    places = {x: (f"m{i // _BITS}", i % _BITS) for i, x in enumerate(d + p for p in sorted(rows) for d in "+-")}
    columns = list(dict.fromkeys(c for c, _ in places.values())) or ["m0"]
    bits = lambda step: [1 << places[step][1] if places[step][0] == c else 0 for c in columns]
    schema = ", ".join(["p string", *(f"`{d}{c}` long" for d in "+-" for c in columns)])
    marks = triples.sparkSession.createDataFrame([(p, *bits(f"+{p}"), *bits(f"-{p}")) for p in rows], schema)
    marked = triples.join(F.broadcast(marks), "p")
    end = lambda name, d: marked.select(F.col(name).alias("v"), *(F.col(f"`{d}{c}`").alias(c) for c in columns))
    return Profiles(kept(end("s", "+").unionAll(end("o", "-")).groupBy("v").agg(*(F.bit_or(c).alias(c) for c in columns))), places, rows)


@dataclass(frozen=True)
class Blocks:
    """``table`` is (v, block), one row a vertex; a block is named by its smallest vertex."""

    table: DataFrame
    scope: LabelScope
    rounds: int
    stable: bool
    sizes: tuple[int, ...]  # blocks after each round
    marked: DataFrame | None = None  # the table with the columns of ``profiles``
    profiles: Profiles | None = None
    spread: dict[str, int] = field(default_factory=dict)  # blocks that the vertices with a step lie in
    moved: frozenset[str] = frozenset()  # steps whose far ends the last round split


def alter(triples: DataFrame, scope: LabelScope) -> DataFrame:
    """(v, step, w): forward labels as +p from s to o, backward labels as -p from o to s."""
    ahead = triples.where(F.col("p").isin(*scope.forward)) if scope.forward else triples.limit(0)
    back = triples.where(F.col("p").isin(*scope.backward)) if scope.backward else triples.limit(0)
    return ahead.select(F.col("s").alias("v"), F.concat(F.lit("+"), "p").alias("step"), F.col("o").alias("w")).unionAll(back.select(F.col("o").alias("v"), F.concat(F.lit("-"), "p").alias("step"), F.col("s").alias("w")))


def vertices(triples: DataFrame) -> DataFrame:
    return triples.select(F.col("s").alias("v")).union(triples.select("o")).distinct()


def with_steps(triples: DataFrame, scope: LabelScope) -> DataFrame:
    """(v, steps): every vertex, and whether it has a step."""
    among = lambda labels: F.col("p").isin(*labels) if labels else F.lit(False)
    ends = triples.select(F.col("s").alias("v"), among(scope.forward).alias("steps")).unionAll(triples.select(F.col("o").alias("v"), among(scope.backward).alias("steps")))
    return ends.groupBy("v").agg(F.max("steps").alias("steps"))


def _fold(seed: int, *columns: str) -> Column:
    return F.bit_xor(F.xxhash64(F.lit(seed), *columns))


def _signatures(steps: DataFrame, state: DataFrame) -> DataFrame:
    """(v, x1, x2): the folded set of steps and neighbours' blocks; a neighbour without steps is in block 0."""
    near = steps.join(state.select(F.col("v").alias("w"), "b1", "b2").hint("shuffle_hash"), "w", "left")  # steps aren't sorted, and hubs pass by in a stream
    return _folded(near.select("v", "step", F.coalesce("b1", F.lit(0)).alias("b1"), F.coalesce("b2", F.lit(0)).alias("b2")))


def _folded(near: DataFrame) -> DataFrame:
    near = near.distinct()
    return near.groupBy("v").agg(_fold(1, "step", "b1", "b2").alias("x1"), _fold(2, "step", "b1", "b2").alias("x2"))


def _count(state: DataFrame) -> int:
    return state.select("b1", "b2").distinct().count()


def refine(triples: DataFrame, scope: LabelScope, *, max_rounds: int | None = None, mode: str = "signature", seed: DataFrame | Blocks | None = None) -> Blocks:
    """Blocks of the coarsest stable refinement, or of ``max_rounds`` rounds.

    ``mode`` 'frontier' recomputes only vertices next to one whose block changed; both modes give the same blocks.
    ``seed`` (v, block) starts from an earlier partition: the result is stable but may be finer than the coarsest. Blocks of the
    same triples may be given whole; steps that they are stable for are then not read again.
    """
    if mode == "signature":
        return _by_signature(triples, scope, max_rounds, seed)
    if mode != "frontier":
        raise ValueError(f"no mode {mode}")
    seed = seed.table if isinstance(seed, Blocks) else seed
    steps = alter(triples, scope)  # signatures are of sets, so repeated triples do no harm
    found = kept(with_steps(triples, scope))
    marked = lambda there, n: found.where(there).select("v", F.lit(n).cast("long").alias("b1"), F.lit(n).cast("long").alias("b2"))
    start, still = marked("steps", 1), marked("not steps", 0)
    if seed is not None:
        mark = lambda d: d.join(_named(seed), "v", "left").select("v", F.coalesce("s1", "b1").alias("b1"), F.coalesce("s2", "b2").alias("b2"))
        start, still = mark(start.unionAll(still)), still.limit(0)
    state, sizes, stable = _frontier(steps, start if seed is None else kept(start), max_rounds)
    full = state.select("v", "b1", "b2").unionAll(still)
    return Blocks(kept(_with_names(full, None)), scope, len(sizes), stable, tuple(sizes))


def _named(seed: DataFrame) -> DataFrame:
    return seed.select("v", F.xxhash64(F.lit(5), "block").alias("s1"), F.xxhash64(F.lit(6), "block").alias("s2"))


def _with_names(state: DataFrame, count: int | None, *more: str) -> DataFrame:
    """(v, block, more): blocks named by their smallest vertex."""
    names = state.groupBy("b1", "b2").agg(F.min("v").alias("block"))
    names = F.broadcast(names) if count is not None and count <= _NAMES else names.hint("shuffle_hash")
    return state.join(names, ["b1", "b2"]).select("v", "block", *more).sortWithinPartitions("v")  # a lookup skips row groups


def _spread(state: DataFrame, own: Profiles) -> tuple[int, dict[str, int]]:
    """Blocks in all, and blocks that the vertices with a step lie in."""
    blocks = state.groupBy("b1", "b2").agg(*(F.bit_or(c).alias(c) for c in own.columns))
    found = blocks.agg(F.count("*"), *(F.sum(own.bit(x)) for x in own.places)).first()
    return found[0], {x: n or 0 for x, n in zip(own.places, found[1:], strict=True)}


def _far(step: str) -> str:
    """The step that the far ends of a step have."""
    return ("-" if step[0] == "+" else "+") + step[1:]


def _by_signature(triples: DataFrame, scope: LabelScope, max_rounds: int | None, seed: DataFrame | Blocks | None) -> Blocks:
    """A step need not be read in a round if the blocks of its far ends are those that it was last read with (or, at first, are one
    block, so that having the step is all there is to know): blocks already differ by it."""
    own = profiles(triples)
    wanted = frozenset(d + p for d, labels in (("+", scope.forward), ("-", scope.backward)) for p in labels if p in own.rows)
    known = seed if isinstance(seed, Blocks) and seed.profiles is own else None
    fresh, read = wanted, frozenset()  # steps that vertices are still to be told apart by having them, steps to read in the next round
    if known:
        state = known.marked.select("v", F.xxhash64(F.lit(5), "block").alias("b1"), F.xxhash64(F.lit(6), "block").alias("b2"), *own.columns)
        done = {d + p for d, labels in (("+", known.scope.forward), ("-", known.scope.backward)) for p in labels}
        count, spread, fresh = sum(known.sizes[-1:]) or 1, known.spread, wanted - (done if known.sizes else set())
        read = (known.moved & wanted) | {x for x in fresh if spread[_far(x)] > 1}
    elif seed is not None:
        seed = seed.table if isinstance(seed, Blocks) else seed
        bare = own.has(wanted).cast("long")
        state = kept(own.table.join(_named(seed), "v", "left").select("v", F.coalesce("s1", bare).alias("b1"), F.coalesce("s2", bare).alias("b2"), *own.columns))
        count, spread = _spread(state, own)
        count, read = max(1, count), frozenset(x for x in wanted if spread[_far(x)] > 1)
    else:
        one = F.lit(1).cast("long")
        state, count, spread = own.table.select("v", one.alias("b1"), one.alias("b2"), *own.columns), 1, dict.fromkeys(own.places, 1)
    sizes, stable, split, live, idle, held = [], False, False, state, None, wanted  # ``idle`` vertices have none of the steps ``held``
    while not stable and (max_rounds is None or len(sizes) < max_rounds):
        now, after = count, spread
        if fresh:
            live = state = _mixed(live, own, fresh)
        if read:
            if not read <= held:
                live, idle = kept(state), None
            if idle is None or read != held:
                rest = live.where(~own.has(read))
                idle, live, held = rest if idle is None else idle.unionAll(rest), live.where(own.has(read)), read
            live = _round(triples, live, state, own, read)
            state = idle.unionAll(live)
        if fresh or read:
            now, after = _spread(state, own)
        read, fresh = frozenset(x for x in wanted if after[_far(x)] > spread[_far(x)]), frozenset()
        sizes.append(now)
        stable, split = now == count, split or now != count
        count, spread = now, after
    marked = known.marked if known and not split else kept(_with_names(state, count, *own.columns))
    return Blocks(marked.select("v", "block"), scope, len(sizes), stable, tuple(sizes), marked, own, spread, read if sizes else wanted)


def _mixed(state: DataFrame, own: Profiles, fresh: frozenset[str]) -> DataFrame:
    """Blocks split by having ``fresh`` steps."""
    has = own.only(sorted(fresh))
    return state.select("v", F.xxhash64(F.lit(7), "b1", "b2", *has).alias("b1"), F.xxhash64(F.lit(8), "b1", "b2", *has).alias("b2"), *own.columns)


def _round(triples: DataFrame, live: DataFrame, state: DataFrame, own: Profiles, read: frozenset[str]) -> DataFrame:
    """The vertices with ``read`` steps, their blocks split by the sets of blocks that the steps lead to. Others stay as they are."""
    steps = alter(triples, LabelScope.of((x[1:] for x in read if x[0] == "+"), (x[1:] for x in read if x[0] == "-")))
    ends = state.where(own.has(_far(x) for x in read)).select(F.col("v").alias("w"), "b1", "b2")
    near = _folded(steps.join(ends.hint("shuffle_hash"), "w").select("v", "step", "b1", "b2"))  # steps aren't sorted, and hubs pass by in a stream
    joined = live.join(near.hint("shuffle_hash"), "v")
    return kept(joined.select("v", F.xxhash64(F.lit(3), "b1", "b2", "x1", "x2").alias("b1"), F.xxhash64(F.lit(4), "b1", "b2", "x1", "x2").alias("b2"), *own.columns))


def _frontier(steps: DataFrame, state: DataFrame, max_rounds: int | None) -> tuple[DataFrame, list[int], bool]:
    state = state.select("v", "b1", "b2", F.lit(0).cast("long").alias("x1"), F.lit(0).cast("long").alias("x2"))
    dirty, sizes = steps.select("v").distinct(), []
    while max_rounds is None or len(sizes) < max_rounds:
        fresh = _signatures(steps.join(dirty, "v", "left_semi"), state).toDF("v", "y1", "y2")
        state = kept(state.join(fresh, "v", "left").select("v", "b1", "b2", F.coalesce("y1", "x1").alias("x1"), F.coalesce("y2", "x2").alias("x2")))
        # the part of a block with the smallest signature keeps the block's name, so only vertices that leave it are news
        least = state.groupBy("b1", "b2").agg(F.min(F.struct("x1", "x2")).alias("least"))
        stays = (F.col("x1") == F.col("least.x1")) & (F.col("x2") == F.col("least.x2"))
        moved = state.join(least, ["b1", "b2"]).select("v", "x1", "x2", F.when(stays, F.col("b1")).otherwise(F.xxhash64(F.lit(3), "b1", "b2", "x1", "x2")).alias("b1"), F.when(stays, F.col("b2")).otherwise(F.xxhash64(F.lit(4), "b1", "b2", "x1", "x2")).alias("b2"), (~stays).alias("left_block"))
        moved = kept(moved)
        state = moved.select("v", "b1", "b2", "x1", "x2")
        sizes.append(_count(state))
        news = moved.where("left_block").select(F.col("v").alias("w"))
        if news.isEmpty():
            return state, sizes, True
        dirty = steps.join(news, "w", "left_semi").select("v").distinct()
    return state, sizes, False


def unstable(triples: DataFrame, blocks: DataFrame, scope: LabelScope) -> DataFrame:
    """Vertices of blocks that one more round would split; none for a stable partition."""
    steps = alter(triples, scope).distinct()
    near = steps.join(blocks.select(F.col("v").alias("w"), "block"), "w").select("v", "step", "block").distinct()
    signed = near.groupBy("v").agg(_fold(1, "step", "block").alias("x1"), _fold(2, "step", "block").alias("x2"))
    full = blocks.join(signed, "v", "left").select("v", "block", F.coalesce("x1", F.lit(0)).alias("x1"), F.coalesce("x2", F.lit(0)).alias("x2"))
    bad = full.groupBy("block").agg(F.countDistinct("x1", "x2").alias("n")).where("n > 1")
    return full.join(bad, "block", "left_semi").select("v", "block")
