"""Structure first: match the index, drop what it answers, join data for the rest."""

from __future__ import annotations

from dataclasses import dataclass

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import baselines, match_classes, shape_match
from ..operators.index_graph import ShapeIndex
from ..storage import kept
from . import costs, prune
from .planner import connected_order, sized_order
from .query import Atom, PatternQuery, parse_pattern, to_sql
from .scope import LabelScope

STRATEGIES = ("setwise", "classes", "per_match")


@dataclass
class Plan:
    """What was settled before data is read. ``local`` has the matches if the driver holds them, else ``table`` was written."""

    query: PatternQuery
    pruned: prune.PrunedQuery
    spark: SparkSession
    local: pd.DataFrame | None
    table: DataFrame | None
    n_matches: int
    order: list[Atom]
    pairs: dict[Atom, match_classes.Pairs]
    blocks: dict[str, list[str]]

    @property
    def matches(self) -> DataFrame:
        """The matches as a table of the session."""
        if self.table is None:
            schema = ", ".join(f"{c} string" for c in self.local.columns) or "nothing string"
            self.table = self.spark.createDataFrame(self.local, schema)
        return self.table


class ShapeEngine:
    """Two-phase evaluation over a shape index."""

    def __init__(self, index: ShapeIndex, per_property: baselines.PerProperty | None = None):
        self.index, self.per_property = index, per_property

    @staticmethod
    def build(triples: DataFrame, scope: LabelScope | None = None, workload: list[PatternQuery] | None = None, budget: float | None = None) -> ShapeEngine:
        from . import advisor

        if scope is None:
            scope = advisor.advise(workload or []) if budget is None else advisor.advise_with_budget(workload or [], triples, budget)
        return ShapeEngine(ShapeIndex.build(triples, scope))

    def _query(self, q: PatternQuery | str) -> PatternQuery:
        return parse_pattern(q) if isinstance(q, str) else q

    def label_counts(self) -> dict[str, float]:
        """Data edges of each label, from the index alone."""
        return self.index.label_counts()

    def plan(self, q: PatternQuery | str, prune_trees: bool = True, order: str = "stats") -> Plan:
        """Prune, match the index (on the driver while it is small, else by joins into a table) and order the core atoms."""
        q, index = self._query(q), self.index
        spark = index.blocks.sparkSession
        p = prune.core(q, index.scope if prune_trees else LabelScope.none(), index.max_depth, index.unstable_labels)
        local, table, pairs, blocks = shape_match.match_core_local(p, index), None, {}, {}
        if local is None:
            table = kept(shape_match.match_core(p, index))
            n_matches, cost = table.count(), {a: self.label_counts().get(a.p, 0.0) for a in p.core}
        else:
            n_matches = len(local)
            pairs = match_classes.filters(p, local, index) if n_matches else {}
            blocks = {v: sorted(set(local[shape_match.column(q, v)])) for v in p.isolated}
        if order == "given":
            ordered = list(p.core)
        elif order == "stats" and pairs:
            ordered = sized_order(p.core, {a: own.stats for a, own in pairs.items()})
        else:
            ordered = connected_order(p.core, cost if order == "stats" and local is None else None)
        return Plan(q, p, spark, local, table, n_matches, ordered, pairs, blocks)

    def empty(self, q: PatternQuery) -> DataFrame:
        return match_classes._none(q, self.index)

    def run(self, q: PatternQuery | str, strategy: str = "setwise", prune_trees: bool = True, order: str = "stats", layout: str = "shape", drop_empty: bool = False) -> DataFrame:
        """Distinct head bindings; with an empty head one row ``yes`` if there is a match.

        ``strategy`` is one of STRATEGIES; ``prune_trees`` False keeps all atoms; ``layout`` 'per_property' filters the
        per-property tables by blocks instead of reading the clustered layout; ``drop_empty`` is for 'classes'.
        """
        plan = self.plan(q, prune_trees, order)
        if not plan.n_matches:
            return self.empty(plan.query)
        if strategy == "classes":
            return match_classes.evaluate(plan.pruned, plan.matches, self.index, plan.order, drop_empty=drop_empty)
        if strategy == "per_match":
            return match_classes.per_match(plan.pruned, plan.matches, self.index, plan.order)
        if strategy != "setwise":
            raise ValueError(f"no strategy {strategy}")
        retrieve = self._from_per_property if layout == "per_property" else None
        return self._setwise(plan, retrieve)

    def _setwise(self, plan: Plan, retrieve: match_classes.Retrieve | None = None) -> DataFrame:
        return match_classes.evaluate_setwise(plan.pruned, plan.matches, self.index, plan.order, retrieve, plan.pairs, plan.blocks)

    def _from_per_property(self, p: str, s_blocks=None, o_blocks=None, s=None, o=None) -> DataFrame:
        if self.per_property is None:
            raise ValueError("the engine was made without per-property tables")
        found = self.per_property.scan(p)
        for column, v in (("s", s), ("o", o)):
            if v is not None:
                found = found.where(F.col(column) == v)
        for end, few in (("s", s_blocks), ("o", o_blocks)):
            found = found.join(self.index.blocks.select(F.col("v").alias(end), F.col("block").alias(f"{end}_block")), end)
            if few is not None:
                found = found.where(F.col(f"{end}_block").isin(*few))
        return found.select("s", "o", "s_block", "o_block")

    def ask(self, q: PatternQuery | str) -> bool:
        """Whether the query has an answer; for a tree over the scope's labels the index alone tells."""
        q = self._query(q)
        plan = self.plan(PatternQuery((), q.atoms, q.name))
        if not plan.n_matches:
            return False
        return True if not plan.order else not self._setwise(plan).isEmpty()

    def cost(self, q: PatternQuery | str) -> dict[str, float]:
        """Atoms, core atoms, index matches and log10 of both cost bounds, from the index alone."""
        plan, m = self.plan(q), costs.index_measures(self.index)
        standard, ours = costs.bounds(m, len(plan.query.atoms), len(plan.pruned.core), plan.n_matches)
        return {"atoms": len(plan.query.atoms), "core_atoms": len(plan.pruned.core), "matches": plan.n_matches, "log10_standard": standard, "log10_shape_first": ours}

    def to_sql(self, q: PatternQuery | str, table: str = "triples") -> str:
        """The pruned query's meaning is the whole query's, so its SQL is the plain self join."""
        return to_sql(self._query(q), table)

    def explain(self, q: PatternQuery | str) -> str:
        plan = self.plan(q)
        counts = match_classes.class_counts(plan.pruned, plan.matches, plan.order) if plan.n_matches else []
        lines = [f"query: {plan.query}", f"scope: forward {sorted(self.index.scope.forward)}, backward {sorted(self.index.scope.backward)}", f"core: {', '.join(map(str, plan.order)) or '-'}", f"pruned: {'; '.join(f'{t.root}: ' + ', '.join(map(str, t.atoms)) for t in plan.pruned.trees) or '-'}", f"index matches on the core: {plan.n_matches}", f"classes after each atom: {counts}"]
        frame = self.run(plan.query)
        return "\n".join([*lines, frame._jdf.queryExecution().simpleString()])
