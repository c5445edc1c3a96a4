"""The ways of storing and joining triples that the engine is compared with."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.planner import Stats, connected_order, sized_order
from ..plans.query import Atom, PatternQuery, is_constant
from ..storage import fresh_path, kept


def _value(q: PatternQuery, v: str) -> str:
    return f"v_{q.vertices.index(v)}"


CHUNK = 500  # vertices of a class in one row, about
MOST_KEYS = 256  # a vertex with more neighbours meets others by pairs of classes made distinct


def _joined(q: PatternQuery, fetch: Callable[[Atom], DataFrame], order: list[Atom], wanted: set[str], hint: str | None) -> DataFrame:
    """The triples of atoms joined on shared vertices; columns that neither a later atom nor ``wanted`` needs are dropped."""
    partial: DataFrame | None = None
    for i, a in enumerate(order):
        found = fetch(a)
        for end, v in (("s", a.s), ("o", a.o)):
            if is_constant(v):
                found = found.where(F.col(end) == v)
        found = found.where("s = o").select(F.col("s").alias(_value(q, a.s))) if a.s == a.o else found.select(F.col("s").alias(_value(q, a.s)), F.col("o").alias(_value(q, a.o)))
        if partial is None:
            partial = found
        else:
            shared = [c for c in partial.columns if c in found.columns]
            partial = partial.join(found.hint(hint) if hint else found, shared) if shared else partial.crossJoin(found)
        later = {_value(q, v) for b in order[i + 1 :] for v in b.ends} | wanted
        partial = partial.select(*(c for c in partial.columns if c in later)) if later & set(partial.columns) else partial
    return partial


def join_all(q: PatternQuery, fetch: Callable[[Atom], DataFrame], order: list[Atom] | None = None, hint: str | None = None) -> DataFrame:
    """Standard processing: the triples of every atom, joined on shared vertices; distinct heads."""
    stars = meeting_stars(q)
    if stars:
        return _meet(q, stars, fetch, hint)
    partial = _joined(q, fetch, order or connected_order(q.atoms), {_value(q, v) for v in q.head}, hint)
    if not q.head:
        return partial.limit(1).select(F.lit(1).alias("yes"))
    return partial.select(*(F.col(_value(q, v)).alias(v) for v in q.head)).distinct()


def meeting_stars(q: PatternQuery) -> tuple[list[Atom], list[Atom]] | None:
    """The atoms of each head vertex, if there are two that meet in all their other vertices, and nothing else."""
    if len(q.head) != 2 or q.head[0] == q.head[1] or any(map(is_constant, q.head)):
        return None
    first, second = ([a for a in q.atoms if v in a.ends] for v in q.head)
    rest = [{x for a in star for x in a.ends if x != v and not is_constant(x)} for v, star in zip(q.head, (first, second), strict=True)]
    apart = not set(first) & set(second) and len(first) + len(second) == len(q.atoms)
    return (first, second) if apart and rest[0] and rest[0] == rest[1] else None


def _meet(q: PatternQuery, stars: tuple[list[Atom], list[Atom]], fetch: Callable[[Atom], DataFrame], hint: str | None) -> DataFrame:
    """Heads that meet in a vertex many share would be shuffled once for each way they meet, to be made distinct. Here a head's keys
    are all that it may meet in; heads with equal keys are a class, and two classes meet at the smallest key they share, so each
    pair is made once and never shuffled."""
    alike = {Atom(a.p, *(q.head[1] if v == q.head[0] else v for v in a.ends)) for a in stars[0]} == set(stars[1])
    left = _classes(q, q.head[0], stars[0], fetch, hint)
    right = left if alike else _classes(q, q.head[1], stars[1], fetch, hint)
    many = F.size("keys") > MOST_KEYS

    def at_keys(table: DataFrame, i: int) -> DataFrame:
        rows = table.where(~many).select("keys", "members", F.posexplode("keys").alias("n", "key"))
        return rows.select("key", F.slice("keys", F.lit(1), F.col("n")).alias(f"before_{i}"), F.col("members").alias(f"members_{i}"))

    other = at_keys(right, 1)
    met = at_keys(left, 0).join(other.hint(hint) if hint else other, "key").where(~F.arrays_overlap("before_0", "before_1")).select("members_0", "members_1")
    if any(not t.where(many).isEmpty() for t in {id(t): t for t in (left, right)}.values()):
        named = [t.select(F.explode("keys").alias("key"), F.col("class").alias(f"class_{i}"), many.alias(f"many_{i}")).distinct() for i, t in enumerate((left, right))]
        pairs = named[0].join(named[1], "key").where("many_0 or many_1").select("class_0", "class_1").distinct()
        for i, t in enumerate((left, right)):
            pairs = pairs.join(t.select(F.col("class").alias(f"class_{i}"), F.col("members").alias(f"members_{i}")), f"class_{i}")
        met = met.unionAll(pairs.select("members_0", "members_1"))
    names = q.head
    return met.select(F.explode("members_0").alias(names[0]), "members_1").select(names[0], F.explode("members_1").alias(names[1]))


def _classes(q: PatternQuery, v: str, star: list[Atom], fetch: Callable[[Atom], DataFrame], hint: str | None) -> DataFrame:
    """(class, keys, members): the vertices that meet others in the same keys, a row for some ``CHUNK`` of them."""
    shared = sorted({_value(q, x) for a in star for x in a.ends if x != v and not is_constant(x)})
    found = _joined(q, fetch, connected_order(star), {_value(q, v), *shared}, hint)
    key = F.concat(*(F.concat(F.length(c).cast("string"), F.lit(":"), F.col(c)) for c in shared))  # with lengths, so no two are confused
    own = found.select(F.col(_value(q, v)).alias("v"), key.alias("key")).groupBy("v").agg(F.sort_array(F.collect_set("key")).alias("keys"))
    own = kept(own.withColumn("class", F.sha2(F.concat_ws("", "keys"), 256)))
    sized = own.join(own.groupBy("class").agg(F.count("*").alias("n")), "class")
    return kept(sized.groupBy("class", F.expr(f"pmod(xxhash64(v), ceil(n / {CHUNK}))").alias("chunk")).agg(F.first("keys").alias("keys"), F.collect_list("v").alias("members")).drop("chunk"))


class PerProperty:
    """A two-column table for each property (a folder each); all triples of every query label are loaded and joined.

    Atoms are joined in the order with the fewest estimated rows, by the tables' row counts and distinct ends, or in the order given.
    """

    def __init__(self, triples: DataFrame, write: bool = True):
        self.triples = kept(triples.select("s", "o", "p").sortWithinPartitions("s"), ("p",)) if write else triples
        self._stats: dict[str, Stats] | None = None

    def statistics(self) -> dict[str, Stats]:
        """Gathered once, over all tables."""
        if self._stats is None:
            rows = self.triples.groupBy("p").agg(F.count("*").alias("n"), F.approx_count_distinct("s").alias("s"), F.approx_count_distinct("o").alias("o")).collect()
            self._stats = {r["p"]: Stats(r["n"], r["s"], r["o"]) for r in rows}
        return self._stats

    def scan(self, p: str) -> DataFrame:
        return self.triples.where(F.col("p") == p).select("s", "o")

    def run(self, q: PatternQuery, order: str = "stats") -> DataFrame:
        ordered = sized_order(q.atoms, {a: self.statistics().get(a.p, Stats(0, 0, 0)) for a in q.atoms}) if order == "stats" else connected_order(q.atoms)
        return join_all(q, lambda a: self.scan(a.p), ordered)


class MergeJoined:
    """The same tables, each bucketed and sorted by subject and, in a second copy, by object, joined by merging."""

    def __init__(self, triples: DataFrame, name: str, buckets: int = 8):
        self.spark, self.name = triples.sparkSession, name
        for end in ("s", "o"):
            triples.select("s", "o", "p").repartition(buckets, end).write.partitionBy("p").bucketBy(buckets, end).sortBy(end).mode("overwrite").option("path", fresh_path(self.spark, "bucketed")).saveAsTable(f"{name}_by_{end}")

    def run(self, q: PatternQuery) -> DataFrame:
        seen: set[str] = set()

        def fetch(a: Atom) -> DataFrame:
            side = "o" if a.o in seen and a.s not in seen else "s"
            seen.update(a.ends)
            return self.spark.table(f"{self.name}_by_{side}").where(F.col("p") == a.p).select("s", "o")

        return join_all(q, fetch, hint="merge")


class TripleTable:
    """One table of all triples, joined with itself."""

    def __init__(self, triples: DataFrame):
        self.triples = kept(triples.select("s", "p", "o"))

    def run(self, q: PatternQuery) -> DataFrame:
        return join_all(q, lambda a: self.triples.where(F.col("p") == a.p).select("s", "o"))


class PropertyTables:
    """A wide row for each subject, with an array of objects for each property; a star needs no join.

    A subject's triples are one row by design, so a hub's row grows with its degree: a limit of this way of storing.
    """

    def __init__(self, triples: DataFrame):
        self.labels = sorted(r["p"] for r in triples.select("p").distinct().collect())
        self.wide = kept(triples.groupBy("s").pivot("p", self.labels).agg(F.collect_set("o")))

    def run(self, q: PatternQuery) -> DataFrame:
        stars: dict[str, list[Atom]] = {}
        for a in q.atoms:
            stars.setdefault(a.s, []).append(a)
        tables = []
        for s, atoms in stars.items():
            if any(a.p not in self.labels for a in atoms):
                return self.wide.limit(0).select(*(F.col("s").alias(v) for v in q.head))
            row = self.wide.where(reduce(lambda x, y: x & y, (F.size(F.col(a.p)) > 0 for a in atoms)))
            row = row.select(F.col("s").alias(_value(q, s)), *(F.col(a.p).alias(f"a_{i}") for i, a in enumerate(atoms)))
            if is_constant(s):
                row = row.where(F.col(_value(q, s)) == s)
            for i, a in enumerate(atoms):
                name = _value(q, a.o)
                if is_constant(a.o):
                    row = row.where(F.array_contains(f"a_{i}", a.o)).drop(f"a_{i}")
                elif name in row.columns:
                    row = row.where(F.array_contains(F.col(f"a_{i}"), F.col(name))).drop(f"a_{i}")
                else:
                    row = row.withColumn(name, F.explode(f"a_{i}")).drop(f"a_{i}")
            tables.append(row)
        partial = tables.pop(0)
        while tables:
            following = next((t for t in tables if set(t.columns) & set(partial.columns)), tables[0])
            tables.remove(following)
            shared = [c for c in partial.columns if c in following.columns]
            partial = partial.join(following, shared) if shared else partial.crossJoin(following)
        return partial.select(*(F.col(_value(q, v)).alias(v) for v in q.head)).distinct()


class SixOrders:
    """All six sort orders of the triples; a lookup reads the copy whose order begins with what is bound."""

    ORDERS = ("spo", "sop", "pso", "pos", "osp", "ops")

    def __init__(self, triples: DataFrame):
        self.copies = {o: kept(triples.select("s", "p", "o").repartitionByRange(*o).sortWithinPartitions(*o)) for o in self.ORDERS}

    def lookup(self, s: str | None = None, p: str | None = None, o: str | None = None, then: str = "") -> DataFrame:
        bound = {k: v for k, v in (("s", s), ("p", p), ("o", o)) if v is not None}
        fits = [x for x in self.ORDERS if set(x[: len(bound)]) == set(bound)]
        best = next((x for x in fits if x[len(bound) :].startswith(then)), fits[0])
        found = self.copies[best]
        for k, v in bound.items():
            found = found.where(F.col(k) == v)
        return found

    def run(self, q: PatternQuery) -> DataFrame:
        seen: set[str] = set()

        def fetch(a: Atom) -> DataFrame:
            then = "o" if a.o in seen and a.s not in seen else "s"
            seen.update(a.ends)
            return self.lookup(s=a.s if is_constant(a.s) else None, p=a.p, o=a.o if is_constant(a.o) else None, then="" if any(map(is_constant, a.ends)) else then).select("s", "o")

        return join_all(q, fetch)
