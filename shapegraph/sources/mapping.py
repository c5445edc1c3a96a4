"""Relations to triples: edge rules whose expressions Spark and DuckDB both read.

A vertex is a typed term: a resource is ``kind:key``, a literal is its text in double quotes. Triples with a
null end are dropped and the triples of a graph are a set.
"""

from __future__ import annotations

import re
from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import kept, once
from .tables import table


@dataclass(frozen=True)
class EdgeRule:
    """An edge for each row of ``relation`` that passes ``where``; ends are SQL expressions."""

    label: str
    relation: str
    subject: str
    object: str
    where: str = "true"


def resource(kind: str, column: str) -> str:
    return f"concat('{kind}:', cast({column} as string))"


def literal(expression: str) -> str:
    return f"""concat('"', cast({expression} as string), '"')"""


def _attributes() -> list[EdgeRule]:
    rows = (("name", "region", "region", "r_regionkey", "r_name"), ("name", "nation", "nation", "n_nationkey", "n_name"), ("name", "customer", "customer", "c_custkey", "c_name"), ("name", "supplier", "supplier", "s_suppkey", "s_name"), ("name", "part", "part", "p_partkey", "p_name"), ("segment", "customer", "customer", "c_custkey", "c_mktsegment"), ("status", "orders", "order", "o_orderkey", "o_orderstatus"), ("priority", "orders", "order", "o_orderkey", "o_orderpriority"), ("brand", "part", "part", "p_partkey", "p_brand"), ("ptype", "part", "part", "p_partkey", "p_type"))
    return [EdgeRule(label, relation, resource(kind, key), literal(value)) for label, relation, kind, key, value in rows]


def _line(label: str, flag: str) -> EdgeRule:
    return EdgeRule(label, "lineitem", resource("order", "l_orderkey"), resource("part", "l_partkey"), f"l_returnflag = '{flag}'")


COMMERCE = (
    EdgeRule("inRegion", "nation", resource("nation", "n_nationkey"), resource("region", "n_regionkey")),
    EdgeRule("locatedIn", "customer", resource("customer", "c_custkey"), resource("nation", "c_nationkey")),
    EdgeRule("locatedIn", "supplier", resource("supplier", "s_suppkey"), resource("nation", "s_nationkey")),
    EdgeRule("placed", "orders", resource("customer", "o_custkey"), resource("order", "o_orderkey")),
    EdgeRule("ships", "lineitem", resource("supplier", "l_suppkey"), resource("order", "l_orderkey")),
    EdgeRule("supplies", "lineitem", resource("supplier", "l_suppkey"), resource("part", "l_partkey")),
    _line("hasReturned", "R"),
    _line("hasAccepted", "A"),
    _line("hasOpen", "N"),
    *_attributes(),
)
_VISIT = "concat('visit:', cast(user_id as string), '/', cast(cast(ts as date) as string))"
CONTENT = (
    EdgeRule("lang", "documents", resource("doc", "doc_id"), literal("lang")),
    EdgeRule("source", "documents", resource("doc", "doc_id"), resource("source", "source")),
    EdgeRule("ratedGood", "labels", resource("doc", "doc_id"), resource("rating", "doc_id"), "quality = 1"),
    EdgeRule("ratedPoor", "labels", resource("doc", "doc_id"), resource("rating", "doc_id"), "quality = 0"),
    EdgeRule("toxic", "labels", resource("rating", "doc_id"), literal("toxic")),
    EdgeRule("copyOf", "copies", resource("doc", "doc_id"), resource("doc", "first_id"), "doc_id <> first_id"),
    EdgeRule("onHost", "pages", resource("page", "page_id"), "concat('host:', regexp_extract(url, '://([^/?#]*)', 1))"),
    EdgeRule("linksTo", "links", resource("page", "page_id"), resource("path", "target")),
    EdgeRule("hasTurn", "conversations", resource("conv", "conv_id"), "concat('turn:', cast(conv_id as string), '/', cast(turn as string))"),
    EdgeRule("role", "conversations", "concat('turn:', cast(conv_id as string), '/', cast(turn as string))", literal("role")),
    EdgeRule("next", "following", "concat('turn:', cast(conv_id as string), '/', cast(turn as string))", "concat('turn:', cast(conv_id as string), '/', cast(next_turn as string))", "next_turn is not null"),
    EdgeRule("hasVisit", "events", resource("user", "user_id"), _VISIT),
    *(EdgeRule(kind, "events", _VISIT, literal("cast(floor(value / 20) as bigint)"), f"event_type = '{kind}'") for kind in ("click", "view", "purchase", "signup", "error")),
)

#: relations that aren't tables, for Spark and as SQL for the oracle
DERIVED: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str]] = {
    "copies": (
        lambda spark, d: (docs := table(spark, d, "documents").where("text is not null").select("doc_id", F.xxhash64("text").alias("h1"), F.sha2("text", 256).alias("h2"))).join(docs.groupBy("h1", "h2").agg(F.min("doc_id").alias("first_id")), ["h1", "h2"]).select("doc_id", "first_id"),
        "(select doc_id, min(doc_id) over (partition by text) as first_id from documents where text is not null)",
    ),
    "links": (
        lambda spark, d: table(spark, d, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("target")),
        """(select page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) as target from pages)""",
    ),
    "following": (
        lambda spark, d: table(spark, d, "conversations").selectExpr("conv_id", "turn", "lead(turn) over (partition by conv_id order by turn) as next_turn"),
        "(select conv_id, turn, lead(turn) over (partition by conv_id order by turn) as next_turn from conversations)",
    ),
}
GRAPHS: dict[str, tuple[EdgeRule, ...]] = {"CG": COMMERCE, "KG": CONTENT, "CG+KG": (*COMMERCE, *CONTENT)}


def relation(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return DERIVED[name][0](spark, sf_dir) if name in DERIVED else table(spark, sf_dir, name)


def to_triples(rules: tuple[EdgeRule, ...], find: Callable[[str], DataFrame]) -> DataFrame:
    """(s, p, o) distinct, from the relations that ``find`` gives. One narrow scan a rule, then a shuffle of its columns or of its triples."""
    plain = _plain_rules(rules)
    known = "s is not null and o is not null"
    parts, rest = [], []
    for r in rules:
        rows = find(r.relation).where(r.where)
        rows = rows.select(*dict.fromkeys(plain[r])).dropDuplicates() if r in plain else rows
        (parts if r in plain else rest).append(rows.selectExpr(f"{r.subject} as s", f"'{r.label}' as p", f"{r.object} as o").where(known))
    if rest:
        parts.append(reduce(DataFrame.unionAll, rest).dropDuplicates())
    return reduce(DataFrame.unionAll, parts)


_PLAIN = re.compile(r"""concat\('([^']*)', cast\((\w+) as string\)(?:, '"')?\)""")


def _plain_rules(rules: tuple[EdgeRule, ...]) -> dict[EdgeRule, tuple[str, str]]:
    """The columns of rules whose ends are one column each, so that distinct columns give distinct triples, and whose triples no other
    rule gives, as the label or the subject's kind is theirs alone. Columns are shorter than terms and are made distinct before."""
    ends = {r: (_PLAIN.fullmatch(r.subject), _PLAIN.fullmatch(r.object)) for r in rules}
    own = {r: (r.label, s[1]) for r, (s, o) in ends.items() if s and o}
    return {r: (ends[r][0][2], ends[r][1][2]) for r in own if [x.label for x in rules if x not in own].count(r.label) == 0 and list(own.values()).count(own[r]) == 1 and rules.count(r) == 1}


def graph(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The triples of a graph, kept once for a session, a folder for each label."""
    return once(spark, ("triples", sf_dir, name), lambda: kept(to_triples(GRAPHS[name], lambda r: relation(spark, sf_dir, r)), ("p",)).select("s", "p", "o"))


def triples_sql(name: str, labels: frozenset[str] | None = None) -> str:
    """The same triples as SQL over the base tables, of some labels or all."""
    parts = [f"select {r.subject} as s, '{r.label}' as p, {r.object} as o from {DERIVED[r.relation][1] if r.relation in DERIVED else r.relation} where {r.where}" for r in GRAPHS[name] if labels is None or r.label in labels]
    joined = "\nunion\n".join(parts)
    return f"select s, p, o from (\n{joined}\n) as edges where s is not null and o is not null"
