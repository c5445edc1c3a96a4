"""The experiment workload: 15 queries on each graph in five classes, a trap and an empty query."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .query import PatternQuery, classify, parse_pattern

TEXTS = {
    "C1": "x <- locatedIn(x,nation:7)",
    "C2": "x y <- placed(x,y)",
    "C3": "y <- hasReturned(x,y)",
    "C4": "x <- placed(x,o), hasReturned(o,p)",
    "C5": 's <- supplies(s,p), brand(p,"Brand#2")',
    "C6": 'x <- locatedIn(x,n), inRegion(n,r), name(r,"ASIA")',
    "C7": 'o <- status(o,"F"), priority(o,"1-URGENT"), hasReturned(o,p)',
    "C8": "o <- hasReturned(o,a), hasAccepted(o,b), hasOpen(o,d)",
    "C9": 'p <- brand(p,b), ptype(p,"PROMO"), supplies(s,p)',
    "C10": "x o <- placed(x,o), hasReturned(o,p), locatedIn(x,n), inRegion(n,r)",
    "C11": 's o <- ships(s,o), status(o,"P"), hasOpen(o,p), locatedIn(s,n), name(n,"NATION_3")',
    "C12": 'o <- placed(x,o), segment(x,"BUILDING"), ships(s,o), hasReturned(o,p)',
    "C13": 'x s <- placed(x,o), ships(s,o), locatedIn(x,n), locatedIn(s,n), hasReturned(o,p), name(n,"NATION_3")',
    "C14": "s o p <- ships(s,o), supplies(s,p), hasReturned(o,p)",
    "C15": "x p <- placed(x,o1), placed(x,o2), hasReturned(o1,p), hasAccepted(o2,p)",
    "CT": "s o <- ships(s,o), hasReturned(o,p)",
    "K1": 'x <- lang(x,"de")',
    "K2": "x y <- copyOf(x,y)",
    "K3": "x <- next(x,y)",
    "K4": 'd <- ratedGood(d,r), toxic(r,"1")',
    "K5": 'c <- hasTurn(c,t), next(t,u), role(u,"assistant")',
    "K6": "u v <- hasVisit(u,v), purchase(v,b)",
    "K7": "v <- click(v,a), view(v,b), purchase(v,d)",
    "K8": 'd <- lang(d,"en"), source(d,s), ratedPoor(d,r)',
    "K9": "p h <- onHost(p,h), linksTo(p,l)",
    "K10": "a b <- copyOf(a,b), ratedGood(a,r), ratedGood(b,q)",
    "K11": 'c <- hasTurn(c,t), role(t,"system"), next(t,t2), next(t2,t3), role(t3,"assistant")',
    "K12": "u v <- hasVisit(u,v), purchase(v,x), signup(v,y), error(v,z), hasVisit(u,w), click(w,k)",
    "K13": "p q <- onHost(p,h), onHost(q,h), linksTo(p,l), linksTo(q,l)",
    "K14": "v <- click(v,b), purchase(v,b)",
    "K15": "a b <- copyOf(a,d), copyOf(b,d), source(a,s), source(b,s)",
    "Z0": "x <- signup(x,y), inRegion(x,z)",
}
QUERIES: dict[str, PatternQuery] = {name: parse_pattern(text, name) for name, text in TEXTS.items()}
COMMERCE = [QUERIES[f"C{i}"] for i in range(1, 16)]
CONTENT = [QUERIES[f"K{i}"] for i in range(1, 16)]
#: answers counted by plain self joins, at scale factors 0.001 and 0.01
EXPECTED = {"C1": (3, 79), "C2": (1500, 15000), "C3": (200, 2000), "C4": (150, 1497), "C5": (10, 100), "C6": (27, 332), "C7": (69, 712), "C8": (578, 6003), "C9": (39, 331), "C10": (1096, 11058), "C11": (124, 512), "C12": (242, 2193), "C13": (4, 52), "C14": (7449, 40201), "C15": (109, 153), "CT": (3979, 48296), "K1": (31, 129), "K2": (11, 73), "K3": (67, 436), "K4": (9, 42), "K5": (16, 98), "K6": (159, 1604), "K7": (19, 207), "K8": (8, 39), "K9": (50, 250), "K10": (1, 13), "K11": (1, 22), "K12": (18, 203), "K13": (52, 322), "K14": (11, 174), "K15": (13, 73), "Z0": (0, 0)}


def graph_of(name: str) -> str:
    return "CG+KG" if name == "Z0" else "KG" if name.startswith("K") else "CG"


def as_table(spark: SparkSession, queries: list[PatternQuery]) -> DataFrame:
    """(query_id, class, atom_no, s, p, o, head) with a row for each atom."""
    rows = [(q.name, classify(q), i, a.s, a.p, a.o, list(q.head)) for q in queries for i, a in enumerate(q.atoms)]
    return spark.createDataFrame(rows, "query_id string, class string, atom_no int, s string, p string, o string, head array<string>")
