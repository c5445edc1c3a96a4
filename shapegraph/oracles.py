"""SQL over the base tables for DuckDB, made from the same rules and queries as the Spark plans.

Refinement has an oracle too: rounds as common table expressions, a signature being the digest of the old one and the
sorted set of (step, neighbour's signature), and a block the smallest vertex with a signature.
"""

from __future__ import annotations

import re

from .plans.query import PatternQuery, is_constant, parse_pattern, to_sql
from .plans.scope import LabelScope
from .plans.workload import TEXTS
from .sources.mapping import triples_sql


def _quoted(labels) -> str:
    return ", ".join(f"'{p}'" for p in sorted(labels)) or "''"


def triples(graph: str) -> str:
    return triples_sql(graph)


def altered(graph: str, scope: LabelScope) -> str:
    return f"with triples as materialized ({triples(graph)}) {_altered(scope)}"


def _altered(scope: LabelScope) -> str:
    return f"select s as v, '+' || p as step, o as w from triples where p in ({_quoted(scope.forward)}) union all select o as v, '-' || p as step, s as w from triples where p in ({_quoted(scope.backward)})"


def _with_blocks(graph: str, scope: LabelScope, rounds: int) -> str:
    """CTEs triples, steps, b0 ... bk and blocks(v, block)."""
    parts = [f"triples as materialized ({triples(graph)})", f"steps as materialized ({_altered(scope)})", "b0 as materialized (select v, '' as g from (select s as v from triples union select o from triples) as every_vertex)"]
    for i in range(1, rounds + 1):
        parts.append(f"b{i} as materialized (select b.v, md5(b.g || coalesce(x.sig, '')) as g from b{i - 1} b left join (select v, string_agg(k, ',' order by k) as sig from (select distinct st.v, st.step || '>' || n.g as k from steps st join b{i - 1} n on n.v = st.w) as near group by v) x on x.v = b.v)")
    parts.append(f"blocks as materialized (select v, min(v) over (partition by g) as block from b{rounds})")
    return "with " + ",\n".join(parts)


def blocks(graph: str, scope: LabelScope, rounds: int) -> str:
    return f"{_with_blocks(graph, scope, rounds)} select v, block from blocks"


def with_index(graph: str, scope: LabelScope, rounds: int, select: str) -> str:
    """A query over blocks, blocked(s, p, o, s_block, o_block) and edges(p, s_block, o_block, n_edges, n_s, n_o)."""
    return f"""{_with_blocks(graph, scope, rounds)},
blocked as materialized (select t.s, t.p, t.o, a.block as s_block, b.block as o_block from triples t join blocks a on a.v = t.s join blocks b on b.v = t.o),
edges as materialized (select p, s_block, o_block, count(*) as n_edges, count(distinct s) as n_s, count(distinct o) as n_o from blocked group by all)
{select}"""


def answers(graph: str, q: PatternQuery) -> str:
    return f"with triples as materialized ({triples_sql(graph, q.labels)}) {to_sql(q)}"


def matches(q: PatternQuery) -> str:
    """All index matches by self joins of the index edges; constants lie in their own block."""
    place: dict[str, str] = {}
    where = []
    for i, a in enumerate(q.atoms):
        where.append(f"e{i}.p = '{a.p}'")
        for column, v in (("s_block", a.s), ("o_block", a.o)):
            here = f"e{i}.{column}"
            if v in place:
                where.append(f"{here} = {place[v]}")
            else:
                place[v] = here
                if is_constant(v):
                    where.append(f"{here} = (select block from blocks where v = '{v}')")
    head = ", ".join(f"{place[v]} as b_{i}" for i, v in enumerate(q.vertices))
    return f"select distinct {head} from {', '.join(f'edges e{i}' for i in range(len(q.atoms)))} where {' and '.join(where)}"


def values(rows: list[tuple], columns: str) -> str:
    def one(x) -> str:
        return f"""'{x.replace("'", "''")}'""" if isinstance(x, str) else str(x).lower() if isinstance(x, bool) else str(x)

    body = ", ".join(f"({', '.join(map(one, r))})" for r in rows)
    return f"select * from (values {body}) as fixed({columns})"


# fixed values: what pruning and advice must give, worked out by hand from the workload's table (SURVEY, 2.6 and 2.4)
PRUNED = {"C4": (0, 1), "C7": (2,), "C8": (0, 1, 2), "C9": (0, 2), "C10": (1, 2, 3), "C11": (2,), "C12": (2, 3), "C13": (4,), "K3": (0,), "K6": (1,), "K7": (0, 1, 2), "K8": (1, 2), "K9": (1,), "K10": (1, 2), "K12": (1, 2, 3, 4, 5)}
CLASSES = {"atom": "C1 C2 C3 K1 K2 K3", "path": "C4 C5 C6 CT K4 K5 K6", "star": "C7 C8 C9 K7 K8 K9 Z0", "tree": "C10 C11 C12 K10 K11 K12", "graph": "C13 C14 C15 K13 K14 K15"}
ADVISED_FORWARD = ("brand", "hasAccepted", "hasOpen", "hasReturned", "inRegion", "locatedIn", "placed")
ADVISED_BACKWARD = ("hasReturned", "ships", "supplies")
PARTS_OF = {
    "(+brand,-supplies)": ("C9",), "(+click,+purchase,+view)": ("K7",), "(+error,+purchase,+signup)": ("K12",), "(+hasAccepted,+hasOpen,+hasReturned)": ("C8",),
    "(+hasOpen)": ("C11",), "(+hasReturned)": ("C7", "C10", "C13"), "(+hasReturned,-ships)": ("C12",), "(+hasVisit(+click))": ("K12",), "(+linksTo)": ("K9",),
    "(+locatedIn(+inRegion))": ("C10",), "(+next)": ("K3",), "(+placed(+hasReturned))": ("C4",), "(+purchase)": ("K6",), "(+ratedGood)": ("K10",),
    "(+ratedPoor,+source)": ("K8",), "(-hasReturned)": ("C3",),
}
PARTS = tuple((part, len(names)) for part, names in PARTS_OF.items())
_COMMERCE = tuple(f"C{i}" for i in range(1, 16))


def atoms_of(name: str) -> list[tuple[str, str, str]]:
    """(p, s, o) of a query's text, read by a pattern of its own."""
    return [m.groups() for m in re.finditer(r'(\w+)\(([^,()]+),("[^"]*"|[^,()]+)\)', TEXTS[name].split("<-")[1])]


def core_atoms() -> str:
    rows = [(n, i, f"{p}({s},{o})", i in PRUNED.get(n, ())) for n in TEXTS if n not in ("CT", "Z0") for i, (p, s, o) in enumerate(atoms_of(n))]
    return values(rows, "query_id, atom_no, atom, pruned").replace("select *", "select query_id, cast(atom_no as bigint) as atom_no, atom, pruned")


def workload() -> str:
    kind = {n: k for k, names in CLASSES.items() for n in names.split()}
    return values([(n, kind[n], i, *atom) for n in TEXTS for i, atom in enumerate(atoms_of(n))], "query_id, class, atom_no, p, s, o")


def _core(name: str) -> list[tuple[str, str, str]]:
    return [a for i, a in enumerate(atoms_of(name)) if i not in PRUNED.get(name, ())]


def _in_turn(name: str) -> list[tuple[str, str, str]]:
    """Core atoms, each the first listed that hangs together with those before."""
    left = _core(name)
    order = [left.pop(0)] if left else []
    while left:
        reached = {v for a in order for v in a[1:]}
        order.append(left.pop(next((i for i, a in enumerate(left) if reached & set(a[1:])), 0)))
    return order


def _columns(name: str) -> dict[str, str]:
    """The match column of each vertex, in the order in which the text names them."""
    return {v: f"b_{i}" for i, v in enumerate(dict.fromkeys(v for a in atoms_of(name) for v in a[1:]))}


def _matched(parts: list[str]) -> str:
    """The core's matches of the commerce queries as tables m_<query>, then the union of ``parts``."""
    tables = []
    for n in _COMMERCE:
        q, names = parse_pattern(TEXTS[n], n), _columns(n)
        core = {v for a in _core(n) for v in a[1:]} or set(q.head)
        tables.append(f"m_{n} as materialized (select distinct {', '.join(names[v] for v in names if v in core)} from ({matches(q)}) as every_match)")
    return f", {', '.join(tables)} {' union all '.join(parts)}"


def cost_measures() -> str:
    log = "log10(greatest({}, 1))"
    parts = []
    for n in _COMMERCE:
        atoms, core = len(atoms_of(n)), len(_core(n))
        parts.append(f"select '{n}' as query_id, {atoms} as atoms, {core} as core, (select count(*) from m_{n}) as n from sizes")
    sizes = "sizes as (select max(n) as edgemax, max(k) as edgemaxidx, (select max(n_edges) from edges) as edgemaxdata from (select p, sum(n_edges) as n, count(*) as k from edges group by p) as labels)"
    index, data = f"atoms * {log.format('edgemaxidx')}", f"{log.format('n')} + core * {log.format('edgemaxdata')}"
    bound = f"greatest({index}, {data}) + log10(1 + power(10, least({index}, {data}) - greatest({index}, {data})))"
    head = f"select query_id, cast(atoms as bigint) as atoms, cast(core as bigint) as core_atoms, 1 - cast(core as double) / atoms as pruned_share, n as n_matches, round(atoms * {log.format('edgemax')}, 4) as log10_standard, round({bound}, 4) as log10_shape_first"
    return _matched([]).rstrip() + f", {sizes}, rows as ({' union all '.join(parts)}) {head} from rows, sizes"


def rows_retrieved() -> str:
    parts = []
    for n in _COMMERCE:
        every = " + ".join(f"(select coalesce(sum(n_edges), 0) from edges where p = '{p}')" for p, _, _ in atoms_of(n))
        b = _columns(n)
        ours = " + ".join(f"(select coalesce(sum(n_edges), 0) from edges e join (select distinct {b[s]} as x, {b[o]} as y from m_{n}) as pairs on e.s_block = x and e.o_block = y where e.p = '{p}')" for p, s, o in _core(n)) or "0"
        parts.append(f"select '{n}' as query_id, cast({every} as bigint) as standard_rows, cast({ours} as bigint) as shape_rows, cast({len(atoms_of(n)) - 1} as bigint) as standard_joins, cast({max(0, len(_core(n)) - 1)} as bigint) as shape_joins")
    return _matched(parts)


def _classes(n: str) -> list[str]:
    """Distinct class keys after each core atom."""
    found, order = [], _in_turn(n)
    for i in range(len(order)):
        columns = ", ".join(_columns(n)[v] for v in dict.fromkeys(v for a in order[: i + 1] for v in a[1:]))
        found.append(f"(select count(*) from (select distinct {columns} from m_{n}) as keys)")
    return found


def class_counts() -> str:
    parts = [f"select '{n}' as query_id, {i} as step, '{a[0]}({a[1]},{a[2]})' as atom, {count} as n_classes" for n in _COMMERCE for i, (a, count) in enumerate(zip(_in_turn(n), _classes(n), strict=True))]
    return _matched(parts)


def work_by_strategy() -> str:
    parts = []
    for n in _COMMERCE:
        k, counts, big = len(_core(n)), _classes(n), lambda x: f"cast({x} as bigint)"
        m = f"(select count(*) from m_{n})"
        parts.append(f"select '{n}' as query_id, {m} as n_matches, {m} * {k} as per_match_retrievals, {m} * {max(0, k - 1)} as per_match_joins, {big(' + '.join(counts) or 0)} as class_retrievals, {big(' + '.join(counts[1:]) or 0)} as class_joins, {big(k)} as setwise_retrievals, {big(max(0, k - 1))} as setwise_joins")
    return _matched(parts)
