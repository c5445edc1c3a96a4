"""Pattern queries: a head of variables and a conjunction of atoms p(s, o)."""

from __future__ import annotations

import re
from dataclasses import dataclass, field
from functools import cached_property


@dataclass(frozen=True, order=True)
class Atom:
    p: str
    s: str
    o: str

    @property
    def ends(self) -> tuple[str, str]:
        return self.s, self.o

    def __str__(self) -> str:
        return f"{self.p}({self.s},{self.o})"


def is_constant(term: str) -> bool:
    """Constants are resources (kind:key) and quoted literals; everything else is a variable."""
    return term.startswith('"') or ":" in term


@dataclass(frozen=True)
class PatternQuery:
    head: tuple[str, ...]
    atoms: tuple[Atom, ...]
    name: str = field(default="", compare=False)

    def __post_init__(self):
        missing = [v for v in self.head if v not in self.variables]
        if missing or any(is_constant(v) for v in self.head):
            raise ValueError(f"the head has what isn't a variable of the atoms: {missing or self.head}")

    @cached_property
    def vertices(self) -> tuple[str, ...]:
        return tuple(dict.fromkeys(v for a in self.atoms for v in a.ends))

    @cached_property
    def variables(self) -> tuple[str, ...]:
        return tuple(v for v in self.vertices if not is_constant(v))

    @cached_property
    def constants(self) -> tuple[str, ...]:
        return tuple(v for v in self.vertices if is_constant(v))

    @property
    def distinguished(self) -> frozenset[str]:
        return frozenset(self.head)

    @property
    def labels(self) -> frozenset[str]:
        return frozenset(a.p for a in self.atoms)

    def components(self) -> list[frozenset[str]]:
        """Vertices that hang together; constants join what they touch."""
        groups: list[set[str]] = []
        for a in self.atoms:
            near = [g for g in groups if g & set(a.ends)]
            groups = [g for g in groups if g not in near] + [set(a.ends).union(*near)]
        return [frozenset(g) for g in groups]

    def __str__(self) -> str:
        return f"{' '.join(self.head)} <- {', '.join(map(str, self.atoms))}"


_ATOM = re.compile(r'\s*([A-Za-z_]\w*)\s*\(\s*("(?:[^"\\]|\\.)*"|[^,()"\s]+)\s*,\s*("(?:[^"\\]|\\.)*"|[^,()"\s]+)\s*\)\s*(,|$)')


def parse_pattern(text: str, name: str = "") -> PatternQuery:
    """``x y <- p(x,y), q(y,"c")``; commas in the head are optional, an empty head asks for truth only."""
    head, arrow, body = text.partition("<-")
    if not arrow:
        raise ValueError("a pattern needs <-")
    atoms, at = [], 0
    while at < len(body):
        m = _ATOM.match(body, at)
        if not m:
            raise ValueError(f"not an atom: {body[at:]!r}")
        atoms.append(Atom(m[1], m[2], m[3]))
        at = m.end()
    if not atoms:
        raise ValueError("a pattern needs an atom")
    return PatternQuery(tuple(re.split(r"[,\s]+", head.strip())) if head.strip() else (), tuple(dict.fromkeys(atoms)), name)


_TERM = r"""(\?\w+|<[^>]*>|"(?:[^"\\]|\\.)*"|\w*:[\w./-]+)"""


def parse_bgp(text: str) -> PatternQuery:
    """A basic graph pattern: PREFIX lines, SELECT ?x ?y or ASK, WHERE { triples }. A prefix is put before the local name."""
    prefixes = dict(re.findall(r"(?i)prefix\s+(\w*):\s*<([^>]*)>", text))
    body = re.search(r"\{(.*)\}", text, re.S)
    select = re.search(r"(?i)\bselect\s+(?:distinct\s+)?((?:\?\w+\s*)+|\*)", text)
    if not body or not (select or re.search(r"(?i)\bask\b", text)):
        raise ValueError("SELECT or ASK with a pattern in braces is read")
    inner = body[1].strip()
    if re.search(r"(?i)\b(optional|union|filter|minus|graph)\b", inner):
        raise ValueError("only a conjunction of triples is read")

    def term(x: str) -> str:
        if x.startswith("?"):
            return x[1:]
        if x.startswith("<"):
            return x[1:-1]
        if x.startswith('"'):
            return x
        prefix, _, local = x.partition(":")
        return f"{prefixes[prefix]}{local}" if prefix in prefixes else x

    atoms, rest = [], inner
    while rest.strip(" .\n\t"):
        m = re.match(rf"\s*{_TERM}\s+{_TERM}\s+{_TERM}\s*(\.|$)", rest)
        if not m:
            raise ValueError(f"not a triple: {rest.strip()!r}")
        if m[2].startswith("?"):
            raise ValueError("a property must be a constant")
        atoms.append(Atom(term(m[2]), term(m[1]), term(m[3])))
        rest = rest[m.end() :]
    every = tuple(dict.fromkeys(v for a in atoms for v in a.ends if not is_constant(v)))
    head = () if not select else every if select[1].strip() == "*" else tuple(x[1:] for x in select[1].split())
    return PatternQuery(head, tuple(dict.fromkeys(atoms)))


def classify(q: PatternQuery) -> str:
    """atom, path (one directed chain), star (one vertex in every atom), tree or graph."""
    if len(q.atoms) == 1:
        return "atom"
    acyclic = all(a.s != a.o for a in q.atoms) and len(q.atoms) == len(q.vertices) - len(q.components()) and len({frozenset(a.ends) for a in q.atoms}) == len(q.atoms)
    if not acyclic:
        return "graph"
    if max(sum(a.s == v for a in q.atoms) for v in q.vertices) == 1 == max(sum(a.o == v for a in q.atoms) for v in q.vertices):
        return "path"
    if any(all(v in a.ends for a in q.atoms) for v in q.vertices):
        return "star"
    return "tree"


def to_sql(q: PatternQuery, triples: str = "triples") -> str:
    """Plain self joins over a triple table, DISTINCT on the head; the brute-force meaning of a query."""
    place: dict[str, str] = {}
    where = []
    for i, a in enumerate(q.atoms):
        where.append(f"t{i}.p = '{a.p}'")
        for column, v in (("s", a.s), ("o", a.o)):
            here = f"t{i}.{column}"
            if is_constant(v):
                where.append(f"{here} = '{v}'")
            elif v in place:
                where.append(f"{here} = {place[v]}")
            else:
                place[v] = here
    head = ", ".join(f'{place[v]} as "{v}"' for v in q.head) or "1 as yes"
    return f"select distinct {head} from {', '.join(f'{triples} t{i}' for i in range(len(q.atoms)))} where {' and '.join(where)}"
