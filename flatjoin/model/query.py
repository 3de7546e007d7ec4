"""Terms, patterns and conjunctive queries; a small text front end.

A query is a set of patterns over variables and constants, with distinguished variables. A
pattern is a triple pattern, or an atom over a named table (column -> variable or constant);
the planner sees only its variables, so both kinds are planned alike.
"""

from __future__ import annotations

import re
from collections.abc import Iterable
from dataclasses import dataclass, field


@dataclass(frozen=True, order=True)
class Var:
    name: str

    def __str__(self) -> str:
        return f"?{self.name}"


@dataclass(frozen=True, order=True)
class Iri:
    value: str

    def __str__(self) -> str:
        return f"<{self.value}>"


@dataclass(frozen=True, order=True)
class Lit:
    value: str

    def __str__(self) -> str:
        return '"' + self.value.replace("\\", "\\\\").replace('"', '\\"') + '"'


Term = Var | Iri | Lit


@dataclass(frozen=True)
class TriplePattern:
    """Variables may stand at any place; literals only in the object."""

    s: Term
    p: Term
    o: Term

    def __post_init__(self):
        if isinstance(self.s, Lit) or isinstance(self.p, Lit):
            raise ValueError("a literal can only be an object")

    @property
    def variables(self) -> frozenset[str]:
        return frozenset(t.name for t in (self.s, self.p, self.o) if isinstance(t, Var))

    def positions(self, variable: str) -> tuple[str, ...]:
        return tuple(k for k in "spo" if getattr(self, k) == Var(variable))

    def __str__(self) -> str:
        return f"{self.s} {self.p} {self.o} ."


@dataclass(frozen=True)
class RelAtom:
    """A table with some of its columns bound to variables or constants."""

    table: str
    columns: tuple[tuple[str, Term | int | float | str], ...]

    @staticmethod
    def of(table: str, **columns) -> RelAtom:
        return RelAtom(table, tuple(columns.items()))

    @property
    def variables(self) -> frozenset[str]:
        return frozenset(t.name for _, t in self.columns if isinstance(t, Var))


Pattern = TriplePattern | RelAtom


@dataclass(frozen=True)
class BgpQuery:
    patterns: tuple[Pattern, ...]
    select: tuple[str, ...]
    name: str = field(default="q", compare=False)

    def __post_init__(self):
        if not self.patterns:
            raise ValueError("a query has one pattern at least")
        missing = set(self.select) - set().union(*self.variable_sets)
        if missing:
            raise ValueError(f"selected variables in no pattern: {sorted(missing)}")

    @property
    def variable_sets(self) -> tuple[frozenset[str], ...]:
        return tuple(p.variables for p in self.patterns)

    @property
    def join_variables(self) -> frozenset[str]:
        seen: dict[str, int] = {}
        for v in self.variable_sets:
            for x in v:
                seen[x] = seen.get(x, 0) + 1
        return frozenset(x for x, n in seen.items() if n > 1)


def shape_query(sets: Iterable[str | Iterable[str]], select: Iterable[str] | None = None, name: str = "q") -> BgpQuery:
    """A query that has only a shape: one pattern for each set of variables."""
    atoms = tuple(RelAtom(f"t{i}", tuple((v, Var(v)) for v in sorted(s))) for i, s in enumerate(sets, 1))
    chosen = tuple(select) if select is not None else tuple(sorted(set().union(*(a.variables for a in atoms))))
    return BgpQuery(atoms, chosen, name)


# --- text -----------------------------------------------------------------------------------

_TOKEN = re.compile(
    r"""\s*(?:\#[^\n]*\n\s*)*(?:(?P<var>[?$]\w+)|(?P<iri><[^<>\s]*>)|(?P<lit>"(?:[^"\\]|\\.)*")|(?P<mark>[{}.;,*])|(?P<name>[\w.-]*:[\w./#-]*|\w+))"""
)


def _tokens(text: str) -> list[tuple[str, str]]:
    out, at = [], 0
    text = text.strip() + "\n"
    while at < len(text.rstrip()):
        m = _TOKEN.match(text, at)
        if not m or m.end() == at:
            raise ValueError(f"unexpected text at {text[at : at + 20]!r}")
        out.append((m.lastgroup, m.group(m.lastgroup)))
        at = m.end()
    return out


def parse_bgp(text: str, prefixes: dict[str, str] | None = None, name: str = "q") -> BgpQuery:
    """Parse ``PREFIX``, ``SELECT`` and one group of triple patterns.

    ``a`` stands for ``type``; ``;`` and ``,`` repeat subject, or subject and predicate. A bare
    name is an IRI of that name. A query with a Cartesian product parses; see
    ``split_components``.
    """
    known = dict(prefixes or {})
    tokens = _tokens(text)
    at = 0

    def take(kind: str | None = None, value: str | None = None) -> tuple[str, str]:
        nonlocal at
        if at >= len(tokens):
            raise ValueError("the query ends early")
        k, v = tokens[at]
        if kind and k != kind or value and v.upper() != value.upper():
            raise ValueError(f"expected {value or kind}, found {v!r}")
        at += 1
        return k, v

    def word(value: str) -> bool:
        return at < len(tokens) and tokens[at][1].upper() == value

    def term(k: str, v: str) -> Term:
        if k == "var":
            return Var(v[1:])
        if k == "iri":
            return Iri(v[1:-1])
        if k == "lit":
            return Lit(re.sub(r"\\(.)", r"\1", v[1:-1]))
        if k == "name" and ":" in v:
            prefix, _, local = v.partition(":")
            if prefix not in known:
                raise ValueError(f"unknown prefix {prefix!r}")
            return Iri(known[prefix] + local)
        if k == "name":
            return Iri(v)
        raise ValueError(f"no term: {v!r}")

    while word("PREFIX"):
        take()
        prefix = take("name")[1].removesuffix(":")
        known[prefix] = take("iri")[1][1:-1]
    take(value="SELECT")
    if word("DISTINCT"):
        take()
    select: list[str] | None = []
    if word("*"):
        take()
        select = None
    else:
        while at < len(tokens) and tokens[at][0] == "var":
            select.append(take("var")[1][1:])
    if word("WHERE"):
        take()
    braces = word("{")
    if braces:
        take()
    patterns: list[TriplePattern] = []
    while at < len(tokens) and not word("}"):
        s = term(*take())
        while True:
            k, v = take()
            p = Iri("type") if (k, v) == ("name", "a") else term(k, v)
            while True:
                patterns.append(TriplePattern(s, p, term(*take())))
                if not word(","):
                    break
                take()
            if not word(";"):
                break
            take()
        if word("."):
            take()
    if braces:
        take("mark", "}")
    patterns = list(dict.fromkeys(patterns))
    if not patterns:
        raise ValueError("a query has one pattern at least")
    if select is None:
        select = sorted(set().union(*(p.variables for p in patterns)))
    return BgpQuery(tuple(patterns), tuple(select), name)


def split_components(query: BgpQuery) -> list[BgpQuery]:
    """Connected parts of a query (one for a query without Cartesian product)."""
    parts: list[tuple[set[str], list[Pattern]]] = []
    for p in query.patterns:
        own = (set(p.variables), [p])
        rest = []
        for vs, ps in parts:
            if vs & own[0]:
                own = (vs | own[0], ps + own[1])
            else:
                rest.append((vs, ps))
        parts = [*rest, own]
    order = {p: i for i, p in enumerate(query.patterns)}
    parts.sort(key=lambda x: min(order[p] for p in x[1]))
    return [
        BgpQuery(tuple(sorted(ps, key=order.get)), tuple(v for v in query.select if v in vs), f"{query.name}.{i}") for i, (vs, ps) in enumerate(parts)
    ]
