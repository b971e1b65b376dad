"""Conjunctive patterns: data classes, a parser for the text form, a builder, and the query graph."""

from __future__ import annotations

import re
from dataclasses import dataclass, field, replace


def is_var(term: str) -> bool:
    return term.startswith("?")


@dataclass(frozen=True)
class Filter:
    """``column op value`` over decoded terms; ``value`` may name another variable. op ``sql`` takes a SQL condition
    in which {x} stands for variable ?x."""

    var: str
    op: str
    value: object = None


@dataclass(frozen=True)
class Bgp:
    patterns: tuple[tuple[str, str, str], ...]
    select: tuple[str, ...] = ()
    filters: tuple[Filter, ...] = ()
    aggregates: tuple[tuple[str, str, str], ...] = ()  # (function, variable or *, alias)
    group_by: tuple[str, ...] = ()
    distinct: bool = False
    order_by: tuple[tuple[str, bool], ...] = ()  # (column, ascending)
    limit: int | None = None
    offset: int = 0

    def __post_init__(self):
        object.__setattr__(self, "patterns", tuple(dict.fromkeys(self.patterns)))
        unbound = [v for v in self.select if v not in self.variables()]
        if unbound:
            raise ValueError(f"selected but not bound: {unbound}")

    def variables(self) -> tuple[str, ...]:
        return tuple(dict.fromkeys(t for p in self.patterns for t in p if is_var(t)))

    # builder
    def pattern(self, s: str, p: str, o: str) -> Bgp:
        return replace(self, patterns=(*self.patterns, (s, p, o)))

    def filter(self, var: str, op: str, value: object = None) -> Bgp:
        return replace(self, filters=(*self.filters, Filter(var, op, value)))


_BODY = re.compile(r"\s*(?:(?P<filter>FILTER\s*\()|(?P<quoted>\"(?:[^\"\\]|\\.)*\")|(?P<word>\S+))", re.IGNORECASE)
_TOKEN = re.compile(r"\s*(\"(?:[^\"\\]|\\.)*\"|&&|[(),]|[<>!=]=?|[^\s(),<>=!&\"]+)")
_HEAD = re.compile(r"\s*SELECT\s+(?P<distinct>DISTINCT\s+)?(?P<what>.*?)\s+WHERE\s*\{(?P<body>.*)\}(?P<tail>.*)\Z", re.IGNORECASE | re.DOTALL)
_AGG = re.compile(r"\(\s*(count|sum|min|max|avg)\s*\(\s*(DISTINCT\s+)?(\*|\?\w+)\s*\)\s+AS\s+\?(\w+)\s*\)", re.IGNORECASE)


def _plain(token: str) -> str:
    """A quoted token without its quotes; only quotes and backslashes are escaped, so regexes stay as they are."""
    return re.sub(r'\\(["\\])', r"\1", token[1:-1]) if token.startswith('"') else token


def _filters(text: str, at: int) -> tuple[list[Filter], int]:
    """The comparisons behind FILTER( and where they end: ``?x > 3 && ?y != "a"``, regex(?x, ".."), strstarts(?x, ".."),
    ?x IN ("a", "b")."""
    tokens, depth = [], 1
    while depth:
        m = _TOKEN.match(text, at)
        if not m:
            raise ValueError(f"filter not understood: {text[at:]}")
        depth += {"(": 1, ")": -1}.get(m[1], 0)
        tokens.append(m[1])
        at = m.end()
    out, part = [], []
    for t in [*tokens[:-1], "&&"]:
        if t != "&&":
            part.append(t)
            continue
        words = [t.lower() for t in part]
        if len(part) == 6 and words[0] in ("regex", "strstarts") and part[1] == "(" and part[3] == ",":
            out.append(Filter(part[2], {"regex": "regex", "strstarts": "prefix"}[words[0]], _plain(part[4])))
        elif len(part) > 4 and words[1] == "in" and part[2] == "(":
            out.append(Filter(part[0], "in", tuple(_plain(x) for x in part[3:-1] if x != ",")))
        elif len(part) == 3 and part[1] in ("=", "==", "!=", "<", "<=", ">", ">="):
            out.append(Filter(part[0], part[1], _plain(part[2]) if part[2].startswith('"') or is_var(part[2]) else float(part[2])))
        else:
            raise ValueError(f"filter not understood: {' '.join(part)}")
        part = []
    return out, at


def parse(text: str) -> Bgp:
    """SELECT [DISTINCT] vars | * | (count(?x) AS ?n) WHERE { s p o . FILTER(?x > 3) } [GROUP BY] [ORDER BY] [LIMIT] [OFFSET].
    A term with blanks stands in quotes; a label may be a variable."""
    m = _HEAD.match(text)
    if not m:
        raise ValueError("not a SELECT query")
    filters, terms, at, body = [], [[]], 0, m["body"].rstrip()
    while at < len(body):
        t = _BODY.match(body, at)
        at = t.end()
        if t["filter"]:
            own, at = _filters(body, at)
            filters += own
            terms.append([])
        elif t["word"] == ".":
            terms.append([])
        elif t["word"] and t["word"].upper() in ("OPTIONAL", "UNION"):
            raise ValueError("optional parts and unions are built with bgpmat.extensions")
        else:
            terms[-1].append(_plain(t["quoted"]) if t["quoted"] else t["word"])
    patterns = tuple(tuple(p) for p in terms if p)
    if any(len(p) != 3 for p in patterns):
        raise ValueError("a pattern has three terms")
    aggregates = tuple((f.lower() + "_distinct" * bool(d), v, n) for f, d, v, n in _AGG.findall(m["what"]))
    if any(f.endswith("_distinct") and f != "count_distinct" for f, _, _ in aggregates):
        raise ValueError("only count takes distinct")
    rest = _AGG.sub(" ", m["what"]).split()
    tail = m["tail"]
    group = re.search(r"GROUP\s+BY((?:\s+\?\w+)+)", tail, re.IGNORECASE)
    order = re.search(r"ORDER\s+BY((?:\s+(?:ASC|DESC)?\(?\?\w+\)?)+)", tail, re.IGNORECASE)
    number = lambda word: (lambda x: int(x[1]) if x else None)(re.search(rf"{word}\s+(\d+)", tail, re.IGNORECASE))
    keys = tuple((v, d.upper() != "DESC") for d, v in re.findall(r"(ASC|DESC)?\s*\(?(\?\w+)", order[1], re.IGNORECASE)) if order else ()
    return Bgp(patterns, () if rest == ["*"] else tuple(rest), tuple(filters), aggregates, tuple(group[1].split()) if group else (), bool(m["distinct"]), keys, number("LIMIT"), number("OFFSET") or 0)


@dataclass(frozen=True)
class Edge:
    """One pattern; ends are vertices: a variable, or one vertex for each place where a constant stands."""

    id: int
    s: str
    p: str
    o: str


@dataclass
class QueryGraph:
    edges: list[Edge]
    constants: dict[str, str] = field(default_factory=dict)  # vertex -> term

    @classmethod
    def of(cls, q: Bgp) -> QueryGraph:
        g = cls([])
        if {p for _, p, _ in q.patterns if is_var(p)} & {t for s, _, o in q.patterns for t in (s, o)}:
            raise ValueError("a variable stands for a label or for a node, not for both")
        for i, (s, p, o) in enumerate(q.patterns):
            ends = []
            for side, t in (("s", s), ("o", o)):
                v = t if is_var(t) else f"#{i}{side}"
                if v != t:
                    g.constants[v] = t
                ends.append(v)
            g.edges.append(Edge(i, ends[0], p, ends[1]))
        return g

    def vertices(self) -> set[str]:
        return {v for e in self.edges for v in (e.s, e.o)}

    def labels(self) -> set[str]:
        """Variables that stand in place of a label."""
        return {e.p for e in self.edges if is_var(e.p)}

    def components(self) -> list[list[Edge]]:
        left, out = list(self.edges), []
        while left:
            part, reach = [left.pop(0)], None
            reach = {part[0].s, part[0].o}
            while more := [e for e in left if reach & {e.s, e.o}]:
                part += more
                left = [e for e in left if e not in more]
                reach |= {v for e in more for v in (e.s, e.o)}
            out.append(sorted(part, key=lambda e: e.id))
        return out


def shape(q: Bgp) -> str:
    """linear, star, snowflake, cyclic, or disconnected."""
    g = QueryGraph.of(q)
    if len(g.components()) > 1:
        return "disconnected"
    degree: dict[str, int] = {}
    for e in g.edges:
        for v in (e.s, e.o):
            degree[v] = degree.get(v, 0) + 1
    if len(degree) <= len(g.edges):
        return "cyclic"
    hubs = [v for v, n in degree.items() if n > 1]
    if max(degree.values()) <= 2:
        return "linear"
    return "star" if len(hubs) == 1 else "snowflake"
