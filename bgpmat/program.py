"""From a query graph to a rooted tree without cycles, and from the tree to a straight-line program."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from .pattern import Edge, QueryGraph, is_var


@dataclass
class Node:
    """A vertex of the tree and the edges below it: (edge, whether it is walked against its direction, far end)."""

    vertex: str
    children: list[tuple[Edge, bool, Node]] = field(default_factory=list)


@dataclass
class Tree:
    root: Node
    shadows: dict[str, str]  # shadow -> the variable that it stands for

    def edges(self) -> list[Edge]:
        out, todo = [], [self.root]
        while todo:
            n = todo.pop(0)
            out += [e for e, _, _ in n.children]
            todo += [c for _, _, c in n.children]
        return out


def unroll(edges: list[Edge], root: str, order: dict[int, int] | None = None) -> Tree:
    """Depth first from the root. An edge that leads to a vertex already seen ends in a fresh shadow of it, its direction
    and label kept. Edges are told apart by id, so parallel edges and loops are cycles as well."""
    rank = order or {e.id: e.id for e in edges}
    shadows: dict[str, str] = {}
    seen, used = {root}, set()

    def grow(node: Node, real: str) -> None:
        for e in sorted((e for e in edges if real in (e.s, e.o)), key=lambda e: rank[e.id]):
            if e.id in used:
                continue
            used.add(e.id)
            flipped = e.s != real
            far = e.s if flipped else e.o
            if far in seen:
                shadow = f"{far}~{len(shadows)}"
                shadows[shadow] = far
                node.children.append((e, flipped, Node(shadow)))
            else:
                seen.add(far)
                child = Node(far)
                node.children.append((e, flipped, child))
                grow(child, far)

    top = Node(root)
    grow(top, root)
    return Tree(top, shadows)


def walk(tree: Tree) -> list[tuple[str, str, str]]:
    """The closed walk: (from, to, forward or back); leaves are not walked back from."""
    out = []

    def go(n: Node) -> None:
        for _, _, c in n.children:
            out.append((n.vertex, c.vertex, "forward"))
            if c.children:
                go(c)
                out.append((c.vertex, n.vertex, "back"))

    go(tree.root)
    return out


@dataclass(frozen=True)
class Domain:
    """What an edge may start from: everything, one constant, or the rows or columns of a matrix written before."""

    kind: str  # all, one, rows, cols
    of: object = None


@dataclass(frozen=True)
class Open:
    """First write of an edge's matrix: near end by far end. ``far_one``: the far end is this constant."""

    edge: int
    pred: str
    flipped: bool
    domain: Domain
    far_one: str | None = None


@dataclass(frozen=True)
class Trim:
    """Keeps the pairs of a matrix whose row or column is in a domain."""

    edge: int
    axis: str  # row, col
    by: Domain


@dataclass(frozen=True)
class Program:
    steps: tuple[Open | Trim, ...]
    ends: dict[int, tuple[str, str]]  # edge -> vertices of row and column
    shadows: dict[str, str]
    constants: dict[str, str]
    labels: dict[int, str] = field(default_factory=dict)  # edge -> variable in place of its label

    def without_repeats(self) -> Program:
        """Leaves out trims by a matrix that has not been written since it trimmed, or opened, the same axis before."""
        version: dict[int, int] = {}
        seen: set[tuple] = set()
        steps = []
        for s in self.steps:
            d, axis = (s.domain, "row") if isinstance(s, Open) else (s.by, s.axis)
            done = (s.edge, axis, d.kind, d.of, version.get(d.of))
            if isinstance(s, Trim) and done in seen:
                continue
            seen.add(done)
            version[s.edge] = version.get(s.edge, 0) + 1
            steps.append(s)
        return replace(self, steps=tuple(steps))

    def assembled(self) -> list[int]:
        """The edges that the result needs. A pattern with a constant only says which values a variable may have; where
        another matrix that is joined started from those values, or was trimmed by them, it has no more to say."""
        says = {e: next(v for v in ends if v not in self.constants) for e, ends in self.ends.items() if len([v for v in ends if v in self.constants]) == 1}
        held: dict[tuple[int, str], frozenset[int]] = {}
        axis_of = {"rows": "row", "cols": "col"}
        for s in self.steps:
            d, axis = (s.domain, "row") if isinstance(s, Open) else (s.by, s.axis)
            got = held.get((d.of, axis_of[d.kind]), frozenset()) if d.kind in axis_of else frozenset()
            if isinstance(s, Open):
                own = frozenset({s.edge}) if s.edge in says else frozenset()
                held[s.edge, "row"], held[s.edge, "col"] = got | own, own
            else:
                held[s.edge, axis] |= got
        keep = dict.fromkeys(self.last_writes())
        for e, v in says.items():
            if any(e in held[f, axis] for f in keep if f != e for axis, w in zip(("row", "col"), self.ends[f], strict=True) if w == v):
                del keep[e]
        return list(keep)

    def live(self, edges: list[int]) -> dict[int, int]:
        """The statements that the matrices of these edges need, and how many of them (or the result) read each."""
        readers: dict[int, int] = {}
        wanted = dict.fromkeys(edges, 1)  # edge -> readers of its present version
        for k in range(len(self.steps) - 1, -1, -1):
            s = self.steps[k]
            if s.edge not in wanted:
                continue
            readers[k] = wanted.pop(s.edge)
            d = s.domain if isinstance(s, Open) else s.by
            if isinstance(s, Trim):
                wanted[s.edge] = 1
            if d.kind in ("rows", "cols"):
                wanted[d.of] = wanted.get(d.of, 0) + 1
        return readers

    def recipes(self, live: dict[int, int], filtered: set[str] = frozenset()) -> dict[int, tuple]:
        """How the live statements make the matrix of each edge: equal recipes of an edge, in whatever programs of one query,
        make equal matrices. ``filtered``: variables that are filtered where they first appear."""
        out: dict[int, tuple] = {}
        done: set[str] = set()
        for k, s in enumerate(self.steps):
            if k not in live:
                continue
            d = s.domain if isinstance(s, Open) else s.by
            of = out[d.of] if d.kind in ("rows", "cols") else d.of
            if isinstance(s, Open):
                fresh = [axis for axis, v in zip(("row", "col"), self.ends[s.edge], strict=True) if v in filtered - done]
                done |= set(self.ends[s.edge])
                out[s.edge] = s.flipped, s.far_one, ",".join(fresh), d.kind, d.of if of is d.of else (d.of, of)
            else:
                out[s.edge] = out[s.edge], s.axis, d.kind, (d.of, of)
        return out

    def last_writes(self) -> list[int]:
        """Edges by their last write, the latest first."""
        return list(dict.fromkeys(s.edge for s in reversed(self.steps)))


def translate(graph: QueryGraph, tree: Tree, trim: bool = True) -> Program:
    """Opens every edge from its parent's domain; after a child's subtree the edge that led there is trimmed by what is
    left of the child."""
    steps: list[Open | Trim] = []
    ends: dict[int, tuple[str, str]] = {}

    def visit(n: Node, domain: Domain) -> Domain:
        for e, flipped, child in n.children:
            ends[e.id] = (n.vertex, child.vertex)
            steps.append(Open(e.id, e.p, flipped, domain, graph.constants.get(child.vertex)))
            if child.children:
                below = visit(child, Domain("cols", e.id))
                if trim:
                    steps.append(Trim(e.id, "col", below))
            domain = Domain("rows", e.id)
        return domain

    start = graph.constants.get(tree.root.vertex)
    visit(tree.root, Domain("all") if start is None else Domain("one", start))
    return Program(tuple(steps), ends, tree.shadows, graph.constants, {e.id: e.p for e in tree.edges() if is_var(e.p)})


def shadow_trims(p: Program) -> Program:
    """Adds trims that make a variable and its shadows agree, then carries them up the tree once."""
    extra: list[Trim] = []
    holds: dict[str, list[tuple[int, str]]] = {}
    for edge, (row, col) in p.ends.items():
        holds.setdefault(row, []).append((edge, "row"))
        holds.setdefault(col, []).append((edge, "col"))
    for shadow, real in p.shadows.items():
        (edge, axis), (own, own_axis) = holds[shadow][0], holds[real][0]
        if edge != own:
            extra.append(Trim(edge, axis, Domain({"row": "rows", "col": "cols"}[own_axis], own)))
            extra.append(Trim(own, own_axis, Domain({"row": "rows", "col": "cols"}[axis], edge)))
    return replace(p, steps=p.steps + tuple(extra) + tuple(_upward(p))) if extra else p


def _upward(p: Program) -> list[Trim]:
    """For each edge with edges below it, the deepest first: keep the columns that every lower edge still has."""
    order = list(p.ends)
    return [Trim(e, "col", Domain("rows", f)) for e in reversed(order) for f in order if p.ends[f][0] == p.ends[e][1]]


def full_reducer(p: Program) -> Program:
    """Every matrix of an acyclic query exactly its part of the answer: trims up the tree, edges of the root trimmed by
    one another, then trims down."""
    order = list(p.ends)
    top = [e for e in order if p.ends[e][0] == p.ends[order[0]][0]]
    level = [Trim(f, "row", Domain("rows", e)) for f in top for e in top if e != f]
    down = [Trim(f, "row", Domain("cols", e)) for e in order for f in order if p.ends[f][0] == p.ends[e][1]]
    return replace(p, steps=p.steps + tuple(_upward(p)) + tuple(level) + tuple(down))
