"""Choice of the root and of the order of edges; statements that are worth running; order of the joins; all plans."""

from __future__ import annotations

import itertools
import math
from dataclasses import replace

from ..graph import Graph
from ..pattern import Edge, QueryGraph, is_var
from ..program import Open, Program, unroll


def stats_of(graph: Graph, pred: str) -> tuple[int, int, int]:
    """Cells, distinct rows, distinct columns of a label; of all together if it is a variable."""
    if is_var(pred):
        every = list(graph.stats.values())
        return sum(x[0] for x in every), max((x[1] for x in every), default=1), max((x[2] for x in every), default=1)
    return graph.stats.get(pred, (0, 1, 1))


def estimate(graph: Graph, g: QueryGraph, e: Edge) -> float:
    """Expected matches of one pattern: a constant keeps what was counted for it, or one row or column of the average size."""
    n, rows, cols = stats_of(graph, e.p)
    if e.o in g.constants:
        n = graph.hubs.get((e.p, g.constants[e.o]), n / max(cols, 1))
    return n / max(rows, 1) if e.s in g.constants else n


def pick_root(graph: Graph, g: QueryGraph, edges: list[Edge], mode: str = "paper") -> tuple[str, dict[int, int]]:
    """(root vertex, rank of edges). ``paper``: at a constant if there is one, fewest matches first, children in pattern
    order; ``cost``: the root whose opens are expected to be smallest, children by expected matches."""
    if mode == "cost":
        rank = {e.id: k for k, e in enumerate(sorted(edges, key=lambda e: (estimate(graph, g, e), e.id)))}

        def cost(root: str) -> float:
            total, reach = 0.0, {root: 1.0 if root in g.constants else math.inf}
            order = [(unroll(edges, root, rank).root)]
            while order:
                node = order.pop(0)
                for e, flipped, child in node.children:
                    n, rows, cols = stats_of(graph, e.p)
                    near = cols if flipped else rows
                    out = min(n, n / max(near, 1) * min(reach[node.vertex], near))
                    out = out / max(rows if flipped else cols, 1) if child.vertex in g.constants else out
                    total += out
                    reach[child.vertex] = out
                    order.append(child)
            return total

        return min(sorted({v for e in edges for v in (e.s, e.o)}), key=cost), rank
    fixed = [(estimate(graph, g, e), e.id, v) for e in edges for v in (e.s, e.o) if v in g.constants]
    if fixed:
        return min(fixed)[2], {e.id: e.id for e in edges}
    return min(edges, key=lambda e: (estimate(graph, g, e), e.id)).s, {e.id: e.id for e in edges}


def enumerate_plans(g: QueryGraph, edges: list[Edge], most: int | None = None):
    """Every root with every order of the children at each vertex, one after the other; ``most`` ends it early."""

    def orders(stack: tuple[str, ...], used: tuple[Edge, ...], seen: frozenset[str]):
        """The orders in which a walk can use the edges; each is another tree or another order of one."""
        while stack:
            left = [e for e in edges if stack[-1] in (e.s, e.o) and e not in used]
            if left:
                break
            stack = stack[:-1]
        else:
            yield {e.id: k for k, e in enumerate(used)}
            return
        for e in left:
            far = e.o if e.s == stack[-1] else e.s
            yield from orders(stack if far in seen else (*stack, far), (*used, e), seen | {far})

    roots = sorted({v for e in edges for v in (e.s, e.o)})
    yield from itertools.islice(((root, rank) for root in roots for rank in orders((root,), (), frozenset({root}))), most)


#: A semi-join that is expected to keep this share of its rows or more is not run: the joins at the end do its work.
KEEPS = 0.9
#: Edges up to which all orders of the joins are compared.
MOST_SEARCHED = 10


def _sides(graph: Graph, s: Open) -> tuple[float, float, float]:
    """Cells of a label, distinct near ends, distinct far ends."""
    n, rows, cols = stats_of(graph, s.pred)
    return (float(n), float(cols), float(rows)) if s.flipped else (float(n), float(rows), float(cols))


def sizes(program: Program, graph: Graph) -> tuple[dict[int, float], dict[tuple[int, str], float], list[float]]:
    """Expected non-zeros of each matrix at the end, expected distinct values of each axis, and the share of rows that each
    statement is expected to keep."""
    cells: dict[int, float] = {}
    values: dict[tuple[int, str], float] = {}
    kept = []
    axis_of = {"rows": "row", "cols": "col"}
    for s in program.steps:
        if isinstance(s, Open):
            n, near, far = _sides(graph, s)
            share = 1.0
            if s.domain.kind == "one":
                share = graph.hubs.get((s.pred, s.domain.of), n / max(near, 1)) / max(n, 1.0) if s.flipped else 1 / max(near, 1)
            elif s.domain.kind in axis_of:
                share = min(1.0, values[s.domain.of, axis_of[s.domain.kind]] / max(near, 1))
            kept.append(share)
            n *= share
            if s.far_one is not None:
                n = graph.hubs.get((s.pred, s.far_one), n / max(far, 1)) if not s.flipped else n / max(far, 1)
                n = min(n, near * share) if s.domain.kind != "one" else n
            cells[s.edge] = n
            values[s.edge, "row"] = 1.0 if s.domain.kind == "one" else max(1.0, min(near * share, n))
            values[s.edge, "col"] = 1.0 if s.far_one is not None else max(1.0, min(far, n))
        else:
            share = min(1.0, values[s.by.of, axis_of[s.by.kind]] / values[s.edge, s.axis])
            kept.append(share)
            cells[s.edge] *= share
            values[s.edge, s.axis] = max(1.0, values[s.edge, s.axis] * share)
            other = "col" if s.axis == "row" else "row"
            values[s.edge, other] = max(1.0, min(values[s.edge, other], cells[s.edge]))
    return cells, values, kept


def worthwhile(program: Program, graph: Graph, keeps: float = KEEPS) -> Program:
    """The program without trims that keep nearly all, and with opens from everything where the domain says little."""
    steps = []
    for s, share in zip(program.steps, sizes(program, graph)[2], strict=True):
        if isinstance(s, Open):
            steps.append(replace(s, domain=replace(s.domain, kind="all", of=None)) if share >= keeps and s.domain.kind in ("rows", "cols") else s)
        elif share < keeps:
            steps.append(s)
    return replace(program, steps=tuple(steps))


def expected(program: Program, graph: Graph, edges: list[int], known: dict[int, int]) -> tuple[dict[int, float], dict[int, dict[str, float]]]:
    """Expected non-zeros of the matrices of these edges and distinct values of their variables. ``known``: non-zeros that
    have been counted."""
    cells, values, _ = sizes(program, graph)
    cells |= {e: float(n) for e, n in known.items()}
    real = lambda v: program.shadows.get(v, v)
    axes = {e: {real(v): min(values[e, axis], max(cells[e], 1.0)) for axis, v in zip(("row", "col"), program.ends[e], strict=True) if v not in program.constants} for e in edges}
    return {e: cells[e] for e in edges}, axes


def join_order(program: Program, graph: Graph, edges: list[int], known: dict[int, int]) -> list:
    """The edges in the order of joins whose results are expected to have the fewest rows in sum."""
    return searched(*expected(program, graph, edges, known))


def match_order(graph: Graph, g: QueryGraph) -> list[int]:
    """As ``join_order``, for the patterns as they stand, one by one: nothing has been opened or trimmed."""
    cells, axes = {}, {}
    for e in g.edges:
        _, rows, cols = stats_of(graph, e.p)
        cells[e.id] = float(estimate(graph, g, e))
        axes[e.id] = {v: min(float(n), max(cells[e.id], 1.0)) for v, n in ((e.s, rows), (e.o, cols)) if v not in g.constants}
    return searched(cells, axes, bushy=False)


def expected_rows(cells: dict[int, float], axes: dict[int, dict[str, float]], part: tuple[int, ...]) -> float:
    """Rows of a join: of the distinct values of a variable in the matrices that have it, all but the smallest divide."""
    out = math.prod(max(cells[e], 1.0) for e in part)
    for v in {v for e in part for v in axes[e]}:
        out /= math.prod(sorted(axes[e][v] for e in part if v in axes[e])[1:])
    return max(out, 1.0)


def searched(cells: dict[int, float], axes: dict[int, dict[str, float]], bushy: bool = True) -> list:
    """The order of joins with the fewest expected rows in sum; products come last. Edges are joined from left to right, a
    list within the list (only if ``bushy``) is joined by itself first. Beyond MOST_SEARCHED edges, from the smallest matrix
    on, next always the one with the smallest join."""
    size = lambda part: expected_rows(cells, axes, part)
    start = sorted(cells, key=lambda e: (cells[e], e))
    near = lambda a, b: any(set(axes[e]) & set(axes[f]) for e in a for f in b)
    if len(start) > MOST_SEARCHED:
        out = [start.pop(0)]
        while start:
            out.append(min(start, key=lambda e: (not near((e,), out), size((*out, e)), e)))
            start.remove(out[-1])
        return out
    best: dict[frozenset[int], tuple[tuple[int, float], list]] = {frozenset((e,)): ((0, 0.0), [e]) for e in start}
    for n in range(2, len(start) + 1):
        for part in itertools.combinations(start, n):
            rows, found = size(part), None
            for k in range(1, n // 2 + 1 if bushy else 2):  # each cut in two, the larger part on the left
                for b in itertools.combinations(part, k):
                    a = tuple(e for e in part if e not in b)
                    (x, left), (y, right) = best[frozenset(a)], best[frozenset(b)]
                    cost = x[0] + y[0] + (not near(a, b)), x[1] + y[1] + rows
                    if found is None or cost < found[0]:
                        found = cost, [*left, right if k > 1 else b[0]]
            best[frozenset(part)] = found
    return best[frozenset(start)][1]
