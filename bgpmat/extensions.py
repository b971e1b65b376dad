"""Beyond single conjunctive patterns: batches, stored paths, counts without rows, variable predicates, optional parts, unions, paths."""

from __future__ import annotations

from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .engine import Answer, answer, joined
from .graph import Graph, shared_folder
from .pattern import Bgp, QueryGraph, is_var, parse
from .plans import pick_root
from .program import translate, unroll


def batch(template: str | Bgp, slot: str, terms: list[str] | DataFrame, graph: Graph) -> DataFrame:
    """All instances of a template in one program. The slot variable takes the terms; it is the query number, carried in
    the (qid) column of every row, so one plan serves thousands of instances."""
    q = parse(template) if isinstance(template, str) else template
    if slot not in q.variables():
        raise ValueError(f"{slot} does not stand in the template")
    ids = terms if isinstance(terms, DataFrame) else graph.spark.createDataFrame([(t,) for t in terms], "term string")
    domain = graph.nodes().join(ids.select("term").distinct(), "term", "left_semi").select(F.col("id").alias("idx"))

    class Batched(Answer):
        """The slot's component starts at the slot, and the slot may be any of the terms."""

        def programs(self):
            self.root = None
            own = super().programs()
            return [translate(self.g, unroll(edges, slot)) if any(slot in (e.s, e.o) for e in edges) else p for p, edges in zip(own, self.g.components(), strict=True)]

        def _backend(self):
            backend = super()._backend()
            had = backend.filters.get(slot)
            backend.filters[slot] = domain if had is None else domain.join(had, "idx", "left_semi")
            return backend

    names = {v: "qid" if v == slot else v[1:] for v in (q.variables() if not q.select and not q.aggregates else dict.fromkeys((slot, *q.select)))}
    if q.aggregates:
        q = replace(q, group_by=tuple(dict.fromkeys((slot, *q.group_by))))
        return Batched(q, graph).frame().withColumnRenamed(slot[1:], "qid")
    return Batched(replace(q, select=tuple(names)), graph).frame().withColumnRenamed(slot[1:], "qid")


class PathCache:
    """Stored answers of frequent paths: the nodes of two or more labels walked one after the other, each walk once. A
    query whose patterns hold such a path reads it in place of them."""

    def __init__(self, graph: Graph):
        self.graph, self.paths = graph, {}

    def materialise(self, *preds: str) -> str:
        if len(preds) < 2:
            raise ValueError("a path has two labels or more")
        df = self.graph.matrix(preds[0]).select(F.col("row").alias("n0"), F.col("col").alias("n1"))
        for k, pred in enumerate(preds[1:], 1):
            df = df.join(self.graph.matrix(pred).select(F.col("row").alias(f"n{k}"), F.col("col").alias(f"n{k + 1}")), f"n{k}")
        path = shared_folder(self.graph.spark, "path")
        df.select(*(f"n{k}" for k in range(len(preds) + 1))).write.parquet(path)
        self.paths[preds] = path
        return path

    def read(self, *preds: str) -> DataFrame:
        return self.graph.spark.read.schema(", ".join(f"n{k} long" for k in range(len(preds) + 1))).parquet(self.paths[preds])

    def found(self, g: QueryGraph) -> tuple[tuple[str, ...], list] | None:
        """The longest stored path that stands in a query, and its edges there."""
        for preds in sorted(self.paths, key=lambda x: (-len(x), x)):
            walks = [[e] for e in g.edges if e.p == preds[0]]
            for p in preds[1:]:
                walks = [[*w, e] for w in walks for e in g.edges if e.p == p and e.s == w[-1].o and e not in w]
            for w in walks:
                nodes = [w[0].s, *(e.o for e in w)]
                if len(set(nodes)) == len(nodes):
                    return preds, w
        return None


def answer_from_paths(q: Bgp | str, cache: PathCache) -> DataFrame:
    """The answer with a stored path in place of the patterns that it covers. The other patterns are run part by part,
    each with the path's nodes as the only ones that a shared variable may be."""
    q, graph = parse(q) if isinstance(q, str) else q, cache.graph
    g = QueryGraph.of(q)
    got = cache.found(g)
    if got is None:
        return answer(q, graph)
    preds, walk = got
    nodes = [walk[0].s, *(e.o for e in walk)]
    df = cache.read(*preds)
    for k, v in enumerate(nodes):
        if v in g.constants:
            df = df.where(F.col(f"n{k}") == F.lit(-1 if (i := graph.id_of(g.constants[v])) is None else i))
    df = df.select(*(F.col(f"n{k}").alias(v) for k, v in enumerate(nodes) if v not in g.constants))

    class Rest(Answer):
        """What the path leaves; its result is joined to the path."""

        def ids(self, need=(), compared=frozenset()):
            left = [e for e in self.g.edges if e.id not in {w.id for w in walk}]
            out, known, self.given = df, set(nodes), {}
            for v, own in super()._backend().filters.items():
                if v in out.columns:
                    out = out.join(own.withColumnRenamed("idx", v), v, "left_semi")
            path = out
            while left:  # parts that hang together by nodes that the path does not have
                part = [left.pop(0)]
                reach = {part[0].s, part[0].o}
                while more := [e for e in left if (reach - known) & {e.s, e.o}]:
                    part += more
                    left = [e for e in left if e not in more]
                    reach |= {v for e in more for v in (e.s, e.o)}
                root, rank = pick_root(graph, self.g, part)
                program = translate(self.g, unroll(part, root, rank))
                self.given = {v: path.select(F.col(f"`{v}`").alias("idx")) for v in reach & set(path.columns)}
                got = self.matrices(program)
                if got is None:
                    return out.limit(0)
                own = joined(program, got[1], got[0])
                keys = [c for c in own.columns if c in out.columns]
                if own.columns == ["_exists"]:
                    out = out.join(own.limit(1).select(F.lit(1).alias("_gate")), F.lit(True), "left_semi")
                else:
                    out = out.join(own, keys) if keys else out.crossJoin(own)
            return out

        def _backend(self):
            backend = super()._backend()
            for v, own in self.given.items():
                backend.filters[v] = own if v not in backend.filters else own.join(backend.filters[v], "idx", "left_semi")
            return backend

    return Rest(q, graph).frame()


def count_by_sums(q: str, graph: Graph) -> DataFrame:
    """Number of answers of a tree query without listing them: weights flow up the tree, products at each vertex and sums
    over each matrix. Parts that are not connected multiply."""
    bgp = parse(q)
    g = QueryGraph.of(bgp)
    return reduce(DataFrame.crossJoin, (_sums(graph, g, edges).withColumnRenamed("n", f"n{i}") for i, edges in enumerate(g.components()))).select(reduce(lambda a, b: a * b, (F.col(f"n{i}") for i in range(len(g.components())))).cast("long").alias("n"))


def _sums(graph: Graph, g: QueryGraph, edges: list) -> DataFrame:
    """(n) of one connected part."""
    root, rank = pick_root(graph, g, edges)
    top = _weights(graph, g, edges, root, rank)
    if root in g.constants:
        top = top.where(F.col("v") == F.lit(graph.id_of(g.constants[root]) or 0))
    return top.agg(F.coalesce(F.sum("w"), F.lit(0)).cast("decimal(38,0)").alias("n"))


def _weights(graph: Graph, g: QueryGraph, edges: list, root: str, rank: dict[int, int] | None = None) -> DataFrame:
    """(v, w): for each node that the root may be, the answers of one connected part with it."""
    tree = unroll(edges, root, rank)
    if tree.shadows:
        raise ValueError("only for queries without cycles")

    def weight(node, fixed: str | None) -> DataFrame | None:
        out = None
        for e, flipped, child in node.children:
            m = graph.matrix(e.p, flipped)
            if child.vertex in g.constants:
                m = m.where(F.col("col") == F.lit(graph.id_of(g.constants[child.vertex]) or 0))
            below = weight(child, g.constants.get(child.vertex))
            m = m.withColumn("w", F.lit(1).cast("decimal(38,0)")) if below is None else m.join(below.withColumnsRenamed({"v": "col"}), "col")
            own = m.groupBy(F.col("row").alias("v")).agg(F.sum("w").cast("decimal(38,0)").alias("w"))
            out = own if out is None else out.join(own.withColumnRenamed("w", "x"), "v").select("v", (F.col("w") * F.col("x")).cast("decimal(38,0)").alias("w"))
        return out

    return weight(tree.root, None)


def batch_counts(template: str, slot: str, terms: DataFrame, graph: Graph) -> DataFrame:
    """(qid, n): the number of answers of each instance of a template that has any. Where no part has a cycle, weights flow
    up to the slot and no answer is listed; else the answers are counted."""
    q = parse(template)
    g = QueryGraph.of(q)
    parts = g.components()
    own = next((x for x in parts if any(slot in (e.s, e.o) for e in x)), None)
    if own is None or q.filters or q.aggregates or q.distinct or q.limit is not None or q.offset or g.labels() or any(unroll(x, x[0].s).shadows for x in parts):
        return batch(template, slot, terms, graph).groupBy("qid").agg(F.count("*").alias("n"))
    domain = graph.nodes().join(terms.select("term").distinct(), "term", "left_semi").select(F.col("id").alias("v"))
    df = _weights(graph, g, own, slot).join(domain, "v", "left_semi")
    for x in (x for x in parts if x is not own):
        df = df.crossJoin(_sums(graph, g, x).where("n > 0")).select("v", (F.col("w") * F.col("n")).cast("decimal(38,0)").alias("w"))
    return graph.decode(df.select(F.col("v").alias("qid"), F.col("w").cast("long").alias("n")), ["qid"], others=("n",))


def variable_predicate(s: str, p: str, o: str, graph: Graph) -> DataFrame:
    """One pattern whose label is a variable: "second operand" instead of equality keeps the label as a column."""
    df = graph.coo()
    for axis, t in (("row", s), ("col", o)):
        if not is_var(t):
            df = df.where(F.col(axis) == F.lit(graph.id_of(t) or 0))
    cols = [F.col(c).alias(t[1:]) for c, t in (("row", s), ("p", p), ("col", o)) if is_var(t)]
    return graph.decode(df.select(*cols), [t[1:] for t in (s, p, o) if is_var(t)], (p[1:],))


def variable_predicate_join(a: tuple[str, str, str], b: tuple[str, str, str], graph: Graph) -> DataFrame:
    """Two patterns that share a label variable (and maybe more): joined on what they share."""
    x, y = variable_predicate(*a, graph), variable_predicate(*b, graph)
    return x.join(y, [c for c in x.columns if c in y.columns])


def optional(q: str, part: str, graph: Graph) -> DataFrame:
    left, right = answer(q, graph), answer(part, graph)
    return left.join(right, [c for c in left.columns if c in right.columns], "left")


def union(queries: list[str], graph: Graph) -> DataFrame:
    out = None
    for q in queries:
        df = answer(q, graph)
        out = df if out is None else out.unionByName(df)
    return out.distinct()


def reachable(pred: str, graph: Graph, start: str) -> DataFrame:
    """Nodes that one or more edges of a label lead to from a start: each round opens from what the last one added, and
    is a stored table; all rounds are read as one, so that the plan does not grow. Ends when a round adds nothing."""
    spark = graph.spark
    m = graph.matrix(pred)
    seen, rounds, new = None, [], m.where(F.col("row") == F.lit(graph.id_of(start) or 0)).select(F.col("col").alias("idx")).distinct()
    while True:
        rounds.append(shared_folder(spark, "reach"))
        (new if seen is None else new.join(seen, "idx", "left_anti")).write.parquet(rounds[-1])
        seen, new = (spark.read.schema("idx long").parquet(*x) for x in (rounds, rounds[-1:]))
        if new.isEmpty():
            return graph.decode(seen.select(F.col("idx").alias("x")), ["x"])
        new = m.join(new.withColumnRenamed("idx", "row"), "row", "left_semi").select(F.col("col").alias("idx")).distinct()
