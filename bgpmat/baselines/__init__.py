"""Comparators: the principles of other engine families, re-expressed on DataFrames. None uses bindings."""

from __future__ import annotations

import itertools
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import Graph, shared_folder
from ..pattern import Bgp, Edge, QueryGraph, is_var
from ..plans import estimate, expected_rows, match_order, searched, stats_of

_LAYOUTS: dict[tuple[str, str], dict[str, str]] = {}


def _columns(g: QueryGraph, e: Edge, df: DataFrame, graph: Graph) -> DataFrame:
    """One pattern's edges with its variables as columns, constants filtered."""
    for axis, v in (("row", e.s), ("col", e.o)):
        if v in g.constants:
            df = df.where(F.col(axis) == F.lit(graph.id_of(g.constants[v]) or 0))
    if e.s == e.o:
        return df.where("row = col").select(F.col("row").alias(e.s))
    return df.select(F.col("row").alias(e.s), F.col("col").alias(e.o))


def _ordered(graph: Graph, g: QueryGraph) -> list[Edge]:
    """The order in which the partial answers are expected to have the fewest rows in sum; products come last."""
    if g.labels():
        raise ValueError("the comparators take no variable in place of a label")
    by_id = {e.id: e for e in g.edges}
    return [by_id[k] for k in match_order(graph, g)]


def _finish(graph: Graph, q: Bgp, df: DataFrame) -> DataFrame:
    names = [v[1:] for v in (q.select or q.variables())]
    df = df.select(*(F.col(f"`{v}`").alias(v[1:]) for v in (q.select or q.variables())))
    return graph.decode(df, names)


def _join(a: DataFrame | None, b: DataFrame, hint: str | None = None) -> DataFrame:
    if a is None:
        return b
    keys = [c for c in b.columns if c in a.columns and is_var(c)]
    b = b.drop(*(c for c in b.columns if c in a.columns and c not in keys))
    return a.join(b.hint(hint) if hint else b, keys) if keys else a.crossJoin(b)


def _order(graph: Graph, *order: str) -> str:
    """The folder of one order of the triples, sorted; written when it is first asked for."""
    own = _LAYOUTS.setdefault((graph.folder, graph.version), {})
    name = "".join(order)
    if name not in own:
        parts = int(graph.spark.conf.get("spark.sql.shuffle.partitions"))
        folder = shared_folder(graph.spark, f"order-{name}")
        graph.coo(order.index("col") < order.index("row")).select(*order).repartitionByRange(parts, *order).sortWithinPartitions(*order).write.parquet(folder)
        own[name] = folder
    return own[name]


def six_orders(graph: Graph) -> tuple[DataFrame, int]:
    """Writes all six orders of the triples, each sorted; gives the first of them and the bytes of all."""
    folders = [_order(graph, *order) for order in itertools.permutations(("row", "p", "col"))]
    return graph.spark.read.schema("row long, p int, col long").parquet(folders[0]), sum(_bytes(graph, f) for f in folders)


def _bytes(graph: Graph, folder: str) -> int:
    path = graph.spark._jvm.org.apache.hadoop.fs.Path(folder)
    return path.getFileSystem(graph.spark._jsc.hadoopConfiguration()).getContentSummary(path).getLength()


def permuted(q: Bgp, graph: Graph) -> DataFrame:
    """The triples are stored sorted in any of six orders; each pattern reads the order in which its constants come first;
    sort-merge joins. An order that no pattern has asked for yet is not written."""
    g, df = QueryGraph.of(q), None
    for e in _ordered(graph, g):
        fixed = [c for c, v in (("row", e.s), ("col", e.o)) if v in g.constants] + ["p"]
        order = sorted(("row", "p", "col"), key=lambda c: (c not in fixed, c == "p", c))
        a = graph.spark.read.schema("row long, p int, col long").parquet(_order(graph, *order))
        df = _join(df, _columns(g, e, a.where(F.col("p") == graph.preds.get(e.p, 0)), graph), "merge")
    return _finish(graph, q, df)


def matcher(q: Bgp, graph: Graph) -> DataFrame:
    """Candidates of a variable have all the labels and directions that the pattern asks of it; partial matches grow
    edge by edge within the candidates."""
    g = QueryGraph.of(q)
    need: dict[str, set[tuple[str, bool]]] = {}
    for e in g.edges:
        for v, flipped in ((e.s, False), (e.o, True)):
            if is_var(v):
                need.setdefault(v, set()).add((e.p, flipped))

    def having(v: str) -> DataFrame:
        """The nodes with all these labels: one bit for each, so that a node is counted once in each task. Only the labels
        of the pattern are read, each by the end that its layout is sorted by."""
        ends = [graph.matrix(p, flipped).select(F.col("row").alias(v), F.lit(1 << k).cast("long").alias("bit")) for k, (p, flipped) in enumerate(sorted(need[v]))]
        return reduce(DataFrame.unionByName, ends).groupBy(v).agg(F.bit_or("bit").alias("bits")).where(F.col("bits") == (1 << len(ends)) - 1).select(v)

    candidates = {v: having(v) for v, k in need.items() if len(k) > 1}
    df = None
    for e in _ordered(graph, g):
        m = _columns(g, e, graph.matrix(e.p), graph)
        for v in {e.s, e.o} & set(candidates):
            if df is None or v not in df.columns:
                m = m.join(candidates[v], v, "left_semi")
        df = _join(df, m)
    return _finish(graph, q, df)


def columnar(q: Bgp, graph: Graph) -> DataFrame:
    """One SQL self-join over the triple table."""
    g, first, tests = QueryGraph.of(q), {}, []
    _ordered(graph, g)
    for i, e in enumerate(g.edges):
        tests.append(f"t{i}.p = {graph.preds.get(e.p, 0)}")
        for axis, v in (("row", e.s), ("col", e.o)):
            if v in g.constants:
                tests.append(f"t{i}.{axis} = {graph.id_of(g.constants[v]) or 0}")
            elif v in first:
                tests.append(f"t{i}.{axis} = {first[v]}")
            else:
                first[v] = f"t{i}.{axis}"
    froms = ", ".join(f"{{triples}} t{i}" for i in range(len(g.edges)))
    cols = ", ".join(f"{ref} AS `{v}`" for v, ref in first.items())
    return _finish(graph, q, graph.spark.sql(f"SELECT {cols} FROM {froms} WHERE {' AND '.join(tests)}", triples=graph.coo()))


def explore(q: Bgp, graph: Graph) -> DataFrame:
    """Walks from the cheapest edge and carries whole partial rows; closing edges are checked as soon as both ends are
    known, so there is no join at the end."""
    g, df = QueryGraph.of(q), None
    left = _ordered(graph, g)
    while left:
        closing = [e for e in left if df is not None and all(v in df.columns or v in g.constants for v in (e.s, e.o))]
        e = closing[0] if closing else next((e for e in left if df is None or {e.s, e.o} & set(df.columns)), left[0])
        left.remove(e)
        m = _columns(g, e, graph.matrix(e.p), graph)
        keys = [v for v in dict.fromkeys((e.s, e.o)) if is_var(v)]
        df = df.join(m, keys, "left_semi") if closing and keys else _join(df, m)
    return _finish(graph, q, df)


def bucketed(graph: Graph, buckets: int = 8) -> tuple[DataFrame, int]:
    """Writes the triples hashed by subject; gives the table and its bytes."""
    spark, table = graph.spark, f"bgp_by_subject_{graph.folder.rsplit('-', 1)[-1]}{graph.version}"
    if not spark.catalog.tableExists(table):
        graph.coo().write.bucketBy(buckets, "row").sortBy("row").option("path", shared_folder(spark, "buckets")).mode("overwrite").saveAsTable(table)
    location = next(r["data_type"] for r in spark.sql(f"DESCRIBE EXTENDED {table}").collect() if r["col_name"] == "Location")
    return spark.table(table), _bytes(graph, location)


def hashlocal(q: Bgp, graph: Graph, buckets: int = 8) -> DataFrame:
    """Triples hashed by subject: the star around each subject is joined where it lies, without exchange; between stars
    only the distinct keys travel before the matches do."""
    cells = bucketed(graph, buckets)[0]
    g = QueryGraph.of(q)
    stars: dict[str, DataFrame] = {}
    for e in _ordered(graph, g):
        a = cells.where(F.col("p") == graph.preds.get(e.p, 0)).select("row", "col")
        for axis, v in (("row", e.s), ("col", e.o)):
            if v in g.constants:
                a = a.where(F.col(axis) == F.lit(graph.id_of(g.constants[v]) or 0))
        star = g.constants.get(e.s, e.s)
        if e.s == e.o:
            m = a.where("row = col").select(F.col("row").alias(star))
        else:
            m = a.select(F.col("row").alias(star), F.col("col").alias(e.o))
        have = stars.get(star)
        stars[star] = m if have is None else have.join(m, [c for c in m.columns if c in have.columns])
    df = None
    for star in _star_order(graph, g):
        m = stars[star]
        if df is not None and (keys := [c for c in m.columns if c in df.columns]):
            m = m.join(df.select(*(f"`{k}`" for k in keys)).distinct(), keys, "left_semi")
        df = m if df is None else (df.join(m, keys) if (keys := [c for c in m.columns if c in df.columns]) else df.crossJoin(m))
    return _finish(graph, q, df)


def _star_order(graph: Graph, g: QueryGraph) -> list[str]:
    """The centres of the stars, in the order in which the joins of whole stars are expected to have the fewest rows in sum."""
    cells, axes, centre = {}, {}, {}
    for e in g.edges:
        centre.setdefault(g.constants.get(e.s, e.s), []).append(e)
    for k, edges in enumerate(centre.values()):
        part = {e.id: float(estimate(graph, g, e)) for e in edges}
        ends = {e.id: {v: min(float(n), max(part[e.id], 1.0)) for v, n in zip((e.s, e.o), stats_of(graph, e.p)[1:], strict=True) if v not in g.constants} for e in edges}
        cells[k] = expected_rows(part, ends, tuple(part))
        axes[k] = {v: min(cells[k], *(x[v] for x in ends.values() if v in x)) for v in {v for x in ends.values() for v in x}}
    return [list(centre)[k] for k in searched(cells, axes, bushy=False)]


def brute(patterns: list[tuple[str, str, str]], triples: set[tuple[str, str, str]]) -> set[tuple[tuple[str, str], ...]]:
    """All answers by trying every triple for every pattern; for small graphs in tests."""
    rows: list[dict[str, str]] = [{}]
    for pat in patterns:
        grown = []
        for row in rows:
            for t in triples:
                new = dict(row)
                if all((new.setdefault(a, b) == b) if is_var(a) else a == b for a, b in zip(pat, t, strict=True)):
                    grown.append(new)
        rows = grown
    return {tuple(sorted(r.items())) for r in rows}


BASELINES = {"permuted": permuted, "matcher": matcher, "columnar": columnar, "explore": explore, "hashlocal": hashlocal}
