"""Worked examples on the toy graph and random graphs against enumeration."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from bgpmat import baselines, extensions, queries, streaming
from bgpmat.engine import Answer, answer, select
from bgpmat.graph import Graph, toy_graph
from bgpmat.pattern import QueryGraph, parse, shape
from bgpmat.plans import enumerate_plans
from bgpmat.program import Open, Trim, full_reducer, translate, unroll, walk
from bgpmat.sources import tables

LOOP = (("E", "a", "E"), ("A", "c", "C"))
CASES = [
    ("?x a ?y", {("A", "C"), ("A", "E"), ("E", "D")}), ("?x a ?y · ?y c ?z · ?x b ?w", {("A", "C", "D", "B")}), ("?x b ?y · ?y b ?z · ?x a ?z", {("A", "B", "E")}),
    ("A a ?y", {("C",), ("E",)}), ("?x a D", {("E",)}), ("?x a ?y · ?y c D", {("A", "C")}), ("A d ?y", set()), ("?x nothing ?y", set()), ("?x c ?y · ?u d ?v", {("C", "D", "D", "E")}),
]


def rows(df):
    return {tuple(r) for r in df.collect()}


@pytest.mark.parametrize(("patterns", "expected"), CASES)
def test_answers(spark, patterns, expected):
    assert rows(answer(select(patterns), toy_graph(spark))) == expected


def test_loops_and_parallel_edges(spark):
    g = toy_graph(spark, LOOP)
    assert rows(answer(select("?x a ?x"), g)) == {("E",)}
    assert rows(answer(select("?x a ?y · ?x c ?y"), g)) == {("A", "C")}


def test_walk_and_program():
    g = QueryGraph.of(parse(select("?x a ?y · ?y c ?z · ?x b ?w")))
    tree = unroll(g.edges, "?x")
    assert walk(tree) == [("?x", "?y", "forward"), ("?y", "?z", "forward"), ("?y", "?x", "back"), ("?x", "?w", "forward")]
    steps = translate(g, tree).steps
    assert [(type(s), s.edge) for s in steps] == [(Open, 0), (Open, 1), (Trim, 0), (Open, 2)]


def test_shadow_trim_shrinks_bindings(spark):
    g = toy_graph(spark)
    own = Answer(select("?x b ?y · ?y b ?z · ?x a ?z"), g, root=("?x", {0: 0, 1: 1, 2: 2}))
    program = own.programs()[0]
    got = {e: {tuple(r) for r in g.decode(m, ["row", "col"]).collect()} for e, m in own.bindings(program).items()}
    assert got == {0: {("A", "B")}, 1: {("B", "E")}, 2: {("E", "A")}}


def test_updates(spark):
    g, q = toy_graph(spark), select("?x a ?y · ?y c ?z · ?x b ?w")
    gone = g.updated(remove=spark.createDataFrame([("C", "c", "D"), ("no", "c", "where")], tables.SCHEMA))
    assert rows(answer(q, gone)) == set()
    more = g.updated(add=spark.createDataFrame([("E", "c", "F"), ("A", "a", "C")], tables.SCHEMA))
    assert rows(answer(q, more)) == {("A", "C", "D", "B"), ("A", "E", "F", "B")}


def test_shapes():
    assert [shape(parse(select(p))) for p in ("?x a ?y", "?x a ?y · ?x b ?z · ?x c ?w", "?x a ?y · ?y b ?x", "?x a ?y · ?u b ?v")] == ["linear", "star", "cyclic", "disconnected"]


def test_all_plans_are_enumerated():
    for key in ("wl_d1", "wl_d3b", "wl_d7", "q_selfloop", "q_triangle_directed", "q_parallel_edges"):
        g = QueryGraph.of(parse(select(queries.ALL[key])))
        steps = [translate(g, unroll(g.edges, root, rank)).steps for root, rank in enumerate_plans(g, g.components()[0])]
        every = {translate(g, unroll(g.edges, v, {e.id: k for k, e in enumerate(perm)})).steps for v in {v for e in g.edges for v in (e.s, e.o)} for perm in itertools.permutations(g.edges)}
        assert len(steps) == len(set(steps)), key
        assert set(steps) == every, key


def test_a_wrong_plan_is_seen(spark, monkeypatch):
    class Wrong(Answer):
        def ids(self):
            return super().ids().limit(0) if self.root == last else super().ids()

    monkeypatch.setitem(queries.ALL, "toy", "?x a ?y · ?y c ?z · ?x b ?w")
    monkeypatch.setattr(queries, "graph_of", lambda s, d: toy_graph(s))
    g = QueryGraph.of(parse(select(queries.ALL["toy"])))
    last = list(enumerate_plans(g, g.edges))[-1]
    assert rows(queries.plan_all_equal(spark, "", "toy")) == {("A", "C", "D", "B")}
    monkeypatch.setattr(queries, "Answer", Wrong)
    with pytest.raises(ValueError, match="plans differ"):
        queries.plan_all_equal(spark, "", "toy")


def test_paths_of_any_length(spark):
    g = Graph.build(spark.createDataFrame([(f"n{i}", "next", f"n{i + 1}") for i in range(103)] + [("n103", "next", "n101")], tables.SCHEMA))
    assert rows(extensions.reachable("next", g, "n0")) == {(f"n{i}",) for i in range(1, 104)}


@pytest.mark.parametrize("key", ["stream_tumbling", "stream_sliding", "stream_session"])
def test_windows_of_the_last_day_come_out(spark, tmp_path, key):
    at = ("2024-01-01 10:10:00", "2024-01-01 10:20:00", "2024-01-05 10:50:00", "2024-01-05 10:55:00")
    events = [(i, t, 1 + i // 3, "view", 1.0, '{"k": 1}') for i, t in enumerate(at)]
    spark.createDataFrame(events, streaming.EVENT_SCHEMA.replace("ts timestamp_ntz", "ts string")).withColumn("ts", F.col("ts").cast("timestamp_ntz")).write.parquet(f"{tmp_path}/events.parquet")
    got = queries.QUERIES[key](spark, str(tmp_path)).collect()
    assert sum(r["n"] for r in got) == len(at) * (2 if key == "stream_sliding" else 1)
    assert len(got) == {"stream_tumbling": 2, "stream_sliding": 4, "stream_session": 3}[key]


def test_whole_batches(spark):
    sf, g = "/root/testdata/sf0.001", queries.graph_of(spark, "/root/testdata/sf0.001")
    for batch, single in (("commerce", {("s4", "N:7"): "wl_s4", ("f1", "R:3"): "wl_w_f1"}), ("events", {("f5", "I:7"): "wl_w_f5"})):
        got = {(r["template"], r["qid"]): r["n"] for r in queries.QUERIES[f"wl_batch_{batch}_all"](spark, sf).collect()}
        assert {t for t, _ in got} <= {t for t, *_ in queries._BATCHES[batch]}
        for at, key in single.items():
            assert got.get(at, 0) == answer(select(queries.ALL[key]), g).count(), at


def test_random_graphs(spark):
    rnd = random.Random(3)
    for _ in range(2):
        triples = {(rnd.choice("ABCDE"), rnd.choice("abc"), rnd.choice("ABCDE")) for _ in range(12)}
        g = Graph.build(spark.createDataFrame(sorted(triples), tables.SCHEMA))
        for _ in range(3):
            terms = ["?x", "?y", "?z", "A", "B"]
            pats = list(dict.fromkeys((rnd.choice(terms[:4]), rnd.choice("abc"), rnd.choice(terms)) for _ in range(rnd.randint(1, 3))))
            q = parse(select(" · ".join(" ".join(p) for p in pats)))
            if not q.variables():
                continue
            expected = {tuple(dict(r)[v] for v in q.variables()) for r in baselines.brute(pats, triples)}
            for options in ({}, {"backend": "vectors"}, {"reduce_": "full", "plan": "cost"}, {"shadow_trim": False, "fuse_shadow": False}):
                assert rows(answer(q, g, **options)) == expected, (pats, options)


def test_full_reduction_is_exact(spark):
    g = toy_graph(spark)
    own = Answer(select("?x a ?y · ?x b ?w"), g, reduce_="full", root=("?x", {0: 0, 1: 1}))
    assert full_reducer(own.programs()[0]).ends
    got = {e: {tuple(r) for r in g.decode(m, ["row", "col"]).collect()} for e, m in own.bindings(own.programs()[0]).items()}
    assert got == {0: {("A", "C"), ("A", "E")}, 1: {("A", "B")}}
