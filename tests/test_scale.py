"""What keeps the work in proportion to the input and the answer: orders of joins, what is read and written."""

from pathlib import Path

import pytest
from pyspark.sql import functions as F

from bgpmat import baselines, engine, extensions, graph, measures, plans, queries, sharing, streaming
from bgpmat.engine import Answer, answer, select
from bgpmat.graph import Graph, toy_graph
from bgpmat.pattern import QueryGraph, parse
from test_engine import rows

# cells, distinct rows and columns of a graph in which 90,000 customers and 6,000 suppliers lie in 25 nations
LARGE = {
    "type": (1_200_000, 1_200_000, 6), "locatedIn": (96_000, 96_000, 25), "placedBy": (900_000, 900_000, 90_000), "filledBy": (3_500_000, 900_000, 6_000),
    "flagR": (1_200_000, 700_000, 120_000), "suppliedBy": (3_500_000, 120_000, 6_000),
}


@pytest.mark.parametrize(("engine", "key"), [
    ("matcher", "wl_d7"),
    ("matcher", "wl_w_c1"),
    ("explore", "wl_w_c1"),
    ("permuted", "wl_w_c1"),
    ("hashlocal", "wl_w_c1"),
    ("explore", "wl_d7"),
    ("hashlocal", "wl_d7"),
    ("permuted", "wl_d7"),
])
def test_no_pairs_of_all_that_lie_in_one_nation(engine, key):
    graph = Graph(None, "", {p: k for k, p in enumerate(LARGE, 1)}, LARGE, hubs={("type", "class:Customer"): 90_000, ("type", "class:Supplier"): 6_000})
    g = QueryGraph.of(parse(select(queries.ALL[key])))
    steps = [{e.s, e.o} for e in baselines._ordered(graph, g)]
    if engine == "hashlocal":
        steps = [{v for e in g.edges if e.s == star for v in (e.s, e.o)} for star in baselines._star_order(graph, g)]
    known = set()
    for step in steps:
        known |= step
        assert "?o" in known or not {"?c", "?s"} <= known, steps


def test_the_matcher_reads_the_labels_of_its_pattern(spark):
    g = toy_graph(spark)
    df = baselines.matcher(parse(select("?x b ?y · ?y b ?z")), g)
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    assert "explode" not in plan
    assert rows(df) == rows(answer(select("?x b ?y · ?y b ?z"), g))


def test_only_orders_that_are_asked_for_are_written(spark):
    g = toy_graph(spark, (("A", "b", "F"),))
    assert rows(baselines.permuted(parse(select("?x b ?y · ?y b ?z")), g)) == rows(answer(select("?x b ?y · ?y b ?z"), g))
    assert len(baselines._LAYOUTS[g.folder, g.version]) == 1
    baselines.six_orders(g)
    assert len(baselines._LAYOUTS[g.folder, g.version]) == 6


def test_joins_may_be_trees():
    cells, axes = dict.fromkeys(range(4), 20_000.0), {0: {"u": 1500.0, "i": 100.0}, 1: {"v": 1500.0, "i": 100.0}, 2: {"u": 1500.0, "j": 100.0}, 3: {"v": 1500.0, "j": 100.0}}
    order = plans.searched(cells, axes)
    assert sorted(order[:2]) in ([0, 2], [1, 3])
    assert sorted(order[2]) in ([0, 2], [1, 3])
    assert all(isinstance(e, int) for e in plans.searched(cells, axes, bushy=False))


def test_terms_are_looked_up_before_joins_that_expand(spark, monkeypatch):
    """Each term is found in a matrix, never in the pairs; same rows as when terms come last."""
    g = toy_graph(spark, tuple((f"{k}:{i}", p, "N:1") for k, p in (("C", "lives"), ("S", "sells")) for i in range(9)))
    q = parse(select("?c lives ?n · ?s sells ?n")).filter("?c", ">", "?s")
    late = rows(answer(q, g).select("c", "n", "s"))
    assert late == {(f"C:{c}", "N:1", f"S:{s}") for c in range(9) for s in range(c)}
    monkeypatch.setattr("bgpmat.engine.EARLY_ROWS", 0)
    own = Answer(q, g)
    assert {c for c in own.ids(["?c", "?n", "?s"], {"?c", "?s"}).columns if "#" in c} == {"?c#t", "?c#n", "?n#t", "?s#t", "?s#n"}
    assert own.frame().columns == ["c", "n", "s"]
    assert rows(own.frame()) == late


def test_users_of_equal_items_are_joined_by_both_items():
    graph = Graph(None, "", {"purchase": 1, "click": 2}, {"purchase": (120_000, 9_000, 100), "click": (120_000, 9_000, 100)})
    own = Answer(select(queries.ALL["wl_w_c3"]), graph)
    order = plans.join_order(own.programs()[0], graph, [e.id for e in own.g.edges], {})
    ends = {e.id: e.s for e in own.g.edges}
    assert len({ends[e] for e in order[:2]}) == len({ends[e] for e in order[2]}) == 1


def test_documents_and_pages_of_one_language_carry_their_terms():
    stats = {"lang": (300_000, 300_000, 4), "toxic": (100_000, 100_000, 2), "host": (60_000, 60_000, 500)}
    graph = Graph(None, "", {p: k for k, p in enumerate(stats, 1)}, stats, hubs={("toxic", "t:1"): 11_000})
    own = Answer(select(queries.ALL["wl_y3"]), graph)
    program = own.programs()[0]
    early = own._early([plans.expected(program, graph, [e.id for e in own.g.edges], {})], ["?d", "?l", "?w", "?h"])
    assert sorted(v for x in early.values() for v in x) == ["?d", "?h", "?l", "?w"]


def test_pairs_of_one_key_are_made_by_all_tasks(spark, monkeypatch):
    """One language has all documents and pages; same rows, and no task makes most of them."""
    stats = {"lang": (300_000, 300_000, 4), "toxic": (100_000, 100_000, 2), "host": (60_000, 60_000, 500)}
    graph = Graph(None, "", {p: k for k, p in enumerate(stats, 1)}, stats, hubs={("toxic", "t:1"): 11_000})
    own = Answer(select(queries.ALL["wl_y3"]), graph)
    sized = plans.expected(own.programs()[0], graph, [e.id for e in own.g.edges], {})
    order = plans.searched(*sized)
    tasks, slices, _ = engine.spreads(*sized, 100)(order[:-1], order[-1])
    assert tasks == 100 and 4 * slices >= 2 * tasks

    g = toy_graph(spark, tuple((f"{k}:{i}", p, "lang:en") for k, p in (("D", "said"), ("W", "shown")) for i in range(40)))
    q = select("?d said ?l · ?w shown ?l")
    plain = rows(answer(q, g))
    monkeypatch.setattr(engine, "SPREAD_ROWS", 0)
    monkeypatch.setattr(engine, "expected_rows", lambda cells, axes, part: 1e6 if len(part) > 1 else cells[part[0]])
    got = Answer(q, g).ids()
    made = [r["n"] for r in got.groupBy(F.spark_partition_id()).agg(F.count("*").alias("n")).collect()]
    assert rows(answer(q, g)) == plain and sum(made) == len(plain) == 1600
    assert max(made) < 1200 and "#slice" not in got.columns


def test_pairs_of_equal_items_are_dealt_to_all_tasks():
    """Few bytes make very many rows: tasks are not put together by bytes, and enough keys need no slices."""
    graph = Graph(None, "", {"purchase": 1, "click": 2}, {"purchase": (120_000, 9_000, 100), "click": (120_000, 9_000, 100)})
    own = Answer(select(queries.ALL["wl_w_c3"]), graph)
    sized = plans.expected(own.programs()[0], graph, [e.id for e in own.g.edges], {})
    order = plans.searched(*sized)
    deal = engine.spreads(*sized, 100)
    assert deal(order[:-1], order[-1])[:2] == (100, 1)
    assert deal(order[:1], order[1]) is None


def test_batches_are_counted_without_their_answers(spark):
    g = toy_graph(spark)
    terms = spark.createDataFrame([(t,) for t in "ABCDEE"] + [("no",)], "term string")
    for text in ("?x a ?y · ?x b ?z", "?x a ?y · ?u a ?y · ?u b D", "?x b ?y · ?u d E", "?x b ?y · ?u d A", "?x b ?y · ?y b ?z · ?x a ?z"):
        listed = extensions.batch(select(text), "?x", terms, g).groupBy("qid").agg(F.count("*").alias("n"))
        assert rows(extensions.batch_counts(select(text), "?x", terms, g)) == rows(listed), text


def test_answers_of_a_stream_are_made_once(spark, tmp_path, monkeypatch):
    """Edges that use new and old edges at every pattern; no answer is made twice, and none is dealt to be told from others."""
    edges = [(f"u{u}", p, f"i{i}") for u in range(4) for i in range(3) for p in ("view", "purchase") if (u + i) % 3 or p == "view"]
    for k in range(3):
        spark.createDataFrame(edges[k::3], "s string, p string, o string").coalesce(1).write.parquet(f"{tmp_path}/in/{k}")
    stream = spark.readStream.schema("s string, p string, o string").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/in")
    patterns = [("?u", "view", "?i"), ("?u", "purchase", "?i"), ("?v", "purchase", "?i")]
    met, made = streaming._met, []
    monkeypatch.setattr(streaming, "_met", lambda tables: made.append(met(tables).count()) or met(tables))
    got = [tuple(r) for r in streaming.incremental(stream, patterns, f"{tmp_path}/run").collect()]
    bought = {(s, o) for s, p, o in edges if p == "purchase"}
    assert sorted(got) == sorted((u, i, v) for u, i in bought for v, j in bought if i == j)
    assert sum(made) == len(got)


def test_loading_joins_the_terms_once(spark, monkeypatch):
    """Both layouts are sorted from coded cells, which do not stay."""
    own = type(spark.range(1))
    dealt, deal = [], own.repartitionByRange
    monkeypatch.setattr(own, "repartitionByRange", lambda df, *keys: dealt.append(df._jdf.queryExecution().optimizedPlan().toString()) or deal(df, *keys))
    g = Graph.build(spark.createDataFrame([("A", "b", "B"), ("B", "b", "C")], "s string, p string, o string"))
    assert len(dealt) == 3
    assert not any("Join" in plan for plan in dealt[1:])
    assert g.matrix("b").count() == g.matrix("b", True).count() == 2
    assert not (Path(g.folder) / "cells").exists()


def test_plans_make_once_what_they_have_in_common(spark, monkeypatch, tmp_path):
    """The joins that plans share are made once, each plan still makes its own last join; same rows, nothing stays stored."""
    monkeypatch.setitem(queries.ALL, "toy", "?x type A · ?y type B · ?x a ?y · ?y b ?z · ?x c ?z")
    edges = [(f"x{i}", "a", f"y{j}") for i in range(6) for j in range(6)] + [(f"y{j}", "b", f"z{j % 3}") for j in range(6)] + [(f"x{i}", "c", f"z{i % 3}") for i in range(6)]
    g = Graph.build(spark.createDataFrame([*edges, *((f"{v}{i}", "type", kind) for v, kind in ("xA", "yB") for i in range(5))], "s string, p string, o string"))
    monkeypatch.setattr(queries, "graph_of", lambda s, d: g)
    natural, joins, stored = engine.natural, [], []
    monkeypatch.setattr(engine, "natural", lambda a, b: joins.append(1) or natural(a, b))
    folder = sharing.shared_folder
    monkeypatch.setattr(sharing, "shared_folder", lambda s, what: stored.append(folder(s, what)) or stored[-1])
    got = rows(queries.plan_all_equal(spark, "", "toy"))
    q = QueryGraph.of(parse(select(queries.ALL["toy"])))
    n = len(list(plans.enumerate_plans(q, q.edges)))
    assert got == {(f"x{i}", f"y{j}", f"z{j % 3}") for i in range(5) for j in range(5) if i % 3 == j % 3}
    assert n < len(joins) < 4 * n
    assert stored and not any(Path(p).exists() for p in stored)


def test_recipes_tell_matrices_apart():
    """Plans of wl_d1 share the joins of their large matrices; a filter is part of the matrix that it is first put to."""
    graph = Graph(None, "", dict.fromkeys(("type", "contains", "suppliedBy", "filledBy"), 1), {"type": (170_000, 170_000, 6), "contains": (600_000, 150_000, 20_000), "suppliedBy": (450_000, 20_000, 1_000), "filledBy": (600_000, 150_000, 1_000)}, hubs={("type", "class:Order"): 150_000, ("type", "class:Part"): 20_000, ("type", "class:Supplier"): 1_000})
    text = select(queries.ALL["wl_d1"])
    q = QueryGraph.of(parse(text))
    own = [Answer(text, graph, root=p) for p in plans.enumerate_plans(q, q.edges)]
    shared = sharing.Shared(own)
    large = {k for k in shared.left if len(k) == 3 and {e for e, _ in k} == {3, 4, 5}}
    assert len(own) == 72 and 1 <= len(large) <= 8 and all(shared.left[k] >= sharing.SHARED_BY for k in shared.left)
    program = own[0].programs()[0].without_repeats()
    every = dict.fromkeys(range(len(program.steps)), 1)
    assert program.recipes(every) != program.recipes(every, {"?o"})


def test_the_scale_study_puts_all_queries_to_all_graphs(spark, monkeypatch):
    commerce = [("O:1", "type", "class:Order"), ("P:1", "type", "class:Part"), ("S:1", "type", "class:Supplier"), ("C:1", "type", "class:Customer"), ("O:1", "contains", "P:1"), ("P:1", "suppliedBy", "S:1"), ("O:1", "filledBy", "S:1"),
        ("O:1", "flagR", "P:1"), ("O:1", "flagA", "P:1"), ("O:1", "placedBy", "C:1"), ("C:1", "locatedIn", "N:7"), ("S:1", "locatedIn", "N:7"), ("C:1", "segment", "seg:A"), ("C:1", "name", "str:c"), ("C:1", "acctbal", "dec:1"),
        ("P:1", "name", "str:p"), ("N:7", "partOf", "R:2"), ("N:7", "type", "class:Nation")]
    g = Graph.build(spark.createDataFrame(commerce, "s string, p string, o string"))
    asked = []
    monkeypatch.setattr(queries, "graph_of", lambda s, d, profiles: asked.append(profiles) or g)
    got = rows(queries.QUERIES["wl_scale"](spark, ""))
    n = {k: 1 for k in ("wl_d1", "wl_d2", "wl_d3b", "wl_d7", "wl_s4", "wl_s5", "wl_s6")} | {"wl_d3": 0}
    assert got == {(k, name, x) for k, x in n.items() for name in ("commerce", "commerce_events", "all")}
    assert set(asked) == {("commerce",), ("commerce", "events"), ("commerce", "events", "docs", "web")}
    assert {k for k in queries.WORKLOADS if k.startswith(("wl_d", "wl_s"))} == set(n)


def test_a_graph_that_is_forgotten_leaves_no_files(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(graph.tables, "triples", lambda s, d, profiles: s.createDataFrame(graph.tables.TOY, graph.tables.SCHEMA))
    small, whole = (graph.graph_of(spark, str(tmp_path), p) for p in (("commerce",), ("commerce", "events")))
    local = lambda g: Path(g.folder.removeprefix("file:"))
    assert local(small).exists() and local(whole).exists()
    for _ in range(2):
        graph.forget(spark, str(tmp_path), ("commerce",))
    assert not local(small).exists() and whole.coo().count() == len(graph.tables.TOY)
    graph.forget(spark, str(tmp_path), ("commerce", "events"))


def test_a_made_answer_has_all_its_columns(spark):
    df = spark.range(3).withColumn("x", F.raise_error(F.lit("x is made")))
    with pytest.raises(Exception, match="x is made"):
        measures.made(df)
    assert measures.made(spark.range(3)) == 3 and measures.made(spark.range(0)) == 0
