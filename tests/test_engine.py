"""Programs run once, updates in any order, filters as values, parts that are not connected, stored paths, streams."""

import pytest
from pyspark.sql import functions as F

from bgpmat import baselines, engine, extensions, functions, queries, streaming
from bgpmat.backends import BACKENDS
from bgpmat.engine import Answer, answer, select
from bgpmat.graph import Graph, graph_of, toy_graph
from bgpmat.operators import algebra as alg
from bgpmat.pattern import parse
from bgpmat.sources import files, tables

SF = "/root/testdata/sf0.001"
TREE, CYCLE = "?x a ?y · ?y c ?z · ?x b ?w", "?x b ?y · ?y b ?z · ?x a ?z"


def rows(df):
    return {tuple(r) for r in df.collect()}


def named(g, df):
    return {tuple(r) for r in g.decode(df, ["row", "col"]).collect()}


def scans(df):
    """File scans in the plan before adaptive changes and reuse."""
    plan = df._jdf.queryExecution().sparkPlan().toString()
    return plan.count("FileScan")


def digest(df):
    return tuple(df.agg(F.count("*"), F.sum(F.xxhash64(*(F.col(f"`{c}`") for c in sorted(df.columns))).cast("decimal(38,0)"))).first())


CHAINS = [" · ".join(f"?x{k} next ?x{k + 1}" for k in range(n)) for n in (2, 5, 8)]


@pytest.mark.parametrize("patterns", [queries.ALL[k] for k in ("wl_d1", "wl_d3b", "wl_d7", "wl_w_c1")] + CHAINS)
def test_matrices_are_computed_once(spark, patterns):
    whole = Answer(select(patterns), graph_of(spark, SF), store_cells=0, keeps=None)
    program = whole.programs()[0]
    final = whole.ids()
    assert sum(scans(df) for _, df, _ in whole.stored) <= 2 * len(program.steps)  # each statement reads two matrices
    assert scans(final) <= 2 * len(program.ends)
    lean = Answer(select(patterns), graph_of(spark, SF), store_cells=0)
    assert scans(lean.ids()) + sum(scans(df) for _, df, _ in lean.stored) <= 2 * len(program.steps)
    assert digest(lean.ids()) == digest(final)
    whole.release()
    lean.release()


@pytest.mark.parametrize("key", ["wl_d7", "wl_w_f1", "wl_w_f4", "q_triangle_directed", "q_ground"])
def test_statements_that_are_left_out_change_no_answer(spark, key):
    g, text = graph_of(spark, SF), select(queries.ALL[key])
    whole = answer(text, g, keeps=None, fuse_shadow=False, store_cells=None)
    expected = digest(whole)
    for options in ({}, {"keeps": 0.0}, {"plan": "cost"}, {"reduce_": "full"}, {"backend": "vectors"}):
        got = answer(text, g, **options)
        assert got.columns == whole.columns
        assert digest(got) == expected, options


def test_an_empty_matrix_ends_the_run(spark):
    g = graph_of(spark, SF)
    own = Answer(select(queries.ALL["q_empty"]), g, store_cells=0, keeps=None)
    assert own.frame().isEmpty()
    assert own.stored[-1][2] == 0
    assert len(own.stored) < len(own.programs()[0].steps)
    own = Answer(select("?o placedBy C:1 · ?o neverSaid ?x"), g)
    assert own.frame().isEmpty()
    assert own.stored == []


def test_traces_of_the_worked_examples(spark):
    g = toy_graph(spark)
    tree = Answer(select(TREE), g, root=("?x", {0: 0, 1: 1, 2: 2}))
    assert tree.trace() == [("open", "a", 3), ("open", "c", 1), ("trim", "a", 1), ("open", "b", 1)]
    plain = Answer(select(CYCLE), g, root=("?x", {0: 0, 1: 1, 2: 2}), shadow_trim=False)
    program = plain.programs()[0]
    assert {e: named(g, m) for e, m in plain.bindings(program).items()} == {0: {("A", "B")}, 1: {("B", "D"), ("B", "E")}, 2: {("D", "E"), ("E", "A")}}
    own = alg.pick(alg.scale(alg.diag(spark.createDataFrame([(1,), (3,)], "idx long")), 2), spark.createDataFrame([(r, p, c) for r in (1, 2, 3) for c, p in enumerate((1, 2, 3), 1)], "row long, p int, col long"))
    assert rows(own) == {(1, 2), (3, 2)}


def _edges(spark, *triples):
    return spark.createDataFrame(list(triples), tables.SCHEMA)


def test_updates_in_any_order(spark):
    g, cut = toy_graph(spark), _edges(spark, ("C", "c", "D"))
    answer_ = {("A", "C", "D", "B")}
    assert rows(answer(select(TREE), g.updated(remove=cut))) == set()
    assert rows(answer(select(TREE), g.updated(remove=cut).updated(add=cut))) == answer_
    new = _edges(spark, ("Z", "a", "Y"), ("Y", "c", "X"), ("Z", "b", "W"))
    more = g.updated(add=new)
    both = answer_ | {("Z", "Y", "X", "W")}
    assert rows(answer(select(TREE), more.updated(remove=cut))) == both - answer_
    assert rows(answer(select(TREE), more.updated(remove=new))) == answer_
    again = more.updated(remove=new).updated(add=new).updated(add=new)
    assert rows(answer(select(TREE), again)) == both
    assert again.coo().count() == len(tables.TOY) + 3
    assert rows(again.triples()) == set(tables.TOY) | rows(new)
    assert again.stats["a"][0] == 4
    for name in BACKENDS:
        assert rows(answer(select(TREE), again, backend=name)) == both, name
    for name, run in baselines.BASELINES.items():  # the layouts of the graph before are not read
        assert rows(run(parse(select(TREE)), g)) == answer_, name
        assert rows(run(parse(select(TREE)), again)) == both, name


def test_a_graph_is_a_set(spark):
    g = Graph.build(_edges(spark, *tables.TOY, *tables.TOY))
    assert answer(select(TREE), g).count() == 1


def test_filters_are_values(spark):
    g = Graph.build(_edges(spark, ("P:1", "name", "str:7 seas"), ("P:2", "name", "str:d day"), ("P:3", "name", "str:it's \"x\""), ("P:1", "size", "int:3"), ("P:2", "size", "int:30"), ("P:3", "size", "int:9")))
    names = parse(select("?p name ?n"))
    for backend in BACKENDS:
        assert rows(answer(names.filter("?n", "regex", r"^\d"), g, backend=backend)) == {("P:1", "str:7 seas")}
    assert rows(answer(names.filter("?n", "=", "str:it's \"x\""), g)) == {("P:3", "str:it's \"x\"")}
    assert rows(answer(names.filter("?n", "prefix", "it's"), g)) == {("P:3", "str:it's \"x\"")}
    assert rows(answer(names.filter("?n", "in", ("' OR 1 = 1 --", "str:d day")), g)) == {("P:2", "str:d day")}
    assert rows(answer('SELECT ?p WHERE { ?p name ?n . ?p size ?z . FILTER(?z > 2 && ?z < 10 && regex(?n, "(seas|x\\")")) }', g)) == {("P:1",), ("P:3",)}
    assert rows(answer('SELECT ?p WHERE { ?p name "str:7 seas" . }', g)) == {("P:1",)}
    assert rows(answer('SELECT (count(DISTINCT ?n) AS ?k) WHERE { ?p name ?n . }', g)) == {(3,)}
    own = Answer(parse(select("?p size ?z · ?p name ?n")).filter("?z", ">", 5), g)
    got = {e: named(g, m) for e, m in own.bindings(own.programs()[0]).items()}  # the filter acts during the run
    assert got == {0: {("P:2", "int:30"), ("P:3", "int:9")}, 1: {("P:2", "str:d day"), ("P:3", "str:it's \"x\"")}}


def test_parts_that_are_not_connected(spark):
    g = toy_graph(spark)
    assert extensions.count_by_sums(select("?x a ?y · ?u b ?v"), g).first()[0] == 9
    got = rows(extensions.batch(select("?x a ?y · ?u d ?v"), "?x", ["A", "E", "no"], g))
    assert got == {("A", "C", "D", "E"), ("A", "E", "D", "E"), ("E", "D", "D", "E")}


def test_variable_labels(spark):
    g = toy_graph(spark)
    assert rows(answer(select("A ?p ?x"), g)) == {("b", "B"), ("a", "C"), ("a", "E")}
    for backend in BACKENDS:
        assert rows(answer(select("?x b ?y · ?y ?p ?z"), g, backend=backend)) == {("A", "B", "b", "D"), ("A", "B", "b", "E"), ("B", "D", "d", "E"), ("B", "E", "a", "D")}
    assert rows(answer(select("A ?p ?x · E ?p ?y"), g)) == {("a", "C", "D"), ("a", "E", "D")}
    with pytest.raises(ValueError, match="label or for a node"):
        answer(select("?x ?p ?y · ?p a ?z"), g)


def test_stored_paths(spark):
    g = toy_graph(spark)
    cache = extensions.PathCache(g)
    cache.materialise("a", "c")
    cache.materialise("b", "b", "d")
    for patterns in (TREE, "A a ?y · ?y c ?z", "?x b ?y · ?y b ?z · ?z d ?w · ?x a ?u", CYCLE, "?x a ?y · ?y c ?z · ?u d ?v", "?x a ?y · ?y c ?z · A b B", "?x a ?y · ?y c ?z · A b C"):
        got = extensions.answer_from_paths(select(patterns), cache)
        assert sorted(map(tuple, got.collect())) == sorted(map(tuple, answer(select(patterns), g).collect())), patterns
    q = parse(select("?x a ?y · ?y c ?z")).filter("?z", "=", "E")
    assert extensions.answer_from_paths(q, cache).isEmpty()


def test_triple_files_keep_every_term(spark, tmp_path):
    terms = ["plain", "two words", "a>b", 'say "x"', "line\nbreak", "back\\slash\\n", '"chat"@fr', '"1"^^<int>', "_:b0", "tab\tbed"]
    df = _edges(spark, *(("s", "p", t) for t in terms))
    files.write_ntriples(df, str(tmp_path / "t"))
    good, bad = files.read_ntriples(spark, str(tmp_path / "t"))
    assert {r["o"] for r in good.collect()} == set(terms)
    assert bad.isEmpty()


def test_functions_and_views(spark):
    functions.register(spark, toy_graph(spark), "toy")
    assert spark.sql("SELECT count(*) FROM toy_edge_a").first()[0] == 3
    got = spark.sql("SELECT term_kind(x) AS k, geomean(y) AS g FROM VALUES ('str:a:b', 2.0D), ('str:c', 8.0D), (null, -1.0D) t(x, y) GROUP BY term_kind(x)").collect()
    assert {(r["k"], r["g"] and round(r["g"], 6)) for r in got} == {("str", 4.0), (None, None)}
    assert rows(spark.sql("""SELECT t.* FROM VALUES ('<a> <b> "c d"@en .'), ('none'), (null) v(line), LATERAL ntriples_line(line) t""")) == {("<a>", "<b>", '"c d"@en')}


def test_streams_add_up(spark, tmp_path):
    edges = [("u1", "view", "i1"), ("u1", "purchase", "i1"), ("u2", "view", "i1"), ("u1", "view", "i1"), ("u2", "purchase", "i1"), ("u1", "view", "i2"), ("u3", "purchase", "i2")]
    for k, e in enumerate(edges):
        _edges(spark, e).coalesce(1).write.parquet(f"{tmp_path}/in/{k}")
    stream = lambda: spark.readStream.schema(tables.SCHEMA).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/in")
    patterns = [("?u", "view", "?i"), ("?v", "purchase", "?i")]
    got = [tuple(r) for r in streaming.incremental(stream(), patterns, f"{tmp_path}/run").collect()]
    whole = answer(select("?u view ?i · ?v purchase ?i"), Graph.build(_edges(spark, *edges))).select("u", "i", "v").collect()
    assert sorted(got) == sorted(map(tuple, whole))
    assert {tuple(r) for r in streaming.degrees(stream(), f"{tmp_path}/state").collect()} == {("u1", 4), ("u2", 2), ("u3", 1)}


def test_conditions_on_two_variables(spark):
    g = graph_of(spark, SF)
    got = answer(parse(select("?c locatedIn N:7 · ?c acctbal ?b")).filter("?b", "sql", "try_cast(substring({b}, 5) as double) > 0"), g).count()
    assert got == answer(parse(select("?c locatedIn N:7 · ?c acctbal ?b")).filter("?b", ">", 0), g).count()
    assert engine.STORE_CELLS > 0
