"""Every registered query of the engine, and its SQL."""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import baselines, extensions, functions, measures, streaming
from .engine import Answer, answer, select
from .graph import Graph, forget, graph_of, shared_folder, toy_graph
from .operators import algebra as alg
from .operators import relational as rel
from .pattern import Bgp, Filter, QueryGraph, parse
from .plans import enumerate_plans
from .sharing import Shared
from .sources import files, tables
from .workloads import EDGE_SQL, METHODS, WORKLOADS, all_triples_sql, edges_sql, oracle

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}
ALL = {**WORKLOADS, **METHODS}


def _add(key: str, fn: Query, sql: str | None = None) -> None:
    QUERIES[key] = fn
    if sql is not None:
        SQL[key] = sql


def _terms(g, df: DataFrame) -> DataFrame:
    """Pairs of ids as terms (s, o)."""
    return g.decode(df.select(F.col("row").alias("s"), F.col("col").alias("o")), ["s", "o"])


for _key, _p in ALL.items():
    _add(_key, lambda s, d, p=_p: answer(select(p), graph_of(s, d)), oracle(_p) if _key != "q_ground" else oracle("?n partOf R:2"))


# algebra: domains are all nations' customers, all parts of one brand
def _alg(fn) -> Query:
    return lambda s, d: fn(graph_of(s, d))


def _brand(g) -> DataFrame:
    return g.matrix("brand").where(F.col("col") == F.lit(g.id_of("brand:Brand#7") or 0)).select(F.col("row").alias("idx"))


_IN_BRAND = "SELECT 'P:' || p_partkey FROM part WHERE p_brand = 'Brand#7'"
_CONTAINS, _SUPPLIED = edges_sql("contains"), edges_sql("suppliedBy")
_add("alg_scale", _alg(lambda g: g.decode(alg.scaled(alg.scale(alg.diag(_brand(g)), g.preds["suppliedBy"])), ["idx", "p"], ("p",))), f"SELECT idx, 'suppliedBy' AS p FROM ({_IN_BRAND}) x(idx)")
_add("alg_pick", _alg(lambda g: _terms(g, alg.pick(alg.scale(alg.diag(_brand(g)), g.preds["suppliedBy"]), g.coo()))), f"SELECT * FROM ({_SUPPLIED}) WHERE s IN ({_IN_BRAND})")
_add("alg_pick_identity", _alg(lambda g: _terms(g, alg.pick(alg.scale(alg.ALL, g.preds["suppliedBy"]), g.coo()))), _SUPPLIED)
_add("alg_pick_transposed", _alg(lambda g: _terms(g, alg.pick(alg.scale(alg.diag(_brand(g)), g.preds["contains"]), alg.transpose(g.coo(True))))), f"SELECT o AS s, s AS o FROM ({_CONTAINS}) WHERE o IN ({_IN_BRAND})")
_add("alg_pick_cols", _alg(lambda g: _terms(g, alg.pick_cols(g.coo(), alg.scale(alg.diag(_brand(g)), g.preds["contains"])))), f"SELECT * FROM ({_CONTAINS}) WHERE o IN ({_IN_BRAND})")
_add("alg_keep_cols", _alg(lambda g: _terms(g, alg.keep_cols(g.matrix("contains"), alg.diag(_brand(g))))), SQL["alg_pick_cols"])
_add("alg_keep_rows", _alg(lambda g: _terms(g, alg.keep_rows(alg.diag(_brand(g)), g.matrix("suppliedBy")))), SQL["alg_pick"])
_add("alg_any", _alg(lambda g: g.decode(alg.any_rows(g.matrix("coBought")), ["idx"])), f"SELECT DISTINCT s AS idx FROM ({EDGE_SQL['coBought']}) x(s, o)")
_add("alg_any_cols", _alg(lambda g: g.decode(alg.any_cols(g.matrix("coBought")), ["idx"])), f"SELECT DISTINCT o AS idx FROM ({EDGE_SQL['coBought']}) x(s, o)")
_add("alg_diag", _alg(lambda g: g.decode(alg.diag(_brand(g)).idx, ["idx"])), f"SELECT idx FROM ({_IN_BRAND}) x(idx)")
_add("alg_one", _alg(lambda g: g.decode(alg.one(g.spark, g.id_of("N:7")), ["idx"])), "SELECT 'N:' || n_nationkey AS idx FROM nation WHERE n_nationkey = 7")
_add("alg_transpose", _alg(lambda g: _terms(g, alg.transpose(g.matrix("partOf")))), f"SELECT o AS s, s AS o FROM ({EDGE_SQL['partOf']}) x(s, o)")
_add("alg_select_rows", _alg(lambda g: g.decode(alg.select_rows(g.coo(), alg.diag(_brand(g))).select(F.col("row").alias("s"), "p", F.col("col").alias("o")), ["s", "p", "o"], ("p",))), f"SELECT * FROM ({all_triples_sql()}) WHERE s IN ({_IN_BRAND})")
_add("alg_select_cols", _alg(lambda g: g.decode(alg.select_cols(g.coo(), alg.diag(_brand(g))).select(F.col("row").alias("s"), "p", F.col("col").alias("o")), ["s", "p", "o"], ("p",))), f"SELECT * FROM ({all_triples_sql()}) WHERE o IN ({_IN_BRAND})")
_one = lambda m: m.withColumn("p", F.lit(1))
_add("alg_mxm_or_eq", _alg(lambda g: _terms(g, alg.mxm(_one(g.matrix("placedBy")), _one(g.matrix("locatedIn"))))), f"SELECT DISTINCT a.s, b.o FROM ({EDGE_SQL['placedBy']}) a(s, k), ({EDGE_SQL['locatedIn']}) b(k, o) WHERE a.k = b.k")
_add("alg_mxm_plus_times", _alg(lambda g: g.decode(alg.mxm(_one(alg.transpose(g.matrix("placedBy"))), _one(g.matrix("contains")), "plus_times").select(F.col("row").alias("s"), F.col("col").alias("o"), "v"), ["s", "o"], others=("v",))), f"SELECT a.o AS s, b.o AS o, count(*) AS v FROM ({EDGE_SQL['placedBy']}) a(k, o), ({_CONTAINS}) b(k, o) WHERE a.k = b.k GROUP BY a.o, b.o")
_add("sem_equal_nz", lambda s, d: s.sql("SELECT * FROM VALUES (0, 0), (0, 1), (1, 0), (1, 1), (1, 2), (2, 2) AS t(a, b)").withColumn("v", alg.equal_nz(F.col("a"), F.col("b"))), "SELECT a, b, CASE WHEN a = b AND a <> 0 THEN 1 ELSE 0 END AS v FROM (VALUES (0, 0), (0, 1), (1, 0), (1, 1), (1, 2), (2, 2)) t(a, b)")
for _axis in ("row", "col"):
    _add(f"alg_dim_apply_{_axis}", _alg(lambda g, x=_axis: _terms(g, alg.dim_apply(g.coo(), _brand(g).withColumn("p", F.lit(g.preds["suppliedBy" if x == "row" else "contains"])), x, small=False))), SQL["alg_pick" if _axis == "row" else "alg_pick_cols"])
_add("alg_pairs", _alg(lambda g: g.decode(alg.pairs(g.matrix("partOf"), "n", "r"), ["n", "r"])), f"SELECT s AS n, o AS r FROM ({EDGE_SQL['partOf']}) x(s, o)")
_add("meas_nnz", _alg(lambda g: alg.nnz(g.matrix("contains"))), f"SELECT count(*) AS nnz FROM ({_CONTAINS})")
_add("alg_pick_varpred", _alg(lambda g: extensions.variable_predicate("C:1", "?p", "?x", g)), f"SELECT p, o AS x FROM ({all_triples_sql()}) WHERE s = 'C:1'")
_add("sem_second_nz", lambda s, d: s.sql("SELECT * FROM VALUES (0, 0), (0, 1), (1, 0), (1, 1), (1, 2), (2, 2) AS t(a, b)").withColumn("v", alg.second_nz(F.col("a"), F.col("b"))), "SELECT a, b, CASE WHEN a <> 0 AND b <> 0 THEN b ELSE 0 END AS v FROM (VALUES (0, 0), (0, 1), (1, 0), (1, 1), (1, 2), (2, 2)) t(a, b)")
_TRIPLES = all_triples_sql()
_add("q_varpred", lambda s, d: answer(select("?x ?p N:7"), graph_of(s, d)), f"SELECT s AS x, p FROM ({_TRIPLES}) WHERE o = 'N:7'")
_add("q_varpred_within", lambda s, d: answer(select("?o placedBy C:1 · ?o ?p ?x · ?x suppliedBy ?s"), graph_of(s, d)), f"WITH t AS ({_TRIPLES}) SELECT a.s AS o, b.p, b.o AS x, c.o AS s FROM t a, t b, t c WHERE a.p = 'placedBy' AND a.o = 'C:1' AND b.s = a.s AND c.s = b.o AND c.p = 'suppliedBy'")
_add("q_varpred_shared", lambda s, d: answer(select("C:1 ?p ?x · C:2 ?p ?x"), graph_of(s, d)), f"WITH t AS ({_TRIPLES}) SELECT a.p, a.o AS x FROM t a, t b WHERE a.s = 'C:1' AND b.s = 'C:2' AND a.p = b.p AND a.o = b.o")
for _b in ("coo", "vectors", "dimscan", "sqltext"):
    _add(f"q_varpred_{_b}", lambda s, d, b=_b: answer(select("?o placedBy C:1 · ?o ?p ?x · ?x suppliedBy ?s"), graph_of(s, d), backend=b), SQL["q_varpred_within"])
_add("q_varpred_join", _alg(lambda g: extensions.variable_predicate_join(("C:1", "?p", "?x"), ("C:2", "?p", "?y"), g)), f"WITH t AS ({all_triples_sql()}) SELECT a.p, a.o AS x, b.o AS y FROM t a, t b WHERE a.s = 'C:1' AND b.s = 'C:2' AND a.p = b.p")

# dictionary and storage
_add("dict_nodes", _alg(lambda g: g.nodes()), f"WITH t AS ({all_triples_sql()}) SELECT row_number() OVER (ORDER BY term) AS id, term FROM (SELECT s AS term FROM t UNION SELECT o FROM t)")
_add("dict_preds", _alg(lambda g: g.pred_table().select(F.col("pid").cast("long").alias("pid"), "term")), f"SELECT row_number() OVER (ORDER BY p) AS pid, p AS term FROM (SELECT DISTINCT p FROM ({all_triples_sql()}))")
_add("dict_roundtrip", _alg(lambda g: g.decode(g.coo().select(F.col("row").alias("s"), "p", F.col("col").alias("o")), ["s", "p", "o"], ("p",))), f"SELECT * FROM ({all_triples_sql()})")
_add("store_coo", _alg(lambda g: g.coo().join(F.broadcast(g.pred_table()), F.col("p") == F.col("pid")).groupBy("term").agg(F.count("*").alias("n"))), f"SELECT p AS term, count(*) AS n FROM ({all_triples_sql()}) GROUP BY p")
_add("store_pred_matrix", _alg(lambda g: _terms(g, g.matrix("coBought"))), edges_sql("coBought"))
_NODE_SQL = f"WITH t AS ({_TRIPLES}), n AS (SELECT term, row_number() OVER (ORDER BY term) AS id FROM (SELECT s AS term FROM t UNION SELECT o FROM t))"
_add("store_blocks", _alg(lambda g: g.blocks(8).groupBy("block_row", "block_col").agg(F.count("*").alias("n"))), f"{_NODE_SQL} SELECT a.id % 8 AS block_row, b.id % 8 AS block_col, count(*) AS n FROM t JOIN n a ON t.s = a.term JOIN n b ON t.o = b.term GROUP BY ALL")
_add("store_set", lambda s, d: (lambda g: g.decode(g.coo().select(F.col("row").alias("s"), "p", F.col("col").alias("o")), ["s", "p", "o"], ("p",)))(Graph.build(tables.triples(s, d, ("docs",)).unionByName(tables.triples(s, d, ("docs",))))), " UNION ALL ".join(f"SELECT s, '{p}' AS p, o FROM ({edges_sql(p)})" for p in ("source", "quality", "toxic")) + " UNION ALL SELECT DISTINCT 'D:' || doc_id, 'lang', 'lang:' || lang FROM documents WHERE lang IS NOT NULL")

# methods under other choices; one oracle each
for _k in ("wl_w_f1", "wl_d7", "wl_w_c1"):
    for _b in ("coo", "perpred", "vectors", "dimscan", "sqltext"):
        _add(f"be_{_b}" + f"_{_k}", lambda s, d, b=_b, k=_k: answer(select(ALL[k]), graph_of(s, d), backend=b), SQL[_k])
    for _b in baselines.BASELINES:
        _add(f"base_{_b}" + f"_{_k}", lambda s, d, b=_b, k=_k: baselines.BASELINES[b](parse(select(ALL[k])), graph_of(s, d)), SQL[_k])
_add("q_tree_colmajor", lambda s, d: answer(select(ALL["wl_w_f1"]), graph_of(s, d), orient="col"), SQL["wl_w_f1"])
_add("q_cycle_shadowtrim", lambda s, d: answer(select(ALL["q_triangle_directed"]), graph_of(s, d), shadow_trim=True), SQL["q_triangle_directed"])
_add("q_cycle_plain", lambda s, d: answer(select(ALL["q_triangle_directed"]), graph_of(s, d), shadow_trim=False), SQL["q_triangle_directed"])
_add("q_no_trims", lambda s, d: answer(select(ALL["wl_w_f1"]), graph_of(s, d), reduce_="none"), SQL["wl_w_f1"])
_REDUCED = "?o flagR ?p · ?o flagA ?p · ?o placedBy ?c"
_add("q_full_reduced", lambda s, d: answer(select(_REDUCED), graph_of(s, d), reduce_="full"), oracle(_REDUCED))
_add("plan_choice", lambda s, d: answer(select(ALL["wl_w_f1"]), graph_of(s, d), plan="cost"), SQL["wl_w_f1"])
_add("res_assemble", lambda s, d: answer(select(ALL["q_tree_fig3"]), graph_of(s, d)), SQL["q_tree_fig3"])
_add("res_shadow_filter", lambda s, d: answer(select(ALL["q_triangle_directed"]), graph_of(s, d), fuse_shadow=False), SQL["q_triangle_directed"])


def plan_all_equal(spark: SparkSession, sf_dir: str, key: str = "wl_w_f1", most: int | None = None, at_once: int = 4) -> DataFrame:
    """The answer, if every plan gives the same rows; else an error that names the plans that do not. Plans are compared
    by number and hash sums of their rows, each in a job of its own, ``at_once`` of them at a time; a matrix or a join that
    several plans ask for is made once."""
    g, text = graph_of(spark, sf_dir), select(ALL[key])
    q = QueryGraph.of(parse(text))
    plans = list(enumerate_plans(q, q.components()[0], most))
    answers = [Answer(text, g, root=p) for p in plans]
    shared = Shared(answers)

    def digest(own: Answer) -> tuple:
        ids = own.ids()
        row_hash = F.xxhash64(*(F.col(f"`{c}`") for c in sorted(ids.columns)))
        parts = [F.sum(F.shiftrightunsigned(row_hash, bits).bitwiseAND((1 << 22) - 1)) for bits in (0, 22, 44)]
        out = tuple(ids.agg(F.count("*"), *parts).first())
        shared.done(own)
        own.release()
        return out

    try:
        with ThreadPoolExecutor(at_once) as pool:
            by_answer = dict(zip(shared.answers, pool.map(digest, shared.answers), strict=True))
    finally:
        shared.release()
    found = [by_answer[a] for a in answers]
    if len(set(found)) != 1:
        raise ValueError(f"{key}: plans differ: {[(plans[i], x) for i, x in enumerate(found) if x != found[0]]}")
    return Answer(text, g, root=plans[0]).frame()


_add("plan_all_equal", plan_all_equal, SQL["wl_w_f1"])
_add("wl_plans", lambda s, d: plan_all_equal(s, d, "wl_d3b"), SQL["wl_d3b"])
for _k in ("wl_d1", "wl_d7"):
    _add(f"wl_plans_{_k[3:]}", lambda s, d, k=_k: plan_all_equal(s, d, k), SQL[_k])
_FLAGSHIP = ALL["q_tree_fig3"] + " · ?z partOf ?v"
_add("bgp_flagship", lambda s, d: answer(select(_FLAGSHIP), graph_of(s, d), plan="cost"), oracle(_FLAGSHIP))
_add("api_builder", lambda s, d: Answer(Bgp(()).pattern("?o", "placedBy", "?c").pattern("?c", "locatedIn", "N:7"), graph_of(s, d)).frame(), oracle("?o placedBy ?c · ?c locatedIn N:7"))

# modifiers
_BAL = "?c locatedIn N:7 · ?c acctbal ?b"
_NUM = "CAST(substr({0}, 5) AS DECIMAL(18, 2))"


def _modified(patterns: str, what: str = "*", *filters: Filter, tail: str = "") -> Query:
    def run(s, d):
        q = parse(select(patterns, what) + f" {tail}")
        for f in filters:
            q = q.filter(f.var, f.op, f.value)
        return answer(q, graph_of(s, d))

    return run


_CHAIN_BAL = ALL["q_tree_chain"] + " · ?c acctbal ?b"
_add("mod_filter_num", _modified(_BAL, "*", Filter("?b", ">", 0.0)), oracle(_BAL, where="CAST(substr(b, 5) AS DOUBLE) > 0"))
_add("mod_filter_regex", _modified("?p name ?n · ?p brand brand:Brand#7", "*", Filter("?n", "regex", "^[a-m]")), oracle("?p name ?n · ?p brand brand:Brand#7", where="regexp_matches(substr(n, 5), '^[a-m]')"))
_add("mod_filter_str", _modified("?p brand ?b", "*", Filter("?b", "prefix", "Brand#2")), oracle("?p brand ?b", where="starts_with(b, 'brand:Brand#2')"))
_add("mod_filter_in", _modified("?c segment ?g", "*", Filter("?g", "in", ("seg:BUILDING", "seg:MACHINERY"))), oracle("?c segment ?g", where="g IN ('seg:BUILDING', 'seg:MACHINERY')"))
_MULTI = "?c locatedIn ?n · ?s locatedIn ?n · ?s type class:Supplier · ?c type class:Customer"
_add("mod_filter_multi", _modified(_MULTI, "*", Filter("?c", ">", "?s")), oracle(_MULTI, where="CAST(substr(c, 3) AS BIGINT) > CAST(substr(s, 3) AS BIGINT)"))
_add("mod_agg_count", _modified(ALL["q_tree_chain"], "(count(*) AS ?k)"), oracle(ALL["q_tree_chain"], "count(*) AS k"))
_add("mod_agg_group", _modified(ALL["q_tree_chain"], "?r (count(?o) AS ?k)", tail="GROUP BY ?r"), oracle(ALL["q_tree_chain"], "r, count(*) AS k", tail="GROUP BY r"))
for _f in ("sum", "min", "max"):
    _add(f"mod_agg_{_f}", _modified(_CHAIN_BAL, f"?r ({_f}(?b) AS ?k)", tail="GROUP BY ?r"), oracle(_CHAIN_BAL, f"r, {_f}({_NUM.format('b')}) AS k", tail="GROUP BY r"))
_add("mod_distinct", _modified(ALL["q_tree_chain"], "DISTINCT ?n ?r"), oracle(ALL["q_tree_chain"], "DISTINCT n, r"))
_add("mod_topk", _modified("?c locatedIn ?n · ?c segment ?g", "?c ?n", tail="ORDER BY ?n ?c LIMIT 10 OFFSET 5"), oracle("?c locatedIn ?n · ?c segment ?g", "c, n", tail="ORDER BY n, c LIMIT 10 OFFSET 5"))
_add("mod_agg_count_distinct", _modified(ALL["q_tree_chain"], "?r (count(DISTINCT ?c) AS ?k)", tail="GROUP BY ?r"), oracle(ALL["q_tree_chain"], "r, count(DISTINCT c) AS k", tail="GROUP BY r"))
_add("mod_filter_digit", _modified("?p name ?n · ?p size ?z", "*", Filter("?z", "regex", r"^\d$")), oracle("?p name ?n · ?p size ?z", where="regexp_matches(substr(z, 5), '^[0-9]$')"))
_add("mod_filter_quote", _modified("?p brand ?b", "*", Filter("?b", "!=", "it's \" a quote' or 1 = 1 --")), oracle("?p brand ?b"))
_add("mod_filter_text", lambda s, d: answer('SELECT ?c ?b WHERE { ?c locatedIn N:7 . ?c acctbal ?b . FILTER(?b > 0 && ?b <= 5000 && regex(?b, "^[0-9]+")) ?c segment ?g . FILTER(?g IN ("seg:BUILDING", "seg:MACHINERY")) }', graph_of(s, d)), oracle(_BAL + " · ?c segment ?g", "c, b", where="CAST(substr(b, 5) AS DOUBLE) > 0 AND CAST(substr(b, 5) AS DOUBLE) <= 5000 AND g IN ('seg:BUILDING', 'seg:MACHINERY')"))
for _b in ("coo", "vectors", "dimscan", "sqltext"):
    _add(f"mod_filter_{_b}", lambda s, d, b=_b: answer(parse(select(_BAL)).filter("?b", ">", 0.0), graph_of(s, d), backend=b), oracle(_BAL, where="CAST(substr(b, 5) AS DOUBLE) > 0"))
_add("mod_count_disconnected", _alg(lambda g: extensions.count_by_sums(select("?c locatedIn N:7 · ?n partOf R:2 · ?x segment ?g"), g)), oracle("?c locatedIn N:7 · ?n partOf R:2 · ?x segment ?g", "count(*) AS n"))
_add("mod_count_sumproduct", _alg(lambda g: extensions.count_by_sums(select(ALL["wl_b1"]), g)), oracle(ALL["wl_b1"], "count(*) AS n"))

# batches, updates, stored paths, extensions
_add("batch_star", lambda s, d: extensions.batch(select("?c locatedIn ?N · ?c type class:Customer · ?c segment ?g"), "?N", [f"N:{i}" for i in range(25)], graph_of(s, d)), oracle("?c locatedIn ?qid · ?c type class:Customer · ?c segment ?g"))
_add("batch_path", lambda s, d: extensions.batch(select("?o placedBy ?c · ?c locatedIn ?n · ?n partOf ?R"), "?R", [f"R:{i}" for i in range(5)], graph_of(s, d)), oracle("?o placedBy ?c · ?c locatedIn ?n · ?n partOf ?qid"))

_add("batch_disconnected", lambda s, d: extensions.batch(select("?c locatedIn ?N · ?c segment seg:BUILDING · ?x partOf R:2"), "?N", [f"N:{i}" for i in range(5)], graph_of(s, d)), oracle("?c locatedIn ?qid · ?c segment seg:BUILDING · ?x partOf R:2", where="qid IN ('N:0', 'N:1', 'N:2', 'N:3', 'N:4')"))
_add("batch_filtered", lambda s, d: extensions.batch(parse(select("?c locatedIn ?N · ?c acctbal ?b", "(count(?c) AS ?k)")).filter("?b", ">", 0.0), "?N", [f"N:{i}" for i in range(25)], graph_of(s, d)), oracle("?c locatedIn ?qid · ?c acctbal ?b", "qid, count(*) AS k", where="CAST(substr(b, 5) AS DOUBLE) > 0", tail="GROUP BY qid"))


def _batch_counts(template: str, slot: str, pred: str, axis: str) -> Query:
    def run(s, d):
        g = graph_of(s, d)
        terms = g.decode(g.matrix(pred).select(F.col(axis).alias("term")).distinct(), ["term"])
        return extensions.batch_counts(select(template), slot, terms, g)

    return run


_add("wl_batch_commerce", _batch_counts("?o placedBy ?C · ?o type class:Order", "?C", "placedBy", "col"), oracle("?o placedBy ?qid · ?o type class:Order", "qid, count(*) AS n", tail="GROUP BY qid"))
_add("wl_batch_events", _batch_counts("?u purchase ?I · ?u click ?j", "?I", "purchase", "col"), oracle("?u purchase ?qid · ?u click ?j", "qid, count(*) AS n", tail="GROUP BY qid"))
# the whole batches: (template, its patterns with the slot ?qid, label and axis of the slot's terms)
_BATCHES = {
    "commerce": (
        ("s4", ALL["wl_s4"].replace("N:7", "?qid"), "locatedIn", "col"), ("s5", ALL["wl_s5"].replace("C:1", "?qid"), "placedBy", "col"), ("s6", ALL["wl_s6"].replace("R:2", "?qid"), "partOf", "col"),
        ("f1", ALL["wl_w_f1"].replace("R:3", "?qid"), "partOf", "col"), ("l2", ALL["wl_w_l2"].replace("N:5", "?qid"), "locatedIn", "col"),
    ),
    "events": (("l3", ALL["wl_w_l3"].replace("I:7", "?qid"), "purchase", "col"), ("s4", ALL["wl_w_s4"].replace("I:3", "?qid"), "view", "col"), ("f5", ALL["wl_w_f5"].replace("I:7", "?qid"), "purchase", "col")),
}


def _batch_all(parts) -> Query:
    return lambda s, d: reduce(DataFrame.unionByName, (_batch_counts(p, "?qid", pred, axis)(s, d).select(F.lit(name).alias("template"), "qid", "n") for name, p, pred, axis in parts))


for _k, _parts in _BATCHES.items():
    _add(f"wl_batch_{_k}_all", _batch_all(_parts), " UNION ALL ".join(oracle(p, f"'{name}' AS template, qid, count(*) AS n", tail="GROUP BY qid") for name, p, _, _ in _parts))
_S4 = ALL["wl_s4"].replace("N:7", "?qid")
_add("batch_star_s4", lambda s, d: extensions.batch(select(_S4), "?qid", [f"N:{i}" for i in range(25)], graph_of(s, d)), oracle(_S4))
_NEW = [(f"O:{-i}", "placedBy", f"C:{i}") for i in range(1, 11)]
_NEW_SQL = EDGE_SQL["placedBy"] + " UNION " + " UNION ".join(f"SELECT '{s}', '{o}'" for s, _, o in _NEW)
_add("upd_insert", lambda s, d: answer(select(ALL["q_tree_chain"]), graph_of(s, d).updated(add=s.createDataFrame(_NEW, tables.SCHEMA))), oracle(ALL["q_tree_chain"], extra={"placedBy": f"SELECT * FROM ({_NEW_SQL}) x(s, o)"}))
def _placed(s: SparkSession, d: str, which: str) -> DataFrame:
    return s.read.parquet(f"{d}/orders.parquet").where(which).select(F.concat(F.lit("O:"), F.col("o_orderkey").cast("string")).alias("s"), F.lit("placedBy").alias("p"), F.concat(F.lit("C:"), F.col("o_custkey").cast("string")).alias("o"))


_UPDATED: dict[tuple[str, str], Graph] = {}


def _updated(s: SparkSession, d: str) -> Graph:
    """Even orders go, every fourth comes back, new ones with new terms come, half of which go again."""
    key = (s.sparkContext.applicationId, d)
    if key not in _UPDATED:
        new = s.createDataFrame(_NEW, tables.SCHEMA)
        g = graph_of(s, d).updated(remove=_placed(s, d, "o_orderkey % 2 = 0")).updated(add=_placed(s, d, "o_orderkey % 4 = 0"))
        _UPDATED[key] = g.updated(add=new).updated(remove=new.where("s in ('O:-1', 'O:-2', 'O:-3', 'O:-4', 'O:-5')"))
    return _UPDATED[key]


_LEFT = {"placedBy": f"SELECT * FROM (SELECT 'O:' || o_orderkey, 'C:' || o_custkey FROM orders WHERE o_orderkey % 2 <> 0 OR o_orderkey % 4 = 0 UNION {' UNION '.join(f"SELECT '{s}', '{o}'" for s, _, o in _NEW[5:])}) x(s, o)"}
_CHAIN_SQL = oracle(ALL["q_tree_chain"], extra=_LEFT)
_add("upd_delete", lambda s, d: answer(select(ALL["q_tree_chain"]), graph_of(s, d).updated(remove=_placed(s, d, "o_orderkey % 2 = 0"))), oracle(ALL["q_tree_chain"], extra={"placedBy": f"SELECT * FROM ({EDGE_SQL['placedBy']} WHERE o_orderkey % 2 <> 0) x(s, o)"}))
_add("upd_delete_insert", lambda s, d: answer(select(ALL["q_tree_chain"]), graph_of(s, d).updated(remove=_placed(s, d, "o_orderkey % 2 = 0")).updated(add=_placed(s, d, "o_orderkey % 2 = 0"))), oracle(ALL["q_tree_chain"]))
_add("upd_insert_delete", lambda s, d: (lambda new: answer(select(ALL["q_tree_chain"]), graph_of(s, d).updated(add=new).updated(remove=new)))(s.createDataFrame(_NEW, tables.SCHEMA)), oracle(ALL["q_tree_chain"]))
for _b in ("coo", "perpred", "vectors", "dimscan", "sqltext"):
    _add(f"upd_chain_{_b}", lambda s, d, b=_b: answer(select(ALL["q_tree_chain"]), _updated(s, d), backend=b), _CHAIN_SQL)
for _b in baselines.BASELINES:
    _add(f"upd_chain_{_b}", lambda s, d, b=_b: baselines.BASELINES[b](parse(select(ALL["q_tree_chain"])), _updated(s, d)), _CHAIN_SQL)
_add("upd_triples", lambda s, d: _updated(s, d).triples().where("p = 'placedBy'").select("s", "o"), _LEFT["placedBy"])


def pathcache(spark: SparkSession, sf_dir: str, patterns: str = ALL["q_tree_chain"]) -> DataFrame:
    """A query of which two patterns are read from a stored path."""
    cache = extensions.PathCache(graph_of(spark, sf_dir))
    cache.materialise("placedBy", "locatedIn")
    return extensions.answer_from_paths(select(patterns), cache)


def pathcache_long(spark: SparkSession, sf_dir: str) -> DataFrame:
    cache = extensions.PathCache(graph_of(spark, sf_dir))
    cache.materialise("placedBy", "locatedIn", "partOf")
    return extensions.answer_from_paths(select(ALL["wl_w_f1"]), cache)


_add("ext_pathcache", pathcache, SQL["q_tree_chain"])
_add("ext_pathcache_l5", lambda s, d: pathcache(s, d, ALL["wl_w_l5"]), SQL["wl_w_l5"])
_add("ext_pathcache_f1", lambda s, d: pathcache(s, d, ALL["wl_w_f1"]), SQL["wl_w_f1"])
_add("ext_pathcache_c1", lambda s, d: pathcache(s, d, ALL["wl_w_c1"]), SQL["wl_w_c1"])
_add("ext_pathcache_long", pathcache_long, SQL["wl_w_f1"])
_add("ext_optional", _alg(lambda g: extensions.optional(select("?d source ?x"), select("?d quality ?q"), g)), f"SELECT a.s AS d, a.o AS x, b.o AS q FROM ({edges_sql('source')}) a LEFT JOIN ({edges_sql('quality')}) b ON a.s = b.s")
_add("ext_union", _alg(lambda g: extensions.union([select("?x locatedIn N:7"), select("?x locatedIn N:8")], g)), f"SELECT DISTINCT s AS x FROM ({EDGE_SQL['locatedIn']}) e(s, o) WHERE o IN ('N:7', 'N:8')")
_add("ext_path", _alg(lambda g: extensions.reachable("next", g, "T:3-0")), f"WITH RECURSIVE e AS ({edges_sql('next')}), r AS (SELECT o FROM e WHERE s = 'T:3-0' UNION SELECT e.o FROM e JOIN r ON e.s = r.o) SELECT o AS x FROM r")

# measures
_add("meas_graph_stats", _alg(measures.graph_stats), f"WITH t AS ({all_triples_sql()}) SELECT (SELECT count(*) FROM t) AS triples, (SELECT count(*) FROM (SELECT s FROM t UNION SELECT o FROM t)) AS nodes, (SELECT count(DISTINCT p) FROM t) AS predicates")
_add("meas_pred_stats", _alg(measures.pred_stats), f"""WITH t AS ({all_triples_sql()}) SELECT predicate, nnz, n_subjects, n_objects, max_out, max_in FROM (SELECT p AS predicate, sum(c)::BIGINT AS nnz, count(*) AS n_subjects, max(c) AS max_out FROM (SELECT p, s, count(*) AS c FROM t GROUP BY p, s) GROUP BY p) JOIN (SELECT p AS predicate, count(*) AS n_objects, max(c) AS max_in FROM (SELECT p, o, count(*) AS c FROM t GROUP BY p, o) GROUP BY p) USING (predicate)""")
_add("meas_nnz_trace", lambda s, d: s.createDataFrame([(i, *x) for i, x in enumerate(Answer(select(ALL["wl_s4"]), graph_of(s, d), shadow_trim=False).trace())], "step int, statement string, label string, nnz long"))
_add("meas_phases", lambda s, d: s.createDataFrame(list(measures.phases(select(ALL["wl_s4"]), graph_of(s, d)).items()), "phase string, value double"))
_COMPARED = ("wl_s6", "wl_y1", "wl_b4")


def compared(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(query, engine, n): every back-end and comparator on one query of each class; the bench times the same runs."""
    g = graph_of(spark, sf_dir)
    parts = [measures.engines()[e](select(ALL[k]), g).agg(F.count("*").alias("n")).select(F.lit(k).alias("query"), F.lit(e).alias("engine"), "n") for k in _COMPARED for e in measures.engines()]
    return reduce(DataFrame.unionByName, parts)


_ENGINES = ", ".join(f"('{e}')" for e in measures.engines())
_add("wl_compare", compared, " UNION ALL ".join(f"SELECT '{k}' AS query, engine, (SELECT count(*) FROM ({SQL[k]})) AS n FROM (VALUES {_ENGINES}) e(engine)" for k in _COMPARED))
_add("wl_load", lambda s, d: measures.load_study(tables.triples(s, d, ("docs", "web")), s).select("store", "cells"), f"SELECT store, (SELECT count(*) FROM ({_TRIPLES}) WHERE substr(s, 1, 2) IN ('D:', 'W:', 'T:')) AS cells FROM (VALUES ('ours'), ('permuted'), ('hashlocal')) x(store)")
#: Graphs of the same tables, each with all triples of the one before; the queries by size are put to each.
_GROWING = {"commerce": ("commerce",), "commerce_events": ("commerce", "events"), "all": tuple(tables.PROFILES)}
_BY_SIZE = ("wl_d1", "wl_d2", "wl_d3", "wl_d3b", "wl_d7", "wl_s4", "wl_s5", "wl_s6")


def scale_study(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(query, graph, n): every data-intensive and selective query on every graph, its whole answer made in terms. A graph
    that no other query reads is removed before the next is loaded."""
    found = []
    for name, profiles in _GROWING.items():
        g = graph_of(spark, sf_dir, profiles)
        for k in _BY_SIZE:
            own = Answer(select(ALL[k]), g)
            found.append((k, name, measures.made(own.frame())))
            own.release()
        if profiles != tuple(tables.PROFILES):
            forget(spark, sf_dir, profiles)
    return spark.createDataFrame(found, "query string, graph string, n long")


_GRAPHS_SQL = ", ".join(f"('{name}')" for name in _GROWING)
_add("wl_scale", scale_study, " UNION ALL ".join(f"SELECT '{k}' AS query, graph, (SELECT count(*) FROM ({SQL[k]})) AS n FROM (VALUES {_GRAPHS_SQL}) x(graph)" for k in _BY_SIZE))
_add("meas_footprint", lambda s, d: s.createDataFrame(list(measures.footprint(graph_of(s, d)).items()), "part string, bytes long"))
_add("meas_geomean", lambda s, d: s.read.parquet(f"{d}/part.parquet").groupBy("p_brand").agg(F.round(F.exp(F.avg(F.log("p_size"))), 6).alias("g")), "SELECT p_brand, round(exp(avg(ln(p_size))), 6) AS g FROM part GROUP BY p_brand")

# surroundings
_add("src_table_mapping", lambda s, d: tables.triples(s, d), f"SELECT * FROM ({all_triples_sql()})")
_add("src_json_edges", lambda s, d: tables.triples(s, d, ("events",)), " UNION ALL ".join(f"SELECT s, '{p}' AS p, o FROM ({edges_sql(p)})" for p in ("view", "click", "purchase", "signup", "error")))
_add("src_links", lambda s, d: tables.links_to(tables.Tables(s, d)).distinct(), """SELECT DISTINCT 'W:' || page_id AS s, 'linksTo' AS p, unnest(regexp_extract_all(html, 'href="([^"]+)"', 1)) AS o FROM pages""")


def sink_roundtrip(spark: SparkSession, sf_dir: str, kind: str = "ntriples") -> DataFrame:
    path = shared_folder(spark, "sink")
    df = tables.triples(spark, sf_dir, ("web",))
    if kind == "ntriples":
        files.write_ntriples(df, path)
        return files.read_ntriples(spark, path)[0]
    files.write(df, path, kind)
    return {"csv": files.read_csv, "json": files.read_json, "parquet": files.read_parquet}[kind](spark, path)


_WEB_SQL = f"SELECT * FROM ({all_triples_sql()}) WHERE substr(s, 1, 2) IN ('W:', 'T:')"
_add("src_ntriples", sink_roundtrip, _WEB_SQL)
_add("sink_roundtrip", lambda s, d: sink_roundtrip(s, d, "json"), _WEB_SQL)
_add("src_csv", lambda s, d: sink_roundtrip(s, d, "csv"), _WEB_SQL)
_add("src_parquet", lambda s, d: sink_roundtrip(s, d, "parquet"), _WEB_SQL)
_add("op_range_join", rel.range_join, "SELECT o_orderkey, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey AND epoch(l_shipdate) BETWEEN epoch(o_orderdate) AND epoch(o_orderdate) + 604800 GROUP BY o_orderkey")
_add("op_asof", rel.asof, "SELECT p.event_id, max(v.ts) AS view_ts FROM events p LEFT JOIN events v ON v.event_type = 'view' AND v.user_id = p.user_id AND v.ts <= p.ts WHERE p.event_type = 'purchase' GROUP BY p.event_id")
_CN = "customer JOIN nation ON c_nationkey = n_nationkey"
_add("op_rollup", lambda s, d: rel.grouping(s, d, "rollup"), f"SELECT n_regionkey, c_mktsegment, count(*) AS n FROM {_CN} GROUP BY ROLLUP (n_regionkey, c_mktsegment)")
_add("op_cube", lambda s, d: rel.grouping(s, d, "cube"), f"SELECT n_regionkey, c_mktsegment, count(*) AS n FROM {_CN} GROUP BY CUBE (n_regionkey, c_mktsegment)")
_add("op_grouping_sets", lambda s, d: rel.grouping(s, d, "sets"), f"SELECT n_regionkey, c_mktsegment, count(*) AS n FROM {_CN} GROUP BY GROUPING SETS ((n_regionkey), (c_mktsegment), ())")
_add("op_win_rank", rel.window_rank, "SELECT p_brand, p_partkey, n, rank FROM (SELECT p_brand, p_partkey, n, (row_number() OVER (PARTITION BY p_brand ORDER BY n DESC, p_partkey))::INT AS rank FROM part JOIN (SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY 1) ON p_partkey = l_partkey) WHERE rank <= 3")
_add("op_win_lag", rel.window_lag, "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
_add("op_win_frame", rel.window_frame, "SELECT event_id, count(*) OVER w AS n, min(event_id) OVER w AS low FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)")
_ITEMS = "SELECT user_id, json_extract_string(props, '$.k') AS item FROM events WHERE event_type = '{}'"
for _k, _w in (("union", "UNION"), ("intersect", "INTERSECT"), ("except", "EXCEPT")):
    _add(f"op_{_k}", lambda s, d, k=_k: rel.set_op(s, d, k), f"{_ITEMS.format('view')} {_w} {_ITEMS.format('purchase')}")
_add("fn_string", lambda s, d: rel.scalar(s, d, "string"), "SELECT p_partkey, upper(p_name) AS up, substr(p_brand, 7, 9) AS no, length(p_name) AS n FROM part")
_add("fn_math", lambda s, d: rel.scalar(s, d, "math"), "SELECT p_partkey, abs(p_size - 25)::BIGINT AS a, floor(sqrt(p_size))::BIGINT AS r, (p_size % 7)::BIGINT AS m FROM part")
_add("fn_date", lambda s, d: rel.scalar(s, d, "date"), "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, day(o_orderdate) AS d FROM orders")
_add("fn_array", lambda s, d: rel.scalar(s, d, "array"), "SELECT l_orderkey, count(DISTINCT l_partkey) AS n, string_agg(DISTINCT l_partkey::VARCHAR, ',' ORDER BY l_partkey) AS parts FROM lineitem GROUP BY l_orderkey".replace("string_agg(DISTINCT l_partkey::VARCHAR, ',' ORDER BY l_partkey)", "array_to_string(list_sort(list(DISTINCT l_partkey)), ',')"))
_add("fn_map", lambda s, d: rel.scalar(s, d, "map"), "SELECT p_partkey, p_brand AS brand, p_type AS kind FROM part")
_add("fn_json", lambda s, d: rel.scalar(s, d, "json"), "SELECT event_id, json_extract_string(props, '$.k')::BIGINT AS k FROM events")
_add("op_bool_or", _alg(lambda g: g.decode(g.coo().groupBy("row").agg(F.bool_or(F.col("p") == g.preds["purchase"]).alias("b")).where("b").select(F.col("row").alias("x")), ["x"])), f"SELECT DISTINCT s AS x FROM ({EDGE_SQL['purchase']}) e(s, o)")

for _k, (_cond, _sql) in rel.FILTERS.items():
    _add(f"op_filter_{_k}", lambda s, d, k=_k: rel.filtered(s, d, k), f"SELECT p_partkey, p_size, p_brand FROM part WHERE {_sql}")
_add("op_project", rel.project, "SELECT o_orderkey, o_custkey FROM orders")
_add("op_semi", lambda s, d: rel.ordering(s, d, "left_semi"), "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)")
_add("op_anti", lambda s, d: rel.ordering(s, d, "left_anti"), "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_custkey IS NOT NULL)")
_add("op_join_natural", rel.natural, "SELECT s_suppkey, n_name, r_name FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
_add("op_join_hints", rel.hinted, "SELECT hint, count(*) AS n, sum(o_orderkey)::BIGINT AS keys FROM orders JOIN customer ON o_custkey = c_custkey, (VALUES ('broadcast'), ('merge'), ('shuffle_hash')) h(hint) GROUP BY hint")
_add("op_left", rel.left, "SELECT c_custkey, o_orderkey FROM customer LEFT JOIN orders ON o_custkey = c_custkey")
_add("op_cross", rel.cross, "SELECT r_regionkey, n_nationkey FROM region, nation")
_add("op_theta", rel.theta, "SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_regionkey < b.n_regionkey AND a.n_name > b.n_name")
_add("op_approx_distinct", _alg(lambda g: g.coo().groupBy("p").agg(F.approx_count_distinct("row").alias("n")).join(F.broadcast(g.pred_table()), F.col("p") == F.col("pid")).select("term", "n")))
_add("op_adjlist", _alg(lambda g: g.decode(g.matrix("suppliedBy").select(F.col("row").alias("s"), F.col("col").alias("o")), ["s", "o"]).groupBy("s").agg(F.array_join(F.array_sort(F.collect_set("o")), ",").alias("list"))), f"SELECT s, array_to_string(list_sort(list(o)), ',') AS list FROM ({_SUPPLIED}) GROUP BY s")
_add("udf_term_kind", _alg(lambda g: g.nodes().select(functions.term_kind("term").alias("kind")).groupBy("kind").agg(F.count("*").alias("n"))), f"WITH t AS ({_TRIPLES}) SELECT split_part(term, ':', 1) AS kind, count(*) AS n FROM (SELECT s AS term FROM t UNION SELECT o FROM t) GROUP BY 1")
_add("udaf_geomean", lambda s, d: s.read.parquet(f"{d}/part.parquet").groupBy("p_brand").agg(functions.geomean(F.col("p_size").cast("double")).alias("g")).select("p_brand", F.round("g", 6).alias("g")), SQL["meas_geomean"])


def ntriples_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = tables.triples(spark, sf_dir, ("web",)).select(F.format_string("<%s> <%s> <%s> .", "s", "p", "o").alias("line")).unionByName(spark.createDataFrame([("no triple",)], "line string"))
    spark.udtf.register("ntriples_line", functions.NTriplesLine)
    return spark.sql("SELECT t.s, t.p, t.o FROM {lines}, LATERAL ntriples_line(line) t", lines=lines)


_add("udtf_ntriples", ntriples_rows, f"SELECT '<' || s || '>' AS s, '<' || p || '>' AS p, '<' || o || '>' AS o FROM ({_WEB_SQL})")


def sql_views(spark: SparkSession, sf_dir: str) -> DataFrame:
    prefix = f"views_{abs(hash(sf_dir))}"
    functions.register(spark, graph_of(spark, sf_dir), prefix)
    return spark.sql(f"SELECT a.term AS n, b.term AS r FROM {prefix}_edge_partOf e JOIN {prefix}_nodes a ON e.row = a.id JOIN {prefix}_nodes b ON e.col = b.id WHERE term_kind(a.term) = 'N'")


_add("sql_views", sql_views, f"SELECT s AS n, o AS r FROM ({EDGE_SQL['partOf']}) x(s, o)")


# streams, against the same figures in one batch
def _stream(spark: SparkSession, sf_dir: str, fn, files: int | None = None) -> DataFrame:
    folder = shared_folder(spark, "stream")
    spark.read.parquet(f"{sf_dir}/events.parquet").repartition(4).write.parquet(f"{folder}/in")
    return fn(streaming.event_stream(spark, f"{folder}/in", files), folder)


def _windows(make, late: str, size: str) -> Query:
    return lambda s, d: _stream(s, d, lambda e, f: streaming.drained_windows(make(e, late), f, f"{f}/in", late, size))


_EVENTS_AT = "SELECT ts, time_bucket(INTERVAL 30 MINUTE, ts) AS half, time_bucket(INTERVAL 1 HOUR, ts) AS hour, user_id, event_type AS p FROM events WHERE ts IS NOT NULL"
_add("stream_tumbling", _windows(lambda e, late: streaming.windowed(e, "1 hour", late=late), "3650 days", "1 hour"), f'SELECT hour AS start, hour + INTERVAL 1 HOUR AS "end", p, count(*) AS n FROM ({_EVENTS_AT}) GROUP BY hour, p')
_add("stream_sliding", _windows(lambda e, late: streaming.windowed(e, "1 hour", "30 minutes", late), "1 day", "1 hour"), f'SELECT start, start + INTERVAL 1 HOUR AS "end", p, count(*) AS n FROM (SELECT half AS start, p FROM ({_EVENTS_AT}) UNION ALL SELECT half - INTERVAL 30 MINUTE, p FROM ({_EVENTS_AT})) GROUP BY start, p')
_SESSIONS = f"SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) <= INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM ({_EVENTS_AT}))"
_add("stream_session", _windows(lambda e, late: streaming.sessions(e, "30 minutes", late), "1 day", "30 minutes"), f"SELECT min(ts) AS start, max(ts) + INTERVAL 30 MINUTE AS \"end\", 'U:' || user_id AS s, count(*) AS n FROM ({_SESSIONS}) GROUP BY user_id, k")
_add("stream_pattern", lambda s, d: _stream(s, d, lambda e, f: streaming.drained(streaming.followed(e, "view", "click", "12 hours", late="3650 days"), f)), "SELECT 'U:' || a.user_id AS s, 'I:' || json_extract_string(a.props, '$.k') AS o, a.ts AS t1, b.ts AS t2 FROM events a JOIN events b ON a.user_id = b.user_id AND json_extract_string(a.props, '$.k') = json_extract_string(b.props, '$.k') AND a.event_type = 'view' AND b.event_type = 'click' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 12 HOUR")
_GROWN = "?u view ?i · ?u purchase ?i · ?v purchase ?i"
_add("stream_incremental", lambda s, d: _stream(s, d, lambda e, f: streaming.incremental(e, [tuple(p.split()) for p in _GROWN.split(" · ")], f), 1), oracle(_GROWN))
_add("stream_state", lambda s, d: _stream(s, d, streaming.degrees, 1), "SELECT 'U:' || user_id AS s, count(*) AS degree FROM events GROUP BY user_id")
_add("stream_dedup", lambda s, d: _stream(s, d, lambda e, f: streaming.drained(streaming.deduplicated(e, "3650 days").select("s", "p", "o"), f)), SQL["src_json_edges"])


def stream_insert(spark: SparkSession, sf_dir: str) -> DataFrame:
    def run(edges, folder):
        streaming.insert(edges, f"{folder}/store", f"{folder}/state")
        return spark.read.schema(tables.SCHEMA).parquet(f"{folder}/store")

    return _stream(spark, sf_dir, run)


_add("stream_insert", stream_insert, SQL["src_json_edges"])
_add("toy_answer", lambda s, d: answer(select("?x a ?y · ?y c ?z · ?x b ?w"), toy_graph(s)), "SELECT 'A' AS x, 'C' AS y, 'D' AS z, 'B' AS w")
