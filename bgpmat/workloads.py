"""The experiment workloads on the given tables: patterns by key. ``·`` parts the patterns of one query."""

from __future__ import annotations

WORKLOADS = {
    # data-intensive
    "wl_d1": "?o type class:Order · ?p type class:Part · ?s type class:Supplier · ?o contains ?p · ?p suppliedBy ?s · ?o filledBy ?s",
    "wl_d2": "?p type class:Part · ?p name ?n",
    "wl_d3": "?o type class:Order · ?p type class:Part · ?o flagR ?p · ?o flagA ?p · ?o flagN ?p · ?o placedBy ?c",
    "wl_d3b": "?o type class:Order · ?p type class:Part · ?o flagR ?p · ?o flagA ?p · ?o placedBy ?c",
    "wl_d7": "?c type class:Customer · ?s type class:Supplier · ?o placedBy ?c · ?c locatedIn ?n · ?o filledBy ?s · ?s locatedIn ?n",
    # selective
    "wl_s4": "?c locatedIn N:7 · ?c type class:Customer · ?c segment ?g · ?c name ?m · ?c acctbal ?b",
    "wl_s5": "?o placedBy C:1 · ?o type class:Order",
    "wl_s6": "?n partOf R:2 · ?n type class:Nation · ?s locatedIn ?n · ?s type class:Supplier",
    # heterogeneous
    "wl_y1": "?d source src:src3 · ?d quality q:0",
    "wl_y2": "?t inConv V:3 · ?t role role:user · ?t next ?u · ?u role ?r",
    "wl_y3": "?d lang ?l · ?w lang ?l · ?d toxic t:1 · ?w host ?h",
    "wl_y4": "?a source ?x · ?b source ?x · ?a toxic t:1 · ?b quality q:0",
    # stars
    "wl_w_s1": "?o contains ?p · ?o placedBy ?c · ?o priority prio:1-URGENT · ?o status st:F",
    "wl_w_s2": "?c segment seg:BUILDING · ?c locatedIn N:3 · ?c name ?m",
    "wl_w_s3": "?p brand brand:Brand#7 · ?p ptype ptype:PROMO · ?p size ?z",
    "wl_w_s4": "?u view I:3 · ?u click ?a · ?u error ?b",
    "wl_w_s5": "?d lang lang:fr · ?d source src:src3 · ?d quality ?q",
    "wl_w_s6": "?w host ?h · ?w lang lang:de",
    "wl_w_s7": "?o placedBy C:1 · ?o status ?s",
    # linear
    "wl_w_l1": "?c locatedIn ?n · ?n partOf R:3",
    "wl_w_l2": "?o placedBy ?c · ?c locatedIn N:5",
    "wl_w_l3": "?u purchase I:7 · ?u click ?j",
    "wl_w_l4": "?o contains P:5 · ?o placedBy ?c",
    "wl_w_l5": "?o placedBy ?c · ?c locatedIn ?n · ?n partOf R:1",
    # snowflakes
    "wl_w_f1": "?o placedBy ?c · ?c segment seg:BUILDING · ?c locatedIn ?n · ?n partOf R:3 · ?o contains ?p · ?p brand brand:Brand#7",
    "wl_w_f2": "?p brand brand:Brand#7 · ?p size ?z · ?p suppliedBy ?s · ?s locatedIn ?n · ?n name ?m",
    "wl_w_f3": "?o priority prio:1-URGENT · ?o contains ?p · ?p ptype ptype:PROMO · ?p suppliedBy ?s · ?s locatedIn N:7",
    "wl_w_f4": "?t next ?u · ?t role role:user · ?u role ?r · ?t inConv V:3 · ?u inConv ?v",
    "wl_w_f5": "?u purchase I:7 · ?u view ?i · ?v view ?i · ?v error I:9",
    # complex
    "wl_w_c1": "?o flagR ?p · ?p suppliedBy ?s · ?o filledBy ?s · ?o placedBy ?c · ?c locatedIn ?n · ?s locatedIn ?n",
    "wl_w_c2": "?u view ?i · ?u purchase ?i · ?v view ?i · ?v purchase ?i",
    "wl_w_c3": "?u purchase ?i · ?v purchase ?i · ?u click ?j · ?v click ?j",
    # shapes of real logs
    "wl_b1": "?a flagA ?p · ?b flagR ?p",
    "wl_b2": "?p brand ?b · ?p ptype ?t · ?p size ?z · ?p name ?n",
    "wl_b3": "?c type class:Customer · ?c segment ?g · ?c locatedIn ?n · ?c name ?m · ?c acctbal ?b",
    "wl_b4": "?o placedBy C:1 · ?o contains ?p · ?p suppliedBy ?s",
    "wl_b5": "?t inConv V:3",
}

METHODS = {
    "q_single_edge": "?x placedBy ?y",
    "q_tree_fig3": "?x placedBy ?y · ?y locatedIn ?z · ?x filledBy ?w",
    "q_tree_star": "?c segment ?g · ?c locatedIn ?n · ?c name ?m",
    "q_tree_chain": "?o placedBy ?c · ?c locatedIn ?n · ?n partOf ?r",
    "q_tree_inverse": "?n partOf ?r · ?c locatedIn ?n · ?o placedBy ?c",
    "q_tree_deep": "?r1 next ?r2 · ?r2 next ?r3 · ?r3 role ?x · ?r2 role ?y · ?r1 inConv ?v",
    "q_const_first": "C:1 locatedIn ?n · ?n partOf ?r",
    "q_const_later": "?o placedBy ?c · ?c locatedIn N:7 · ?o priority prio:1-URGENT",
    "q_const_object": "?c segment seg:BUILDING",
    "q_const_subject": "O:1 contains ?p",
    "q_const_mid": "?x locatedIn N:7 · N:7 partOf ?r",
    "q_triangle": "?o contains ?p · ?p suppliedBy ?s · ?o filledBy ?s",
    "q_triangle_directed": "?x coBought ?y · ?y coBought ?z · ?z coBought ?x",
    "q_cycle_fig5": "?x coBought ?y · ?y coBought ?z · ?x coBought ?z",
    "q_4cycle": "?o placedBy ?c · ?c locatedIn ?n · ?o filledBy ?s · ?s locatedIn ?n",
    "q_mutual": "?x coBought ?y · ?y coBought ?x",
    "q_parallel_edges": "?o contains ?p · ?o flagR ?p",
    "q_selfloop": "?x coBought ?x",
    "q_empty": "?x placedBy ?y · ?y placedBy ?z",
    "q_disconnected": "?c locatedIn N:7 · ?n partOf R:2",
    "q_ground": "C:1 type class:Customer · ?n partOf R:2",
}

# The edges of each predicate as SQL over the base tables, for the oracles alone.
_TYPES = " UNION ALL ".join(f"SELECT '{x}:' || {k}, 'class:{c}' FROM {t}" for x, k, c, t in (("C", "c_custkey", "Customer", "customer"), ("S", "s_suppkey", "Supplier", "supplier"), ("P", "p_partkey", "Part", "part"), ("O", "o_orderkey", "Order", "orders"), ("N", "n_nationkey", "Nation", "nation"), ("R", "r_regionkey", "Region", "region")))
_EVENT = "SELECT DISTINCT 'U:' || user_id, 'I:' || json_extract_string(props, '$.k') FROM events WHERE event_type = '{}'"
_FLAG = "SELECT DISTINCT 'O:' || l_orderkey, 'P:' || l_partkey FROM lineitem WHERE l_returnflag = '{}'"
EDGE_SQL = {
    "type": _TYPES,
    "partOf": "SELECT 'N:' || n_nationkey, 'R:' || n_regionkey FROM nation",
    "locatedIn": "SELECT 'C:' || c_custkey, 'N:' || c_nationkey FROM customer UNION ALL SELECT 'S:' || s_suppkey, 'N:' || s_nationkey FROM supplier",
    "placedBy": "SELECT 'O:' || o_orderkey, 'C:' || o_custkey FROM orders",
    "contains": "SELECT DISTINCT 'O:' || l_orderkey, 'P:' || l_partkey FROM lineitem",
    "filledBy": "SELECT DISTINCT 'O:' || l_orderkey, 'S:' || l_suppkey FROM lineitem",
    "suppliedBy": "SELECT DISTINCT 'P:' || l_partkey, 'S:' || l_suppkey FROM lineitem",
    "coBought": "SELECT DISTINCT 'P:' || a.l_partkey, 'P:' || b.l_partkey FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_returnflag = 'R' AND b.l_returnflag = 'R' AND a.l_linenumber < b.l_linenumber AND a.l_partkey <> b.l_partkey",
    "segment": "SELECT 'C:' || c_custkey, 'seg:' || c_mktsegment FROM customer",
    "acctbal": "SELECT 'C:' || c_custkey, 'dec:' || c_acctbal FROM customer",
    "name": "SELECT 'C:' || c_custkey, 'str:' || c_name FROM customer UNION ALL SELECT 'P:' || p_partkey, 'str:' || p_name FROM part UNION ALL SELECT 'S:' || s_suppkey, 'str:' || s_name FROM supplier UNION ALL SELECT 'N:' || n_nationkey, 'str:' || n_name FROM nation",
    "brand": "SELECT 'P:' || p_partkey, 'brand:' || p_brand FROM part",
    "ptype": "SELECT 'P:' || p_partkey, 'ptype:' || p_type FROM part",
    "size": "SELECT 'P:' || p_partkey, 'int:' || p_size FROM part",
    "priority": "SELECT 'O:' || o_orderkey, 'prio:' || o_orderpriority FROM orders",
    "status": "SELECT 'O:' || o_orderkey, 'st:' || o_orderstatus FROM orders",
    "lang": "SELECT 'D:' || doc_id, 'lang:' || lang FROM documents WHERE lang IS NOT NULL UNION ALL SELECT 'W:' || page_id, 'lang:' || regexp_extract(url, 'https?://[^/]+/([a-z]+)/', 1) FROM pages",
    "source": "SELECT 'D:' || doc_id, 'src:' || source FROM documents WHERE source IS NOT NULL",
    "quality": "SELECT 'D:' || doc_id, 'q:' || quality FROM labels",
    "toxic": "SELECT 'D:' || doc_id, 't:' || toxic FROM labels",
    "host": "SELECT 'W:' || page_id, 'host:' || regexp_extract(url, 'https?://([^/]+)', 1) FROM pages",
    "inConv": "SELECT 'T:' || conv_id || '-' || turn, 'V:' || conv_id FROM conversations",
    "role": "SELECT 'T:' || conv_id || '-' || turn, 'role:' || role FROM conversations",
    "next": "SELECT 'T:' || a.conv_id || '-' || a.turn, 'T:' || b.conv_id || '-' || b.turn FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1",
    **{f"flag{x}": _FLAG.format(x) for x in "ANR"},
    **{x: _EVENT.format(x) for x in ("view", "click", "purchase", "signup", "error")},
}


def edges_sql(pred: str) -> str:
    return f"SELECT DISTINCT s, o FROM ({EDGE_SQL[pred]}) x(s, o)"


def all_triples_sql() -> str:
    return " UNION ALL ".join(f"SELECT s, '{p}' AS p, o FROM ({edges_sql(p)})" for p in EDGE_SQL)


def oracle(patterns: str, what: str | None = None, where: str = "", tail: str = "", extra: dict[str, str] | None = None) -> str:
    """The plain conjunctive join over the base tables. ``what`` and ``where`` may use the variables as columns."""
    first: dict[str, str] = {}
    froms, tests = [], []
    for i, text in enumerate(p.split() for p in patterns.split("·")):
        s, p, o = text
        froms.append(f"({(extra or {}).get(p) or edges_sql(p)}) e{i}")
        for side, t in (("s", s), ("o", o)):
            ref = f"e{i}.{side}"
            if not t.startswith("?"):
                tests.append(f"{ref} = '{t}'")
            elif t[1:] in first:
                tests.append(f"{ref} = {first[t[1:]]}")
            else:
                first[t[1:]] = ref
    cols = ", ".join(f"{r} AS {v}" for v, r in first.items()) or "1 AS _one"
    body = f"SELECT {cols} FROM {', '.join(froms)}" + (f" WHERE {' AND '.join(tests)}" if tests else "")
    return f"SELECT {what or '*'} FROM ({body}) q" + (f" WHERE {where}" if where else "") + (f" {tail}" if tail else "")
