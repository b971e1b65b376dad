"""The given tables as labelled graphs: one set of (s, p, o) string triples for each profile."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A toy graph of eight edges with known answers.
TOY = [("A", "b", "B"), ("A", "a", "C"), ("A", "a", "E"), ("B", "b", "D"), ("B", "b", "E"), ("C", "c", "D"), ("D", "d", "E"), ("E", "a", "D")]
SCHEMA = "s string, p string, o string"


def toy(spark: SparkSession, extra: list[tuple[str, str, str]] = ()) -> DataFrame:
    return spark.createDataFrame([*TOY, *extra], SCHEMA)


def _key(prefix: str, col: str | Column) -> Column:
    return F.concat(F.lit(prefix), (F.col(col) if isinstance(col, str) else col).cast("string"))


def _map(df: DataFrame, subject: Column, edges: dict[str, Column]) -> DataFrame:
    """One scan: every row gives one triple for each predicate; null objects give none."""
    pairs = F.array(*(F.struct(F.lit(p).alias("p"), o.alias("o")) for p, o in edges.items()))
    return df.select(subject.alias("s"), F.explode(pairs).alias("e")).select("s", "e.p", "e.o").where("s is not null and o is not null")


class Tables:
    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.dir = spark, sf_dir

    def __getattr__(self, name: str) -> DataFrame:
        return self.spark.read.parquet(f"{self.dir}/{name}.parquet")


def commerce(t: Tables) -> list[DataFrame]:
    line = t.lineitem.select("l_orderkey", "l_partkey", "l_suppkey", "l_returnflag")
    order, part, supp = (_key(x, c) for x, c in (("O:", "l_orderkey"), ("P:", "l_partkey"), ("S:", "l_suppkey")))
    links = F.array(
        F.struct(order.alias("s"), F.lit("contains").alias("p"), part.alias("o")), F.struct(order.alias("s"), F.lit("filledBy").alias("p"), supp.alias("o")),
        F.struct(part.alias("s"), F.lit("suppliedBy").alias("p"), supp.alias("o")), F.struct(order.alias("s"), F.concat(F.lit("flag"), "l_returnflag").alias("p"), part.alias("o")),
    )
    r = t.lineitem.where("l_returnflag = 'R'")
    a, b = (r.select(F.col("l_orderkey").alias("k"), F.col("l_partkey").alias(f"{x}p"), F.col("l_linenumber").alias(f"{x}n")) for x in "ab")
    co = a.join(b, "k").where("an < bn and ap <> bp").select(_key("P:", "ap").alias("s"), F.lit("coBought").alias("p"), _key("P:", "bp").alias("o"))
    kind = lambda c: F.lit(f"class:{c}")
    return [
        _map(t.region, _key("R:", "r_regionkey"), {"type": kind("Region")}),
        _map(t.nation, _key("N:", "n_nationkey"), {"type": kind("Nation"), "partOf": _key("R:", "n_regionkey"), "name": _key("str:", "n_name")}),
        _map(t.customer, _key("C:", "c_custkey"), {"type": kind("Customer"), "locatedIn": _key("N:", "c_nationkey"), "segment": _key("seg:", "c_mktsegment"), "acctbal": _key("dec:", "c_acctbal"), "name": _key("str:", "c_name")}),
        _map(t.supplier, _key("S:", "s_suppkey"), {"type": kind("Supplier"), "locatedIn": _key("N:", "s_nationkey"), "name": _key("str:", "s_name")}),
        _map(t.part, _key("P:", "p_partkey"), {"type": kind("Part"), "brand": _key("brand:", "p_brand"), "ptype": _key("ptype:", "p_type"), "size": _key("int:", "p_size"), "name": _key("str:", "p_name")}),
        _map(t.orders, _key("O:", "o_orderkey"), {"type": kind("Order"), "placedBy": _key("C:", "o_custkey"), "priority": _key("prio:", "o_orderpriority"), "status": _key("st:", "o_orderstatus")}),
        line.select(F.explode(links).alias("e")).select("e.s", "e.p", "e.o"),
        co,
    ]


def events(t: Tables) -> list[DataFrame]:
    item = F.get_json_object("props", "$.k")
    return [t.events.select(_key("U:", "user_id").alias("s"), F.col("event_type").alias("p"), _key("I:", item).alias("o")).where("o is not null")]


def docs(t: Tables) -> list[DataFrame]:
    return [
        _map(t.documents, _key("D:", "doc_id"), {"lang": _key("lang:", "lang"), "source": _key("src:", "source")}),
        _map(t.labels, _key("D:", "doc_id"), {"quality": _key("q:", "quality"), "toxic": _key("t:", "toxic")}),
    ]


def web(t: Tables) -> list[DataFrame]:
    turn = lambda n: F.concat(F.lit("T:"), F.col("conv_id").cast("string"), F.lit("-"), n.cast("string"))
    c = t.conversations.select("conv_id", "turn", "role")
    after = c.select("conv_id", (F.col("turn") - 1).alias("turn"))
    return [
        _map(t.pages, _key("W:", "page_id"), {"lang": _key("lang:", F.regexp_extract("url", "https?://[^/]+/([a-z]+)/", 1)), "host": _key("host:", F.regexp_extract("url", "https?://([^/]+)", 1))}),
        _map(c, turn(F.col("turn")), {"inConv": _key("V:", "conv_id"), "role": _key("role:", "role")}),
        c.join(after, ["conv_id", "turn"]).select(turn(F.col("turn")).alias("s"), F.lit("next").alias("p"), turn(F.col("turn") + 1).alias("o")),
    ]


PROFILES = {"commerce": commerce, "events": events, "docs": docs, "web": web}


def links_to(t: Tables) -> DataFrame:
    """Page to every path that its HTML links to."""
    hrefs = F.regexp_extract_all("html", F.lit('href="([^"]+)"'), 1)
    return t.pages.select(_key("W:", "page_id").alias("s"), F.lit("linksTo").alias("p"), F.explode(hrefs).alias("o"))


def triples(spark: SparkSession, sf_dir: str, profiles: tuple[str, ...] = tuple(PROFILES)) -> DataFrame:
    """The set of triples of the profiles. One shuffle: it is what set semantics costs."""
    t = Tables(spark, sf_dir)
    parts = [df.select("s", "p", "o") for name in profiles for df in PROFILES[name](t)]
    out = parts[0]
    for df in parts[1:]:
        out = out.unionByName(df)
    return out.distinct()
