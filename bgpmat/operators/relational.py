"""Operators around the engine on the given tables: joins, aggregates, windows, sets, scalars."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def _t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: Filters on parts: the condition in Spark, and in SQL.
FILTERS = {
    "eq": (lambda: F.col("p_size") == 7, "p_size = 7"), "ne": (lambda: F.col("p_size") != 7, "p_size <> 7"), "lt": (lambda: F.col("p_size") < 7, "p_size < 7"), "le": (lambda: F.col("p_size") <= 7, "p_size <= 7"),
    "gt": (lambda: F.col("p_size") > 40, "p_size > 40"), "ge": (lambda: F.col("p_size") >= 40, "p_size >= 40"), "in": (lambda: F.col("p_size").isin(1, 2, 3), "p_size IN (1, 2, 3)"),
    "between": (lambda: F.col("p_size").between(10, 12), "p_size BETWEEN 10 AND 12"), "logic": (lambda: ~((F.col("p_size") > 5) | (F.col("p_brand") == "Brand#7")) & (F.col("p_size") > 1), "NOT (p_size > 5 OR p_brand = 'Brand#7') AND p_size > 1"),
    "contains": (lambda: F.col("p_brand").contains("#1"), "contains(p_brand, '#1')"), "bound": (lambda: F.col("p_brand").isNotNull(), "p_brand IS NOT NULL"),
}


def filtered(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    return _t(spark, sf_dir, "part").where(FILTERS[kind][0]()).select("p_partkey", "p_size", "p_brand")


def project(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _t(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")


def ordering(spark: SparkSession, sf_dir: str, how: str) -> DataFrame:
    """Customers with an order, or without one."""
    orders = _t(spark, sf_dir, "orders").select(F.col("o_custkey").alias("c_custkey"))
    return _t(spark, sf_dir, "customer").select("c_custkey").join(orders, "c_custkey", how)


def natural(spark: SparkSession, sf_dir: str) -> DataFrame:
    nation = _t(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("nation"), "n_name", F.col("n_regionkey").alias("region"))
    region = _t(spark, sf_dir, "region").select(F.col("r_regionkey").alias("region"), "r_name")
    return _t(spark, sf_dir, "supplier").select("s_suppkey", F.col("s_nationkey").alias("nation")).join(nation, "nation").join(region, "region").select("s_suppkey", "n_name", "r_name")


def hinted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One join under each hint: (hint, rows, sum of keys)."""
    out = None
    for hint in ("broadcast", "merge", "shuffle_hash"):
        c = _t(spark, sf_dir, "customer").select("c_custkey").hint(hint)
        own = _t(spark, sf_dir, "orders").join(c, F.col("o_custkey") == F.col("c_custkey")).agg(F.count("*").alias("n"), F.sum("o_orderkey").alias("keys")).select(F.lit(hint).alias("hint"), "n", "keys")
        out = own if out is None else out.unionByName(own)
    return out


def left(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = _t(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    return _t(spark, sf_dir, "customer").join(orders, F.col("o_custkey") == F.col("c_custkey"), "left").select("c_custkey", "o_orderkey")


def cross(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two tables whose sizes are fixed by the schema."""
    return _t(spark, sf_dir, "region").select("r_regionkey").crossJoin(_t(spark, sf_dir, "nation").select("n_nationkey"))


def theta(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = _t(spark, sf_dir, "nation")
    a, b = (n.select(F.col("n_nationkey").alias(x), F.col("n_regionkey").alias(f"{x}r"), F.col("n_name").alias(f"{x}n")) for x in "ab")
    return a.join(F.broadcast(b), F.expr("ar < br and an > bn")).select("a", "b")


def range_join(spark: SparkSession, sf_dir: str, days: int = 7) -> DataFrame:
    """Orders and their customer's event-like dates within some days: equi-join on a bin of the date, then the condition.
    Each order meets lines shipped at most ``days`` after it; a line is put into its own bin and the one before."""
    width = 86400 * days
    o = _t(spark, sf_dir, "orders").select("o_orderkey", F.unix_timestamp(F.col("o_orderdate").cast("timestamp")).alias("t"), F.col("o_orderdate"))
    li = _t(spark, sf_dir, "lineitem").select("l_orderkey", F.unix_timestamp(F.col("l_shipdate").cast("timestamp")).alias("u"))
    o = o.withColumn("bin", F.floor(F.col("t") / width))
    li = li.withColumn("bin", F.explode(F.array(F.floor(F.col("u") / width), F.floor(F.col("u") / width) - 1)))
    near = o.join(li, (o["o_orderkey"] == li["l_orderkey"]) & (o["bin"] == li["bin"])).where(f"u between t and t + {width}")
    return near.groupBy("o_orderkey").agg(F.count("*").alias("n"))


def asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For each purchase the latest view of the same user at or before it: one sort by user and time."""
    e = _t(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts", F.when(F.col("event_type") == "view", 0).otherwise(1), "event_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    last = F.last(F.when(F.col("event_type") == "view", F.struct("ts")), ignorenulls=True).over(w)
    return e.withColumn("v", last).where("event_type = 'purchase'").select("event_id", F.col("v.ts").alias("view_ts"))


def grouping(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    c = _t(spark, sf_dir, "customer").join(_t(spark, sf_dir, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))
    if kind == "sets":
        return spark.sql("SELECT n_regionkey, c_mktsegment, count(*) AS n FROM {c} GROUP BY GROUPING SETS ((n_regionkey), (c_mktsegment), ())", c=c)
    return getattr(c, kind)("n_regionkey", "c_mktsegment").agg(F.count("*").alias("n"))


def window_rank(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The three parts of highest degree of each brand."""
    n = _t(spark, sf_dir, "lineitem").groupBy("l_partkey").agg(F.count("*").alias("n"))
    p = _t(spark, sf_dir, "part").join(n, F.col("p_partkey") == F.col("l_partkey"))
    w = Window.partitionBy("p_brand").orderBy(F.desc("n"), "p_partkey")
    return p.withColumn("rank", F.row_number().over(w)).where("rank <= 3").select("p_brand", "p_partkey", "n", "rank")


def window_lag(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return _t(spark, sf_dir, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"))


def window_frame(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0)
    return _t(spark, sf_dir, "events").select("event_id", F.count("*").over(w).alias("n"), F.min("event_id").over(w).alias("low"))


def set_op(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """Items viewed against items bought, by user."""
    e = _t(spark, sf_dir, "events").select("event_type", "user_id", F.get_json_object("props", "$.k").alias("item"))
    a, b = (e.where(F.col("event_type") == x).select("user_id", "item") for x in ("view", "purchase"))
    return {"union": a.unionByName(b).distinct(), "intersect": a.intersect(b), "except": a.subtract(b)}[kind]


def scalar(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    if kind == "string":
        return _t(spark, sf_dir, "part").select("p_partkey", F.upper("p_name").alias("up"), F.substring("p_brand", 7, 9).alias("no"), F.length("p_name").cast("long").alias("n"))
    if kind == "math":
        return _t(spark, sf_dir, "part").select("p_partkey", F.abs(F.col("p_size") - 25).cast("long").alias("a"), F.floor(F.sqrt("p_size")).cast("long").alias("r"), (F.col("p_size") % 7).cast("long").alias("m"))
    if kind == "date":
        return _t(spark, sf_dir, "orders").select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"), F.dayofmonth("o_orderdate").cast("long").alias("d"))
    if kind == "array":
        g = _t(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.array_sort(F.collect_set("l_partkey")).alias("x"))
        return g.select("l_orderkey", F.size("x").cast("long").alias("n"), F.array_join(F.transform("x", lambda v: v.cast("string")), ",").alias("parts"))
    if kind == "map":
        m = F.map_from_arrays(F.array(F.lit("b"), F.lit("t")), F.array("p_brand", "p_type"))
        return _t(spark, sf_dir, "part").select("p_partkey", m["b"].alias("brand"), m["t"].alias("kind"))
    return _t(spark, sf_dir, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))
