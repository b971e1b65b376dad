"""Measures: run times, geometric means, load time, footprint, phases, plan quality, graph statistics."""

from __future__ import annotations

import math
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import baselines
from .backends import BACKENDS
from .engine import Answer
from .graph import Graph
from .pattern import QueryGraph, parse
from .plans import enumerate_plans


def timed(make: Callable[[], DataFrame], runs: int = 5) -> float:
    """Mean seconds of warm runs; the result goes nowhere."""
    make().write.format("noop").mode("overwrite").save()
    began = time.perf_counter()
    for _ in range(runs):
        make().write.format("noop").mode("overwrite").save()
    return (time.perf_counter() - began) / runs


def made(df: DataFrame) -> int:
    """Number of rows; every column of each is made, which a plain count would leave out."""
    return df.agg(F.count("*"), F.bit_xor(F.xxhash64(*(F.col(f"`{c}`") for c in df.columns)))).first()[0]


def geomean(values: list[float]) -> float:
    return math.exp(sum(map(math.log, values)) / len(values)) if values else 0.0


def speedup(ours: list[float], theirs: list[float]) -> tuple[float, float, float]:
    """(worst, best, mean) of their time over ours."""
    r = [b / a for a, b in zip(ours, theirs, strict=True)]
    return min(r), max(r), sum(r) / len(r)


def load_time(build: Callable[[], Graph]) -> tuple[Graph, float]:
    began = time.perf_counter()
    return build(), time.perf_counter() - began


def stored_bytes(spark: SparkSession, folder: str) -> int:
    path = spark._jvm.org.apache.hadoop.fs.Path(folder)
    return path.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(path).getLength()


def footprint(graph: Graph) -> dict[str, int]:
    """Stored bytes by part of the graph."""
    return {part: stored_bytes(graph.spark, f"{graph.folder}/{part}") for part in ("triples", "nodes", "preds", "A", "At")}


def shuffled(spark: SparkSession) -> int:
    """Bytes of shuffle that the executors have written so far."""
    each = spark._jsc.sc().statusStore().executorList(False)
    return sum(each.apply(i).totalShuffleWrite() for i in range(each.size()))


def heap(spark: SparkSession) -> int:
    """Peak bytes of JVM heap, summed over the driver and the executors; 0 before the first report."""
    each, total = spark._jsc.sc().statusStore().executorList(False), 0
    for i in range(each.size()):
        peak = each.apply(i).peakMemoryMetrics()
        total += peak.get().getMetricValue("JVMHeapMemory") if peak.isDefined() else 0
    return total


def phases(text: str, graph: Graph) -> dict[str, float]:
    """Seconds to translate, to run the program (bindings: each final matrix once) and to make the result, and the bytes of
    shuffle that the last two wrote. Loading is measured apart, by ``load_study``."""
    run = lambda df: df.write.format("noop").mode("overwrite").save()
    t0 = time.perf_counter()
    own = Answer(text, graph)
    programs = own.programs()
    t1, b1 = time.perf_counter(), shuffled(graph.spark)
    for p in programs:
        got = own.matrices(p)
        for e in got[0] if got else ():
            run(got[1][e])
    t2, b2 = time.perf_counter(), shuffled(graph.spark)
    own.release()
    run(own.frame())
    t3, b3 = time.perf_counter(), shuffled(graph.spark)
    return {"translate": t1 - t0, "bindings": t2 - t1, "result": t3 - t2, "bindings_bytes": float(b2 - b1), "result_bytes": float(b3 - b2)}


def engines() -> dict[str, Callable[[str, Graph], DataFrame]]:
    """Every back-end, and every comparator, as (text, graph) -> answer."""
    out = {f"be_{b}": lambda q, g, b=b: Answer(q, g, backend=b).frame() for b in BACKENDS}
    return out | {f"base_{b}": lambda q, g, fn=fn: fn(parse(q), g) for b, fn in baselines.BASELINES.items()}


def load_study(triples: DataFrame, spark: SparkSession) -> DataFrame:
    """(store, cells, seconds, bytes): our two layouts with their dictionary, the six sorted orders, the bucketed table; the
    latter two take the dictionary as given."""
    graph, sec = load_time(lambda: Graph.build(triples))
    rows = [("ours", graph.coo().count(), sec, sum(footprint(graph).values()))]
    for name, build in (("permuted", baselines.six_orders), ("hashlocal", baselines.bucketed)):
        began = time.perf_counter()
        df, size = build(graph)
        sec = time.perf_counter() - began
        rows.append((name, df.count(), sec, size))
    return spark.createDataFrame(rows, "store string, cells long, seconds double, bytes long")


def plan_quality(text: str, graph: Graph, most: int | None = None, runs: int = 1) -> dict[str, float]:
    """Seconds of the chosen, the fastest and the slowest plan, of all plans if ``most`` is not given."""
    g = QueryGraph.of(parse(text))
    times = [timed(lambda p=p: Answer(text, graph, root=p).frame(), runs) for p in enumerate_plans(g, g.components()[0], most)]
    return {"chosen": timed(lambda: Answer(text, graph).frame(), runs), "fastest": min(times), "slowest": max(times)}


def classify(trace: list[tuple[str, str, int]], graph: Graph, share: float = 0.01) -> str:
    """selective or data-intensive, by the largest intermediate against the graph."""
    return "selective" if max(n for _, _, n in trace) < share * sum(x[0] for x in graph.stats.values()) else "data-intensive"


def graph_stats(graph: Graph) -> DataFrame:
    t = graph.triples()
    nodes = graph.nodes().agg(F.count("*").alias("nodes"))
    return t.agg(F.count("*").alias("triples"), F.countDistinct("p").alias("predicates")).crossJoin(nodes).select("triples", "nodes", "predicates")


def pred_stats(graph: Graph) -> DataFrame:
    """Per predicate: cells, distinct subjects and objects, largest fan-out either way. Two levels of counting, so that
    no task holds a predicate's nodes."""
    a = graph.coo()
    out = None
    for key, n, most in (("row", "n_subjects", "max_out"), ("col", "n_objects", "max_in")):
        part = a.groupBy("p", key).agg(F.count("*").alias("c")).groupBy("p").agg(F.sum("c").alias("nnz"), F.count("*").alias(n), F.max("c").alias(most))
        out = part if out is None else out.join(part.drop("nnz"), "p")
    names = F.broadcast(graph.pred_table().withColumnsRenamed({"pid": "p", "term": "predicate"}))
    return out.join(names, "p").select("predicate", "nnz", "n_subjects", "n_objects", "max_out", "max_in")
