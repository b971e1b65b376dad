"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Each query: the mean of $BENCH_RUNS warm runs. Then, until $BENCH_BUDGET seconds are over, every back-end and comparator on a
query of each class. $BENCH_FULL=1 adds loading against the comparators' stores, phases, plan quality, smaller data and
fewer workers.
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
import time

from pyspark.sql import SparkSession

from bgpmat import measures
from bgpmat.engine import Answer, answer, select
from bgpmat.graph import graph_of
from bgpmat.sources import tables
from bgpmat.workloads import WORKLOADS

DATA = ("wl_d1", "wl_d2", "wl_d3", "wl_d7")
SELECTIVE = ("wl_s4", "wl_s5", "wl_s6")
OTHERS = ("wl_y1", "wl_y2", "wl_b1", "wl_b4", "wl_w_f1", "wl_w_l5", "wl_w_s1", "wl_w_c1")
COMPARED = ("wl_s6", "wl_y1", "wl_b4", "wl_w_l5", "wl_w_f1", "wl_d7", "wl_d1")


def session(cpus: str) -> SparkSession:
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.driver.memory", "4g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.shuffle.partitions", cpus).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def compared(graph, ends: float) -> dict:
    """Seconds by query and engine, and the comparators' time over the default back-end's: (worst, best, mean)."""
    out: dict[str, dict[str, float]] = {}
    for key in COMPARED:
        for name, run in measures.engines().items():
            if time.perf_counter() > ends:
                break
            out.setdefault(key, {})[name] = round(measures.timed(lambda run=run, key=key: run(select(WORKLOADS[key]), graph), 1), 3)
    ours = {k: v["be_perpred"] for k, v in out.items() if "be_perpred" in v}
    ratios = {}
    for name in measures.engines():
        both = [k for k in ours if name in out[k]]
        if both:
            ratios[name] = [round(x, 2) for x in measures.speedup([ours[k] for k in both], [out[k][name] for k in both])]
    return {"seconds": out, "over_ours": ratios}


def full(spark: SparkSession, graph, sf_dir: str, cpus: str) -> dict:
    load = [r.asDict() for r in measures.load_study(tables.triples(spark, sf_dir), spark).collect()]
    out = {"load": load, "phases": {k: measures.phases(select(WORKLOADS[k]), graph) for k in ("wl_d1", "wl_s4")}, "heap": measures.heap(spark)}
    out["class"] = {k: measures.classify(Answer(select(WORKLOADS[k]), graph).trace(), graph) for k in ("wl_d1", "wl_d7", "wl_s4", "wl_s6")}
    out["plans"] = {k: measures.plan_quality(select(WORKLOADS[k]), graph, most=12) for k in ("wl_d3b", "wl_d7")}
    root, scale = sf_dir.rsplit("sf", 1)[0], {}
    for sf in ("0.001", "0.01"):
        small = graph_of(spark, f"{root}sf{sf}")
        scale[sf] = {k: round(measures.timed(lambda k=k: answer(select(WORKLOADS[k]), small), 1), 3) for k in DATA + SELECTIVE}
    out["scale"] = scale
    spark.stop()
    own = {**os.environ, "BENCH_FULL": "0", "BENCH_BUDGET": "0", "BENCH_RUNS": "1"}
    lines = {n: subprocess.run([sys.executable, __file__], env={**own, "BENCH_CPUS": n}, capture_output=True, text=True, check=True).stdout.splitlines()[-1] for n in ("1", "4") if int(n) <= int(cpus)}
    out["workers"] = {n: json.loads(line)["queries"] for n, line in lines.items()}
    return out


def main() -> None:
    cpus, sf_dir = os.environ.get("BENCH_CPUS", "4"), os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = session(cpus)
    graph, load = measures.load_time(lambda: graph_of(spark, sf_dir))
    runs, budget = int(os.environ.get("BENCH_RUNS", "5")), float(os.environ.get("BENCH_BUDGET", "150"))
    began = time.perf_counter()
    times = {k: round(measures.timed(lambda k=k: answer(select(WORKLOADS[k]), graph), runs), 3) for k in DATA + SELECTIVE + OTHERS}
    out = {
        "metric": "sum of mean warm query times", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": sf_dir.rsplit("sf", 1)[-1], "runs": runs,
        "load_sec": round(load, 3), "geomean_data_intensive": round(measures.geomean([times[k] for k in DATA]), 3), "geomean_selective": round(measures.geomean([times[k] for k in SELECTIVE]), 3),
        "stored_bytes": measures.footprint(graph), "triples": sum(x[0] for x in graph.stats.values()),
    }
    out["compare"] = compared(graph, began + budget)
    if os.environ.get("BENCH_FULL", "0") == "1":
        out["full"] = full(spark, graph, sf_dir, cpus)
    print(json.dumps(out | {"total_sec": round(time.perf_counter() - began, 1)}))


if __name__ == "__main__":
    main()
