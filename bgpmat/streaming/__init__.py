"""Streams of triples and of edge events."""

from __future__ import annotations

import itertools

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

EVENT_SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, files: int | None = None) -> DataFrame:
    """Events as edges (s, p, o) with event time; the watermark needs a timestamp with zone. ``files``: how many make a batch."""
    source = spark.readStream.schema(EVENT_SCHEMA)
    df = (source if files is None else source.option("maxFilesPerTrigger", files)).parquet(path)
    item = F.concat(F.lit("I:"), F.get_json_object("props", "$.k"))
    return df.select(F.col("ts").cast("timestamp").alias("ts"), F.concat(F.lit("U:"), F.col("user_id").cast("string")).alias("s"), F.col("event_type").alias("p"), item.alias("o"))


def drained(df: DataFrame, folder: str, mode: str = "append") -> DataFrame:
    """Runs a stream over all that is there into Parquet, and gives what it wrote."""
    q = df.writeStream.format("parquet").option("path", f"{folder}/out").option("checkpointLocation", f"{folder}/state").outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.read.schema(df.schema).parquet(f"{folder}/out")


def closing_event(spark: SparkSession, path: str, late: str, size: str) -> None:
    """Adds an event so late that the watermark passes the end of every window of the events before it. Its own window
    stays open, so it is not seen in any result. Without events there is nothing to close."""
    last = spark.read.schema(EVENT_SCHEMA).parquet(path).agg(F.max("ts").alias("last")).where("last is not null").select("last")
    ts = F.expr(f"last + 2 * interval {size} + interval {late} + interval 1 day")
    values = {"ts": ts}
    cols = [values.get(c, F.lit(None)).cast(t).alias(c) for c, t in (x.split() for x in EVENT_SCHEMA.split(", "))]
    last.select(*cols).write.mode("append").parquet(path)


def drained_windows(df: DataFrame, folder: str, path: str, late: str, size: str) -> DataFrame:
    """As ``drained``, with the windows that are open at the end of the events: those come out by a second run, over the
    closing event alone. ``path``: where the stream reads."""
    drained(df, folder)
    closing_event(df.sparkSession, path, late, size)
    return drained(df, folder)


def windowed(edges: DataFrame, size: str, slide: str | None = None, late: str = "1 day") -> DataFrame:
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    out = edges.withWatermark("ts", late) if edges.isStreaming else edges
    return out.groupBy(w.alias("w"), "p").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "p", "n")


def sessions(edges: DataFrame, gap: str, late: str = "1 day") -> DataFrame:
    out = edges.withWatermark("ts", late) if edges.isStreaming else edges
    return out.groupBy(F.session_window("ts", gap).alias("w"), "s").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "s", "n")


def followed(edges: DataFrame, first: str, then: str, within: str = "1 hour", late: str = "1 day") -> DataFrame:
    """Pairs of edges between the same two nodes, the second at most ``within`` after the first."""
    marked = edges.withWatermark("ts", late) if edges.isStreaming else edges
    a = marked.where(F.col("p") == first).select("s", "o", F.col("ts").alias("t1"))
    b = marked.where(F.col("p") == then).select(F.col("s").alias("s2"), F.col("o").alias("o2"), F.col("ts").alias("t2"))
    return a.join(b, F.expr(f"s = s2 and o = o2 and t2 >= t1 and t2 <= t1 + interval {within}")).select("s", "o", "t1", "t2")


def deduplicated(edges: DataFrame, late: str = "1 day") -> DataFrame:
    return edges.withWatermark("ts", late).dropDuplicatesWithinWatermark(["s", "p", "o"]) if edges.isStreaming else edges.dropDuplicates(["s", "p", "o"])


def _there(spark: SparkSession, path: str) -> bool:
    own = spark._jvm.org.apache.hadoop.fs.Path(path)
    return own.getFileSystem(spark._jsc.hadoopConfiguration()).exists(own)


def _run(edges: DataFrame, state: str, add, mode: str = "append") -> None:
    edges.writeStream.foreachBatch(add).outputMode(mode).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()


def _store(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("s string, p string, o string").parquet(path) if _there(spark, path) else spark.createDataFrame([], "s string, p string, o string")


def insert(edges: DataFrame, store: str, state: str) -> None:
    """Appends new triples to a store, batch by batch; what the store has already is left out."""

    def add(df: DataFrame, epoch: int) -> None:
        df.select("s", "p", "o").distinct().join(_store(df.sparkSession, store), ["s", "p", "o"], "left_anti").write.mode("append").parquet(store)

    _run(edges, state, add)


def _met(tables: list[DataFrame]) -> DataFrame:
    """Their natural join. The two that share the most columns are joined first, and of those a pair of which one adds no
    column, as that only takes rows away; so what makes many rows comes last."""
    left = list(tables)
    while len(left) > 1:
        shared = lambda a, b: [c for c in a.columns if c in b.columns]
        a, b = max(itertools.combinations(left, 2), key=lambda x: (len(shared(*x)), len(shared(*x)) == min(len(y.columns) for y in x)))
        own = a.join(b, shared(a, b)) if shared(a, b) else a.crossJoin(b)
        left = [own, *(x for x in left if x is not a and x is not b)]
    return left[0]


def incremental(edges: DataFrame, patterns: list[tuple[str, str, str]], folder: str) -> DataFrame:
    """Answers of a conjunctive pattern over a growing set of edges. A batch adds those that use one of its new edges: for
    each pattern, the new edges there, those known before at the patterns before it and all at those after it: an answer
    comes once, by the first pattern at which its edge is new, so neither the batch nor what was written is looked at again. Batches may be run again: each writes a
    folder of its own, over what a lost run of it left."""
    spark = edges.sparkSession
    names = list(dict.fromkeys(t for p in patterns for t in p if t.startswith("?")))
    schema = ", ".join(f"`{v[1:]}` string" for v in names)

    def matched(df: DataFrame, pattern: tuple[str, str, str]) -> DataFrame:
        first: dict[str, str] = {}
        for c, t in zip("spo", pattern, strict=True):
            if not t.startswith("?"):
                df = df.where(F.col(c) == t)
            elif t in first:
                df = df.where(F.col(c) == F.col(first[t]))
            else:
                first[t] = c
        return df.select(*(F.col(c).alias(t[1:]) for t, c in first.items()))

    def add(df: DataFrame, epoch: int) -> None:
        before = spark.createDataFrame([], "s string, p string, o string")
        if epoch and (done := [f"{folder}/edges/{k}" for k in range(epoch) if _there(spark, f"{folder}/edges/{k}")]):
            before = spark.read.schema("s string, p string, o string").parquet(*done)
        df.select("s", "p", "o").distinct().join(before, ["s", "p", "o"], "left_anti").write.mode("overwrite").parquet(f"{folder}/edges/{epoch}")
        fresh = spark.read.schema("s string, p string, o string").parquet(f"{folder}/edges/{epoch}")
        every, out = before.unionByName(fresh), None
        for k in range(len(patterns)):
            if k and not epoch:
                break  # nothing was known before
            rows = _met([matched(before if i < k else fresh if i == k else every, p) for i, p in enumerate(patterns)])
            rows = rows.select(*(F.col(v[1:]) for v in names))
            out = rows if out is None else out.unionByName(rows)
        out.write.mode("overwrite").parquet(f"{folder}/answers/{epoch}")

    _run(edges, f"{folder}/state", add)
    done = [f"{folder}/answers"] if _there(spark, f"{folder}/answers") else []
    return spark.read.schema(schema).option("recursiveFileLookup", "true").parquet(*done) if done else spark.createDataFrame([], schema)


def degrees(edges: DataFrame, folder: str) -> DataFrame:
    """(s, degree): edges seen of each subject, kept as state of the stream; each batch writes the counts that it moved."""
    spark = edges.sparkSession

    def count(key, frames, state):
        n = (state.get[0] if state.exists else 0) + sum(len(f) for f in frames)
        state.update((n,))
        yield pd.DataFrame({"s": [key[0]], "degree": [n]})

    def add(df: DataFrame, epoch: int) -> None:
        df.withColumn("epoch", F.lit(epoch)).write.mode("overwrite").parquet(f"{folder}/degrees/{epoch}")

    counted = edges.select("s", "p", "o").groupBy("s").applyInPandasWithState(count, "s string, degree long", "n long", "update", GroupStateTimeout.NoTimeout)
    _run(counted, f"{folder}/state", add, "update")
    schema = "s string, degree long, epoch long"
    if not _there(spark, f"{folder}/degrees"):
        return spark.createDataFrame([], "s string, degree long")
    own = spark.read.schema(schema).option("recursiveFileLookup", "true").parquet(f"{folder}/degrees")
    return own.groupBy("s").agg(F.max_by("degree", "epoch").alias("degree"))
