"""Shared plumbing of the text operators: scratch folders, Arrow text views, spans.

Nothing outside this subpackage imports it, and it imports nothing from the rest of the library.
"""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes of text that a Python worker looks at in one go; intermediates are about 40 times this.
SLICE_BYTES = 3 << 20


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def scratch(spark: SparkSession, what: str) -> str:
    """A new path below the folder that all executors share (``spark.checkpoint.dir``).

    Only where the session names none and runs on one machine (tests, a laptop) a temporary folder is made and set; on a
    cluster its absence is an error, as a folder of the driver would be out of the executors' reach.
    """
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        base = tempfile.mkdtemp(prefix="bgpmat-")
        spark.sparkContext.setCheckpointDir(base)
    return f"{base.rstrip('/')}/{what}-{uuid.uuid4().hex}"


def settled(df: DataFrame, what: str, folders: list[str] | None = None) -> DataFrame:
    """Written as Parquet in the shared folder and read back: cuts the lineage, survives lost executors. ``folders``
    collects where, for ``removed`` later on."""
    spark = df.sparkSession
    path = scratch(spark, what)
    df.write.parquet(path)
    if folders is not None:
        folders.append(path)
    return spark.read.schema(df.schema).parquet(path)


def removed(spark: SparkSession, folders: list[str]) -> None:
    """Deletes folders of ``settled`` that nothing reads any more."""
    for path in folders:
        own = spark._jvm.org.apache.hadoop.fs.Path(path)
        own.getFileSystem(spark._jsc.hadoopConfiguration()).delete(own, True)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def keyed_text(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Only the two columns that matter, whatever else the table carries; a null text becomes empty."""
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))


def set_aside(docs: DataFrame, text_col: str) -> tuple[DataFrame, str]:
    """The columns under names by position, so that no result can clash with them; and the name of the text among them."""
    names = [f"_in{i}" for i in range(len(docs.columns))]
    return docs.toDF(*names), names[docs.columns.index(text_col)]


def given_back(df: DataFrame, docs: DataFrame, results: tuple[str, ...]) -> DataFrame:
    """The input's columns and the results; a column that has the name of a result comes out as ``<name>_in``."""
    taken = {r.lower() for r in results}
    return df.select(*(F.col(f"_in{i}").alias(f"{c}_in" if c.lower() in taken else c) for i, c in enumerate(docs.columns)), *results)


def text_slices(batch: pa.RecordBatch, col: str = "text", limit: int = SLICE_BYTES):
    """Cuts a batch into runs of rows whose text is at most ``limit`` bytes long (single longer rows stand alone)."""
    n = batch.num_rows
    if not n:
        return
    sizes = np.asarray(pc.fill_null(pc.binary_length(batch.column(col)), 0), dtype=np.int64)
    start, total = 0, 0
    for i in range(n):
        if i > start and total + sizes[i] > limit:
            yield batch.slice(start, i - start)
            start, total = i, 0
        total += sizes[i]
    yield batch.slice(start, n - start)


def byte_view(arr: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a string column as one array, and n + 1 offsets into it. Nulls are empty."""
    if isinstance(arr, pa.ChunkedArray):
        arr = arr.combine_chunks()
    arr = pc.cast(pc.fill_null(arr, ""), pa.large_binary()) if not pa.types.is_large_binary(arr.type) else arr
    off = np.frombuffer(arr.buffers()[1], dtype=np.int64)[arr.offset : arr.offset + len(arr) + 1]
    data = np.frombuffer(arr.buffers()[2], dtype=np.uint8) if arr.buffers()[2] is not None else np.zeros(0, np.uint8)
    return (data[off[0] : off[-1]], off - off[0]) if len(off) else (data[:0], np.zeros(1, np.int64))


def merged(spans: np.ndarray) -> np.ndarray:
    """Maximal runs of a set of [start, end) rows; touching runs are joined."""
    if not len(spans):
        return spans.reshape(0, 2)
    spans = spans[np.argsort(spans[:, 0], kind="stable")]
    ends = np.maximum.accumulate(spans[:, 1])
    first = np.r_[True, spans[1:, 0] > ends[:-1]]
    return np.stack([spans[first, 0], ends[np.r_[np.flatnonzero(first)[1:] - 1, len(spans) - 1]]], axis=1)


def _powers(n: int) -> np.ndarray:
    steps = np.full(n, 0x9E3779B97F4A7C15, dtype=np.uint64)
    steps[:1] = 1
    return np.cumprod(steps)


def mixed(h: np.ndarray) -> np.ndarray:
    """Scatters 64-bit hashes one to one."""
    h = h ^ (h >> np.uint64(29))
    h *= np.uint64(0xBF58476D1CE4E5B9)
    return h ^ (h >> np.uint64(32))


def word_hashes(data: np.ndarray, off: np.ndarray, classes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """``classes`` maps a byte to what stands for it in words, or to 0 if it parts them. Gives the mapped bytes, start
    and end of each word in them, the 64-bit hash of each word, and the number of words before each text."""
    low = classes[data]
    inside = low > 0
    begin = inside.copy()
    begin[1:] &= ~inside[:-1]
    cuts = off[:-1][off[:-1] < len(low)]
    begin[cuts] = inside[cuts]  # a text's first word starts there even if the text before ends in a word
    starts = np.flatnonzero(begin)
    stop = ~inside
    stop[cuts] = True
    stops = np.r_[np.flatnonzero(stop), len(low)]
    ends = stops[np.searchsorted(stops, starts, side="right")]
    if not len(starts):
        return low, starts, ends, np.zeros(0, np.uint64), np.zeros(len(off), np.int64)
    size = ends - starts
    first = np.cumsum(size) - size
    place = np.arange(first[-1] + size[-1]) - np.repeat(first, size)
    letters = low[np.repeat(starts, size) + place].astype(np.uint64) + np.uint64(1)
    letters *= _powers(int(size.max()))[place]
    return low, starts, ends, mixed(np.add.reduceat(letters, first)), np.searchsorted(starts, off)
