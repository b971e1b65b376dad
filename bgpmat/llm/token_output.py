"""Token ids in binary files of bit planes.

Documents are dealt into ranges of rising doc_id and sorted there; each task encodes its documents, cuts the ids into
chunks of whole documents, and each chunk into blocks of fixed size whose bits are transposed: plane k holds bit k of
every id. Every plane of a chunk is compressed with zstandard, and the chunk's row is its index entry: first document,
lengths, where each plane lies. The files are a dataset in the folder given, written by Spark's committer, so that a
lost executor leaves no half file, and any store that Spark writes to will do.

Defined results: a null or empty text has only the end id; repeated doc_ids keep a place each, in any order among
themselves, missing ones come first and are read back as missing (the files hold the smallest number for them); texts of any length work (a chunk holds at least one document); an empty table gives an empty dataset and
no rows; only the id and text columns are read.
"""

from __future__ import annotations

import zlib
from collections import defaultdict
from functools import lru_cache
from itertools import count, islice

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import documents, keyed_text, partitions, scratch
from .pretokens import lower_pieces

BLOCK_IDS = 1 << 13
CHUNK_IDS = 1 << 19
NO_ID = -(1 << 63)
CHUNK_SCHEMA = "part int, inside long, n_ids long, n_docs int, doc_ids binary, lengths binary, bits int, plane_offsets array<int>, planes binary"


class PieceEncoder:
    """Ids of whole texts by the tokenizers library; plain texts go through a bounded memo of pieces."""

    def __init__(self, path: str, memo: int = 600_000):
        self.path, self.memo_size, self.tok = path, memo, None

    def __reduce__(self):
        return shared_encoder, (self.path, self.memo_size)

    def _open(self):
        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_file(self.path)
        vocabulary, suffix = self.tok.get_vocab(), self.tok.model.end_of_word_suffix
        self.last = np.zeros(max(vocabulary.values()) + 1, bool)
        self.last[[i for t, i in vocabulary.items() if t.endswith(suffix)]] = True
        self._reset()

    def _reset(self):
        # a piece gets the next number when it is first looked up; its ids are flat[begin : begin + size]
        self.memo = defaultdict(count().__next__)
        self.flat, self.begin, self.size = np.zeros(0, np.uint32), np.zeros(0, np.int64), np.zeros(0, np.int64)

    def _learn(self) -> None:
        """Encodes the new words in one call: blanks keep them apart, and each ends in a token that only ends words."""
        fresh = len(self.memo) - len(self.begin)
        if not fresh:
            return
        words = list(islice(reversed(self.memo), fresh))[::-1]
        ids = np.array(self.tok.encode_batch_fast([" ".join(words)], add_special_tokens=False)[0].ids, dtype=np.uint32)
        sizes = np.diff(np.flatnonzero(self.last[ids]) + 1, prepend=0)
        if len(sizes) != fresh:  # a word of several such tokens: one by one
            each = [np.array(e.ids, dtype=np.uint32) for e in self.tok.encode_batch_fast(words, add_special_tokens=False)]
            ids, sizes = np.concatenate(each), np.array([len(e) for e in each])
        self.begin = np.concatenate([self.begin, len(self.flat) + np.cumsum(sizes) - sizes])
        self.size = np.concatenate([self.size, sizes])
        self.flat = np.concatenate([self.flat, ids])

    def encode(self, texts: list[str], end_id: int | None) -> tuple[np.ndarray, np.ndarray]:
        """All ids, one text after another, and the number of each."""
        if self.tok is None:
            self._open()
        if len(self.memo) > self.memo_size:
            self._reset()
        number, found = self.memo.__getitem__, []
        for t in texts:  # text by text, so that the pieces of one are gone before the next
            s = lower_pieces(t)
            found.append(None if s is None else np.fromiter(map(number, s), np.int64, len(s)))
        pieces = np.array([0 if f is None else len(f) for f in found], dtype=np.int64)
        k = np.concatenate([f for f in found if f is not None] + [np.zeros(0, np.int64)])
        self._learn()
        n = self.size[k]
        stop = np.cumsum(n)
        ids = self.flat[np.arange(stop[-1] if len(stop) else 0) + np.repeat(self.begin[k] - stop + n, n)]
        cuts = np.r_[0, stop][np.r_[0, np.cumsum(pieces)]]
        tail = np.zeros(0, np.uint32) if end_id is None else np.array([end_id], dtype=np.uint32)
        out = []
        for t, f, a, b in zip(texts, found, cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
            out += [ids[a:b] if f is not None else np.array(self.tok.encode(t, add_special_tokens=False).ids, dtype=np.uint32), tail]
        sizes = np.array([len(x) for x in out], dtype=np.int64).reshape(-1, 2).sum(axis=1)
        return (np.concatenate(out) if out else tail[:0]), sizes


@lru_cache(maxsize=2)
def shared_encoder(path: str, memo: int) -> PieceEncoder:
    """One encoder for each worker process: its memo serves one task after another."""
    return PieceEncoder(path, memo)


def to_planes(ids: np.ndarray, level: int = 1) -> tuple[int, list[int], bytes]:
    """(number of planes, end of each plane, their bytes): blocks padded to BLOCK_IDS, bit k of every id in plane k."""
    bits = max(1, int(ids.max(initial=0)).bit_length())
    padded = np.zeros(-(-max(1, len(ids)) // BLOCK_IDS) * BLOCK_IDS, dtype=np.uint32)
    padded[: len(ids)] = ids
    press = zstandard.ZstdCompressor(level=level)
    planes = [press.compress(np.packbits((padded >> np.uint32(k)).astype(np.uint8) & 1).tobytes()) for k in range(bits)]
    return bits, np.cumsum([len(p) for p in planes]).tolist(), b"".join(planes)


def from_planes(n: int, bits: int, ends: list[int], planes: bytes) -> np.ndarray:
    out = np.zeros(-(-max(1, n) // BLOCK_IDS) * BLOCK_IDS, dtype=np.uint32)
    unpress = zstandard.ZstdDecompressor()
    for k, (a, b) in enumerate(zip([0, *ends[:-1]], ends, strict=True)):
        out |= np.unpackbits(np.frombuffer(unpress.decompress(planes[a:b]), np.uint8)).astype(np.uint32) << np.uint32(k)
    return out[:n]


def write_ids(docs: DataFrame, path: str, vocabulary: str, end_id: int | None = 2, text_col: str = "text", id_col: str = "doc_id") -> None:
    """Encodes and writes all documents in ascending order of doc_id."""
    spark = docs.sparkSession
    own = PieceEncoder(vocabulary)

    def run(batches):
        import pyspark

        part, inside, waiting, total = pyspark.TaskContext.get().partitionId(), 0, [], 0

        def chunk():
            nonlocal inside, waiting, total
            doc_ids, ids, n = (np.concatenate(x) for x in zip(*waiting, strict=True))
            bits, ends, planes = to_planes(ids)
            row = [part, inside, len(ids), len(doc_ids), zlib.compress(doc_ids.astype("<i8").tobytes(), 1), zlib.compress(n.astype("<i8").tobytes(), 1), bits, ends, planes]
            inside, waiting, total = inside + len(ids), [], 0
            return pa.RecordBatch.from_pylist([dict(zip(names, row, strict=True))], schema=schema)

        names = [x.split(" ")[0] for x in CHUNK_SCHEMA.split(", ")]
        schema = pa.schema(list(zip(names, [pa.int32(), pa.int64(), pa.int64(), pa.int32(), pa.binary(), pa.binary(), pa.int32(), pa.list_(pa.int32()), pa.binary()], strict=True)))
        for b in batches:
            for lo in range(0, b.num_rows, 500):
                piece = b.slice(lo, 500)
                ids, n = own.encode(piece.column(1).to_pylist(), end_id)
                waiting.append((np.asarray(piece.column(0), dtype=np.int64), ids, n))
                total += len(ids)
                if total >= CHUNK_IDS:
                    yield chunk()
        if waiting:
            yield chunk()

    known = keyed_text(docs, id_col, text_col).withColumn("doc_id", F.coalesce("doc_id", F.lit(NO_ID)))
    ranged = known.repartitionByRange(partitions(spark), "doc_id").sortWithinPartitions("doc_id")
    ranged.mapInArrow(run, CHUNK_SCHEMA).write.parquet(path, compression="none")


def read_ids(spark: SparkSession, path: str, with_ids: bool = False) -> DataFrame:
    """doc_id, start, n_tokens and ids_crc32 (and the ids, if asked for) of every document, from the files."""
    files = spark.read.schema(CHUNK_SCHEMA).parquet(path)
    # One row for each part (there are as many as shuffle partitions): where its ids start among all.
    parts = files.groupBy("part").agg(F.sum("n_ids").alias("of_part"))
    before = parts.select("part", (F.sum("of_part").over(Window.orderBy("part")) - F.col("of_part")).alias("base"))
    kind = "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids array<int>" * with_ids

    def run(batches):
        for b in batches:
            for r in b.to_pylist():
                ids = from_planes(r["n_ids"], r["bits"], r["plane_offsets"], r["planes"])
                doc_ids, n = (np.frombuffer(zlib.decompress(r[k]), "<i8") for k in ("doc_ids", "lengths"))
                stop = np.cumsum(n)
                raw = memoryview(ids.astype("<u4").tobytes())
                crc = [zlib.crc32(raw[4 * (e - k) : 4 * e]) for e, k in zip(stop.tolist(), n.tolist(), strict=True)]
                cols = [pa.array(doc_ids), pa.array(r["base"] + r["inside"] + stop - n), pa.array(n), pa.array(crc, pa.int64())]
                if with_ids:
                    cols.append(pa.ListArray.from_arrays(pa.array(np.r_[0, stop], pa.int32()), pa.array(ids.astype(np.int32))))
                yield pa.RecordBatch.from_arrays(cols, names=[x.split(" ")[0] for x in kind.split(", ")])

    df = files.join(F.broadcast(before), "part").mapInArrow(run, kind)
    return df.withColumn("doc_id", F.when(F.col("doc_id") != NO_ID, F.col("doc_id")))


def op10_token_output(spark: SparkSession, sf_dir: str) -> DataFrame:
    from bgpmat import _tokenizer_assets

    path = scratch(spark, "token-ids")
    write_ids(documents(spark, sf_dir), path, _tokenizer_assets.path("word_bpe_49k.json"))
    return read_ids(spark, path)
