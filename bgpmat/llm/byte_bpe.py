"""Byte-level BPE encoding and decoding in two tiers.

Tier one is a minimal perfect hash over the vocabulary: a pre-token that is a vocabulary entry gets its id from one
probe. Tier two merges the bytes of any other pre-token: a doubly linked list of pieces and a heap of candidate merges
by rank and place. Results per distinct pre-token are kept in a memo of bounded size.

Defined results: null and empty texts have no ids, and both digests are those of the empty string; texts of any length
work (a pre-token of n bytes takes n log n steps); repeated rows and ties are rows like others; an empty table gives
none; only the id and text columns are read, so further columns may have any name.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
from collections.abc import Iterable

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import documents, keyed_text, text_slices
from .pretokens import splitter


class PerfectHash:
    """Minimal and perfect over the given keys; a stored key is compared, so that foreign keys give None."""

    def __init__(self, keys: list[bytes], values: list[int], per_bucket: int = 3):
        n = self.n = max(1, len(keys))
        self.buckets = max(1, n // per_bucket)
        rows: list[list[tuple[int, int, int]]] = [[] for _ in range(self.buckets)]
        for k, key in enumerate(keys):
            a, b = self._two(key)
            rows[a % self.buckets].append((k, a, b))
        self.shift = [0] * self.buckets
        owner = [-1] * n
        order = sorted(range(self.buckets), key=lambda r: -len(rows[r]))
        free = None
        for r in order:
            own = rows[r]
            if len(own) > 1:
                for d in range(1, 1 << 30):
                    places = [self._place(a, b, d) for _, a, b in own]
                    if len(set(places)) == len(places) and all(owner[p] < 0 for p in places):
                        break
                self.shift[r] = d
            elif own:
                free = free or iter([p for p in range(n) if owner[p] < 0])
                places = [next(free)]
                self.shift[r] = -1 - places[0]
            else:
                continue
            for (k, _, _), p in zip(own, places, strict=True):
                owner[p] = k
        self.keys = [keys[k] if k >= 0 else None for k in owner]
        self.values = [values[k] if k >= 0 else -1 for k in owner]

    @staticmethod
    def _two(key: bytes) -> tuple[int, int]:
        h = xxhash.xxh3_128_intdigest(key)
        return h & 0xFFFFFFFFFFFFFFFF, (h >> 64) | 1

    def _place(self, a: int, b: int, d: int) -> int:
        return (((a + d * 0x9E3779B97F4A7C15) * b & 0xFFFFFFFFFFFFFFFF) >> 24) % self.n

    def get(self, key: bytes) -> int | None:
        a, b = self._two(key)
        d = self.shift[a % self.buckets]
        p = -1 - d if d < 0 else self._place(a, b, d)
        return self.values[p] if self.keys[p] == key else None


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}


def merge_bytes(piece: bytes, ranks: dict[bytes, int]) -> list[int]:
    """Merges neighbours in the order of rank, then place, until no neighbouring pair is in the vocabulary."""
    n = len(piece)
    end = list(range(1, n + 1))  # where the part that begins here ends; 0 once it is part of another
    before = list(range(-1, n - 1))
    heap = [(r, i, i + 2) for i in range(n - 1) if (r := ranks.get(piece[i : i + 2])) is not None]
    heapq.heapify(heap)
    while heap:
        _, i, stop = heapq.heappop(heap)
        j = end[i]
        if not j or j >= n or end[j] != stop:
            continue  # one of its parts has changed
        end[i], end[j] = stop, 0
        if stop < n:
            before[stop] = i
            if (r := ranks.get(piece[i : end[stop]])) is not None:
                heapq.heappush(heap, (r, i, end[stop]))
        if (k := before[i]) >= 0 and (r := ranks.get(piece[k:stop])) is not None:
            heapq.heappush(heap, (r, k, stop))
    out, i = [], 0
    while i < n:
        out.append(ranks[piece[i : end[i]]])
        i = end[i]
    return out


class Codec:
    """Encoder and decoder; picklable, so that it is broadcast once (its size is that of the vocabulary)."""

    def __init__(self, ranks: dict[bytes, int], pattern: str, memo: int = 300_000):
        self.ranks, self.pattern, self.memo_size = ranks, pattern, memo
        self.whole = PerfectHash(list(ranks), list(ranks.values()))
        self.pieces = {r: b for b, r in ranks.items()}
        self._split, self._memo = None, {}

    def __getstate__(self):
        return self.__dict__ | {"_split": None, "_memo": {}}

    def _one(self, word: str) -> tuple[int, ...]:
        piece = word.encode()
        known = self.whole.get(piece)
        return (known,) if known is not None else tuple(merge_bytes(piece, self.ranks))

    def _known(self, text: str) -> list[tuple[int, str, bytes]]:
        """Per pre-token: number of ids, the ids as decimals, the bytes that they decode to."""
        if self._split is None:
            self._split = splitter(self.pattern)
        words, memo = self._split(text), self._memo
        try:
            return [memo[w] for w in words]
        except KeyError:
            if len(memo) > self.memo_size:
                memo.clear()
            for w in words:
                if w not in memo:
                    ids = self._one(w)
                    memo[w] = len(ids), " ".join(map(str, ids)), self.decode(ids)
            return [memo[w] for w in words]

    def encode(self, text: str) -> list[int]:
        return list(map(int, " ".join([x[1] for x in self._known(text)]).split()))

    def decode(self, ids: Iterable[int]) -> bytes:
        return b"".join([self.pieces[i] for i in ids])

    def encoded(self, text: str) -> tuple[list[int], str, str]:
        """The ids, and the digests of their decimals and of the bytes that they decode to."""
        known = self._known(text)
        said = " ".join([x[1] for x in known])
        return list(map(int, said.split())), hashlib.sha256(said.encode()).hexdigest(), hashlib.sha256(b"".join([x[2] for x in known])).hexdigest()

    def digests(self, text: str) -> tuple[int, str, str]:
        known = self._known(text)
        ids = " ".join([x[1] for x in known])
        back = b"".join([x[2] for x in known])
        return sum([x[0] for x in known]), hashlib.sha256(ids.encode()).hexdigest(), hashlib.sha256(back).hexdigest()


def codec(path: str, pattern: str) -> Codec:
    return Codec(read_ranks(path), pattern)


def encoded(docs: DataFrame, own: Codec, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """doc_id, ids (array of int), n_tokens, ids_sha256 and decoded_sha256 of every text."""
    shared = docs.sparkSession.sparkContext.broadcast(own)

    def run(batches):
        for b in batches:
            for piece in text_slices(b):
                ids, said, back = zip(*(shared.value.encoded(t) for t in piece.column(1).to_pylist()), strict=True)
                n = [len(x) for x in ids]
                cols = [piece.column(0), pa.array(ids, pa.list_(pa.int32())), pa.array(n, pa.int64()), pa.array(said, pa.string()), pa.array(back, pa.string())]
                yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "ids", "n_tokens", "ids_sha256", "decoded_sha256"])

    return keyed_text(docs, id_col, text_col).mapInArrow(run, "doc_id long, ids array<int>, n_tokens long, ids_sha256 string, decoded_sha256 string")


def digested(docs: DataFrame, own: Codec, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 of every text: encoded, then decoded from the ids."""
    shared = docs.sparkSession.sparkContext.broadcast(own)

    def run(batches):
        for b in (piece for whole in batches for piece in text_slices(whole)):
            n, ids, back = zip(*(shared.value.digests(t) for t in b.column(1).to_pylist()), strict=True)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(ids, pa.string()), pa.array(back, pa.string())], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return keyed_text(docs, id_col, text_col).mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def production_codec() -> Codec:
    from bgpmat import _tokenizer_assets

    return codec(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op8_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digested(documents(spark, sf_dir), production_codec()).select("doc_id", F.col("n_tokens").cast("long"), "ids_sha256", "decoded_sha256")
