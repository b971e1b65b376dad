"""Language identification by prediction by partial matching.

For each language a tree of byte contexts up to ORDER bytes is counted over a bounded sample of its documents, then
frozen. A byte costs minus log2 of its probability in the longest context that any language has; where a context has not
seen it, an escape is paid (number of distinct successors against all counts) and the next shorter context is asked,
without the bytes that the longer one has ruled out; below order 0 all bytes are alike. The first bytes of a text have
shorter contexts, and are charged in them. As the statistics are frozen, the cost of a byte is a function of the context
alone, so all costs are worked out once, as one table over the union of the contexts of all orders, and the exact code
length of a text is a sum of table entries.

Bound of the sample: ``SAMPLE_DOCS`` documents per language, those with the smallest hash of their id. They are found by
ids alone, under a bound on the hash that the number of ids gives; then one pass fetches their texts. What reaches
the driver depends on the sample and the number of languages, not on rows or partitions. The table takes four bytes for
each language, context and byte that the sample has: tens of MB for a few languages.
Defined results: null texts and texts without a letter are ``und`` with score 0; on equal code lengths the first
language in alphabetical order stands; no labelled rows at all gives ``und`` everywhere; repeated rows are judged alike;
an empty table gives none; only id, text and, for learning, lang are read.
"""

from __future__ import annotations

import re
from collections.abc import Iterable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import byte_view, documents, keyed_text, text_slices

ORDER = 3
SAMPLE_DOCS = 150
_LETTER = re.compile(r"[^\W\d_]")


class ContextTrees:
    """Frozen statistics of all languages; picklable, a few tens of MB whatever the input."""

    def __init__(self, samples: dict[str, Iterable[bytes]], order: int = ORDER):
        self.languages, self.order = sorted(samples), order
        texts = {k: list(v) for k, v in samples.items()}
        seen = np.unique(np.frombuffer(b"".join(b"".join(v) for v in texts.values()) or b" ", np.uint8))
        # letters: 0 is any byte that no sample has
        self.code = np.zeros(256, np.int32)
        self.code[seen] = np.arange(1, len(seen) + 1)
        size = self.size = len(seen) + 1
        grams = {k: [self._grams([self.code[np.frombuffer(t, np.uint8)] for t in v], d) for d in range(1, order + 2)] for k, v in texts.items()}
        self.contexts = [np.zeros(1, np.int64)]
        for d in range(1, order + 1):
            self.contexts.append(np.unique(np.concatenate([g[d - 1][0] for g in grams.values()] or [np.zeros(0, np.int64)])))
        # rows of the cost table: the contexts of the highest order first, the empty one last
        first = np.cumsum([0, *(len(c) for c in self.contexts[::-1])])[::-1][1:]
        self.cost = []
        for k in self.languages:
            counts = [self._counts(grams[k], d, self.contexts[d]) for d in range(order + 1)]
            cost = np.zeros((int(first[0]) + 1, size), np.float32)
            for d in range(order + 1):
                for lo in range(0, len(self.contexts[d]), 4096):
                    own = self.contexts[d][lo : lo + 4096]
                    levels = [counts[d][lo : lo + 4096]] + [counts[e][np.searchsorted(self.contexts[e], own % size**e)] for e in range(d - 1, -1, -1)]
                    cost[first[d] + lo : first[d] + lo + len(own)] = self._costs(levels)
            self.cost.append(np.ascontiguousarray(cost.ravel()))
        # longest[d][context of d bytes]: row of its longest known suffix; the highest order is looked up in two steps
        self.longest = [np.full(1, first[0], np.int32)]
        for d in range(1, order):
            rows = np.tile(self.longest[-1], size)
            rows[self.contexts[d]] = first[d] + np.arange(len(self.contexts[d]))
            self.longest.append(rows)
        top = self.contexts[order]
        self.rows = np.unique(top // size)
        self.row_of = np.full(size ** (order - 1), len(self.rows), np.int32)
        self.row_of[self.rows] = np.arange(len(self.rows))
        self.state = np.full((len(self.rows) + 1) * size, -1, np.int32)
        self.state[np.searchsorted(self.rows, top // size) * size + top % size] = np.arange(len(top))

    def _grams(self, codes: list[np.ndarray], d: int) -> tuple[np.ndarray, np.ndarray]:
        """Distinct runs of d bytes as numbers, and how often each stands; runs do not cross texts."""
        parts = []
        for c in codes:
            if len(c) >= d:
                g = np.zeros(len(c) - d + 1, np.int64)
                for j in range(d):
                    g = g * self.size + c[j : len(c) - d + 1 + j]
                parts.append(g)
        return np.unique(np.concatenate(parts), return_counts=True) if parts else (np.zeros(0, np.int64), np.zeros(0, np.int64))

    def _counts(self, grams: list, d: int, contexts: np.ndarray) -> np.ndarray:
        """How often each byte follows each of these contexts of d bytes."""
        out = np.zeros((len(contexts), self.size), np.float32)
        runs, n = grams[d]
        at = np.searchsorted(contexts, runs // self.size) if len(contexts) else np.zeros(0, np.int64)
        ok = (at < len(contexts)) & (contexts[np.minimum(at, len(contexts) - 1)] == runs // self.size) if len(runs) else np.zeros(0, bool)
        out[at[ok], runs[ok] % self.size] = n[ok]
        return out

    def _costs(self, levels: list[np.ndarray]) -> np.ndarray:
        """Bits of each byte, from the longest context down."""
        out = np.zeros_like(levels[0])
        open_ = np.ones(out.shape, bool)
        paid = np.zeros((len(out), 1), np.float32)
        for n in levels:
            n = np.broadcast_to(n, out.shape) * open_
            distinct, total = (n > 0).sum(1, keepdims=True), n.sum(1, keepdims=True)
            whole = np.maximum(total + distinct, 1)
            now = n > 0
            out = np.where(now, paid - np.log2(np.where(now, n, 1) / whole), out)
            paid = paid - np.log2(np.where(distinct > 0, distinct / whole, 1))
            open_ = open_ & ~now
        left = np.maximum(open_.sum(1, keepdims=True), 1)
        return np.where(open_, paid + np.log2(left), out).astype(np.float32)

    def code_lengths(self, data: np.ndarray, off: np.ndarray) -> np.ndarray:
        """Bits of each text in each language."""
        n, size = len(off) - 1, self.size
        out = np.zeros((n, len(self.languages)))
        if not len(data):
            return out
        c = self.code[data].astype(np.int64)
        past = np.arange(len(c)) - np.repeat(off[:-1], np.diff(off))  # bytes of the text before this one
        state = np.full(len(c), self.longest[0][0], np.int32)
        context = np.zeros(len(c), np.int64)
        for d in range(1, self.order):
            context[d:] += c[:-d] * size ** (d - 1)
            state = np.where(past == d, self.longest[d][context], state)
        k = self.order
        full = np.flatnonzero(past >= k)
        if len(full):
            # the context of order - 1 bytes, and the one that ends a byte earlier
            known = self.state[self.row_of[context[full - 1]] * size + c[full - 1]] if k > 1 else self.state[c[full - 1]]
            state[full] = np.where(known >= 0, known, self.longest[k - 1][context[full]])
        index = state * np.int64(size) + c
        filled = np.flatnonzero(np.diff(off))
        for i, cost in enumerate(self.cost):
            out[filled, i] = np.add.reduceat(cost[index], off[filled], dtype=np.float64)
        return out


def learnt_share(id_col: str = "doc_id") -> Column:
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % 5


def train(docs: DataFrame, text_col: str = "text", lang_col: str = "lang", id_col: str = "doc_id", sample: int = SAMPLE_DOCS, order: int = ORDER) -> ContextTrees:
    """Learns from at most ``sample`` texts of each language; rows that share an id count as one (its smallest text)."""
    labelled = docs.where(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull())
    labelled = labelled.select(F.col(lang_col).alias("lang"), F.xxhash64(F.col(id_col).cast("string")).alias("h"), F.col(text_col).alias("text"))
    share = {r["lang"]: min(1.0, 8 * sample / r["n"]) for r in labelled.groupBy("lang").agg(F.approx_count_distinct("h").alias("n")).collect()}
    limits: dict[str, int] = {}
    while share:  # the hashes of the sample: a language that has too few under its bound gets a wider one
        below = _below({k: int(v * 2**64) - 2**63 - (v == 1.0) for k, v in share.items()})
        found: dict[str, list[int]] = {k: [] for k in share}
        for r in labelled.where(below).select("lang", "h").distinct().collect():
            found[r["lang"]].append(r["h"])
        limits |= {k: sorted(v)[:sample][-1] for k, v in found.items() if v and (len(v) >= sample or share[k] == 1.0)}
        share = {k: min(1.0, 8 * v) for k, v in share.items() if k not in limits}
    samples: dict[str, list[bytes]] = {k: [] for k in limits}
    if limits:
        for r in labelled.where(_below(limits)).groupBy("lang", "h").agg(F.min("text").alias("text")).collect():
            samples[r["lang"]].append(r["text"].encode())
    return ContextTrees(samples, order)


def _below(limits: dict[str, int]) -> Column:
    """Whether the hash of a row is at most the limit of its language."""
    return F.col("h") <= F.element_at(F.create_map(*(F.lit(x) for pair in sorted(limits.items()) for x in pair)), F.col("lang"))


def predict(docs: DataFrame, trees: ContextTrees, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """doc_id, lang_pred, score."""
    shared = docs.sparkSession.sparkContext.broadcast(trees)

    def run(batches):
        trees = shared.value
        for b in batches:
            for piece in text_slices(b):
                data, off = byte_view(piece.column("text"))
                lettered = np.array([bool(_LETTER.search(t)) for t in piece.column("text").to_pylist()], bool)
                bits = trees.code_lengths(data, off)
                if not trees.languages:
                    names, score = ["und"] * piece.num_rows, np.zeros(piece.num_rows)
                else:
                    best = bits.argmin(1)
                    gap = (bits - bits.min(1, keepdims=True)) * np.log(2)
                    score = np.where(lettered, 1 / np.exp(-np.minimum(gap, 700)).sum(1), 0.0)
                    names = [trees.languages[k] if ok else "und" for k, ok in zip(best, lettered, strict=True)]
                yield pa.RecordBatch.from_arrays([piece.column(0), pa.array(names, pa.string()), pa.array(score, pa.float64())], names=["doc_id", "lang_pred", "score"])

    return keyed_text(docs, id_col, text_col).mapInArrow(run, "doc_id long, lang_pred string, score double")


def op2_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    trees = train(docs.where(learnt_share() != 0))
    return predict(docs, trees).select("doc_id", (learnt_share() == 0).alias("held_out"), "lang_pred", "score")
