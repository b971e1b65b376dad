"""MinHash near-dedup with odd sketches.

1. Each text becomes its set of hashed 5-word shingles, MinHash samples of it, band keys, and an odd sketch: a bitmap in
   which every sample flips one bit, so that the XOR of two sketches shows how many samples differ.
2. Texts with equal sets are one class, a node with a number of its own; one text of each goes on.
3. In each band bucket the members are paired with one member, a pivot (a star, never all pairs). The XOR population
   count of the sketches drops pairs that are clearly below the threshold, the rest is confirmed on the full sets. Links
   give components; members still apart from the pivots of their buckets get other pivots, ROUNDS times at most. The first round
   takes the buckets of FIRST_BANDS bands only: it joins most of a large group, which then costs no pairs in the others.
4. Buckets that still hold several components are looked at again: members outside of a bucket's largest component are
   compared by their sketches with all of its members in other components, and pairs that pass are confirmed. After that no two members of one bucket can be linked and
   apart, so nothing is lost against comparing all pairs of all buckets.

36 bands of 4 samples miss a pair at similarity 0.75 with a chance of 1e-6. Texts of up to WHOLE shingles fold each of
them into the sketch: the XOR then has at most as many bits as shingles differ, so no linked pair is ever dropped. Longer
ones fold one-permutation samples (the smallest hash in each of BINS bins), and a pair is let pass unless its estimate
lies more than MARGIN standard errors below the threshold. A pair on both sides of WHOLE is let pass if its sizes allow.

Defined results: null, empty and blank texts have an empty set and are linked with nothing; texts with fewer than five
words are one shingle; rows that share a doc_id are documents of their own, judged by their own texts; a missing doc_id is
never the smallest, and such a row is kept only if its component has no other id; an empty table gives none; only the
id and text columns are read. The result is a written table; the tables on the way are removed.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import byte_view, documents, keyed_text, mixed, removed, settled, text_slices, word_hashes

WORDS = 5
THRESHOLD = 75  # per cent
BANDS, ROWS = 36, 4
WHOLE, BINS, SKETCH_BITS = 1024, 2048, 2048
MARGIN = 5.5
ROUNDS = 4
FIRST_BANDS = 3
#: A round that finds fewer links than the share 1 / FEW of those before it is the last.
FEW = 10
#: Edges up to which components are found in one task, which takes some 100 bytes for each; more are drawn together in rounds.
LOCAL_EDGES = 1 << 20
#: Pairs of sketches that a task looks at in one go: some 1.5 kB for each.
PAIRS_AT_ONCE = 1 << 15

# A-Z are lower-cased; blank and 0x09 to 0x0D part words. The byte 0 is part of words, so all are raised by one.
_CLASS = np.arange(1, 257, dtype=np.uint16)
_CLASS[0x41:0x5B] += 32
_CLASS[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = 0

_RANDOM = np.random.default_rng(7)
_MULTIPLY = _RANDOM.integers(1, 1 << 63, BANDS * ROWS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_ADD = _RANDOM.integers(0, 1 << 63, BANDS * ROWS, dtype=np.uint64)


def shingle_sets(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(distinct shingle hashes, sorted within each text; where each text's begin)."""
    _, starts, _, h, before = word_hashes(*byte_view(texts), _CLASS)
    n = np.diff(before)
    doc = np.repeat(np.arange(len(n)), n)
    left = before[doc + 1] - np.arange(len(h))  # words of the text from here on
    whole = np.minimum(n, WORDS)  # words in a shingle of this text
    at = np.flatnonzero(left >= whole[doc])
    width = whole[doc[at]]
    s = np.zeros(len(at), np.uint64)
    for k in range(WORDS):
        use = width > k
        s[use] = s[use] * np.uint64(0xD6E8FEB86659FD93) + h[at[use] + k] + np.uint64(k + 1)
    s = mixed(s)
    owner = doc[at]
    order = np.lexsort((s, owner))
    s, owner = s[order], owner[order]
    first = np.r_[True, (s[1:] != s[:-1]) | (owner[1:] != owner[:-1])][: len(s)]
    s, owner = s[first], owner[first]
    return s, np.searchsorted(owner, np.arange(len(n) + 1))


def _signatures(s: np.ndarray, begin: np.ndarray) -> tuple[np.ndarray, ...]:
    """Per text with shingles: two longs that stand for the set, band keys, sketch words."""
    at = begin[:-1]
    digest = np.stack([np.add.reduceat(mixed(s ^ np.uint64(x)), at) for x in (0x1234567, 0x7654321)], axis=1)
    low = np.empty((len(at), BANDS * ROWS), np.uint64)
    for k in range(BANDS * ROWS):
        low[:, k] = np.minimum.reduceat((s * _MULTIPLY[k] + _ADD[k]) >> np.uint64(20), at)
    bands = np.zeros((len(at), BANDS), np.uint64)
    for r in range(ROWS):
        bands = mixed(bands * np.uint64(31) + low[:, r::ROWS] + np.uint64(r + 1))
    bands = mixed(bands + np.arange(BANDS, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    # one-permutation samples: the top bits of a hash name the bin, the smallest of a bin is its sample
    n = np.diff(np.r_[at, len(s)])
    owner = np.repeat(np.arange(len(at)), n)
    h = mixed(s ^ np.uint64(0x5DEECE66D))
    order = np.lexsort((h, owner))
    h, owner = h[order], owner[order]
    bin_ = h // np.uint64((1 << 64) // BINS)
    sample = np.r_[True, (bin_[1:] != bin_[:-1]) | (owner[1:] != owner[:-1])] | (n <= WHOLE)[owner]
    bit = (mixed(h[sample]) % np.uint64(SKETCH_BITS)).astype(np.int64)
    odd = np.bincount(owner[sample] * SKETCH_BITS + bit, minlength=len(at) * SKETCH_BITS).astype(np.uint8).reshape(len(at), SKETCH_BITS) & 1
    # the last two numbers: how many samples, how many shingles
    count = np.stack([np.bincount(owner[sample], minlength=len(at)), n], axis=1).astype(np.uint64)
    return digest, bands, np.concatenate([np.packbits(odd, axis=1).view(np.uint64), count], axis=1)


def _longs(a: np.ndarray, rows: np.ndarray, n: int) -> pa.Array:
    """A list of longs for each of n texts: those of ``a`` for the given rows, else an empty list."""
    size = np.zeros(n + 1, np.int64)
    size[rows + 1] = a.shape[1]
    return pa.ListArray.from_arrays(pa.array(np.cumsum(size), pa.int32()), pa.array(np.ascontiguousarray(a).ravel().view(np.int64)))


def printed(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """doc_id, text, print: a hash that tells rows of one id apart by their texts."""
    return keyed_text(docs, id_col, text_col).withColumn("print", F.xxhash64("doc_id", "text"))


def signatures(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """doc_id, print (a hash of id and text), n_shingles, digest (two longs), bands, sketch."""

    def run(batches):
        for b in batches:
            for piece in text_slices(b):
                s, begin = shingle_sets(piece.column("text"))
                n = np.diff(begin)
                rows = np.flatnonzero(n)
                digest, bands, sketch = _signatures(s, np.r_[begin[rows], len(s)]) if len(rows) else (np.zeros((0, k), np.uint64) for k in (2, BANDS, SKETCH_BITS // 64 + 2))
                yield pa.RecordBatch.from_arrays([piece.column("doc_id"), piece.column("print"), pa.array(n, pa.int64()), *(_longs(x, rows, len(n)) for x in (digest, bands, sketch))], names=["doc_id", "print", "n_shingles", "digest", "bands", "sketch"])

    return printed(docs, text_col, id_col).mapInArrow(run, "doc_id long, print long, n_shingles long, digest array<long>, bands array<long>, sketch array<long>")


def _similar(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Whether the odd sketches, a row each, leave a similarity of the threshold possible: the XOR has at most so many bits.

    For sampled texts, the XOR count gives how many samples differ, so how many agree; at the threshold as many agree as
    it has of the bins that the union fills. The error is that of the sampling (only bins that several shingles share
    lose any) and that of the parity count.
    """
    n, t, words = SKETCH_BITS, THRESHOLD / 100, SKETCH_BITS // 64
    count = np.bitwise_count(a[:, :words] ^ b[:, :words]).sum(axis=1, dtype=np.int64)
    samples = a[:, words].astype(float) + b[:, words]
    size_a, size_b = a[:, words + 1].astype(float), b[:, words + 1].astype(float)
    union = (size_a + size_b) / (1 + t)
    filled = BINS * (1 - np.exp(-union / BINS))
    at = 2 * filled * (1 - t)  # differing samples at the threshold
    sampling = t * (1 - t) * np.minimum(filled, 2 * (union - filled))
    parity = (n / 4 * (np.exp(4 * at / n) - 1) - at) / 4
    agree = t * filled - MARGIN * np.sqrt(np.maximum(sampling + parity, 0)) - 2
    sampled = n / 2 * (1 - np.exp(-2 * (samples - 2 * agree) / n))
    limit = np.where(size_a <= WHOLE, (1 - t) * union, sampled) + 1e-6
    sizes = 100 * np.minimum(size_a, size_b) >= THRESHOLD * np.maximum(size_a, size_b)
    return sizes & (((size_a <= WHOLE) != (size_b <= WHOLE)) | (count <= limit))


def _sketches(a: pa.Array) -> np.ndarray:
    return a.flatten().to_numpy().view(np.uint64).reshape(len(a), SKETCH_BITS // 64 + 2)


def screened(pairs: DataFrame, sketches: DataFrame) -> DataFrame:
    """The pairs (a, b) that their sketches do not rule out."""

    def run(batches):
        for b in batches:
            for k in range(0, b.num_rows, PAIRS_AT_ONCE):
                piece = b.slice(k, PAIRS_AT_ONCE)
                yield piece.select(["a", "b"]).filter(pa.array(_similar(_sketches(piece.column("x")), _sketches(piece.column("y")))))

    own = pairs.join(sketches.toDF("a", "x").hint("merge"), "a").join(sketches.toDF("b", "y").hint("merge"), "b")
    return own.select("a", "b", "x", "y").mapInArrow(run, "a long, b long")


def _met(batches):
    """The pairs of different components in a bucket that the sketches do not rule out. Rows come by bucket, those outside of
    its main component first: each row meets those of them that came before it. They are held until their bucket ends."""
    held = None
    for batch in batches:
        bucket, doc, component, main = (batch.column(k).to_numpy() for k in range(4))
        now = [bucket, doc, component, component != main, _sketches(batch.column(4))]
        n_held = 0 if held is None else len(held[0])
        bucket, doc, component, outside, sketch = now if held is None else [np.concatenate(x) for x in zip(held, now, strict=True)]
        if not len(bucket):
            continue
        starts = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1]])
        run = np.repeat(np.arange(len(starts)), np.diff(np.r_[starts, len(bucket)]))
        n = np.minimum(np.arange(len(bucket)) - starts[run], np.add.reduceat(outside.astype(np.int64), starts)[run])
        n[:n_held] = 0  # these have met
        ends = np.cumsum(n)
        for k in range(0, int(ends[-1]), PAIRS_AT_ONCE):
            pair = np.arange(k, min(k + PAIRS_AT_ONCE, int(ends[-1])))
            x = np.searchsorted(ends, pair, side="right")
            y = starts[run[x]] + pair - (ends[x] - n[x])
            apart = component[x] != component[y]
            x, y = x[apart], y[apart]
            like = _similar(sketch[x], sketch[y])
            x, y = doc[x[like]], doc[y[like]]
            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(x, y)), pa.array(np.maximum(x, y))], names=["a", "b"])
        last = (run == run[-1]) & outside
        held = [v[last] for v in (bucket, doc, component, outside, sketch)]


def confirmed(pairs: DataFrame, texts: DataFrame, threshold: int = THRESHOLD) -> DataFrame:
    """The pairs (a, b) whose full shingle sets reach the threshold, in per cent."""

    def run(batches):
        for b in batches:
            for piece in text_slices(b, "text_a"):
                (s, sb), (t, tb) = (shingle_sets(piece.column(c)) for c in ("text_a", "text_b"))
                keep = []
                for k in range(piece.num_rows):
                    x, y = s[sb[k] : sb[k + 1]], t[tb[k] : tb[k + 1]]
                    both = len(x) + len(y) - len(np.union1d(x, y))
                    keep.append(100 * both >= threshold * (len(x) + len(y) - both) and both > 0)
                yield piece.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    needed = pairs.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct()
    texts = texts.join(needed.hint("merge"), "doc_id", "left_semi")
    own = pairs.join(texts.withColumnsRenamed({"doc_id": "a", "text": "text_a"}), "a").join(texts.withColumnsRenamed({"doc_id": "b", "text": "text_b"}), "b")
    return own.select("a", "b", "text_a", "text_b").mapInArrow(run, "a long, b long")


def _united(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(nodes of these edges, smallest node of the component of each): roots are hung below smaller ones that they meet."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    u, v = at[: len(a)], at[len(a) :]
    root = np.arange(len(nodes))
    while len(u):
        low = np.minimum(root[u], root[v])
        np.minimum.at(root, root[u], low)
        np.minimum.at(root, root[v], low)
        while (up := root[root] != root).any():
            root[up] = root[root[up]]
        open_ = root[u] != root[v]
        u, v = u[open_], v[open_]
    return nodes, nodes[root]


def components(edges: DataFrame, folders: list[str] | None = None) -> DataFrame:
    """(node, component) of every node on an edge; component is the smallest node. Up to LOCAL_EDGES edges go to one task.
    Of more, stars are drawn together, large and small in turn, until nothing moves; each round is a settled table."""
    edges = edges.where("a != b").select("a", "b")
    if edges.count() <= LOCAL_EDGES:

        def run(batches):
            got = [[b.column(k).to_numpy() for k in (0, 1)] for b in batches]
            if got:
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in _united(*(np.concatenate(x) for x in zip(*got, strict=True)))], names=["node", "component"])

        return settled(edges.coalesce(1).mapInArrow(run, "node long, component long"), "components", folders)
    now = settled(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "edges", folders)

    def print_of(df: DataFrame):
        return tuple(df.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())

    was = print_of(now)
    while was[0]:
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = settled(large.where("u != v").distinct(), "edges", folders)
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(low.select("u", F.col("m").alias("v")))
        now = settled(small.where("u != v").distinct(), "edges", folders)
        if (got := print_of(now)) == was:
            break
        was = got
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())


def leftovers(placed: DataFrame) -> DataFrame:
    """The members of buckets that hold several components, with the component that has the most of the bucket (main):
    only the others of the bucket need to be compared with all of it."""
    of = placed.groupBy("bucket", "component").agg(F.count("*").alias("n"))
    apart = of.groupBy("bucket").agg(F.max(F.struct("n", "component")).alias("x"), F.count("*").alias("k")).where("k > 1")
    return placed.join(apart.select("bucket", F.col("x.component").alias("main")).hint("merge"), "bucket")


def near_duplicates(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """doc_id, n_shingles, component_id, kept, and print, which tells rows of one id apart."""
    folders: list[str] = []
    texts = printed(docs, text_col, id_col)
    sig = settled(signatures(docs, text_col, id_col), "signatures", folders)
    classes = sig.where("n_shingles > 0").groupBy("digest").agg(F.min("doc_id").alias("least"), F.min("print").alias("print"))
    classes = settled(classes.withColumn("node", F.monotonically_increasing_id()), "classes", folders)
    # one row of each class; from here on doc_id is the number of the class
    holders = sig.join(classes.select("print", "node", F.col("digest").alias("d")), "print").where("digest = d").dropDuplicates(["node"])
    holders = settled(holders.select(F.col("node").alias("doc_id"), "print", "bands", "sketch"), "holders", folders)
    sketches = holders.select("doc_id", "sketch")
    band = holders.select("doc_id", F.posexplode("bands").alias("band", "bucket")).withColumn("band", F.col("band").cast("byte"))
    buckets = band.groupBy("bucket").agg(F.count("*").alias("n")).where("n > 1").select("bucket")
    members = settled(band.join(buckets.hint("merge"), "bucket", "left_semi"), "members", folders)
    # the texts that may be compared, once each; from here on only this table is joined
    needed = holders.join(members.select("doc_id").distinct().hint("merge"), "doc_id", "left_semi").select("doc_id", "print")
    own = texts.select("print", "text").join(needed.hint("merge"), "print").select("doc_id", "text")
    compared = settled(own.dropDuplicates(["doc_id"]), "compared", folders)

    def placed(found: DataFrame | None) -> DataFrame:
        if found is None:
            return members.withColumn("component", F.col("doc_id"))
        own = members.join(found.withColumnRenamed("node", "doc_id").hint("merge"), "doc_id", "left")
        return own.select("bucket", "band", "doc_id", F.coalesce("component", "doc_id").alias("component"))

    def merged(found: DataFrame | None, fresh: DataFrame) -> DataFrame:
        """The components with fresh links, which meet what is left of the older ones: a star for each."""
        return components(fresh if found is None else fresh.unionByName(found.toDF("a", "b")), folders)

    found, tried, made = None, None, 0
    for turn in range(ROUNDS):
        now = placed(found).where(F.col("band") < (BANDS if turn else FIRST_BANDS))
        order = F.xxhash64("doc_id", F.lit(turn)) if turn else F.col("doc_id")
        pivots = now.groupBy("bucket").agg(F.min(F.struct(order.alias("o"), "doc_id", "component")).alias("x"), F.min("component").alias("low"), F.max("component").alias("high"))
        pivots = pivots.where("low < high").select("bucket", F.col("x.doc_id").alias("pivot"), F.col("x.component").alias("of"))
        stars = now.join(pivots.hint("merge"), "bucket").where("component <> of").select(F.least("pivot", "doc_id").alias("a"), F.greatest("pivot", "doc_id").alias("b")).distinct()
        stars = stars if tried is None else stars.join(tried.hint("merge"), ["a", "b"], "left_anti")
        stars = settled(screened(stars, sketches), "stars", folders)
        fresh = settled(confirmed(stars, compared), "links", folders)
        tried = stars if tried is None else tried.unionByName(stars)
        n = fresh.count()
        if turn and not n:
            break
        found = merged(found, fresh)
        if turn and n * FEW < made:
            break
        made += n

    rest = leftovers(placed(found)).join(sketches.hint("merge"), "doc_id").select("bucket", "doc_id", "component", "main", "sketch")
    pairs = rest.repartition("bucket").sortWithinPartitions("bucket", F.expr("component = main")).mapInArrow(_met, "a long, b long")
    pairs = pairs.distinct().join(tried.hint("merge"), ["a", "b"], "left_anti")
    more = settled(confirmed(settled(pairs, "pairs", folders), compared), "links", folders)
    if not more.isEmpty():
        found = merged(found, more)
    # the smallest id of each component
    least = classes.select("digest", "node", "least").join(found.select("node", "component"), "node", "left").withColumn("component", F.coalesce("component", "node"))
    ids = least.groupBy("component").agg(F.min("least").alias("component_id"))
    own = sig.select("doc_id", "print", "n_shingles", "digest").join(least.join(ids, "component").select("digest", "component_id"), "digest", "left")
    own = own.withColumn("component_id", F.when(F.size("digest") > 0, F.col("component_id")).otherwise(F.col("doc_id")))
    kept = F.coalesce(F.col("doc_id") == F.col("component_id"), F.col("component_id").isNull())
    out = settled(own.select("doc_id", "n_shingles", "component_id", kept.alias("kept"), "print"), "near-duplicates")
    removed(docs.sparkSession, folders)
    return out


def op7_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(documents(spark, sf_dir)).select("doc_id", "n_shingles", "component_id", "kept")
