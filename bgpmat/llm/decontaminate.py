"""Benchmark decontamination with suffix arrays over the training texts.

Each task builds suffix arrays over slices of its own documents (its shards): word positions from which a window of
words that the benchmark knows can be read, sorted by the words that follow. The suffixes of all benchmark items, each
different one once, are looked up together by binary search; places that go on along one item are drawn together to the
longest verbatim match. Items shorter than the window are looked up as they are, in an array of the places where one of
their first words stands. The benchmark goes to the tasks in blocks of bounded size (``BLOCK_BYTES``), one after the other, each
released when its pass is over. With several blocks the documents are first written with a row number, and the matches
of a row are drawn together by it, so that the result does not depend on the block size.

Defined results: null and empty texts have no words and no hits; an item with fewer words than the window is one window,
one without words never occurs; repeated items and documents are rows like others, a doc_id that stands twice gives two
rows; an empty documents table gives no rows and an empty benchmark no hits; only the id and text columns are read.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import byte_view, documents, keyed_text, settled, text_slices, word_hashes

WINDOW = 10
#: Bytes of item text in a block that is sent to the tasks.
BLOCK_BYTES = 8 << 20

# A-Z are lower-cased; 0-9, a-z and all bytes from 0x80 belong to words; any other byte ends a word.
_CLASS = np.zeros(256, np.uint8)
for _c in [*range(0x30, 0x3A), *range(0x61, 0x7B), *range(0x80, 0x100)]:
    _CLASS[_c] = _c
for _c in range(0x41, 0x5B):
    _CLASS[_c] = _c + 32


def _texts(numbers: np.ndarray, width: int) -> np.ndarray:
    """Rows of word numbers as byte strings that sort like them; zeros at the end of a row do not count."""
    return np.ascontiguousarray(numbers.astype(">u4")).view(f"S{4 * width}").ravel()


@dataclass
class TestSuffixes:
    """One block of the benchmark: words by hash (and by bytes, to be sure), and the different windows of all items in
    order, with the places (item, word) where each stands. Items shorter than the window are windows of their own."""

    item_ids: list[str]
    hashes: np.ndarray  # sorted
    words: list[bytes]
    window: int
    long: tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]  # word numbers of each window, begin of its places, items, words
    short: tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]

    @classmethod
    def of(cls, rows: list[tuple[str, str]], window: int) -> TestSuffixes:
        arr = pa.array([t for _, t in rows], pa.string())
        low, starts, ends, h, before = word_hashes(*byte_view(arr), _CLASS)
        hashes, first, number = np.unique(h, return_index=True, return_inverse=True)
        raw = low.tobytes()
        words = [raw[starts[i] : ends[i]] for i in first]
        size = np.diff(before)
        item = np.repeat(np.arange(len(rows)), size)
        left = before[1:][item] - np.arange(len(item))
        number = np.r_[number.astype(np.int64) + 1, np.zeros(window, np.int64)]

        def places(at: np.ndarray) -> tuple[np.ndarray, ...]:
            rows_ = np.stack([np.where(left[at] > k, number[at + k], 0) for k in range(window)], axis=1)
            order = np.argsort(_texts(rows_, window), kind="stable")
            rows_, at = rows_[order], at[order]
            new = np.r_[True, (rows_[1:] != rows_[:-1]).any(1)][: len(at)]
            return rows_[new], np.r_[np.flatnonzero(new), len(at)], item[at], at - before[:-1][item[at]]

        whole = np.flatnonzero(left >= window)
        alone = before[:-1][(size > 0) & (size < window)]
        return cls([r[0] for r in rows], hashes, words, window, places(whole), places(alone))


class SuffixArray:
    """Positions of a shard's words in the order of the known words that follow them, up to the window."""

    def __init__(self, numbers: np.ndarray, reach: np.ndarray, at: np.ndarray, window: int):
        n = len(numbers)
        rows = np.stack([np.where(reach[at] > k, numbers[np.minimum(at + k, n - 1)], 0) for k in range(window)], axis=1)
        text = _texts(rows, window)
        order = np.argsort(text, kind="stable")
        self.at, self.text, self.window = at[order], text[order], window

    def find(self, windows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(window, place) of all places where one of these windows of word numbers, zeros at the end, can be read."""
        lo = np.searchsorted(self.text, _texts(windows, self.window))
        hi = np.searchsorted(self.text, _texts(np.where(windows > 0, windows, 0xFFFFFFFF), self.window), side="right")
        n = hi - lo
        which = np.repeat(np.arange(len(n)), n)
        return which, self.at[np.arange(len(which)) - np.repeat(np.cumsum(n) - n - lo, n)]


def matches(batch: pa.RecordBatch, tests: TestSuffixes) -> tuple[np.ndarray, np.ndarray]:
    """(number of words of each text, maximal matches as rows text, item, item word, first word, last word + 1)."""
    low, starts, ends, h, before = word_hashes(*byte_view(batch.column("text")), _CLASS)
    none = np.zeros((0, 5), np.int64)
    if not len(tests.hashes) or not len(h):
        return np.diff(before), none
    n, window = len(h), tests.window
    at = np.minimum(np.searchsorted(tests.hashes, h), len(tests.hashes) - 1)
    numbers = np.where(tests.hashes[at] == h, at + 1, 0)
    raw = low.tobytes()
    doc = np.repeat(np.arange(len(before) - 1), np.diff(before))
    known = numbers > 0
    breaks = np.flatnonzero(np.r_[~known[:-1] | (doc[1:] != doc[:-1]), True])
    last = breaks[np.searchsorted(breaks, np.arange(n))]
    reach = np.where(known, last + known[last] - np.arange(n), 0)  # known words of the same text from here on
    present = np.zeros(len(tests.hashes) + 1, bool)
    present[numbers] = True
    present[0] = True  # the zeros that fill a short window
    out = []
    for long, (windows, begin, items, words) in ((True, tests.long), (False, tests.short)):
        use = np.flatnonzero(present[windows].all(1))
        at = np.flatnonzero(reach >= window) if long else np.flatnonzero(np.isin(numbers, np.unique(windows[use, 0])) & known)
        if not len(use) or not len(at):
            continue
        which, place = SuffixArray(numbers, reach, at, window).find(windows[use])
        which = use[which]
        size = (windows[which] > 0).sum(1)
        # hashes of 64 bits may meet: the bytes of the words decide
        covered = np.zeros(n + 1, np.int64)
        np.add.at(covered, place, 1)
        np.add.at(covered, place + size, -1)
        wrong = np.array([k for k in np.flatnonzero(np.cumsum(covered[:-1]) > 0).tolist() if raw[starts[k] : ends[k]] != tests.words[numbers[k] - 1]], np.int64)
        if len(wrong):
            bad = np.r_[0, np.cumsum(np.bincount(wrong, minlength=n))]
            ok = bad[place + size] == bad[place]
            which, place, size = which[ok], place[ok], size[ok]
        if not len(which):
            continue
        # every place of the window in the items
        many = begin[which + 1] - begin[which]
        hit = np.repeat(np.arange(len(which)), many)
        where = np.arange(len(hit)) - np.repeat(np.cumsum(many) - many - begin[which], many)
        p, item, word = place[hit], items[where], words[where]
        order = np.lexsort((p, p - word, item))  # along one item, shifted alike: one match
        p, item, word, size = p[order], item[order], word[order], size[hit][order]
        new = np.r_[True, (item[1:] != item[:-1]) | (p[1:] != p[:-1] + 1) | (word[1:] != word[:-1] + 1) | (doc[p[1:]] != doc[p[:-1]])][: len(p)]
        head = np.flatnonzero(new)
        stop = np.r_[head[1:], len(p)] - 1
        p0, d = p[head], doc[p[head]]
        out.append(np.stack([d, item[head], word[head], p0 - before[d], p[stop] + size[stop] - before[d]], axis=1))
    found = np.concatenate(out) if out else none
    return np.diff(before), found[np.lexsort(found.T[::-1])]


def _blocks(benchmark: DataFrame, id_col: str, text_col: str):
    rows, size = [], 0
    for r in benchmark.select(F.col(id_col).cast("string"), F.coalesce(F.col(text_col), F.lit(""))).toLocalIterator():
        rows.append((r[0], r[1]))
        size += len(r[1])
        if size > BLOCK_BYTES:
            yield rows
            rows, size = [], 0
    if rows:
        yield rows


_MATCH = pa.list_(pa.struct([("item_id", pa.string()), ("item_word", pa.int32()), ("start", pa.int32()), ("end", pa.int32())]))
_MATCH_SQL = "matches array<struct<item_id: string, item_word: int, start: int, end: int>>"


def _one_block(texts: DataFrame, tests, only_hits: bool) -> DataFrame:
    """The columns of ``texts`` but the text, n_words and matches of each row (or of those with a match)."""
    others = [c for c in texts.columns if c != "text"]
    kind = ", ".join([*(f"{c} long" for c in others), "n_words long", _MATCH_SQL])

    def run(batches):
        own = tests.value
        for b in batches:
            for piece in text_slices(b):
                n_words, m = matches(piece, own)
                begin = np.searchsorted(m[:, 0], np.arange(piece.num_rows + 1))
                flat = pa.StructArray.from_arrays([pa.array([own.item_ids[k] for k in m[:, 1].tolist()], pa.string()), *(pa.array(m[:, k], pa.int32()) for k in (2, 3, 4))], fields=list(_MATCH.value_type))
                found = pa.RecordBatch.from_arrays([*(piece.column(c) for c in others), pa.array(n_words, pa.int64()), pa.ListArray.from_arrays(pa.array(begin, pa.int32()), flat)], names=[*others, "n_words", "matches"])
                yield found.filter(pa.array(np.diff(begin) > 0)) if only_hits else found

    return texts.mapInArrow(run, kind)


def find_matches(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, text_col: str = "text", id_col: str = "doc_id", item_col: str = "item_id") -> DataFrame:
    """One row per document: doc_id, print (a hash of id and text), n_words, matches (item_id, item_word, start, end; word positions)."""
    spark = docs.sparkSession
    texts, blocks = keyed_text(docs, id_col, text_col).withColumn("print", F.xxhash64("doc_id", "text")), _blocks(benchmark, item_col, text_col)
    share = lambda rows: spark.sparkContext.broadcast(TestSuffixes.of(rows, window))
    rows, more = next(blocks, []), next(blocks, None)
    if more is None:
        return _one_block(texts, share(rows), False)
    texts = settled(texts.withColumn("row", F.monotonically_increasing_id()), "numbered")
    parts = []
    for block in chain([rows, more], blocks):
        tests = share(block)
        parts.append(settled(_one_block(texts.select("row", "text"), tests, True), "matches"))
        tests.destroy()
    found = reduce(DataFrame.unionByName, parts).groupBy("row").agg(F.flatten(F.collect_list("matches")).alias("matches"))
    words = _one_block(texts, share([]), False).drop("matches")
    return words.join(found, "row", "left").select("doc_id", "print", "n_words", F.coalesce("matches", F.expr(f"cast(array() as {_MATCH_SQL.split(' ', 1)[1]})")).alias("matches"))


def judged(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, **columns: str) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated, and the matches."""
    df = find_matches(docs, benchmark, window, **columns)
    items = F.array_sort(F.array_distinct(F.transform("matches", lambda m: m["item_id"])))
    runs = F.array_sort(F.transform("matches", lambda m: F.struct(m["start"].alias("s"), m["end"].alias("e"))))
    # sorted by start: each run adds what lies beyond the furthest end so far
    covered = F.aggregate(
        runs, F.struct(F.lit(0).alias("n"), F.lit(0).alias("far")),
        lambda a, r: F.struct((a["n"] + F.greatest(F.lit(0), r["e"] - F.greatest(r["s"], a["far"]))).alias("n"), F.greatest(a["far"], r["e"]).alias("far")),
        lambda a: a["n"],
    )
    df = df.withColumns({"n_hit": covered.cast("long"), "n_items": F.size(items).cast("long"), "items_sha256": F.sha2(F.array_join(items, ","), 256)})
    return df.withColumn("contaminated", F.col("n_hit") > 0)


def benchmark_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/benchmark.parquet")


def op9_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judged(documents(spark, sf_dir), benchmark_of(spark, sf_dir)).select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated")
