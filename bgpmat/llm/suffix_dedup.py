"""Exact substring dedup on suffix arrays sorted deep and shallow.

A window is a string of 50 bytes; it is removed where it also starts in a document with a smaller id. Sorting every
suffix of the corpus in one place is out of the question, so suffixes are brought together by content:

1. Texts are packed into pieces (whole documents, PIECE bytes or one longer document), written once. All later steps name
   a place by piece and byte, so rows that share a doc_id are never mixed up.
2. Every window has an anchor, the 16-byte run of smallest hash inside it (leftmost on ties), and so a core: the anchor
   with the 17 bytes before it, or, if the window has fewer, with the 17 bytes after it. Equal windows have equal cores.
   A piece sends the hashes of its cores, sorted and packed, to buckets by hash; the answer is one flag for each: stands
   in one document only, in several, or in so many (HOT) that it is hot.
3. Windows on cores of several documents go on. Each piece sorts them, AT_ONCE at a time, decides those that a smaller
   document of its own beats, and sends one of each of the others, packed with its text, to buckets by core. Windows on a
   hot core are sent by their own hash, and only once a task unless a smaller document turns up, so that no bucket
   gathers a share of the corpus. What is equal to a window that was sent shares its fate.
4. Buckets sort what they are sent in the same way, and the runs of decided windows go back to the pieces.

Sorting: deep-shallow. Down to a depth of SHALLOW bytes a multikey quicksort whose key is eight bytes wide (numpy sorts the
keys, only ties go on to the next key); groups that still tie there (long common prefixes) are ordered by a blind trie
over their distinct tails.

Defined results: null, empty and short texts (under 50 bytes) lose nothing; windows of documents with equal ids do not
remove each other, and each row is judged by its own text; a missing id is larger than any other; a text of any length is one piece, looked at SEGMENT bytes at a
time; an empty table gives none; only the id and text columns are read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import byte_view, documents, keyed_text, merged, mixed, partitions, settled

WINDOW = 50
ANCHOR = 16
SIDE = (WINDOW - ANCHOR) // 2
SHALLOW = 24
#: Bytes of text in a piece; a longer document is a piece of its own.
PIECE = 16 << 20
#: Bytes of a piece whose anchors are looked for together.
SEGMENT = 2 << 20
#: Windows that are sorted at once.
AT_ONCE = 700_000
#: Bytes of window text that a task gathers before it packs them by bucket.
OUTBOX = 24 << 20
#: Bytes of corpus text for each bucket of cores, and of windows.
CORE_BUCKET, WINDOW_BUCKET = 48 << 20, 4 << 20
#: A core with more occurrences than this is hot.
HOT = 4096
#: Hot windows that a task remembers; beyond that they are sent again.
MEMO = 100_000


class BlindTrie:
    """Strings of one length by their branching bytes only: nodes hold how many bytes agree and a child for each next
    byte; a descent skips the rest, one comparison with the leaf it reaches tells where a new string belongs."""

    def __init__(self):
        self.root = None

    def add(self, s: bytes) -> None:
        if self.root is None:
            self.root = s
            return
        node = self.root
        while not isinstance(node, bytes):
            node = node[1].get(s[node[0]]) or next(iter(node[1].values()))
        if node == s:
            return
        same = next(k for k, (a, b) in enumerate(zip(node, s, strict=True)) if a != b)
        above, at = None, self.root
        while not isinstance(at, bytes) and at[0] < same:
            above, at = at, at[1][s[at[0]]]
        if not isinstance(at, bytes) and at[0] == same:
            at[1][s[same]] = s
            return
        branch = (same, {node[same]: at, s[same]: s})
        if above is None:
            self.root = branch
        else:
            above[1][s[above[0]]] = branch

    def in_order(self) -> list[bytes]:
        out, todo = [], [self.root]
        while todo:
            node = todo.pop()
            if isinstance(node, bytes):
                out.append(node)
            elif node is not None:
                todo += [node[1][k] for k in sorted(node[1], reverse=True)]
        return out


def _keys(data: np.ndarray, at: np.ndarray, width: int = 8) -> np.ndarray:
    """The next bytes as one number that sorts like them; each window must lie within data."""
    if width < 8:  # the eight bytes that end there hold the wanted ones last
        return _keys(data, at + (width - 8)) & np.uint64((1 << (8 * width)) - 1)
    return np.ndarray((len(data) - 7,), ">u8", data, strides=(1,))[at].astype(np.uint64)


def sorted_windows(data: np.ndarray, at: np.ndarray, window: int = WINDOW) -> tuple[np.ndarray, np.ndarray]:
    """(order of the suffixes at these places by their first ``window`` bytes, whether each equals the one before)."""
    n = len(at)
    order = np.arange(n)
    fresh = np.zeros(n, bool)
    fresh[:1] = True
    tied = np.ones(n, bool)
    for depth in range(0, SHALLOW, 8):  # multikey quicksort: only ties of this key go on to the next
        part = np.flatnonzero(tied)
        if not len(part):
            break
        key = _keys(data, at[order[part]] + depth)
        if depth == 0:
            o = np.argsort(key)
            order, key = order[o], key[o]
        else:  # groups whose next key is the same throughout are in order as they are
            head = np.flatnonzero(fresh[part])
            unlike = np.r_[False, key[1:] != key[:-1]]
            unlike[head] = False
            size = np.diff(np.r_[head, len(part)])
            move = np.flatnonzero(np.repeat(np.logical_or.reduceat(unlike, head), size))
            if len(move):
                group = np.repeat(np.arange(len(head)), size)[move]
                o = move[np.lexsort((key[move], group))]
                order[part[move]], key[move] = order[part[o]], key[o]
        fresh[part] |= np.r_[False, key[1:] != key[:-1]]
        single = fresh & np.r_[fresh[1:], True]
        tied = ~single
    if not n:
        return order, ~fresh
    part = np.flatnonzero(tied)
    if not len(part):
        return order, np.zeros(n, bool)
    tails = [_keys(data, at[order[part]] + d, min(8, window - d)) for d in range(SHALLOW, window, 8)]
    unlike = np.zeros(len(part), bool)
    for t in tails:
        unlike[1:] |= t[1:] != t[:-1]
    heads = np.flatnonzero(fresh[part])
    unlike[heads] = False
    mixed_groups = np.flatnonzero(np.logical_or.reduceat(unlike, heads))
    stops = np.r_[heads[1:], len(part)]
    for g in mixed_groups.tolist():  # groups with one common tail are in order as they are
        own = part[heads[g] : stops[g]]
        by_tail: dict[bytes, list[int]] = {}
        for o in order[own].tolist():
            p = int(at[o])
            by_tail.setdefault(data[p + SHALLOW : p + window].tobytes(), []).append(o)
        trie = BlindTrie()
        for t in by_tail:
            trie.add(t)
        k = int(own[0])
        for t in trie.in_order():
            same = by_tail[t]
            order[k : k + len(same)] = same
            fresh[k] = True
            k += len(same)
    return order, ~fresh


def verdicts(data: np.ndarray, at: np.ndarray, doc: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(whether a smaller document has this window; for the others the index of the first window equal to it among them)."""
    order, like = sorted_windows(data, at)
    n = len(at)
    if not n:
        return like, order
    heads = np.flatnonzero(~like)
    run = np.cumsum(~like) - 1
    low = np.minimum.reduceat(doc[order], heads)[run]
    gone = doc[order] > low
    first = np.minimum.reduceat(np.where(gone, n, order), heads)[run]
    out, rep = np.zeros(n, bool), np.zeros(n, np.int64)
    out[order], rep[order] = gone, first
    return out, rep


_STEPS = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93)
_RIGHT, _LEFT = np.uint64(0xA0761D6478BD642F), np.uint64(0xE7037ED1A0B428DB)
_KEEP = np.uint64(16)  # cores are compared by 48 bits: more would only rarely spare a window a second look


class Groups:
    """Runs of windows with one core in one document: first window, how many, core, document number."""

    def __init__(self, start: np.ndarray, n: np.ndarray, key: np.ndarray, doc: np.ndarray):
        self.start, self.n, self.key, self.doc = start, n, key, doc

    @classmethod
    def of(cls, data: np.ndarray, off: np.ndarray) -> Groups:
        parts = [cls._segment(data, off, lo, min(lo + SEGMENT, len(data))) for lo in range(0, len(data), SEGMENT)]
        if not parts:
            return cls(*(np.zeros(0, k) for k in (np.int64, np.int64, np.uint64, np.int64)))
        return cls(*(np.concatenate(x) for x in zip(*parts, strict=True)))

    @staticmethod
    def _segment(data: np.ndarray, off: np.ndarray, lo: int, hi: int) -> tuple[np.ndarray, ...]:
        """Groups of the windows that start in [lo, hi); they may reach beyond it."""
        first, last = np.searchsorted(off, lo, side="right") - 1, np.searchsorted(off, hi, side="left")
        begin, end = np.maximum(off[first:last], lo), np.minimum(off[first + 1 : last + 1] - WINDOW + 1, hi)
        size = np.maximum(end - begin, 0)
        if not size.sum():
            return tuple(np.zeros(0, k) for k in (np.int64, np.int64, np.uint64, np.int64))
        text = data[lo : hi + WINDOW - 1]
        h = text.astype(np.uint64) + np.uint64(1)
        span = 1
        for step in _STEPS:
            h = h[:-span] * np.uint64(step) + h[span:]
            span *= 2
        h = mixed(h)
        # 32 bits of hash above the place: the smallest is the leftmost of smallest hash
        reach, best, length = WINDOW - ANCHOR + 1, (h >> np.uint64(32) << np.uint64(32)) | np.arange(len(h), dtype=np.uint64), 1
        while length < reach:
            hop = min(length, reach - length)
            best = np.minimum(best[:-hop], best[hop:])
            length += hop
        doc = np.repeat(np.arange(first, last), size)
        start = np.arange(len(doc)) - np.repeat(np.cumsum(size) - size - begin + lo, size)
        at = (best[start] & np.uint64(0xFFFFFFFF)).astype(np.int64)
        left = at - start >= SIDE
        head = np.flatnonzero(np.r_[True, (at[1:] != at[:-1]) | (left[1:] != left[:-1]) | (doc[1:] != doc[:-1]) | (start[1:] != start[:-1] + 1)])
        n = np.diff(np.r_[head, len(start)])
        start, at, left, doc = start[head], at[head], left[head], doc[head]
        q = np.where(left, at - SIDE, at)  # the core is the ANCHOR + SIDE bytes from here
        key = mixed((h[q] * _RIGHT + h[q + SIDE]) ^ np.where(left, _LEFT, _RIGHT))
        return start + lo, n, key >> _KEEP, doc


def _pack(*columns: np.ndarray) -> bytes:
    """Columns of numbers, byte by byte of each, compressed."""
    raw = b"".join(np.ascontiguousarray(c.astype("<u8").view(np.uint8).reshape(-1, 8).T).tobytes() for c in columns)
    return zstandard.ZstdCompressor(level=1).compress(raw)


def _unpack(blob: bytes, columns: int) -> list[np.ndarray]:
    raw = np.frombuffer(zstandard.ZstdDecompressor().decompress(blob), np.uint8).reshape(columns, 8, -1)
    return [np.ascontiguousarray(c.T).view("<u8").ravel() for c in raw]


def _steps(a: np.ndarray) -> np.ndarray:
    """A column as differences; ``_whole`` turns it back."""
    return np.diff(a.astype(np.uint64), prepend=np.uint64(0))


def _whole(a: np.ndarray) -> np.ndarray:
    return np.cumsum(a, dtype=np.uint64)


def _bucket(key: np.ndarray, buckets: int) -> np.ndarray:
    """Buckets are ranges of the 48 bits."""
    return ((key >> _KEEP) * np.uint64(buckets)) >> np.uint64(32)


_LAST = np.iinfo(np.int64).max  # a missing id comes after all others
_PIECES = pa.schema([("piece", pa.int64()), ("ids", pa.list_(pa.int64())), ("sizes", pa.list_(pa.int64())), ("n_bytes", pa.int64()), ("blob", pa.binary())])


def pieces_of(texts: DataFrame) -> DataFrame:
    """Whole documents packed together: piece, ids, sizes, n_bytes, blob (their bytes, compressed)."""

    def run(batches):
        k, held, size = TaskContext.get().partitionId() << 32, [], 0

        def packed(rows):
            nonlocal k
            k += 1
            raw = b"".join(t for _, t in rows)
            blob = zstandard.ZstdCompressor(level=3).compress(raw)
            return pa.RecordBatch.from_pydict({"piece": [k], "ids": [[i for i, _ in rows]], "sizes": [[len(t) for _, t in rows]], "n_bytes": [len(raw)], "blob": [blob]}, schema=_PIECES)

        for b in batches:
            for i, t in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                t = t.as_buffer().to_pybytes()
                if held and size + len(t) > PIECE:
                    yield packed(held)
                    held, size = [], 0
                held.append((i, t))
                size += len(t)
        if held:
            yield packed(held)

    return texts.mapInArrow(run, "piece long, ids array<long>, sizes array<long>, n_bytes long, blob binary")


def _opened(row: dict) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets of the documents) of a piece."""
    return np.frombuffer(zstandard.ZstdDecompressor().decompress(row["blob"], max_output_size=max(row["n_bytes"], 1)), np.uint8), np.r_[0, np.cumsum(np.array(row["sizes"], np.int64))]


def _rows(batches) -> Iterator[dict]:
    for b in batches:
        for k in range(b.num_rows):
            yield b.slice(k, 1).to_pylist()[0]


def _by_bucket(batches) -> Iterator[tuple[int, list[dict]]]:
    """Rows that come sorted by bucket, a bucket at a time."""
    held: list[dict] = []
    for row in _rows(batches):
        if held and held[0]["bucket"] != row["bucket"]:
            yield held[0]["bucket"], held
            held = []
        held.append(row)
    if held:
        yield held[0]["bucket"], held


def core_flags(pieces: DataFrame, buckets: int, n_parts: int) -> DataFrame:
    """piece, bucket, flags: for each core of the piece that falls in the bucket, in order, 0 if one document has it, 1 if
    several have, 2 if it is hot."""

    def send(batches):
        for row in _rows(batches):
            data, off = _opened(row)
            g = Groups.of(data, off)
            order = np.argsort(g.key, kind="stable")  # documents rise within a core
            key, doc = g.key[order], g.doc[order]
            if not len(key):
                continue
            new = np.r_[True, key[1:] != key[:-1]]
            head = np.flatnonzero(new)
            n = np.add.reduceat((new | np.r_[True, doc[1:] != doc[:-1]]).astype(np.int64), head)
            key = key[head]
            at = _bucket(key, buckets)
            cut = np.flatnonzero(np.r_[True, at[1:] != at[:-1], True])
            yield pa.RecordBatch.from_pydict(
                {"bucket": at[cut[:-1]].astype(np.int64), "piece": [row["piece"]] * (len(cut) - 1), "cores": [_pack(_steps(key[a:b]), n[a:b] - 1) for a, b in zip(cut, cut[1:], strict=False)]},
                schema=pa.schema([("bucket", pa.int64()), ("piece", pa.int64()), ("cores", pa.binary())]),
            )

    def meet(batches):
        for bucket, own in _by_bucket(batches):
            parts = [_unpack(r["cores"], 2) for r in own]
            size = [len(k) for k, _ in parts]
            key, n = np.concatenate([_whole(k) for k, _ in parts]), np.concatenate([n for _, n in parts]).astype(np.int64) + 1
            order = np.argsort(key)
            sorted_ = key[order]
            new = np.r_[True, sorted_[1:] != sorted_[:-1]]
            total = np.add.reduceat(n[order], np.flatnonzero(new))
            flag = np.empty(len(key), np.uint8)
            flag[order] = ((total > 1).astype(np.uint8) + (total > HOT).astype(np.uint8))[np.cumsum(new) - 1]
            z = zstandard.ZstdCompressor(level=1)
            flags = [z.compress(f.tobytes()) for f in np.split(flag, np.cumsum(size)[:-1])]
            yield pa.RecordBatch.from_pydict({"piece": [r["piece"] for r in own], "bucket": [bucket] * len(own), "flags": flags}, schema=pa.schema([("piece", pa.int64()), ("bucket", pa.int64()), ("flags", pa.binary())]))

    sent = pieces.mapInArrow(send, "bucket long, piece long, cores binary")
    return sent.repartition(n_parts, "bucket").sortWithinPartitions("bucket").mapInArrow(meet, "piece long, bucket long, flags binary")


_MAIL = pa.schema([("bucket", pa.int64()), ("piece", pa.int64()), ("numbers", pa.binary()), ("text", pa.binary())])


class Outbox:
    """Runs of windows on their way to buckets, packed when enough have come together."""

    def __init__(self, buckets: int):
        self.buckets, self.runs, self.size = buckets, [], 0

    def put(self, raw: bytes, piece: int, key: np.ndarray, doc: np.ndarray, start: np.ndarray, n: np.ndarray) -> None:
        self.runs.append((key, doc.astype(np.uint64), np.full(len(key), piece, np.uint64), start.astype(np.uint64), n.astype(np.uint64), [raw[s : s + k + WINDOW - 1] for s, k in zip(start.tolist(), n.tolist(), strict=True)]))
        self.size += int(n.sum()) + (WINDOW - 1) * len(n)

    def packed(self) -> Iterator[pa.RecordBatch]:
        if not self.size:
            return
        columns = [np.concatenate([r[k] for r in self.runs]) for k in range(5)]
        text = [t for r in self.runs for t in r[5]]
        self.runs, self.size = [], 0
        order = np.argsort(columns[0], kind="stable")
        key, *columns = (c[order] for c in columns)
        at = _bucket(key, self.buckets)
        cut = np.flatnonzero(np.r_[True, at[1:] != at[:-1], True])
        z, out = zstandard.ZstdCompressor(level=3), {k: [] for k in _MAIL.names}
        for a, b in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True):
            out["bucket"].append(int(at[a]))
            out["piece"].append(None)
            out["numbers"].append(_pack(*(_steps(c[a:b]) for c in columns[:2]), *(c[a:b] for c in columns[2:])))
            out["text"].append(z.compress(b"".join([text[k] for k in order[a:b].tolist()])))
        yield pa.RecordBatch.from_pydict(out, schema=_MAIL)


def _spread(start: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(run, place) of every window of the runs."""
    run = np.repeat(np.arange(len(n)), n)
    return run, np.arange(len(run)) - np.repeat(np.cumsum(n) - n - start, n)


def _run_heads(*columns: np.ndarray) -> np.ndarray:
    """Where the last column does not go on by one, or another one changes."""
    *others, last = columns
    change = last[1:] != last[:-1] + 1
    for c in others:
        change |= c[1:] != c[:-1]
    return np.flatnonzero(np.r_[True, change][: len(last)])


def _mail(piece: int, numbers: bytes, kind: bytes) -> pa.RecordBatch:
    """What a piece is to keep of itself: ``gone`` runs of windows, or which windows are ``like`` others."""
    return pa.RecordBatch.from_pydict({"bucket": [-1], "piece": [piece], "numbers": [numbers], "text": [kind]}, schema=_MAIL)


def removals(pieces: DataFrame, flags: DataFrame, buckets: int, n_parts: int) -> DataFrame:
    """piece, kind, numbers: ``gone`` (first window, how many) or ``like`` (first window, first of its equals, how many)."""

    def local(batches):
        out, memo = Outbox(buckets), {}
        for row in _rows(batches):
            data, off = _opened(row)
            raw, piece = data.tobytes(), row["piece"]
            g = Groups.of(data, off)
            cores, place = np.unique(g.key, return_inverse=True)
            flag = np.concatenate([np.frombuffer(zstandard.ZstdDecompressor().decompress(x["flags"]), np.uint8) for x in sorted(row["flags"], key=lambda x: x["bucket"])])
            if len(flag) != len(cores):
                raise ValueError("the flags are not those of this piece")
            flag = flag[place]
            use = np.flatnonzero(flag)
            ids = np.array([_LAST if i is None else i for i in row["ids"]], np.int64)
            stops = np.cumsum(g.n[use])
            for lo in range(0, int(stops[-1]) if len(use) else 0, AT_ONCE):
                part = use[np.searchsorted(stops, lo, side="right") : np.searchsorted(stops, lo + AT_ONCE, side="right")]
                if not len(part):
                    continue
                run, at = _spread(g.start[part], g.n[part])
                doc = ids[g.doc[part]][run]
                gone, rep = verdicts(data, at, doc)
                hot = flag[part][run] == 2
                own = ~gone & (rep == np.arange(len(at)))
                key = g.key[part][run]
                if hot.any():
                    for k in np.flatnonzero(hot & own).tolist():
                        w = raw[at[k] : at[k] + WINDOW]
                        known = memo.get(w)
                        if known is not None and known < doc[k]:
                            gone[k] = True
                        elif known is not None or len(memo) < MEMO:
                            memo[w] = int(doc[k]) if known is None else min(known, int(doc[k]))
                    gone = gone | (gone[np.minimum(rep, len(at) - 1)] & (rep < len(at)))
                    own &= ~gone
                    w, sent = np.zeros(int((hot & own).sum()), np.uint64), np.flatnonzero(hot & own)
                    for d in range(0, WINDOW, 8):
                        w = mixed(w * np.uint64(31) + _keys(data, at[sent] + d, min(8, WINDOW - d)))
                    key[sent] = w >> _KEEP
                if gone.any():
                    p = at[gone]
                    h = _run_heads(p)
                    yield _mail(piece, _pack(_steps(p[h]), np.diff(np.r_[h, len(p)])), b"gone")
                same = np.flatnonzero(~gone & (rep != np.arange(len(at))))
                if len(same):
                    h = _run_heads(at[rep[same]] - at[same], at[same])
                    yield _mail(piece, _pack(_steps(at[same][h]), _steps(at[rep[same]][h]), np.diff(np.r_[h, len(same)])), b"like")
                sent = np.flatnonzero(own)
                alone = hot[sent]
                new = np.r_[True, (run[sent][1:] != run[sent][:-1]) | (at[sent][1:] != at[sent][:-1] + 1) | alone[1:] | alone[:-1]][: len(sent)]
                h = np.flatnonzero(new)
                first = sent[h]
                out.put(raw, piece, key[first], doc[first], at[first], np.diff(np.r_[h, len(sent)]))
                if out.size >= OUTBOX:
                    yield from out.packed()
        yield from out.packed()

    kept = pa.schema([("piece", pa.int64()), ("kind", pa.string()), ("numbers", pa.binary())])

    def meet(batches):
        for bucket, own in _by_bucket(batches):
            if bucket < 0:
                yield pa.RecordBatch.from_pydict({"piece": [r["piece"] for r in own], "kind": [r["text"].decode() for r in own], "numbers": [r["numbers"] for r in own]}, schema=kept)
                continue
            parts = [_unpack(r["numbers"], 4) for r in own]
            doc, piece = (np.concatenate([_whole(x[k]) for x in parts]).view(np.int64) for k in (0, 1))
            start, n = (np.concatenate([x[k] for x in parts]).astype(np.int64) for k in (2, 3))
            data = np.frombuffer(b"".join([zstandard.ZstdDecompressor().decompress(r["text"]) for r in own]), np.uint8)
            size = n + WINDOW - 1
            run, at = _spread(np.cumsum(size) - size, n)
            gone, _ = verdicts(data, at, doc[run])
            p, q = piece[run][gone], (at + (start - np.cumsum(size) + size)[run])[gone]
            order = np.lexsort((q, p))
            p, q = p[order], q[order]
            h = _run_heads(p, q)
            n, p, q = np.diff(np.r_[h, len(p)]), p[h], q[h]
            cut = np.flatnonzero(np.r_[True, p[1:] != p[:-1], True]) if len(p) else np.zeros(1, np.int64)
            if len(p):
                yield pa.RecordBatch.from_pydict({"piece": p[cut[:-1]], "kind": ["gone"] * (len(cut) - 1), "numbers": [_pack(_steps(q[a:b]), n[a:b]) for a, b in zip(cut, cut[1:], strict=False)]}, schema=kept)

    flags = flags.repartition(n_parts, "piece").groupBy("piece").agg(F.collect_list(F.struct("bucket", "flags")).alias("flags"))
    marked = pieces.repartition(n_parts, "piece").join(flags, "piece")
    mail = marked.select("piece", "ids", "sizes", "n_bytes", "blob", "flags").mapInArrow(local, "bucket long, piece long, numbers binary, text binary")
    # what a piece keeps of itself is dealt by piece, the rest by bucket
    dealt = mail.repartition(n_parts, F.when(F.col("bucket") < 0, -F.col("piece")).otherwise(F.col("bucket")))
    return dealt.sortWithinPartitions("bucket").mapInArrow(meet, "piece long, kind string, numbers binary")


def _gone(found: list[dict]) -> np.ndarray:
    """[first window, last window + 1) of all runs to remove, those of their equals included."""
    own = [(_whole(a), n) for a, n in (_unpack(x["numbers"], 2) for x in found if x["kind"] == "gone")]
    if not own:
        return np.zeros((0, 2), np.int64)
    start, n = (np.concatenate(x).astype(np.int64) for x in zip(*own, strict=True))
    runs = merged(np.stack([start, start + n], axis=1))
    like = [(_whole(a), _whole(b), n) for a, b, n in (_unpack(x["numbers"], 3) for x in found if x["kind"] == "like")]
    if not like:
        return runs
    start, first, n = (np.concatenate(x).astype(np.int64) for x in zip(*like, strict=True))
    run, rep = _spread(first, n)
    k = np.searchsorted(runs[:, 0], rep, side="right") - 1
    hit = (k >= 0) & (rep < runs[np.maximum(k, 0), 1])
    also = (rep + (start - first)[run])[hit]
    return merged(np.concatenate([runs, np.stack([also, also + 1], axis=1)]))


def deduplicated(docs: DataFrame, with_text: bool = False, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 (and kept, the bytes that stay) of every document."""
    spark = docs.sparkSession
    pieces = settled(pieces_of(keyed_text(docs, id_col, text_col)), "pieces")
    n_bytes = pieces.agg(F.sum("n_bytes")).first()[0] or 0
    parts = partitions(spark)
    count = lambda each: max(parts, n_bytes // each + 1)
    flags = core_flags(pieces, count(CORE_BUCKET), count(CORE_BUCKET))
    runs = removals(pieces, flags, count(WINDOW_BUCKET), max(parts, count(WINDOW_BUCKET) // 4))
    n_parts = max(parts, count(WINDOW_BUCKET) // 4)
    runs = runs.repartition(n_parts, "piece").groupBy("piece").agg(F.collect_list(F.struct("kind", "numbers")).alias("found"))
    kinds = [pa.int64()] * 4 + [pa.string(), pa.binary()][: 1 + with_text]
    kind = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", kept binary" * with_text

    def cut(batches):
        for row in _rows(batches):
            data, off = _opened(row)
            raw, size = data.tobytes(), np.diff(off)
            gone = _gone(row["found"] or [])
            doc = np.searchsorted(off, gone[:, 0], side="right") - 1
            # a gap of one byte between documents keeps their spans apart
            spans = merged(gone + np.array([0, WINDOW - 1]) + doc[:, None]) if len(gone) else gone
            doc = np.searchsorted(off + np.arange(len(off)), spans[:, 0], side="right") - 1
            spans = spans - doc[:, None]
            first = np.searchsorted(doc, np.arange(len(off)))
            n_spans, removed, edges, hashes, texts = np.diff(first), np.zeros(len(size), np.int64), spans.tolist(), [], []
            np.add.at(removed, doc, spans[:, 1] - spans[:, 0])
            for k, (a, e) in enumerate(zip(off[:-1].tolist(), off[1:].tolist(), strict=True)):
                keep = []
                for s, t in edges[first[k] : first[k + 1]]:
                    keep.append(raw[a:s])
                    a = t
                kept = b"".join([*keep, raw[a:e]])
                hashes.append(hashlib.sha256(kept).hexdigest())
                if with_text:
                    texts.append(kept)
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip((row["ids"], size, removed, n_spans, hashes, texts)[: len(kinds)], kinds, strict=True)], names=[x.split(" ")[0] for x in kind.split(", ")])

    return pieces.repartition(n_parts, "piece").join(runs, "piece", "left").select("piece", "ids", "sizes", "n_bytes", "blob", "found").mapInArrow(cut, kind)


def op1_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return deduplicated(documents(spark, sf_dir))
