"""Secret scans by assignment-aware lexing.

A text is read as source or configuration: quoted literals, bare values and the names they are bound to become
name-literal pairs (``name = "x"``, ``name: x``, ``"name": "x"``, ``export NAME=x``, ``--name x``). Quoted literals know
escapes, may run over lines between triple quotes, and go on where a quote follows behind ``+``, ``.``, a backslash or
nothing (the parts are one literal). A pair whose name says ``name`` or ``key``, with one right after it whose name says
``value``, gives its literal as the name of the other (attributes, lists of settings). Comments are read like the rest: a
setting that is commented out is no less a secret. Names bound to another name take over its literal (constants propagate,
to any depth, cycles end): each name learns once, from the most sensitive one down, the best that it reaches, so the cost
is that of the text. A literal is scored by that and by its look; those over the threshold are reported beside the fixed
kinds.

Defined results: null and empty texts have no spans; positions are code points, end exclusive; overlapping spans of
different kinds all stay, a span found twice is reported once; repeated rows are judged alike; an empty table gives
none; only the id and text columns are read.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections import Counter
from functools import lru_cache
from itertools import chain

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import documents, keyed_text, text_slices

# The three base kinds.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")
KINDS = ("assign", "access", "hex", "lexed")
PLACEHOLDER = "[SECRET]"

#: How sensitive a target name is, by the parts of the name; the largest weight counts.
SENSITIVE = {
    "password": 1.0, "passwd": 1.0, "pwd": 0.9, "passphrase": 1.0, "secret": 1.0, "token": 0.9, "apikey": 1.0, "accesskey": 1.0, "privatekey": 1.0,
    "credential": 0.9, "credentials": 0.9, "auth": 0.6, "bearer": 0.8, "signature": 0.5, "cookie": 0.5, "salt": 0.5, "dsn": 0.5, "key": 0.5,
}
THRESHOLD = 1.2
#: Names of pairs that name the next one, and of pairs that are named so.
_NAMING, _HOLDING = {"name", "key", "id"}, {"value", "val", "content", "default"}

# A name is the run of its characters from the first letter on. Runs, blanks and literals are taken whole (possessive),
# and no match starts within a run, so that each is read a fixed number of times whatever its length.
_NAME = r"""(?<![A-Za-z0-9_.\-])[0-9.\-]*+(?P<name>[A-Za-z_][A-Za-z0-9_.\-]*+)"""
_QUOTED = r"""(?:\"\"\"(?P<tdq>(?:(?!\"\"\")[\s\S])*+)\"\"\"|'{3}(?P<tsq>(?:(?!'{3})[\s\S])*+)'{3}|"(?P<dq>(?:[^"\\\n]|\\[\s\S])*+)"|'(?P<sq>(?:[^'\\\n]|\\[\s\S])*+)')"""
_VALUE = "(?:" + _QUOTED + r"""|(?P<bare>{}[A-Za-z0-9+/_.=@$!%^&*~\-]++))"""
_PAIR = re.compile(r"""(?P<q>["']?)""" + _NAME + r"""(?P=q)[ \t]*+(?::=|=>|[:=])[ \t]*+""" + _VALUE.replace("{}", ""))
# An option's value does not begin as an option does. Looked for apart, as its bare value may be a pair itself.
_OPTION = re.compile(r"(?<![A-Za-z0-9_.\-])(?=--[A-Za-z_])" + _NAME + r"[ \t]++" + _VALUE.replace("{}", "(?!-)"))
_NEXT = re.compile(r"[ \t]*+[+.\\]?+[ \t]*+(?:\r?\n[ \t]*+)?" + _QUOTED)
_BETWEEN = re.compile(r"""[\s,;"'}{\-]*+""")
_IDENTIFIER = re.compile(r"[A-Za-z_][A-Za-z0-9_.]*\Z")
_PARTS = re.compile(r"[A-Z]+(?![a-z])|[A-Z]?[a-z]+|[0-9]+")


@lru_cache(50_000)
def sensitivity(name: str) -> float:
    parts = [p.lower() for p in _PARTS.findall(name)]
    joined = [a + b for a, b in zip(parts, parts[1:], strict=False)]
    return max((SENSITIVE.get(p, 0.0) for p in parts + joined), default=0.0)


def look(literal: str) -> float:
    """0 to 1: length, mix of characters and entropy per character."""
    if len(literal) < 8 or " " in literal:
        return 0.0
    n = len(literal)
    entropy = -sum(c / n * math.log2(c / n) for c in Counter(literal).values())
    mix = sum(bool(re.search(p, literal)) for p in ("[a-z]", "[A-Z]", "[0-9]", "[^A-Za-z0-9]"))
    return min(1.0, 0.2 * (mix - 1) + 0.15 * max(0.0, entropy - 2.0) + (0.1 if n >= 16 else 0.0))


def _reached(names: set[str], aliases: dict[str, set[str]]) -> dict[str, float]:
    """How sensitive the most sensitive name is that each name reaches, itself included. ``aliases``: target -> sources."""
    best: dict[str, float] = {}
    for name in sorted(names, key=lambda n: (-sensitivity(n), n)):
        worth, todo = sensitivity(name), [name]
        while todo:
            n = todo.pop()
            if n not in best:
                best[n] = worth
                todo += aliases.get(n, ())
    return best


def pairs(text: str) -> list[tuple[str, int, int, str, bool]]:
    """(name, start, end, literal, whether it is bare) of every assignment."""
    out: list[tuple[str, int, int, str, bool]] = []
    before = None  # name, literal and end of the match before
    for m in chain(_PAIR.finditer(text), _OPTION.finditer(text) if "--" in text else ()):
        part = next(p for p in ("tdq", "tsq", "dq", "sq", "bare") if m[p] is not None)
        name, (start, end), literal, stop = m["name"], m.span(part), m[part], m.end()
        if part != "bare":
            while more := _NEXT.match(text, stop):
                own = next(p for p in ("tdq", "tsq", "dq", "sq") if more[p] is not None)
                literal, end, stop = literal + more[own], more.end(own), more.end()
        if before and before[0] in _NAMING and name.rpartition(".")[2].lower() in _HOLDING and before[2] <= m.start() and _BETWEEN.match(text, before[2]).end() >= m.start():
            name = before[1]
        before = (m["name"].rpartition(".")[2].lower(), literal, stop)
        out.append((name, start, end, literal, part == "bare"))
    return out


def lexed(text: str) -> list[tuple[int, int, float]]:
    """(start, end, score) of the literals whose names make them secrets."""
    found = pairs(text)
    names, aliases = {x[0] for x in found}, {}
    for name, _, _, literal, bare in found:
        if bare and _IDENTIFIER.match(literal):
            names.add(literal)
            aliases.setdefault(name, set()).add(literal)
    best, out = _reached(names, aliases), []
    for name, start, end, literal, _ in found:
        if best[name] > 0 and (shape := look(literal)) and best[name] + shape >= THRESHOLD:
            out.append((start, end, best[name] + shape))
    return out


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, end, kind number) of the fixed kinds."""
    low = text.lower()
    out = []
    if "pass" in low or "secret" in low or "token" in low or "api" in low:
        out += [(*m.span(), 0) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 6]
    if "AKIA" in text:
        out += [(*m.span(), 1) for m in ACCESS.finditer(text) if m.end() - m.start() >= 20]
    raw = text.encode("utf-8", "replace").translate(_HEX_CLASS)
    if b"x" * 24 in raw:
        out += [(*m.span(), 2) for m in HEX.finditer(text)]
    return out


_HEX_CLASS = bytes(120 if c in b"0123456789abcdef" else 32 for c in range(256))


def all_spans(text: str) -> list[tuple[int, int, int]]:
    spans = base_spans(text)
    if "=" in text or ":" in text or "--" in text:
        spans += [(s, e, 3) for s, e, _ in lexed(text)]
    return sorted(set(spans))


def _shown(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for s, e, k in sorted(spans, key=lambda x: (x[0], x[2], x[1])))


def redacted(text: str, spans: list[tuple[int, int, int]]) -> str:
    out, at = [], 0
    for s, e, _ in spans:
        if e <= at:
            continue
        if s >= at:
            out += [text[at:s], PLACEHOLDER]
        at = e
    return "".join([*out, text[at:]])


def scan(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """doc_id, spans (array of kind, start, end) of every text."""
    kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int32()), ("end", pa.int32())]))

    def run(batches):
        for b in (piece for whole in batches for piece in text_slices(whole)):
            rows = [[{"kind": KINDS[k], "start": s, "end": e} for s, e, k in all_spans(t)] for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(rows, kind)], names=["doc_id", "spans"])

    return keyed_text(docs, id_col, text_col).mapInArrow(run, "doc_id long, spans array<struct<kind: string, start: int, end: int>>")


def redact(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """The documents with every span replaced by a placeholder; the other columns and null texts stay as they are."""

    @F.pandas_udf("string")
    def clean(col):
        return col.map(lambda t: t if t is None else redacted(t, all_spans(t)))

    return docs.withColumn(text_col, clean(F.col(text_col)))


def digested(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    def run(batches):
        for b in (piece for whole in batches for piece in text_slices(whole)):
            rows = []
            for t in b.column(1).to_pylist():
                spans = all_spans(t)
                base = [x for x in spans if x[2] < 3]
                n = Counter(x[2] for x in base)
                rows.append((n[0], n[1], n[2], hashlib.sha256(_shown(base).encode()).hexdigest(), _shown(spans)))
            cols = list(zip(*rows, strict=True)) or [()] * 5
            kinds = [pa.int64()] * 3 + [pa.string()] * 2
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(c, k) for c, k in zip(cols, kinds, strict=True))], names=["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans"])

    return keyed_text(docs, id_col, text_col).mapInArrow(run, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")


def op3_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digested(documents(spark, sf_dir))
