"""License scans: ordered signature rules over normalised words, native Spark SQL only.

A text becomes its lower-cased words joined by single blanks. A cheap test for words that the rules themselves need
(worked out from them, each rule has one) decides whether any rule can apply; only then each word that may begin a
signature is looked at, and the rules of its first word are tried on the next words. Of the rules that match at one place the one of the best priority stands; a detection that lies within
another one (from an earlier or the same start) of the same or better priority is suppressed.

Defined results: a null or empty text has no words and no labels; rows are judged alone, so ties and repeated rows do not
matter; further columns pass through, those with the name of a result as ``<name>_in``; an empty table gives none.
"""

from __future__ import annotations

import re
from functools import cache

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import documents, given_back, set_aside

#: Words after a start that a signature may cover.
REACH = 16

#: Words of rules that are too common to tell anything.
COMMON = ("only", "later", "by")

# Phrases and labels of the contract.
BASE = (("cc by", "cc-by"), ("general public license", "gpl"), ("all rights reserved", "reserved"))

# Families: label, names (regexes over words), versions. A rule is made for each name, version and way of writing it.
FAMILIES = (
    ("gpl", ("gnu general public license", "gnu gpl", "general public license", "gpl"), ("1.0", "2.0", "3.0")),
    ("lgpl", ("gnu lesser general public license", "gnu library general public license", "gnu lgpl", "lgpl"), ("2.0", "2.1", "3.0")),
    ("agpl", ("gnu affero general public license", "gnu agpl", "affero general public license", "agpl"), ("1.0", "3.0")),
    ("gfdl", ("gnu free documentation license", "gfdl"), ("1.1", "1.2", "1.3")),
    ("apache", ("apache license", "apache software license", "asl"), ("1.0", "1.1", "2.0")),
    ("mpl", ("mozilla public license", "mpl"), ("1.0", "1.1", "2.0")),
    ("epl", ("eclipse public license", "epl"), ("1.0", "2.0")),
    ("cddl", ("common development and distribution license", "cddl"), ("1.0", "1.1")),
    ("cpl", ("common public license",), ("1.0",)),
    ("eupl", ("european union public licen[cs]e", "eupl"), ("1.0", "1.1", "1.2")),
    ("artistic", ("artistic license",), ("1.0", "2.0")),
    ("afl", ("academic free license", "afl"), ("1.1", "1.2", "2.0", "2.1", "3.0")),
    ("osl", ("open software license", "osl"), ("1.0", "1.1", "2.0", "2.1", "3.0")),
    ("lppl", ("latex project public license", "lppl"), ("1.0", "1.1", "1.2", "1.3")),
    ("ofl", ("sil open font license", "open font license", "ofl"), ("1.0", "1.1")),
    ("zpl", ("zope public license", "zpl"), ("1.1", "2.0", "2.1")),
    ("php", ("php license",), ("3.0", "3.01")),
    ("bsl", ("business source license", "bsl"), ("1.0", "1.1")),
    ("boost", ("boost software license",), ("1.0",)),
    ("ecl", ("educational community license", "ecl"), ("1.0", "2.0")),
    ("odbl", ("open database license", "odbl"), ("1.0",)),
    ("sspl", ("server side public license", "sspl"), ("1.0",)),
)
CREATIVE = (
    ("by", "attribution"), ("by-sa", "attribution sharealike"), ("by-nd", "attribution noderivs"), ("by-nc", "attribution noncommercial"),
    ("by-nc-sa", "attribution noncommercial sharealike"), ("by-nc-nd", "attribution noncommercial noderivs"),
)
CREATIVE_VERSIONS = ("1.0", "2.0", "2.5", "3.0", "4.0")
SINGLE = (
    ("mit", "mit license"), ("mit", "expat license"), ("mit", "permission is hereby granted free of charge to any person obtaining a copy"),
    ("isc", "isc license"), ("isc", "permission to use copy modify and or distribute this software for any purpose"), ("zlib", "zlib license"),
    ("bsd-0-clause", "zero clause bsd"), ("bsd-2-clause", "bsd 2 clause"), ("bsd-2-clause", "simplified bsd license"), ("bsd-3-clause", "bsd 3 clause"),
    ("bsd-3-clause", "new bsd license"), ("bsd-4-clause", "bsd 4 clause"), ("bsd", "bsd license"), ("bsd", "redistribution and use in source and binary forms"),
    ("unlicense", "this is free and unencumbered software released into the public domain"), ("public-domain", "public domain"), ("cc0", "cc0"),
    ("wtfpl", "do what the fuck you want to public license"), ("wtfpl", "wtfpl"), ("ms-pl", "microsoft public license"), ("ms-rl", "microsoft reciprocal license"),
    ("ncsa", "university of illinois ncsa open source license"), ("openssl", "openssl license"), ("python", "python software foundation license"),
    ("proprietary", "proprietary and confidential"), ("reserved", "all rights reserved"), ("reserved", "no part of this publication may be reproduced"),
    ("copyright", "copyright c? ?(?:19|20)[0-9]{2}"), ("copyright", "c (?:19|20)[0-9]{2} by"), ("gpl", "general public license"), ("cc-by", "cc by"),
)


def _version(v: str) -> str:
    major, minor = v.split(".")
    return f"{major}(?: {minor})?" if minor == "0" else f"{major} {minor}"


@cache
def rules() -> tuple[tuple[str, str, int, float], ...]:
    """(label, regex over words, priority, weight), the best first; hundreds, made from the tables above."""
    out = []
    for label, names, versions in FAMILIES:
        for name in names:
            for v in versions:
                said = f"{name} (?:version |v |ver )?v?{_version(v)}"
                out += [(f"{label}-{v}-or-later", f"{said} or (?:any )?later", 90, 1.0), (f"{label}-{v}-only", f"{said} only", 90, 1.0), (f"{label}-{v}", said, 80, 1.0)]
            out.append((label, name, 40, 0.6 if " " in name else 0.4))
        out += [(f"{label}-{v}", f"spdx license identifier {label} {_version(v)}", 95, 1.0) for v in versions]
    for short, long in CREATIVE:
        words = short.replace("-", " ")
        for v in CREATIVE_VERSIONS:
            out += [(f"cc-{short}-{v}", f"(?:{x}) {_version(v)}", 80, 1.0) for x in (f"cc {words}", f"creative commons {long}", f"creativecommons org licenses {words}")]
        out += [(f"cc-{short}", f"cc {words}", 50, 0.9), (f"cc-{short}", f"creative commons {long}", 50, 0.9)]
    out += [(label, f"spdx license identifier {rx}", 95, 1.0) for label, rx in (("mit", "mit"), ("isc", "isc"), ("zlib", "zlib"), ("cc0", "cc0 1 0"))]
    out += [(label, rx, 60 if " " in rx else 30, 0.9 if " " in rx else 0.5) for label, rx in SINGLE]
    # a version whose zero may be left out comes after those with other minor numbers, or it would take "1.1" for "1"
    return tuple(sorted(out, key=lambda r: (-r[2], "(?: 0)?" in r[1], -len(r[1]), r[1])))


def _first(rx: str) -> str:
    return rx.split(" ")[0].replace("(?:", "")


def needed(rx: str) -> list[str]:
    """Whole words that every match of a rule holds: those outside its choices, optional parts and classes."""
    fixed = re.sub(r"\(\?:[^()]*\)(?: \?|\?)?", lambda m: " ~ " if m[0].endswith("?") or "|" in m[0] else f" {m[0][3:-1]} ", rx)
    return [w for w in fixed.split() if re.fullmatch("[a-z0-9]+", w)]


@cache
def gate_words() -> tuple[str, ...]:
    """Words of which each rule and base phrase needs one: again and again the one that the most of those left need."""
    left, out = [set(words) - set(COMMON) for words in (*(needed(r[1]) for r in rules()), *(p.split() for p, _ in BASE))], []
    while left:
        out.append(min(set().union(*left), key=lambda w: (-sum(w in x for x in left) * (len(w) > 3), -len(w), w)))
        left = [x for x in left if out[-1] not in x]
    return tuple(out)


def _normal(text: Column) -> Column:
    lower = F.translate(F.coalesce(text, F.lit("")), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    return F.trim(F.regexp_replace(lower, "[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+", " "))


def _found_sql() -> str:
    """Detections at one start: the rules of its first word, tried in order on the words that follow."""
    groups: dict[str, list] = {}
    for r in rules():
        groups.setdefault(_first(r[1]), []).append(r)
    cases = []
    for word, own in groups.items():
        tried = ", ".join(f"struct({p} as p, '{label}' as label, double({w}) as w, regexp_extract(x.near, '^{rx} ', 0) as said)" for label, rx, p, w in own)
        cases.append(f"when x.first = '{word}' then get(filter(array({tried}), d -> d.said != ''), 0)")
    return f"case {' '.join(cases)} end"


RESULTS = ("n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score", "detections")


def scan(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """Adds n_words, n_base, first_word, last_word, base_labels, labels, score and detections (array of
    start, end, label, priority and weight, word positions, end exclusive)."""
    firsts = ", ".join(f"'{w}'" for w in sorted({_first(r[1]) for r in rules()}))
    gate = " or ".join(f"contains(_line, ' {w} ')" for w in gate_words())
    df, text = set_aside(docs, text_col)
    df = df.withColumn("_norm", _normal(F.col(text)))
    df = df.withColumn("n_words", F.when(F.col("_norm") == "", 0).otherwise(F.length("_norm") - F.length(F.replace("_norm", F.lit(" "), F.lit(""))) + 1).cast("long"))
    df = df.withColumn("_line", F.concat(F.lit(" "), "_norm", F.lit(" ")))
    df = df.withColumn("_words", F.expr(f"if({gate}, split(_norm, ' '), cast(array() as array<string>))")).drop("_line", "_norm")
    places = {}
    for phrase, label in BASE:
        words = phrase.split(" ")
        test = " and ".join(f"get(_words, i + {k}) = '{w}'" for k, w in enumerate(words[1:], 1))
        places[f"_{label.replace('-', '_')}"] = F.expr(f"filter(transform(_words, (w, i) -> if(w = '{words[0]}' and {test}, i, -1)), i -> i >= 0)")
    df = df.withColumns(places)
    df = df.withColumn("_base", F.concat(*places))
    df = df.withColumns(
        {
            "n_base": F.size("_base").cast("long"),
            "first_word": F.array_min("_base").cast("long"),
            "last_word": F.array_max("_base").cast("long"),
            "base_labels": F.array_join(F.array_sort(F.filter(F.array(*(F.when(F.size(c) > 0, F.lit(label)) for c, (_, label) in zip(places, BASE, strict=True))), lambda x: x.isNotNull())), ","),
            "_starts": F.expr(f"filter(transform(_words, (w, i) -> if(w in ({firsts}), i, -1)), i -> i >= 0)"),
        }
    )
    df = df.withColumn("_near", F.expr(f"transform(_starts, i -> struct(i as start, _words[i] as first, array_join(slice(_words, i + 1, {REACH}), ' ') || ' ' as near))"))
    df = df.withColumn("_found", F.expr(f"filter(transform(_near, x -> struct(x.start as start, {_found_sql()} as d)), x -> x.d is not null)"))
    df = df.withColumn(
        "_spans", F.expr("transform(_found, x -> struct(x.start as start, x.start + length(x.d.said) - length(replace(x.d.said, ' ', '')) as end, x.d.label as label, x.d.p as priority, x.d.w as weight))")
    )
    # starts rise, and no signature is longer than REACH, so that many earlier detections are enough to look at
    within = f"exists(sequence(1, {REACH}), b -> k - b >= 0 and _spans[k - b].end >= x.end and _spans[k - b].priority >= x.priority)"
    df = df.withColumn("detections", F.expr(f"filter(_spans, (x, k) -> k = 0 or not {within})"))
    labels = F.array_sort(F.array_distinct(F.concat(F.filter(F.split("base_labels", ","), lambda x: x != ""), F.transform("detections", lambda d: d["label"]))))
    df = df.withColumns({"labels": F.array_join(labels, ","), "score": F.coalesce(F.array_max(F.transform("detections", lambda d: d["weight"])), F.lit(0.0))})
    return given_back(df, docs, RESULTS)


def op6_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(documents(spark, sf_dir).select("doc_id", "text")).select("doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score")
