"""Quality rules: a table of thresholds, compiled into one native Spark projection.

Every figure is a DataFrame expression over the document's own row: no Python, no shuffle.
Defined results: a null or empty text has no words and fails the base test; ties and repeated rows do not
matter because rows are judged one by one; further columns pass through, those with the name of a result as
``<name>_in``; an empty table gives none.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import documents, given_back, set_aside

# White space and symbols of the contract.
SPACE = " \t\n\x0b\x0c\r"
SYMBOLS = "#*$%&|<>"
CAPITALS = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
STOP_WORDS = (
    "the of and to in is it that for was on are with as be by this from or an at "
    "de la le les des et un une du en que qui est dans pour par sur au aux avec "
    "der die das und den von zu mit dem ein eine ist im nicht auf für des sich als "
    "el los las y del se por con para una su al es lo como"
).split()


@dataclass(frozen=True)
class Rule:
    """``figure`` must lie in [low, high]; a document with fewer than ``from_words`` words is not judged by it."""

    name: str
    figure: str
    low: float | None = None
    high: float | None = None
    from_words: int = 1


#: The production table. Figures are SQL over the columns that ``measured`` makes.
RULES = (
    Rule("length_words", "n_words", low=50),
    Rule("repeated_windows", "n_repeat_words / n_words", high=0.5),
    Rule("mean_word_chars", "word_chars / n_words", low=2.0, high=14.0),
    Rule("symbols_per_word", "n_symbols / n_words", high=0.25),
    Rule("shouts_per_word", "n_shouts / n_words", high=0.5),
    Rule("capitals_per_char", "n_capitals / word_chars", high=0.4),
    Rule("repeated_lines", "n_dup_lines / n_lines", high=0.5),
    Rule("stop_words_per_word", "n_stop_words / n_words", low=0.004, from_words=100),
)


#: Hash of the window that begins at word i.
HASH = "xxhash64(_words[i], _words[i + 1], _words[i + 2])"
FIGURES = ("n_symbols", "n_capitals", "n_shouts", "n_words", "n_lines", "word_chars", "n_dup_lines", "n_stop_words", "n_repeat_words")


def measured(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """Adds the figures."""
    return given_back(_measured(*set_aside(docs, text_col)), docs, FIGURES)


def _measured(docs: DataFrame, text_col: str) -> DataFrame:
    """Repeated words: positions covered by a three-word window that occurs twice or more.

    Windows are sorted as longs, the hash above and the position in the low bits, so that those of one hash are
    neighbours. In a text where two different windows meet in one hash, windows are sorted by their words instead.
    """
    raw = F.coalesce(F.col(text_col), F.lit(""))
    words = F.filter(F.split(raw, "[ \\t\\n\\x0B\\f\\r]+"), lambda w: w != "")
    lines = F.filter(F.split(raw, "\\n"), lambda x: F.translate(x, SPACE, "") != "")
    df = docs.select(
        "*",
        words.alias("_words"),
        lines.alias("_lines"),
        F.regexp_count(raw, F.lit("[#*$%&|<>]")).cast("long").alias("n_symbols"),
        F.regexp_count(raw, F.lit("[A-Z]")).cast("long").alias("n_capitals"),
        F.regexp_count(raw, F.lit("!")).cast("long").alias("n_shouts"),
    )
    df = df.withColumns({"n_words": F.size("_words").cast("long"), "n_lines": F.size("_lines").cast("long")})
    df = df.withColumns(
        {
            "word_chars": F.length(F.array_join("_words", "")).cast("long"),
            "n_dup_lines": F.col("n_lines") - F.size(F.array_distinct("_lines")),
            "n_stop_words": F.size(F.filter("_words", lambda w: w.isin(STOP_WORDS))).cast("long"),
            "_bits": F.expr("cast(ceil(log2(greatest(n_words, 2L))) as int)"),
        }
    )
    pack = f"shiftleft(shiftright({HASH}, _bits), _bits) | i"
    df = df.withColumn("_grams", F.expr(f"if(n_words < 3, array(), sort_array(transform(sequence(0L, n_words - 3), i -> {pack})))"))
    hash_of, place = "shiftright({0}, _bits)", "cast({0} & (shiftleft(1L, _bits) - 1) as int)"
    beside = [f"({inside} and {hash_of.format('g')} = {hash_of.format(f'_grams[{k}]')})" for k, inside in (("k - 1", "k > 0"), ("k + 1", "k < size(_grams) - 1"))]
    df = df.withColumn("_near", F.expr(f"filter(_grams, (g, k) -> {' or '.join(beside)})"))
    differ = " or ".join(f"_words[{place.format('g')} + {o}] <> _words[{place.format('_near[k - 1]')} + {o}]" for o in range(3))
    df = df.withColumn("_met", F.expr(f"size(filter(_near, (g, k) -> k > 0 and {hash_of.format('g')} = {hash_of.format('_near[k - 1]')} and ({differ}))) > 0"))
    by_words = "sort_array(transform(sequence(0L, n_words - 3), i -> struct(struct(_words[i] as a, _words[i + 1] as b, _words[i + 2] as c) as w, i)))"
    df = df.withColumn("_sorted", F.expr(f"if(_met, {by_words}, null)"))
    exact = "transform(filter(_sorted, (g, k) -> (k > 0 and g.w = _sorted[k - 1].w) or (k < size(_sorted) - 1 and g.w = _sorted[k + 1].w)), g -> g.i)"
    df = df.withColumn("_hit", F.expr(f"sort_array(if(_met, {exact}, transform(_near, g -> cast({place.format('g')} as bigint))))"))
    covered = "aggregate(transform(_hit, (p, k) -> if(k < size(_hit) - 1, least(3L, _hit[k + 1] - p), 3L)), 0L, (a, x) -> a + x)"
    return df.withColumn("n_repeat_words", F.expr(covered))


def rules_to_column(rules: tuple[Rule, ...]) -> Column:
    """True where a document passes every rule of the table."""
    tests = []
    for r in rules:
        figure = f"coalesce(try_divide({r.figure.split(' / ')[0]}, {r.figure.split(' / ')[1]}), 0)" if " / " in r.figure else r.figure
        bounds = [f"{figure} >= {r.low}"] * (r.low is not None) + [f"{figure} <= {r.high}"] * (r.high is not None)
        tests.append(f"(n_words < {r.from_words} or ({' and '.join(bounds)}))")
    return F.expr(" and ".join(tests))


def judge(docs: DataFrame, rules: tuple[Rule, ...] = RULES, text_col: str = "text") -> DataFrame:
    """The input's columns, the figures, ``base_failed`` and ``kept``. The verdict is tied to the row number, always 0 or
    more, which keeps the optimizer from moving a filter below the figures and writing each of them out many times over."""
    df, text = set_aside(docs, text_col)
    base = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    passes = rules_to_column(rules) & (F.monotonically_increasing_id() >= 0)
    df = _measured(df, text).withColumn("base_failed", base).withColumn("kept", ~F.col("base_failed") & passes)
    return given_back(df, docs, (*FIGURES, "base_failed", "kept"))


def passing(docs: DataFrame, rules: tuple[Rule, ...] = RULES, text_col: str = "text") -> DataFrame:
    """The documents that pass, with their own columns under their own names."""
    own = judge(docs, rules, text_col).where("kept")
    return own.toDF(*(f"c{i}" for i in range(len(own.columns)))).select(*(F.col(f"c{i}").alias(c) for i, c in enumerate(docs.columns)))


def op4_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(documents(spark, sf_dir).select("doc_id", "text")).select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept"
    )


_STOP_SQL = ", ".join(f"'{w}'" for w in dict.fromkeys(STOP_WORDS))
OP4_SQL = rf"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
w AS (
  SELECT doc_id, t, regexp_extract_all(t, '[^\x20\x09-\x0D]+') AS ws,
         list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls
  FROM d),
g AS (
  SELECT doc_id, i, ws[i] AS a, ws[i + 1] AS b, ws[i + 2] AS c
  FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 1)) AS i FROM w)),
r AS (
  SELECT doc_id, count(DISTINCT p) AS n_repeat_words
  FROM (SELECT doc_id, unnest([i, i + 1, i + 2]) AS p
        FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, a, b, c) AS n FROM g) WHERE n > 1)
  GROUP BY doc_id),
m AS (
  SELECT doc_id, len(ws)::BIGINT AS n_words, coalesce(list_sum(list_transform(ws, lambda x: length(x))), 0)::BIGINT AS word_chars,
         (length(t) - length(translate(t, '{SYMBOLS}', '')))::BIGINT AS n_symbols,
         length(t) - length(translate(t, '{CAPITALS}', '')) AS n_capitals, length(t) - length(translate(t, '!', '')) AS n_shouts,
         len(ls) AS n_lines, (len(ls) - len(list_distinct(ls)))::BIGINT AS n_dup_lines,
         len(list_filter(ws, lambda x: x IN ({_STOP_SQL}))) AS n_stop,
         coalesce(n_repeat_words, 0)::BIGINT AS n_repeat_words
  FROM w LEFT JOIN r USING (doc_id)),
b AS (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
  NOT base_failed AND coalesce(
    n_repeat_words <= 0.5 * n_words AND word_chars BETWEEN 2.0 * n_words AND 14.0 * n_words AND n_symbols <= 0.25 * n_words
    AND n_shouts <= 0.5 * n_words AND n_capitals <= 0.4 * word_chars AND n_dup_lines <= 0.5 * n_lines
    AND (n_words < 100 OR n_stop >= 0.004 * n_words), false) AS kept
FROM b
"""
