"""Triple files: readers and writers. Schemas are given, never inferred."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .tables import SCHEMA

#: An IRI, a blank node, or a literal with its language or type.
TERM = r'(<[^>]*>|_:\S+|"(?:[^"\\]|\\.)*"(?:@[A-Za-z0-9-]+|\^\^<[^>]*>)?)'
_LINE = rf"^\s*{TERM}\s+(<[^>]*>)\s+{TERM}\s*\.\s*(?:#.*)?$"
#: An IRI holds none of these; a term with one of them is written as a literal.
_NO_IRI = r'[\x00-\x20<>"{}|^`\\]'


def read_ntriples(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    """(triples, lines that are none). Blank and comment lines are neither. IRIs lose their brackets, plain literals their
    quotes and escapes; a literal with a language or type stays as written, as it is another term than the plain one."""
    lines = spark.read.text(path).where("trim(value) <> '' and not startswith(ltrim(value), '#')")
    good = F.col("value").rlike(_LINE)

    def bare(c):
        plain = F.regexp_extract(c, r'^"((?:[^"\\]|\\.)*)"$', 1)
        # a backslash that is itself escaped is put aside, so that it does not escape what follows
        for said, meant in (("\\\\", "\x00"), ("\\n", "\n"), ("\\r", "\r"), ("\\t", "\t"), ('\\"', '"'), ("\x00", "\\")):
            plain = F.replace(plain, F.lit(said), F.lit(meant))
        return F.when(c.startswith("<"), F.substr(c, F.lit(2), F.length(c) - 2)).when(c.rlike(r'^".*"$'), plain).otherwise(c)

    s, p, o = (bare(F.regexp_extract("value", _LINE, k)) for k in (1, 2, 3))
    return lines.where(good).select(s.alias("s"), p.alias("p"), o.alias("o")).distinct(), lines.where(~good)


def write_ntriples(triples: DataFrame, path: str) -> None:
    """Terms that can be IRIs in brackets, others as literals with escapes; typed or tagged literals and blank nodes as they are.
    A subject or label that cannot be an IRI is an error, not a loss."""

    def said(c: str):
        t = F.col(c)
        quoted = t
        for meant, code in (("\\", "\\\\"), ('"', '\\"'), ("\n", "\\n"), ("\r", "\\r"), ("\t", "\\t")):
            quoted = F.replace(quoted, F.lit(meant), F.lit(code))
        iri = F.concat(F.lit("<"), t, F.lit(">"))
        if c != "o":
            wrong = F.raise_error(F.concat(F.lit("neither an IRI nor a blank node: "), t))
            return F.when(t.startswith("_:"), t).when(t.rlike(_NO_IRI), wrong.cast("string")).otherwise(iri)
        typed = t.rlike(r'^"(?:[^"\\]|\\.)*"(?:@[A-Za-z0-9-]+|\^\^<[^>]*>)$')
        return F.when(typed | t.startswith("_:"), t).when(t.rlike(_NO_IRI), F.concat(F.lit('"'), quoted, F.lit('"'))).otherwise(iri)

    triples.select(F.concat_ws(" ", said("s"), said("p"), said("o"), F.lit(".")).alias("value")).write.mode("overwrite").text(path)


def read_parquet(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(SCHEMA).parquet(path).distinct()


def read_csv(spark: SparkSession, path: str, sep: str = ",") -> DataFrame:
    return spark.read.schema(SCHEMA).csv(path, sep=sep).distinct()


def read_json(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(SCHEMA).json(path).distinct()


def write(df: DataFrame, path: str, kind: str = "parquet", **options) -> None:
    df.write.mode("overwrite").format(kind).options(**options).save(path)
