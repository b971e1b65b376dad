"""Five stages over the documents: quality rules, near-dedup, decontamination, secret redaction, byte-level BPE."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bgpmat.llm import byte_bpe, decontaminate, near_dedup, quality_rules, secrets_scan
from bgpmat.llm.common import documents, settled


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the rules reject go."""
    return quality_rules.passing(docs)


def _without(docs: DataFrame, gone: DataFrame) -> DataFrame:
    """The documents but those whose print (of id and text) is listed; rows that share an id are told apart."""
    return docs.withColumn("_print", F.xxhash64(F.col("doc_id").cast("long"), F.coalesce("text", F.lit("")))).join(gone.select(F.col("print").alias("_print")).distinct(), "_print", "left_anti").select(docs.columns)


def near_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays, that of the smallest doc_id."""
    return _without(docs, near_dedup.near_duplicates(docs).where("not kept"))


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a window of a benchmark item go."""
    return _without(docs, decontaminate.judged(docs, decontaminate.benchmark_of(spark, sf_dir)).where("contaminated"))


def secrets_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets are replaced by a placeholder; n_chars follows the text. No document goes."""
    df = secrets_scan.redact(docs)
    return df.withColumn("n_chars", F.length("text").cast(df.schema["n_chars"].dataType)) if "n_chars" in docs.columns else df


def encoding_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, ids, n_tokens and the digests of the ids and of the bytes they decode to."""
    return byte_bpe.encoded(docs, byte_bpe.production_codec())


STAGES = [
    ("quality_rules", quality_stage),
    ("near_dedup", near_dedup_stage),
    ("decontamination", decontamination_stage),
    ("secret_scan", secrets_stage),
    ("byte_bpe", encoding_stage),
]

#: Similarity components, the lexer and BPE are beyond SQL; tests hold the rows against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for name, stage in STAGES[:-1]:
        docs = settled(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
