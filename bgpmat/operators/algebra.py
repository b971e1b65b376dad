"""The seven matrix operations on DataFrames, and what they are made of.

Matrices are DataFrames (row, col), graphs (row, p, col), vectors (idx), all without repeats. A selection is a vector
with an optional scale; scaling and drawing a diagonal cost nothing, they only set tags.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Selection:
    """A diagonal: ``idx`` holds the places of the ones, None stands for all; ``p`` is the scale."""

    idx: DataFrame | None = None
    p: int = 1


ALL = Selection()


def scale(sel: Selection, p: int) -> Selection:
    return replace(sel, p=p)


def scaled(sel: Selection) -> DataFrame:
    """The entries of a selection, (idx, p)."""
    return sel.idx.withColumn("p", F.lit(sel.p))


def diag(v: DataFrame) -> Selection:
    return Selection(v)


def one(spark: SparkSession, i: int) -> DataFrame:
    return spark.createDataFrame([(i,)], "idx long")


def transpose(m: DataFrame) -> DataFrame:
    return m.select(*(F.col({"row": "col", "col": "row"}.get(c, c)).alias(c) for c in m.columns))


def equal_nz(a: Column, b: Column) -> Column:
    return F.when((a == b) & (a != 0), 1).otherwise(0)


def second_nz(a: Column, b: Column) -> Column:
    return F.when((a != 0) & (b != 0), b).otherwise(0)


def _among(m: DataFrame, axis: str, sel: Selection) -> DataFrame:
    return m if sel.idx is None else m.join(sel.idx.withColumnRenamed("idx", axis), axis, "left_semi").select(*m.columns)


def select_rows(a: DataFrame, sel: Selection) -> DataFrame:
    """Rows of a graph, labels kept."""
    return _among(a, "row", sel)


def select_cols(a: DataFrame, sel: Selection) -> DataFrame:
    return _among(a, "col", sel)


def pick(sel: Selection, a: DataFrame) -> DataFrame:
    """Scaled selection times graph over (or, equal and not zero): the pairs of that label in those rows."""
    return _among(a.where(F.col("p") == sel.p).select("row", "col"), "row", sel)


def pick_cols(a: DataFrame, sel: Selection) -> DataFrame:
    return _among(a.where(F.col("p") == sel.p).select("row", "col"), "col", sel)


def pick_any(a: DataFrame, flipped: bool = False) -> DataFrame:
    """(row, col, p) of every label: "second operand if not zero" in place of equality keeps the label as a value."""
    m = a.select("row", "col", second_nz(F.lit(1), F.col("p")).alias("p")).where("p <> 0")
    return transpose(m) if flipped else m


def keep_rows(sel: Selection, m: DataFrame) -> DataFrame:
    return _among(m, "row", sel)


def keep_cols(m: DataFrame, sel: Selection) -> DataFrame:
    return _among(m, "col", sel)


def any_rows(m: DataFrame) -> DataFrame:
    """Or-reduction: the rows that have an entry. Under a semi-join the distinct is not needed: use ``rows``."""
    return m.select(F.col("row").alias("idx")).distinct()


def any_cols(m: DataFrame) -> DataFrame:
    return any_rows(transpose(m))


def mxm(m: DataFrame, n: DataFrame, semiring: str = "or_eq", labels: tuple[str, str] = ("p", "p")) -> DataFrame:
    """General product of labelled matrices: over (or, equal and not zero) or over (plus, times)."""
    x = m.select("row", F.col("col").alias("k"), F.col(labels[0]).alias("x"))
    y = n.select(F.col("row").alias("k"), "col", F.col(labels[1]).alias("y"))
    both = x.join(y, "k")
    if semiring == "or_eq":
        return both.groupBy("row", "col").agg(F.max(equal_nz(F.col("x"), F.col("y"))).alias("v")).where("v <> 0")
    return both.groupBy("row", "col").agg(F.sum(F.col("x") * F.col("y")).cast("long").alias("v")).where("v <> 0")


def dim_apply(a: DataFrame, v: DataFrame, axis: str = "row", small: bool = True) -> DataFrame:
    """Equality of every cell with the entry of a vector (idx, p) at its row or column; non-zeros stay. The vector is
    broadcast only where the caller has checked its size."""
    w = v.select(F.col("idx").alias(axis), F.col("p").alias("_v"))
    out = a.join(F.broadcast(w) if small else w, axis).withColumn("_hit", equal_nz(F.col("p"), F.col("_v")))
    return out.where("_hit = 1").select("row", "col")


def nnz(m: DataFrame) -> DataFrame:
    return m.agg(F.count("*").alias("nnz"))


def pairs(m: DataFrame, u: str, v: str) -> DataFrame:
    return m.select(F.col("row").alias(u), F.col("col").alias(v))
