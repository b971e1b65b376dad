"""Functions on terms and the SQL surface: where the built-in functions say the same, they are the ones to use."""

from __future__ import annotations

import re

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StringType, StructField, StructType

from ..graph import Graph
from ..sources.files import TERM

_TRIPLE = re.compile(rf"\s*{TERM}\s+(<[^>]*>)\s+{TERM}\s*\.\s*(?:#.*)?\Z")


@F.pandas_udf(StringType())
def term_kind(terms: pd.Series) -> pd.Series:
    """The kind of a term, what stands before its first colon; null stays null."""
    return terms.str.split(":", n=1).str[0]


@F.pandas_udf(DoubleType())
def geomean(values: pd.Series) -> float:
    """Geometric mean of the values over zero; null if there are none."""
    own = values[values > 0]
    return float(np.exp(np.log(own).mean())) if len(own) else None


@F.udtf(returnType=StructType([StructField(c, StringType()) for c in "spo"]))
class NTriplesLine:
    """The triple of a line, terms as written; no row for a line that is none."""

    def eval(self, line: str):
        m = _TRIPLE.match(line or "")
        if m:
            yield m[1], m[2], m[3]


def register(spark: SparkSession, graph: Graph, prefix: str = "bgp") -> None:
    """Functions term_kind, geomean and ntriples_line, and views <prefix>_triples, _nodes, _preds and _edge_<label> of a graph.
    Views belong to the session: another graph takes another prefix."""
    spark.udf.register("term_kind", term_kind)
    spark.udf.register("geomean", geomean)
    spark.udtf.register("ntriples_line", NTriplesLine)
    views: dict[str, DataFrame] = {"triples": graph.triples(), "nodes": graph.nodes(), "preds": graph.pred_table()}
    views |= {f"edge_{p}": graph.matrix(p) for p in graph.preds if re.fullmatch(r"\w+", p)}
    for name, df in views.items():
        df.createOrReplaceTempView(f"{prefix}_{name}")
