"""Back-ends: the same program on different data and operators. All must agree."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import Graph
from ..operators import algebra as alg
from ..pattern import is_var
from ..program import Domain, Open, Program, Trim

#: Rows up to which a vector is broadcast by the scanning back-end; longer ones are joined by shuffle.
BROADCAST_ROWS = 1_000_000


class Backend:
    """Runs statements; ``mats`` holds (row, col) DataFrames by edge."""

    name = "coo"
    #: How often a statement's result is read at the least.
    rereads = 1

    def __init__(self, graph: Graph, orient: str = "row", filters: dict[str, DataFrame] | None = None):
        """``filters``: for a variable, the (idx) that it may be."""
        self.graph, self.orient, self.filters = graph, orient, filters or {}
        self.mats: dict[int, DataFrame] = {}

    def labelled(self, pred: str, flipped: bool) -> DataFrame:
        """Edges of one label, near end as row. Walking against the direction reads the transposed layout; so does the
        column-major orientation the other way round."""
        a = self.graph.coo(transposed=flipped != (self.orient == "col"))
        return alg.pick_any(a, flipped) if is_var(pred) else self._turned(a.where(F.col("p") == self.graph.preds.get(pred, 0)), flipped)

    @staticmethod
    def _turned(a: DataFrame, flipped: bool) -> DataFrame:
        return alg.transpose(a.select("row", "col")) if flipped else a.select("row", "col")

    def domain(self, d: Domain) -> DataFrame | None:
        """As (idx), repeats allowed: only semi-joins read it."""
        if d.kind == "all":
            return None
        m = self.mats[d.of]
        return m.select(F.col("row" if d.kind == "rows" else "col").alias("idx"))

    def open(self, s: Open) -> DataFrame:
        m = self.labelled(s.pred, s.flipped)
        if s.domain.kind == "one":
            m = m.where(F.col("row") == F.lit(self.constant(s.domain.of)))
        elif s.domain.kind != "all":
            m = alg.keep_rows(alg.diag(self.domain(s.domain)), m)
        return m if s.far_one is None else m.where(F.col("col") == F.lit(self.constant(s.far_one)))

    def constant(self, term: str) -> int:
        i = self.graph.id_of(term)
        return 0 if i is None else i

    def trim(self, s: Trim) -> DataFrame:
        sel = alg.diag(self.domain(s.by))
        m = self.mats[s.edge]
        return alg.keep_rows(sel, m) if s.axis == "row" else alg.keep_cols(m, sel)

    def filtered(self, m: DataFrame, edge: int, program: Program, done: set[str]) -> DataFrame:
        """The first matrix of a variable is filtered as it is opened; what is opened later starts from that."""
        for axis, v in zip(("row", "col"), program.ends[edge], strict=True):
            if v in self.filters and v not in done:
                done.add(v)
                m = m.join(self.filters[v].withColumnRenamed("idx", axis), axis, "left_semi").select(*m.columns)
        return m

    def run(self, program: Program, keep=lambda df, step, program: df, live: set[int] | None = None) -> dict[int, DataFrame]:
        """Runs the statements, or those of ``live``. ``keep`` sees each result and gives what stands for it from then on;
        None ends the run: the answer is empty."""
        done: set[str] = set()
        for k, s in enumerate(program.steps):
            if live is not None and k not in live:
                continue
            df = keep(self.filtered(self.open(s), s.edge, program, done) if isinstance(s, Open) else self.trim(s), k, program)
            if df is None:
                return {}
            self.mats[s.edge] = df
        return self.mats


class Coo(Backend):
    pass


class PerPredicate(Backend):
    """Reads one label's files only; the label column is never looked at."""

    name = "perpred"

    def labelled(self, pred: str, flipped: bool) -> DataFrame:
        if is_var(pred):
            return super().labelled(pred, flipped)
        m = self.graph.matrix(pred, transposed=flipped != (self.orient == "col"))
        return alg.transpose(m) if self.orient == "col" else m


class Vectors(PerPredicate):
    """Only vectors flow: images and pre-images of vertex domains; matrices are drawn from the graph at the end."""

    name = "vectors"
    rereads = 3  # a vector is drawn into each matrix of its vertex, forward, backward and at the end

    def run(self, program: Program, keep=lambda df, step, program: df, live: set[int] | None = None) -> dict[int, DataFrame]:
        value: dict[str, DataFrame | None] = dict(self.filters)
        opened: dict[int, Open] = {}

        def matrix(edge: int) -> DataFrame:
            s = opened[edge]
            m = self.labelled(s.pred, s.flipped)
            near, far = program.ends[edge]
            for axis, v in (("row", near), ("col", far)):
                if v in program.constants:
                    m = m.where(F.col(axis) == F.lit(self.constant(program.constants[v])))
                elif value.get(v) is not None:
                    m = m.join(value[v].withColumnRenamed("idx", axis), axis, "left_semi").select(*m.columns)
            return m

        for k, s in enumerate(program.steps):
            near, far = program.ends[s.edge]
            if isinstance(s, Open):
                opened[s.edge] = s
                value[far] = keep(alg.any_cols(matrix(s.edge)), k, program)
                if value[far] is None:
                    return {}
            m = matrix(s.edge)
            if near not in program.constants:
                value[near] = keep(alg.any_rows(m), k, program)
                if value[near] is None:
                    return {}
        self.mats = {e: matrix(e) for e in opened}
        return self.mats


class DimScan(Backend):
    """One map over the graph: each cell is compared with the vector's entry at its row (or column)."""

    name = "dimscan"

    def open(self, s: Open) -> DataFrame:
        if s.domain.kind in ("all", "one") or is_var(s.pred):
            return super().open(s)
        k = self.graph.preds.get(s.pred, 0)
        v = self.domain(s.domain).distinct().withColumn("p", F.lit(k))
        axis = "col" if s.flipped else "row"
        small = self.graph.stats.get(s.pred, (BROADCAST_ROWS,))[0] < BROADCAST_ROWS and sum(x[0] for x in self.graph.stats.values()) < 50 * BROADCAST_ROWS
        m = alg.dim_apply(self.graph.coo(transposed=s.flipped), v, axis, small)
        m = alg.transpose(m) if s.flipped else m
        return m if s.far_one is None else m.where(F.col("col") == F.lit(self.constant(s.far_one)))


def sql_text(program: Program, graph: Graph) -> tuple[str, dict[int, str]]:
    """The program as named sub-queries; gives the WITH list and the name of each edge's last version."""
    parts, last = [], {}
    const = lambda t: graph.id_of(t) or 0

    def dom(d: Domain) -> str:
        return f"(SELECT {'row' if d.kind == 'rows' else 'col'} AS idx FROM {last[d.of]})"

    for k, s in enumerate(program.steps):
        if isinstance(s, Open):
            row, col = ("col", "row") if s.flipped else ("row", "col")
            where = ["true"] if is_var(s.pred) else [f"p = {graph.preds.get(s.pred, 0)}"]
            if s.domain.kind == "one":
                where.append(f"{row} = {const(s.domain.of)}")
            elif s.domain.kind != "all":
                where.append(f"EXISTS (SELECT 1 FROM {dom(s.domain)} d WHERE d.idx = a.{row})")
            if s.far_one is not None:
                where.append(f"{col} = {const(s.far_one)}")
            body = f"SELECT {row} AS row, {col} AS col{', p' * is_var(s.pred)} FROM {{cells}} a WHERE {' AND '.join(where)}"
        else:
            body = f"SELECT * FROM {last[s.edge]} m WHERE EXISTS (SELECT 1 FROM {dom(s.by)} d WHERE d.idx = m.{s.axis})"
        parts.append(f"m{k} AS ({body})")
        last[s.edge] = f"m{k}"
    return ", ".join(parts), last


class SqlText(Backend):
    """The whole program as one SQL text; the cells are a parameter of it, not a view that others could change."""

    name = "sqltext"

    def run(self, program: Program, keep=lambda df, step, program: df, live: set[int] | None = None) -> dict[int, DataFrame]:
        parts, last = sql_text(program, self.graph)
        cells, done = self.graph.coo(), set()
        return {e: self.filtered(self.graph.spark.sql(f"WITH {parts} SELECT * FROM {name}", cells=cells), e, program, done) for e, name in last.items()}


BACKENDS = {b.name: b for b in (Coo, PerPredicate, Vectors, DimScan, SqlText)}
