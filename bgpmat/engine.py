"""Answers: plan, run the program, join the matrices, apply modifiers, decode."""

from __future__ import annotations

import math
import operator
from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from .backends import BACKENDS
from .graph import Graph, shared_folder
from .pattern import Bgp, Filter, QueryGraph, is_var, parse
from .plans import KEEPS, estimate, expected, expected_rows, pick_root, searched, worthwhile
from .program import Open, Program, full_reducer, shadow_trims, translate, unroll
from .sharing import Shared

#: Cells that must be spared from being read again for a matrix to be stored: about what a job of its own costs.
STORE_CELLS = 100_000
#: Joins in the plan of a matrix with several readers from which it is stored in any case: plans that are written out again
#: and again cost the driver more than a small table costs the executors.
STORE_JOINS = 6
#: Rows that an answer must be expected to have for its terms to be looked up before the joins.
EARLY_ROWS = 100_000
#: Rows that a join must be expected to make for its inputs to be dealt to all tasks, however few bytes they are.
SPREAD_ROWS = 20_000_000


# results
def assemble(program: Program, mats: dict[int, DataFrame], fuse_shadow: bool = True, edges: list[int] | None = None) -> DataFrame:
    """The result in the order that the program gives: joins the matrices in the reverse order of their last writes; each shares a variable with those before. A shadow
    is compared with its variable in the join where both are first known (or by a filter at the end)."""
    result, pending = None, []
    drop = set()
    left, known = list(program.last_writes() if edges is None else edges), set()
    while left:
        edge = next((e for e in left if known & set(program.ends[e])), left[0])
        left.remove(edge)
        u, v = program.ends[edge]
        known |= {u, v}
        names = {}
        m = mats[edge]
        for axis, vertex in (("row", u), ("col", v)):
            if vertex in program.constants:
                drop.add(vertex)
            names[axis] = vertex
        label = [F.col("p").alias(program.labels[edge])] if edge in program.labels else []
        m = m.select(F.col("row").alias(names["row"]), F.col("col").alias(names["col"]), *label) if u != v else m.select(F.col("row").alias(u), *label)
        keys = []
        for c in m.columns:
            real = program.shadows.get(c)
            if real in m.columns and fuse_shadow:
                m = m.where(F.col(f"`{c}`") == F.col(f"`{real}`")).drop(c)
            elif real is not None and fuse_shadow:
                if result is not None and real in result.columns:
                    m = m.withColumnRenamed(c, real)
                else:
                    pending.append(c)
        if result is None:
            result = m
            continue
        for c in list(pending):
            real = program.shadows[c]
            if real in m.columns and c in result.columns:  # the variable comes after its shadow
                result = result.withColumnRenamed(c, real) if real not in result.columns else result.where(F.col(f"`{c}`") == F.col(f"`{real}`")).drop(c)
                pending.remove(c)
        keys = [c for c in m.columns if c in result.columns]
        result = result.join(m, keys) if keys else result.crossJoin(m)
    for c, real in program.shadows.items():
        if c in result.columns and real in result.columns:
            result = result.where(F.col(f"`{c}`") == F.col(f"`{real}`")).drop(c)
        elif c in result.columns:
            result = result.withColumnRenamed(c, real)
    return result.select(*(F.col(f"`{c}`") for c in result.columns if c not in drop)) if set(result.columns) - drop else result.select(F.lit(True).alias("_exists"))


def natural(a: DataFrame | None, b: DataFrame) -> DataFrame:
    keys = [] if a is None else [c for c in b.columns if c in a.columns]
    return b if a is None else a.join(b, keys) if keys else a.crossJoin(b)


def spread(a: DataFrame, b: DataFrame, tasks: int, slices: int, left: bool) -> DataFrame:
    """The natural join in so many tasks. Where few keys have many rows each, one side's rows of a key are dealt to slices by
    what they hold, and those of the other side (``left``: the left one) come with each slice."""
    keys = [c for c in b.columns if c in a.columns]
    if not keys:
        return natural(a, b)
    if slices > 1:
        copied, cut = (a, b) if left else (b, a)
        copied = copied.withColumn("#slice", F.explode(F.sequence(F.lit(0), F.lit(slices - 1))))
        cut = cut.withColumn("#slice", F.pmod(F.xxhash64(*(F.col(f"`{c}`") for c in cut.columns)), F.lit(slices)).cast("int"))
        a, b, keys = *((copied, cut) if left else (cut, copied)), [*keys, "#slice"]
    on = [F.col(f"`{c}`") for c in keys]
    return a.repartition(tasks, *on).join(b.repartition(tasks, *on), keys).drop("#slice")


def flat(order: list | int) -> tuple[int, ...]:
    return (order,) if isinstance(order, int) else tuple(e for x in order for e in flat(x))


def spreads(cells: dict[int, float], axes: dict[int, dict[str, float]], tasks: int) -> Callable[[list, list | int], tuple[int, int, bool] | None]:
    """How the join of two parts is dealt, by what is expected of their matrices; None: as Spark does."""

    def deal(a: list, b: list | int) -> tuple[int, int, bool] | None:
        a, b = flat(a), flat(b)
        rows, n = expected_rows(cells, axes, a + b), (expected_rows(cells, axes, a), expected_rows(cells, axes, b))
        if rows < SPREAD_ROWS:
            return None
        on = {v for e in a for v in axes[e]} & {v for e in b for v in axes[e]}
        values = min(*n, math.prod(min(axes[e][v] for e in a + b if v in axes[e]) for v in on))
        # four slices a task even out; copies stay few beside the rows that are made
        return tasks, max(1, min(math.ceil(4 * tasks / values), int(rows / (100 * min(n))))), n[0] < n[1]

    return deal


def joined(program: Program, mats: dict[int, DataFrame], order: list, early: dict[int, list[str]] | None = None, look: Callable[[DataFrame, str], DataFrame] | None = None, share: Callable | None = None, deal: Callable | None = None) -> DataFrame:
    """Natural joins of the matrices in this order; a list within it is joined by itself first. A shadow goes by the name of
    its variable, so that it is a key of the first join that has both. ``early``: variables for which ``look`` adds columns
    to a matrix before it is joined. ``share`` gets the first edges of an order and what makes their join, and gives the join. ``deal``: as ``spreads`` gives."""

    def named(edge: int | list) -> DataFrame:
        if isinstance(edge, list):
            return joined(program, mats, edge, early, look, share, deal)
        names = [program.shadows.get(v, v) for v in program.ends[edge]]
        m = mats[edge]
        label = [F.col("p").alias(program.labels[edge])] if edge in program.labels else []
        if names[0] == names[1]:
            m = m.where("row = col").select(F.col("row").alias(names[0]), *label)
        else:
            m = m.select(*(F.col(axis).alias(v) for axis, v in zip(("row", "col"), names, strict=True) if v not in program.constants), *label)
        if not m.columns:
            m = m.select(F.lit(True).alias("_exists"))
        for v in (early or {}).get(edge, ()):
            m = look(m, v)
        return m

    def first(n: int) -> DataFrame:
        def make() -> DataFrame:
            how = deal and deal(order[: n - 1], order[n - 1])
            return spread(first(n - 1), named(order[n - 1]), *how) if how else natural(first(n - 1), named(order[n - 1]))

        return named(order[0]) if n == 1 else make() if share is None else share(order[:n], make)

    return first(len(order))


_OPS = {"=": operator.eq, "==": operator.eq, "!=": operator.ne, "<": operator.lt, "<=": operator.le, ">": operator.gt, ">=": operator.ge}


def lexical(term: Column) -> Column:
    """What follows the kind of a term."""
    return F.substr(term, F.length(F.split_part(term, F.lit(":"), F.lit(1))) + 2)


def number(term: Column) -> Column:
    return lexical(term).try_cast("double")


def condition(f: Filter, column, numbers=None) -> Column:
    """The test on the columns that ``column`` gives for a variable. Numbers compare what follows the kind of a term; values
    are literals, never part of a text that is parsed. ``numbers`` gives the numbers of two variables that are compared."""
    if f.op == "sql":
        return F.expr(str(f.value).replace("{" + f.var[1:] + "}", f"`{f.var[1:]}`"))
    own = column(f.var)
    if f.op == "regex":
        return lexical(own).rlike(f.value)
    if f.op == "prefix":
        return lexical(own).startswith(F.lit(f.value))
    if f.op == "in":
        return own.isin(list(f.value))
    if isinstance(f.value, str) and is_var(f.value):
        numbers = numbers or (lambda v: number(column(v)))
        return _OPS[f.op](numbers(f.var), numbers(f.value))
    if isinstance(f.value, str):
        return _OPS[f.op](own, F.lit(f.value))
    return _OPS[f.op](number(own), F.lit(float(f.value)))


class Answer:
    """A query with its choices. ``bindings`` gives all matrices, lazily; ``ids`` runs the statements that the result
    needs, and stores a matrix with several readers where that spares more reading than it costs (``store_cells``; None
    never stores). An empty matrix that is stored ends the run. Semi-joins that are expected to keep a share of ``keeps`` of
    their rows are left out (None: all run), and the matrices are joined from the smallest on. ``frame`` is the decoded answer.
    ``shared`` has what this answer has in common with others."""

    def __init__(self, q: Bgp | str, graph: Graph, backend: str = "perpred", plan: str = "paper", shadow_trim: bool = True, reduce_: str = "paper", orient: str = "row", fuse_shadow: bool = True, persist: bool = False, root: tuple[str, dict[int, int]] | None = None, store_cells: int | None = STORE_CELLS, keeps: float | None = KEEPS):
        self.q = parse(q) if isinstance(q, str) else q
        self.graph, self.backend, self.plan = graph, backend, plan
        self.shadow_trim, self.reduce, self.orient, self.fuse, self.persist, self.root = shadow_trim, reduce_, orient, fuse_shadow, persist, root
        self.g, self.store_cells, self.keeps, self.stored = QueryGraph.of(self.q), store_cells, keeps, []
        self.shared: Shared | None = None
        self.recipes: dict[int, tuple] = {}

    def programs(self) -> list[Program]:
        out = []
        for edges in self.g.components():
            root, rank = self.root or pick_root(self.graph, self.g, edges, self.plan)
            p = translate(self.g, unroll(edges, root, rank), trim=self.reduce != "none")
            p = shadow_trims(p) if self.shadow_trim else p
            out.append(full_reducer(p) if self.reduce == "full" else p)
        return out

    def bindings(self, program: Program) -> dict[int, DataFrame]:
        uses: dict[object, int] = {}
        for s in program.steps:
            d = getattr(s, "domain", None) or s.by
            uses[d.of] = uses.get(d.of, 0) + 1

        def keep(df: DataFrame, k: int, p: Program) -> DataFrame:
            return df.persist() if self.persist and uses.get(p.steps[k].edge, 0) > 1 else df

        return self._backend().run(program, keep)

    def _backend(self):
        filters: dict[str, DataFrame] = {}
        for f in filter(self._single, self.q.filters):
            if f.var in self.g.vertices():
                own = self.graph.nodes().where(condition(f, lambda v: F.col("term"))).select(F.col("id").alias("idx"))
                filters[f.var] = own if f.var not in filters else filters[f.var].join(own, "idx", "left_semi")
        return BACKENDS[self.backend](self.graph, self.orient, filters)

    def _store(self, df: DataFrame) -> tuple[DataFrame, int]:
        """(the matrix read back from where it was written, its non-zeros)."""
        seen, path = Observation(), shared_folder(self.graph.spark, "matrix")
        df.observe(seen, F.count(F.lit(1)).alias("n")).write.parquet(path)
        self.stored.append((path, df, int(seen.get["n"])))
        return self.graph.spark.read.schema(df.schema).parquet(path), int(seen.get["n"])

    def matrices(self, program: Program) -> tuple[list, dict[int, DataFrame], tuple[dict, dict]] | None:
        """(edges to join, in order; their matrices; what is expected of them), or None if the answer is empty."""
        if any(not is_var(e.p) and e.p not in self.graph.preds for e in self.g.edges) or any(self.graph.id_of(t) is None for t in self.g.constants.values()):
            return None
        whole, (program, edges, readers) = program, self._reduced(program)
        cells, joins, known = {}, {}, {}
        empty = False

        def keep(df: DataFrame, k: int, p: Program) -> DataFrame | None:
            nonlocal empty
            s = p.steps[k]
            d = s.domain if isinstance(s, Open) else s.by
            e = self.g.edges[s.edge]
            cells[s.edge] = (estimate(self.graph, self.g, e) if isinstance(s, Open) else cells[s.edge]) + cells.get(d.of, 0)
            joins[s.edge] = (0 if isinstance(s, Open) else joins[s.edge]) + joins.get(d.of, 0) + (d.kind in ("rows", "cols"))
            n_readers = max(readers.get(k, 0), backend.rereads)
            spared = cells[s.edge] * (n_readers - 1)
            if self.store_cells is None or n_readers < 2 or not joins[s.edge] or (spared < self.store_cells and joins[s.edge] * backend.rereads < STORE_JOINS):
                return df
            df, n = self._store(df)
            cells[s.edge], joins[s.edge], known[s.edge], empty = n, 0, n, n == 0
            return None if empty else df

        backend = self._backend()
        mats = backend.run(program, keep, set(readers))
        if empty:
            return None
        if self.shared is not None:
            mats = mats | {e: self.shared.get(self, (e, self.recipes[e]), lambda e=e: mats[e]) for e in edges}
        sized = expected(whole, self.graph, edges, known)
        return searched(*sized) if self.fuse else edges, mats, sized

    def _reduced(self, program: Program) -> tuple[Program, list[int], dict[int, int]]:
        """(the program as it is run, the edges that the result needs, readers of the statements that these need)."""
        program = program.without_repeats()
        program = program if self.keeps is None else worthwhile(program, self.graph, self.keeps)
        edges = program.assembled()
        readers = program.live(edges)
        self.recipes |= program.recipes(readers, {f.var for f in self.q.filters if self._single(f)})
        return program, edges, readers

    def key(self, order: list) -> tuple:
        """What tells the join of these matrices, in this order, from others of the same query."""
        return tuple(self.key(e) if isinstance(e, list) else (e, self.recipes[e]) for e in order)

    def parts(self) -> tuple[list[tuple], list[list[tuple]]]:
        """(keys of the matrices that are not as stored; keys of the joins, each list from its first join to its last), as far
        as they are known before any matrix is counted."""
        mats, chains = [], []

        def chain(order: list) -> None:
            chains.append([self.key(order[:n]) for n in range(2, len(order) + 1)])
            for e in order:
                if isinstance(e, list):
                    chain(e)

        for whole in self.programs():
            edges = self._reduced(whole)[1]
            mats += [(e, self.recipes[e]) for e in edges if any(isinstance(x, tuple) for x in self.recipes[e])]
            chain(searched(*expected(whole, self.graph, edges, {})))
        return mats, chains

    def _single(self, f: Filter) -> bool:
        """Whether a filter only tells which nodes one variable may be."""
        return f.op != "sql" and f.var in self.g.vertices() and not (isinstance(f.value, str) and is_var(f.value))

    def _early(self, sized: list[tuple[dict, dict]], need: list[str]) -> dict[int, list[str]]:
        """The variables, by edge, whose terms are looked up in a matrix: where the answer has more rows, fewer are looked up
        there, and the answer need not be dealt by each of its columns."""
        rows = math.prod(expected_rows(cells, axes, tuple(cells)) for cells, axes in sized)
        out: dict[int, list[str]] = {}
        for v in need:
            having = [(cells[e], e) for cells, axes in sized for e in cells if v in axes[e]]
            if self.fuse and rows > EARLY_ROWS and having and min(having)[0] < rows / 2 and v not in self.g.labels():
                out.setdefault(min(having)[1], []).append(v)
        return out

    def _looked_up(self, compared: set[str]) -> Callable[[DataFrame, str], DataFrame]:
        """Adds the term of a variable to a matrix that has its ids, and its number if two variables are compared by it."""

        def look(m: DataFrame, v: str) -> DataFrame:
            table = self.graph.nodes().select(F.col("id").alias(v), F.col("term").alias(f"{v}#t"), *([number(F.col("term")).alias(f"{v}#n")] if v in compared else []))
            return m.join(table, v)

        return look

    def ids(self, need: list[str] | tuple[str, ...] = (), compared: set[str] = frozenset()) -> DataFrame:
        """The answer in ids. For some of the variables that are needed, columns with their terms (#t), and numbers (#n) of
        those that are compared, come with it."""
        parts, programs, found = [], self.programs(), []
        for p in programs:
            got = self.matrices(p)
            found.append(got)
            if got is None:
                names = self.q.variables() or ("_exists",)
                return self.graph.spark.createDataFrame([], ", ".join(f"`{v}` {'boolean' if v == '_exists' else 'int' if v in self.g.labels() else 'long'}" for v in names))
        early = self._early([x for _, _, x in found], list(need))
        share = None if self.shared is None or early else lambda order, make: self.shared.get(self, self.key(order), make)
        tasks = int(self.graph.spark.conf.get("spark.sql.shuffle.partitions"))
        for p, (order, mats, sized) in zip(programs, found, strict=True):
            parts.append(joined(p, mats, order, early, self._looked_up(compared), share, spreads(*sized, tasks)) if self.fuse else assemble(p, mats, False, order))
        gates = [x for x in parts if x.columns == ["_exists"]]
        tables = [x for x in parts if x.columns != ["_exists"]] or gates[:1]
        # parts share no vertex, but may share the variable of a label
        df = reduce(lambda a, b: a.join(b, own) if (own := [c for c in a.columns if c in b.columns]) else a.crossJoin(b), tables)
        for gate in gates:
            df = df.join(gate.limit(1).select(F.lit(1).alias("_gate")), F.lit(True), "left_semi")
        return df

    def release(self) -> None:
        """Removes the matrices that this answer stored; its frames cannot be read after that."""
        jvm, conf = self.graph.spark._jvm, self.graph.spark._jsc.hadoopConfiguration()
        for path, _, _ in self.stored:
            own = jvm.org.apache.hadoop.fs.Path(path)
            own.getFileSystem(conf).delete(own, True)
        self.stored = []

    def frame(self) -> DataFrame:
        q = self.q
        late = [f for f in q.filters if not self._single(f)]
        wanted = list(q.select) or ([] if q.aggregates else list(q.variables()))
        need = list(dict.fromkeys([*wanted, *q.group_by, *(v for _, v, _ in q.aggregates if v != "*"), *(v for f in late for v in ([f.var, *([f.value] if isinstance(f.value, str) and is_var(f.value) else [])] if f.op != "sql" else q.variables()) if v in q.variables())]))
        pairs = [f for f in late if f.op not in ("sql", "regex", "prefix", "in") and isinstance(f.value, str) and is_var(f.value)]
        compared = {v for f in pairs for v in (f.var, f.value)}
        df = self.ids(need, compared)
        if "_exists" not in df.columns:
            early = [v for v in need if f"{v}#t" in df.columns]
            rest = [v for v in need if v not in early]
            extra = [*(f"{v}#t" for v in early), *(c for c in df.columns if c.endswith("#n"))]
            df = df.select(*(F.col(f"`{v}`") for v in (*rest, *extra))) if need else df.select(F.lit(1).alias("_one"))
            df = df.toDF(*(v.removesuffix("#t").lstrip("?") for v in df.columns))
            if rest:
                df = self.graph.decode(df, [v[1:] for v in rest], tuple(v[1:] for v in self.g.labels()), tuple(c for c in df.columns if f"?{c}" not in rest))
            df = df.select(*(F.col(f"`{c}`") for c in (*(v[1:] for v in need), *(c for c in df.columns if c.endswith("#n"))))) if need else df
        for f in late:
            df = df.where(condition(f, lambda v: F.col(f"`{v[1:]}`"), lambda v: F.col(f"`{v[1:]}#n`") if f"{v[1:]}#n" in df.columns else number(F.col(f"`{v[1:]}`"))))
        df = df.drop(*(c for c in df.columns if c.endswith("#n")))
        if q.aggregates:
            lex = lambda v: F.expr(f"try_cast(substring({v[1:]}, length(split_part({v[1:]}, ':', 1)) + 2) as decimal(18, 2))")
            fn = {"count": lambda v: F.count("*") if v == "*" else F.count(v[1:]), "count_distinct": lambda v: F.count_distinct(v[1:]), "sum": lambda v: F.sum(lex(v)), "min": lambda v: F.min(lex(v)), "max": lambda v: F.max(lex(v)), "avg": lambda v: F.avg(lex(v))}
            df = df.groupBy(*(v[1:] for v in q.group_by)).agg(*(fn[f](v).alias(n) for f, v, n in q.aggregates))
        elif wanted:
            df = df.select(*(v[1:] for v in wanted))
        df = df.distinct() if q.distinct else df
        if q.order_by:
            df = df.orderBy(*(F.col(v[1:]).asc() if up else F.col(v[1:]).desc() for v, up in q.order_by))
        df = df.offset(q.offset) if q.offset else df
        return df.limit(q.limit) if q.limit is not None else df

    def trace(self) -> list[tuple[str, str, int]]:
        """(statement, label, non-zeros) of each statement; runs them."""
        out = []
        for p in self.programs():
            counts = []

            def keep(df, k, program, counts=counts):
                df = df.persist()
                counts.append((type(program.steps[k]).__name__.lower(), program.steps[k].edge, df.count()))
                return df

            self._backend().run(p, keep)
            label = {e.id: e.p for e in self.g.edges}
            out += [(kind, label[e], n) for kind, e, n in counts]
        return out


def answer(q: Bgp | str, graph: Graph, **options) -> DataFrame:
    return Answer(q, graph, **options).frame()


def select(patterns: str, what: str = "*") -> str:
    """The text form of patterns parted by ``·``."""
    return f"SELECT {what} WHERE {{ {' . '.join(p.strip() for p in patterns.split('·'))} . }}"
