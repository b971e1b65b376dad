"""The stored graph: dictionary, the matrix and its transpose by predicate, statistics, updates.

Loading is a phase of its own: ``Graph.build`` writes Parquet to a folder that all executors share and every query
reads from there. Node ids are 64-bit positions of the sorted terms; the sort is by range, never in one task.
"""

from __future__ import annotations

import tempfile
import uuid
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .sources import tables

NODE_SCHEMA, PRED_SCHEMA, CELL_SCHEMA = "id long, term string", "pid int, term string", "row long, col long, p int"

#: Distinct objects (as estimated) up to which the cells of each are counted.
HUB_OBJECTS = 64


def shared_folder(spark: SparkSession, what: str) -> str:
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        base = tempfile.mkdtemp(prefix="bgpmat-")
        spark.sparkContext.setCheckpointDir(base)
    return f"{base.rstrip('/')}/{what}-{uuid.uuid4().hex}"


def settled(df: DataFrame, what: str) -> DataFrame:
    """Written in the shared folder and read back."""
    path = shared_folder(df.sparkSession, what)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def dictionary(triples: DataFrame, folder: str) -> tuple[DataFrame, DataFrame]:
    """(nodes, preds). Terms are dealt by range and sorted there; a part's ids follow those of the parts before it, whose
    sizes (one number for each part) are all that reaches the driver."""
    spark = triples.sparkSession
    terms = triples.select(F.explode(F.array("s", "o")).alias("term")).distinct()
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    placed = terms.repartitionByRange(parts, "term").sortWithinPartitions("term").select(F.spark_partition_id().alias("part"), F.monotonically_increasing_id().alias("at"), "term")
    placed.write.parquet(f"{folder}/terms")
    placed = spark.read.schema("part int, at long, term string").parquet(f"{folder}/terms")
    sizes = sorted(placed.groupBy("part").agg(F.min("at"), F.count("*")).collect())
    offsets, total = [], 0
    for part, first, n in sizes:
        offsets.append((part, total + 1 - first))
        total += n
    shift = F.broadcast(spark.createDataFrame(offsets or [(0, 0)], "part int, shift long"))
    placed.join(shift, "part").select((F.col("at") + F.col("shift")).alias("id"), "term").sortWithinPartitions("term").write.parquet(f"{folder}/nodes")
    names = sorted(r[0] for r in triples.select("p").distinct().collect())
    spark.createDataFrame([(i, n) for i, n in enumerate(names, 1)], PRED_SCHEMA).coalesce(1).write.parquet(f"{folder}/preds")
    return spark.read.schema(NODE_SCHEMA).parquet(f"{folder}/nodes"), spark.read.schema(PRED_SCHEMA).parquet(f"{folder}/preds")


@dataclass
class Graph:
    spark: SparkSession
    folder: str
    preds: dict[str, int]
    stats: dict[str, tuple[int, int, int]] = field(default_factory=dict)  # predicate -> nnz, distinct rows, distinct columns
    _ids: dict[str, int | None] = field(default_factory=dict)
    hubs: dict[tuple[str, str], int] = field(default_factory=dict)  # (predicate, object) -> cells, for predicates of few objects
    # what updates changed: cells that the stored matrix lacks, cells of it that are gone, new terms
    added: DataFrame | None = None
    removed: DataFrame | None = None
    extra: DataFrame | None = None
    version: str = ""

    @classmethod
    def build(cls, triples: DataFrame, folder: str | None = None, is_set: bool = False) -> Graph:
        """``is_set``: the triples are known to be different; else repeated ones are dropped."""
        triples = triples if is_set else triples.select("s", "p", "o").distinct()
        spark = triples.sparkSession
        folder = folder or shared_folder(spark, "graph")
        triples.write.parquet(f"{folder}/triples")
        triples = spark.read.schema(tables.SCHEMA).parquet(f"{folder}/triples")
        nodes, preds = dictionary(triples, folder)
        n = nodes.withColumnsRenamed({"id": "row", "term": "s"}), nodes.withColumnsRenamed({"id": "col", "term": "o"})
        cells = triples.join(F.broadcast(preds.withColumnsRenamed({"term": "p", "pid": "k"})), "p").join(n[0], "s").join(n[1], "o").select("row", "col", F.col("k").alias("p"))
        cells.write.parquet(f"{folder}/cells")  # the terms are joined once, not for each layout and each sample of its keys
        cells = spark.read.schema(CELL_SCHEMA).parquet(f"{folder}/cells")
        parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
        for name, key in (("A", "row"), ("At", "col")):
            # a predicate's cells lie in files of rising keys, so that a constant reads few row groups
            cells.repartitionByRange(parts, "p", key).sortWithinPartitions("p", key).write.partitionBy("p").parquet(f"{folder}/{name}")
        path = spark._jvm.org.apache.hadoop.fs.Path(f"{folder}/cells")
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
        own = cls(spark, folder, {r["term"]: r["pid"] for r in preds.collect()})
        by_id = {v: k for k, v in own.preds.items()}
        own.stats = own.counted()
        own.hubs = own.hub_counts()
        return own

    def hub_counts(self, preds: list[str] | None = None) -> dict[tuple[str, str], int]:
        """Cells by object of the predicates that have at most HUB_OBJECTS of them: what a constant like a class keeps is
        far from the average there."""
        few = {self.preds[k]: k for k, x in self.stats.items() if x[2] <= HUB_OBJECTS and (preds is None or k in preds)}
        if not few:
            return {}
        n = self.coo(True).where(F.col("p").isin(list(few))).groupBy("p", "col").agg(F.count("*").alias("n"))
        rows = n.join(self.nodes(), F.col("col") == F.col("id")).select("p", "term", "n").collect()
        return {(few[r["p"]], r["term"]): r["n"] for r in rows}

    def counted(self, preds: list[int] | None = None) -> dict[str, tuple[int, int, int]]:
        """Cells, distinct rows and distinct columns by predicate, of all or of some."""
        by_id = {v: k for k, v in self.preds.items()}
        cells = self.coo() if preds is None else self.coo().where(F.col("p").isin(preds))
        rows = cells.groupBy("p").agg(F.count("*"), F.approx_count_distinct("row"), F.approx_count_distinct("col")).collect()
        return {by_id[r[0]]: tuple(r[1:]) for r in rows}

    # stored forms
    def triples(self) -> DataFrame:
        if self.version:
            return self.decode(self.coo().select(F.col("row").alias("s"), "p", F.col("col").alias("o")), ["s", "p", "o"], ("p",))
        return self.spark.read.schema(tables.SCHEMA).parquet(f"{self.folder}/triples")

    def nodes(self) -> DataFrame:
        df = self.spark.read.schema(NODE_SCHEMA).parquet(f"{self.folder}/nodes")
        return df if self.extra is None else df.unionByName(self.extra)

    def pred_table(self) -> DataFrame:
        if self.version:
            return self.spark.createDataFrame([(v, k) for k, v in self.preds.items()], PRED_SCHEMA)
        return self.spark.read.schema(PRED_SCHEMA).parquet(f"{self.folder}/preds")

    def stored(self, transposed: bool = False) -> DataFrame:
        """(row, p, col) of the layout sorted by row or by column, as it was loaded."""
        return self.spark.read.schema(CELL_SCHEMA).parquet(f"{self.folder}/{'At' if transposed else 'A'}").select("row", "p", "col")

    def coo(self, transposed: bool = False) -> DataFrame:
        """(row, p, col) with updates. What was added is not in the stored matrix, so that no distinct is needed."""
        df = self.stored(transposed)
        df = df if self.removed is None else df.join(self.removed, ["row", "p", "col"], "left_anti")
        return df if self.added is None else df.unionByName(self.added)

    def matrix(self, pred: str, transposed: bool = False) -> DataFrame:
        """(row, col) of one predicate; an unknown one is empty. Transposed: columns come as rows."""
        df = self.coo(transposed).where(F.col("p") == self.preds.get(pred, 0))
        return df.select(F.col("col").alias("row"), F.col("row").alias("col")) if transposed else df.select("row", "col")

    def blocks(self, n: int) -> DataFrame:
        """Cells by block of an n by n grid; empty blocks are not there. Ids are dealt in turn, so that blocks are alike."""
        return self.coo().select((F.col("row") % n).alias("block_row"), (F.col("col") % n).alias("block_col"), "row", "p", "col")

    def id_of(self, term: str) -> int | None:
        if term not in self._ids:
            row = self.nodes().where(F.col("term") == term).first()
            self._ids[term] = row["id"] if row else None
        return self._ids[term]

    def decode(self, df: DataFrame, columns: list[str], pred_columns: tuple[str, ...] = (), others: tuple[str, ...] = ()) -> DataFrame:
        """Ids as terms; ``others`` are columns that stay as they are."""
        nodes = self.nodes()
        for c in columns:
            table = self.pred_table().withColumnsRenamed({"pid": "_id", "term": "_t"}) if c in pred_columns else nodes.withColumnsRenamed({"id": "_id", "term": "_t"})
            table = F.broadcast(table) if c in pred_columns else table
            df = df.join(table, df[c] == table["_id"]).drop(c, "_id").withColumnRenamed("_t", c)
        return df.select(*(F.col(f"`{c}`") for c in (*columns, *others)))

    def literals(self) -> DataFrame:
        """(id, kind, lex, num) of the terms of the form kind:lex."""
        kind = F.split_part("term", F.lit(":"), F.lit(1))
        lex = F.expr("substring(term, length(split_part(term, ':', 1)) + 2)")
        return self.nodes().select("id", kind.alias("kind"), lex.alias("lex"), F.expr("try_cast(substring(term, length(split_part(term, ':', 1)) + 2) as double)").alias("num"))

    def updated(self, add: DataFrame | None = None, remove: DataFrame | None = None) -> Graph:
        """The graph as a set with triples added, then triples removed; new terms extend the dictionary, ids stay. What is
        added cancels an earlier removal and the reverse, so updates can follow one another in any order."""
        cell = ["row", "p", "col"]
        own = replace(self, preds=dict(self.preds), _ids={}, version=uuid.uuid4().hex)
        touched: set[int] = set()

        def split(triples: DataFrame) -> tuple[DataFrame, DataFrame]:
            """(all cells of the triples, those that the stored matrix has)."""
            coded = settled(own.encode(triples).distinct(), "delta")
            preds = [r[0] for r in coded.select("p").distinct().collect()]
            touched.update(preds)
            return coded, coded.join(self.stored().where(F.col("p").isin(preds)), cell, "left_semi")

        if add is not None:
            fresh = add.select(F.explode(F.array("s", "o")).alias("term")).distinct().join(own.nodes(), "term", "left_anti")
            top = own.nodes().agg(F.max("id")).first()[0] or 0
            numbered = settled(fresh.select((F.monotonically_increasing_id() + F.lit(top + 1)).alias("id"), "term"), "terms")
            own.extra = numbered if own.extra is None else own.extra.unionByName(numbered)
            for name in sorted(r[0] for r in add.select("p").distinct().collect()):
                own.preds.setdefault(name, max(own.preds.values(), default=0) + 1)
            coded, known = split(add)
            new = coded.join(known, cell, "left_anti")
            own.added = settled(new if own.added is None else own.added.unionByName(new).distinct(), "added")
            own.removed = None if own.removed is None else settled(own.removed.join(coded, cell, "left_anti"), "removed")
        if remove is not None:
            coded, known = split(remove)
            own.added = None if own.added is None else settled(own.added.join(coded, cell, "left_anti"), "added")
            own.removed = settled(known if own.removed is None else own.removed.unionByName(known).distinct(), "removed")
        names = {k for k, v in own.preds.items() if v in touched}
        own.stats = {k: v for k, v in self.stats.items() if k not in names} | own.counted(sorted(touched))
        own.hubs = {k: v for k, v in self.hubs.items() if k[0] not in names} | own.hub_counts(sorted(names))
        return own

    def encode(self, triples: DataFrame) -> DataFrame:
        nodes = self.nodes()
        df = triples.join(F.broadcast(self.pred_table().withColumnsRenamed({"term": "p", "pid": "k"})), "p")
        df = df.join(nodes.withColumnsRenamed({"id": "row", "term": "s"}), "s").join(nodes.withColumnsRenamed({"id": "col", "term": "o"}), "o")
        return df.select("row", F.col("k").alias("p"), "col")


_GRAPHS: dict[tuple, Graph] = {}


def graph_of(spark: SparkSession, sf_dir: str, profiles: tuple[str, ...] = tuple(tables.PROFILES)) -> Graph:
    """The tables' graph, loaded once a session."""
    key = (spark.sparkContext.applicationId, sf_dir, profiles)
    if key not in _GRAPHS:
        _GRAPHS[key] = Graph.build(tables.triples(spark, sf_dir, profiles), is_set=True)
    return _GRAPHS[key]


def forget(spark: SparkSession, sf_dir: str, profiles: tuple[str, ...]) -> None:
    """Removes the tables' graph of these profiles, if it is loaded, and its files; its frames cannot be read after that."""
    g = _GRAPHS.pop((spark.sparkContext.applicationId, sf_dir, profiles), None)
    if g is not None:
        path = spark._jvm.org.apache.hadoop.fs.Path(g.folder)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def toy_graph(spark: SparkSession, extra: tuple[tuple[str, str, str], ...] = ()) -> Graph:
    key = (spark.sparkContext.applicationId, "toy", extra)
    if key not in _GRAPHS:
        _GRAPHS[key] = Graph.build(tables.toy(spark, list(extra)))
    return _GRAPHS[key]
