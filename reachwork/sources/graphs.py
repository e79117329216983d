"""Directed graphs as DataFrames: loading, validation, dense ids, reversal, parallel arcs."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from reachwork.staging import stage


@dataclass(frozen=True)
class Graph:
    """``arcs``: src, dst (BIGINT) and, for path problems, label; without self-loops or copies.

    ``nodes`` is optional and adds isolated nodes.  ``had_loop`` tells whether loops were dropped.
    """

    arcs: DataFrame
    nodes: DataFrame | None = None
    had_loop: bool | None = None

    @classmethod
    def from_table(cls, df: DataFrame, src: str = "src", dst: str = "dst", label: str | None = None, fold: str = "min", nodes: DataFrame | None = None) -> Graph:
        """Arcs from two columns of a table.  Null ends and self-loops go; parallel arcs are
        folded with the aggregate ``fold`` of their labels (kept once if there is no label)."""
        cols = [F.col(src).cast("long").alias("src"), F.col(dst).cast("long").alias("dst")]
        if label:
            cols.append(F.col(label).alias("label"))
        arcs = df.select(*cols).where("src IS NOT NULL AND dst IS NOT NULL AND src <> dst")
        if label:
            arcs = fold_parallel(arcs, fold)
        else:
            arcs = arcs.distinct()
        return cls(arcs, nodes)

    def reverse(self) -> Graph:
        """Predecessor form: a change of the plan's projection, no job."""
        rest = [c for c in self.arcs.columns if c not in ("src", "dst")]
        return replace(self, arcs=self.arcs.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *rest))

    def all_nodes(self) -> DataFrame:
        ends = self.arcs.select(F.explode(F.array("src", "dst")).alias("node"))
        if self.nodes is not None:
            ends = ends.unionByName(self.nodes.select(F.col(self.nodes.columns[0]).cast("long").alias("node")))
        return ends.where("node IS NOT NULL").distinct()

    def staged(self, name: str = "arcs") -> Graph:
        return replace(self, arcs=stage(self.arcs, name))


def fold_parallel(arcs: DataFrame, fold: str = "min") -> DataFrame:
    """One arc for each (src, dst): the labels' min, max or sum, pre-aggregated before the shuffle."""
    if fold not in ("min", "max", "sum"):
        raise ValueError(f"unknown fold {fold!r}")
    return arcs.groupBy("src", "dst").agg(getattr(F, fold)("label").alias("label"))


def validate(graph: Graph) -> None:
    """Raise if columns or types are not those of a graph."""
    kinds = dict(graph.arcs.dtypes)
    for c in ("src", "dst"):
        if kinds.get(c) != "bigint":
            raise TypeError(f"arcs need a BIGINT column {c!r}, have {kinds}")


def read_arcs(spark: SparkSession, path: str, kind: str, src: str = "src", dst: str = "dst", label: str | None = None, **options) -> Graph:
    """A graph from parquet, ORC, CSV or JSON files, with a schema given up front (no inference)."""
    if kind in ("parquet", "orc"):
        df = getattr(spark.read, kind)(path)
    else:
        fields = [T.StructField(src, T.LongType()), T.StructField(dst, T.LongType())]
        if label:
            fields.append(T.StructField(label, T.DoubleType()))
        df = spark.read.schema(T.StructType(fields)).options(**options).format(kind).load(path)
    return Graph.from_table(df, src, dst, label)


def write_arcs(graph: Graph, path: str, partitions: int | None = None) -> None:
    """Parquet, dealt by source range and sorted, so that a source's arcs lie together."""
    arcs = graph.arcs.repartitionByRange(partitions, "src") if partitions else graph.arcs.repartitionByRange("src")
    arcs.sortWithinPartitions("src", "dst").write.parquet(path)


def recode(df: DataFrame, src: str, dst: str, label: str | None = None) -> tuple[Graph, DataFrame]:
    """(graph over dense ids from 1, dictionary ``id, key``) of arcs between keys of any type.

    Ids follow key order: keys are dealt by range, counted by partition, and numbered
    inside their partition from its offset; no single task sees all keys."""
    keys = df.select(F.explode(F.array(F.col(src), F.col(dst))).alias("key")).where("key IS NOT NULL").distinct()
    ranged = stage(keys.repartitionByRange("key").withColumn("_p", F.spark_partition_id()), "recode")
    counts = {r["_p"]: r["n"] for r in ranged.groupBy("_p").agg(F.count("*").alias("n")).collect()}
    offset, at = [], 0
    for p in sorted(counts):
        offset.append((p, at))
        at += counts[p]
    starts = df.sparkSession.createDataFrame(offset, "_p int, _o long")  # one row a partition
    number = F.row_number().over(Window.partitionBy("_p").orderBy("key"))
    ids = stage(ranged.join(F.broadcast(starts), "_p").select((F.col("_o") + number).cast("long").alias("id"), "key"), "recode-ids")
    out = (
        df.join(ids.select(F.col("id").alias("_s"), F.col("key").alias(src)), src)
        .join(ids.select(F.col("id").alias("_d"), F.col("key").alias(dst)), dst)
        .select(F.col("_s").alias("src"), F.col("_d").alias("dst"), *([F.col(label).alias("label")] if label else []))
    )
    return Graph.from_table(out, label="label" if label else None), ids
