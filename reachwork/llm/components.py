"""Connected components of a link table by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from reachwork.llm.common import drop_path, write_stage


def star_components(links: DataFrame) -> DataFrame:
    """``node, root`` (least id of the component) for every end of a link (columns a, b).

    Each round hangs the larger neighbours of a node under its least neighbour, then the
    smaller ones; a star forest is reached after logarithmically many rounds.  Rounds are
    written to the shared folder, so that lineage stays short; minima are pre-aggregated
    before the shuffle, and joins on a hub's id are left to the adaptive skew join.
    """
    spark = links.sparkSession
    edges = links.select(F.greatest("a", "b").alias("hi"), F.least("a", "b").alias("lo")).where("hi != lo").distinct()
    path = write_stage(edges, "star")
    while not is_star_forest(spark.read.schema("hi long, lo long").parquet(path)):
        e = spark.read.schema("hi long, lo long").parquet(path)
        both = e.select(F.col("hi").alias("u"), F.col("lo").alias("v")).unionByName(e.select(F.col("lo").alias("u"), F.col("hi").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("u", "m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("hi"), F.col("m").alias("lo")).distinct()
        floor = large.groupBy("hi").agg(F.min("lo").alias("m"))
        small = large.join(floor, "hi").where("lo != m").select(F.col("lo").alias("hi"), F.col("m").alias("lo"))
        new = write_stage(small.unionByName(floor.select("hi", F.col("m").alias("lo"))).distinct(), "star")
        drop_path(spark, path)
        path = new
    e = spark.read.schema("hi long, lo long").parquet(path)
    return e.select(F.col("hi").alias("node"), F.col("lo").alias("root")).unionByName(e.select(F.col("lo").alias("node"), F.col("lo").alias("root")).distinct())


def is_star_forest(edges: DataFrame) -> bool:
    """No node hangs under two others, or under one while others hang under it."""
    ends = edges.select(F.explode(F.array(F.struct(F.col("hi").alias("n"), F.lit(1).alias("up")), F.struct(F.col("lo").alias("n"), F.lit(0).alias("up")))).alias("x"))
    seen = ends.groupBy("x.n").agg(F.sum("x.up").alias("up"), F.min("x.up").alias("least"))
    return seen.where("up > 1 OR (up > 0 AND least = 0)").isEmpty()
