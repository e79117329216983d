"""Closure kept up to date over a stream of arcs, and windows and state over the same stream."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from reachwork.plans.loop import Deltas
from reachwork.sources import fixtures as X
from reachwork.staging import fresh_path

def event_stream(spark: SparkSession, sf_dir: str, files_per_batch: int = 1) -> DataFrame:
    schema = X.table(spark, sf_dir, "events").schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(f"{sf_dir}/events.parquet*").withColumn("ts", F.col("ts").cast("timestamp"))


class IncrementalClosure:
    """Pairs of a graph that only gains arcs.

    A batch of new arcs closes with what is known: ends reached from an arc's head (itself
    included) meet nodes that reach its tail (itself included); the new pairs are joined on
    until nothing is new, so arcs of one batch may build on each other.  Arcs that come more
    than ``horizon_s`` seconds behind the newest of earlier batches are late: they are counted
    in ``late`` and kept, as a closure that only grows does not depend on the order of arcs.
    Deletions are not undone here: recompute the components that lost arcs."""

    def __init__(self, spark: SparkSession, horizon_s: int = 3600):
        self.spark, self.horizon_s = spark, horizon_s
        self.pairs = Deltas(spark, "src long, dst long", "stream-pairs")
        self.late, self.newest = 0, None

    def _count_late(self, arcs: DataFrame) -> None:
        second = F.col("ts").cast("timestamp").cast("double")
        behind = F.lit(False) if self.newest is None else second < F.lit(self.newest - self.horizon_s)
        r = arcs.agg(F.sum(behind.cast("long")).alias("late"), F.max(second).alias("newest")).first()
        self.late += r["late"] or 0
        if r["newest"] is not None:
            self.newest = max(self.newest if self.newest is not None else r["newest"], r["newest"])

    def add(self, arcs: DataFrame) -> int:
        if "ts" in arcs.columns:
            self._count_late(arcs)
        new = arcs.select("src", "dst").where("src <> dst").distinct().join(self.pairs.all(), ["src", "dst"], "left_anti")
        added = total = self.pairs.add(new)
        while added:
            delta, seen = self.pairs.latest(), self.pairs.all()
            ahead = delta.join(seen.select(F.col("src").alias("mid"), F.col("dst").alias("far")), F.col("dst") == F.col("mid")).select("src", F.col("far").alias("dst"))
            behind = seen.select(F.col("src").alias("from"), F.col("dst").alias("mid")).join(delta, F.col("mid") == F.col("src")).select(F.col("from").alias("src"), "dst")
            added = self.pairs.add(ahead.unionByName(behind).distinct().join(seen, ["src", "dst"], "left_anti"))
            total += added
        return total

    def run(self, arcs: DataFrame) -> DataFrame:
        """Consume a streaming DataFrame of arcs and return the pairs."""
        q = (
            arcs.writeStream.foreachBatch(lambda df, _: self.add(df) and None)
            .option("checkpointLocation", fresh_path(self.spark, "stream-state")).trigger(availableNow=True).start()
        )
        q.awaitTermination()
        return self.pairs.all()


def drain(df: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over what is there and return what it wrote."""
    spark = df.sparkSession
    out, schema, parts = fresh_path(spark, "stream-out"), df.schema, []

    def put(batch: DataFrame, k: int) -> None:
        path = f"{out}-{k}"
        batch.write.parquet(path)
        if mode == "complete":
            parts[:] = [path]
        else:
            parts.append(path)

    df.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", fresh_path(spark, "stream-state")).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(schema).parquet(*parts) if parts else spark.createDataFrame([], schema)


def purchase_arcs(events: DataFrame) -> DataFrame:
    """Arcs of a stream: the user of an event to a neighbour given by its JSON property."""
    return events.select(F.col("user_id").alias("src"), (F.get_json_object("props", "$.k").cast("long")).alias("dst"), "ts").where("src <> dst AND dst IS NOT NULL")


PURCHASE_ARCS_SQL = "SELECT DISTINCT user_id AS src, json_extract_string(props, '$.k')::BIGINT AS dst FROM events WHERE user_id <> json_extract_string(props, '$.k')::BIGINT"


def incremental_closure(spark: SparkSession, sf_dir: str) -> DataFrame:
    return IncrementalClosure(spark).run(purchase_arcs(event_stream(spark, sf_dir)))


def tumbling_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Arcs by day, with a watermark; complete mode, so that the last windows show too."""
    e = event_stream(spark, sf_dir).withWatermark("ts", "1 day")
    c = e.groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n"))
    return drain(c, "complete").select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "event_type", "n")


def sliding_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events by windows of a day that begin every twelve hours."""
    e = event_stream(spark, sf_dir).withWatermark("ts", "1 day")
    c = e.groupBy(F.window("ts", "1 day", "12 hours")).agg(F.count("*").alias("n"))
    return drain(c, "complete").select(F.date_format("window.start", "yyyy-MM-dd HH").alias("begin"), "n")


def closure_per_window(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of the closure of each day's arcs by themselves: ``day, src, dst``."""
    from reachwork.operators import closure
    from reachwork.sources.graphs import Graph

    arcs = drain(purchase_arcs(event_stream(spark, sf_dir)).select(F.date_format("ts", "yyyy-MM-dd").alias("day"), "src", "dst")).distinct()
    return closure.by_kernel(Graph(arcs), "two_pass", "pairs", by="day")


def rate_arcs(spark: SparkSession, rows: int = 200) -> DataFrame:
    """Arcs from the engine's own generator of rows: a counter to half of it."""
    beats = spark.readStream.format("rate-micro-batch").option("rowsPerBatch", rows).option("numPartitions", 2).load()
    return beats.select(F.col("value").alias("src"), F.floor(F.col("value") / 2).cast("long").alias("dst"))


def session_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions of a user with gaps over two hours between."""
    e = event_stream(spark, sf_dir).withWatermark("ts", "1 hour")
    c = e.groupBy("user_id", F.session_window("ts", "2 hours")).agg(F.count("*").alias("n"))
    return drain(c, "complete").groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("events"))


def stream_static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events meet a static table of nodes."""
    nodes = X.table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), "c_nationkey")
    return drain(event_stream(spark, sf_dir).join(nodes, "user_id").select("event_id", "c_nationkey"))


def stream_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each event id once within the watermark."""
    e = event_stream(spark, sf_dir).withWatermark("ts", "10 minutes")
    return drain(e.dropDuplicatesWithinWatermark(["event_id"]).select("event_id"))


def stream_stream_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A click and a purchase of the same user within an hour after it."""
    c = event_stream(spark, sf_dir).where("event_type = 'click'").select(F.col("event_id").alias("click_id"), F.col("user_id").alias("cu"), F.col("ts").alias("ct")).withWatermark("ct", "2 hours")
    p = event_stream(spark, sf_dir).where("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), F.col("user_id").alias("pu"), F.col("ts").alias("pt")).withWatermark("pt", "2 hours")
    j = c.join(p, F.expr("cu = pu AND pt >= ct AND pt <= ct + INTERVAL 1 HOUR"))
    return drain(j.select("click_id", "purchase_id"))


def degree_state(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Out-degree of each node, held as state: distinct heads seen so far."""

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        seen = set(state.get[0]) if state.exists else set()
        for b in batches:
            seen.update(map(int, b.dst))
        state.update((sorted(seen),))
        yield pd.DataFrame({"src": [key[0]], "outdeg": [len(seen)]})

    arcs = purchase_arcs(event_stream(spark, sf_dir))
    s = arcs.groupBy("src").applyInPandasWithState(update, "src long, outdeg long", "heads array<long>", "update", GroupStateTimeout.NoTimeout)
    return drain(s, "update").groupBy("src").agg(F.max("outdeg").alias("outdeg"))


def entries() -> list[tuple]:
    from reachwork.registry import pairs_sql

    return [
        ("stream_incremental_closure", incremental_closure, pairs_sql(PURCHASE_ARCS_SQL)),
        ("stream_tumbling", tumbling_counts, "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, count(*)::BIGINT AS n FROM events GROUP BY 1, 2"),
        (
            "stream_sessions", session_counts,
            """SELECT user_id, sum(new)::BIGINT AS sessions, count(*)::BIGINT AS events FROM (SELECT user_id, CASE WHEN ts >= lag(ts) OVER w + INTERVAL 2 HOUR OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS new
               FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)) GROUP BY user_id""",
        ),
        (
            "stream_sliding", sliding_counts,
            """SELECT strftime(w, '%Y-%m-%d %H') AS begin, count(*)::BIGINT AS n FROM (
               SELECT unnest([time_bucket(INTERVAL 12 HOUR, ts::TIMESTAMP), time_bucket(INTERVAL 12 HOUR, ts::TIMESTAMP) - INTERVAL 12 HOUR]) AS w FROM events) GROUP BY w""",
        ),
        (
            "closure_per_window", closure_per_window,
            """WITH RECURSIVE arcs AS (SELECT DISTINCT strftime(ts, '%Y-%m-%d') AS day, user_id AS src, json_extract_string(props, '$.k')::BIGINT AS dst FROM events WHERE user_id <> json_extract_string(props, '$.k')::BIGINT),
               r(day, src, dst) AS (SELECT day, src, dst FROM arcs UNION SELECT r.day, r.src, a.dst FROM r JOIN arcs a ON r.day = a.day AND r.dst = a.src) SELECT day, src::BIGINT AS src, dst::BIGINT AS dst FROM r""",
        ),
        ("stream_static_join", stream_static_join, "SELECT event_id, c_nationkey FROM events JOIN customer ON user_id = c_custkey"),
        ("stream_dedup", stream_dedup, "SELECT DISTINCT event_id FROM events"),
        (
            "stream_stream_join", stream_stream_join,
            "SELECT c.event_id AS click_id, p.event_id AS purchase_id FROM events c JOIN events p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.ts >= c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR",
        ),
        ("stream_degree_state", degree_state, f"SELECT src, count(*)::BIGINT AS outdeg FROM ({PURCHASE_ARCS_SQL}) GROUP BY src"),
    ]
