"""Operators around the closure methods: joins by time and range, windows, cubes, top-k, set
operations, sketches, and user-defined functions over labels."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from reachwork.functions.bitmaps import count_members, from_bitmaps, to_bitmaps, union_bitmaps
from reachwork.sources import fixtures as X
from reachwork.staging import stage


def as_of_join(left: DataFrame, right: DataFrame, key: str, time: str, value: str) -> DataFrame:
    """``left`` with the ``value`` of the last right row of its key at or before its time.

    Both sides go through one window by key: a union and one shuffle, no range join."""
    both = left.withColumn("_v", F.lit(None).cast(right.schema[value].dataType)).withColumn("_side", F.lit(1))
    r = right.select(key, time, F.col(value).alias("_v")).withColumn("_side", F.lit(0))
    w = Window.partitionBy(key).orderBy(time, "_side").rowsBetween(Window.unboundedPreceding, 0)
    out = both.unionByName(r, allowMissingColumns=True).withColumn(value + "_as_of", F.last("_v", ignorenulls=True).over(w))
    return out.where("_side = 1").drop("_v", "_side")


def range_join(left: DataFrame, right: DataFrame, point: str, low: str, high: str, width: int) -> DataFrame:
    """Rows with ``low <= point <= high``: intervals are spread over bins, the equi-join is on the bin."""
    l = left.withColumn("_bin", F.floor(F.col(point) / width))  # noqa: E741
    r = right.withColumn("_bin", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return l.join(r, "_bin").where((F.col(point) >= F.col(low)) & (F.col(point) <= F.col(high))).drop("_bin")


def salted_join(left: DataFrame, right: DataFrame, key: str, salts: int = 8) -> DataFrame:
    """Equi-join in which a hot key of the left side is spread over ``salts`` tasks."""
    l = left.withColumn("_salt", F.pmod(F.xxhash64(*left.columns), F.lit(salts)))  # noqa: E741
    r = right.withColumn("_salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
    return l.join(r, [key, "_salt"]).drop("_salt")


def broadcast_if_small(df: DataFrame, most_rows: int = 100_000) -> DataFrame:
    """``df`` with a broadcast hint, if it is known to have few rows."""
    return F.broadcast(df) if df.limit(most_rows + 1).count() <= most_rows else df


def top_k(df: DataFrame, key: str, order: list[Column], k: int) -> DataFrame:
    """The first k rows of each key."""
    return df.withColumn("_k", F.row_number().over(Window.partitionBy(key).orderBy(*order))).where(F.col("_k") <= k).drop("_k")


def same_rows(a: DataFrame, b: DataFrame) -> bool:
    """Equality as bags of rows."""
    return a.exceptAll(b.select(*a.columns)).isEmpty() and b.select(*a.columns).exceptAll(a).isEmpty()


def closing_labels(a: DataFrame, b: DataFrame, absent) -> DataFrame:
    """Labels of two tables side by side; a missing pair has the label ``absent``."""
    j = a.select("src", "dst", F.col("label").alias("l1")).join(b.select("src", "dst", F.col("label").alias("l2")), ["src", "dst"], "full")
    return j.select("src", "dst", F.coalesce("l1", F.lit(absent)).alias("l1"), F.coalesce("l2", F.lit(absent)).alias("l2"))


@F.pandas_udf(T.LongType())
def gcd_pair(a: pd.Series, b: pd.Series) -> pd.Series:
    """gcd of two columns, a batch at a time."""
    import numpy as np

    return pd.Series(np.gcd(a.to_numpy(), b.to_numpy()))


@F.pandas_udf(T.LongType())
def gcd_group(x: pd.Series) -> int:
    """gcd of a group, as a user-defined aggregate."""
    return math.gcd(*map(int, x))


def with_node_info(arcs: DataFrame, nodes: DataFrame) -> DataFrame:
    """Arcs and node rows of a key meet in one task (cogrouped map): out-degree beside the info."""

    def join(a: pd.DataFrame, n: pd.DataFrame) -> pd.DataFrame:
        if n.empty:
            return pd.DataFrame({"node": [], "info": [], "outdeg": []})
        return pd.DataFrame({"node": n.node, "info": n["info"], "outdeg": len(a)})

    return arcs.groupBy("src").cogroup(nodes.groupBy("node")).applyInPandas(join, "node long, info long, outdeg long")


def reach_sketch(pairs: DataFrame) -> DataFrame:
    """Distinct ends, exactly and by a sketch."""
    return pairs.agg(F.count_distinct("dst").alias("exact"), F.approx_count_distinct("dst", 0.02).alias("sketch"), F.hll_sketch_estimate(F.hll_sketch_agg("dst")).alias("hll"))


def hinted_counts(arcs: DataFrame, slice_rows: int = 1_000_000) -> DataFrame:
    """Paths of two arcs, counted by each join strategy that a hint can ask for (``hint, n``).

    Both sides are counted by the node in the middle before they meet, so a side has a row a node
    and no pair of arcs is listed; the side that is broadcast goes out in slices of ``slice_rows`` about."""
    arcs = stage(arcs.select("src", "dst"), "hinted-arcs")
    came = stage(arcs.groupBy(F.col("dst").alias("mid")).agg(F.count("*").alias("n_in")), "hinted-in")
    left = stage(arcs.groupBy(F.col("src").alias("mid")).agg(F.count("*").alias("n_out")), "hinted-out")
    slices = max(1, -(-left.count() // slice_rows))  # from the footers
    out = None
    for hint in ("broadcast", "merge", "shuffle_hash"):
        parts = [left.where(F.pmod(F.xxhash64("mid"), F.lit(slices)) == k) for k in range(slices)] if hint == "broadcast" else [left]
        met = None
        for part in parts:
            some = came.join(part.hint(hint), "mid").agg(F.sum(F.col("n_in") * F.col("n_out")).alias("n"))
            met = some if met is None else met.unionByName(some)
        n = met.agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("n")).select(F.lit(hint).alias("hint"), "n")
        out = n if out is None else out.unionByName(n)
    return out


def sampled(arcs: DataFrame, share: float, seed: int) -> DataFrame:
    """What must hold for a sample by the engine's own operator: no foreign row, about the share, the
    same rows for the same seed (one row of checks)."""
    arcs = arcs.repartition(4, "src").sortWithinPartitions("src", "dst")
    one, two = arcs.sample(share, seed), arcs.sample(share, seed)
    count = lambda df, name: df.agg(F.count("*").alias(name)).withColumn("_k", F.lit(1))
    out = count(arcs, "n").join(count(one, "m"), "_k").join(count(one.join(arcs, ["src", "dst"], "left_anti"), "foreign_arcs"), "_k").join(count(one.exceptAll(two), "changed"), "_k")
    near = (F.abs(F.col("m") / F.col("n") - share) < 0.1).cast("long")
    return out.select("foreign_arcs", near.alias("near_half"), (F.col("changed") == 0).cast("long").alias("same_again"))


def entries() -> list[tuple]:
    succ = X.part_succession_sql()
    ev = lambda s, d: X.table(s, d, "events")
    graph = lambda s, d: X.part_succession(s, d).arcs
    return [
        (
            "as_of_handoff",
            lambda s, d: as_of_join(ev(s, d).where("event_type = 'purchase'").select("user_id", "ts", "event_id"), ev(s, d).where("event_type = 'click'"), "user_id", "ts", "value").select("event_id", F.round("value_as_of", 6).alias("value_as_of")),
            """SELECT p.event_id, round(c.value, 6) AS value_as_of FROM (SELECT * FROM events WHERE event_type = 'purchase') p
               ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'click') c ON p.user_id = c.user_id AND p.ts >= c.ts""",
        ),
        (
            "range_join_parts",
            lambda s, d: range_join(X.table(s, d, "part").select("p_partkey"), X.table(s, d, "supplier").select("s_suppkey", (F.col("s_suppkey") * 3).alias("low"), (F.col("s_suppkey") * 3 + 10).alias("high")), "p_partkey", "low", "high", 16).select("p_partkey", "s_suppkey"),
            "SELECT p_partkey, s_suppkey FROM part JOIN supplier ON p_partkey BETWEEN s_suppkey * 3 AND s_suppkey * 3 + 10",
        ),
        (
            "salted_join_orders",
            lambda s, d: salted_join(X.table(s, d, "orders").select("o_orderkey", "o_custkey"), X.table(s, d, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_nationkey"), "o_custkey").groupBy("c_nationkey").agg(F.count("*").alias("n")),
            "SELECT c_nationkey, count(*)::BIGINT AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_nationkey",
        ),
        (
            "semi_anti_arcs",
            lambda s, d: (g := graph(s, d)).join(g.select(F.col("src").alias("dst")).distinct(), "dst", "left_anti").groupBy("dst").agg(F.count("*").alias("n")),
            f"WITH g AS ({succ}) SELECT dst, count(*)::BIGINT AS n FROM g WHERE dst NOT IN (SELECT src FROM g) GROUP BY dst",
        ),
        (
            "full_outer_labels",
            lambda s, d: closing_labels(g := graph(s, d), g.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "label"), -1),
            f"WITH g AS ({succ}) SELECT coalesce(a.src, b.dst) AS src, coalesce(a.dst, b.src) AS dst, coalesce(a.label, -1)::BIGINT AS l1, coalesce(b.label, -1)::BIGINT AS l2 FROM g a FULL JOIN g b ON a.src = b.dst AND a.dst = b.src",
        ),
        (
            "top_labels",
            lambda s, d: top_k(graph(s, d), "src", [F.desc("label"), F.col("dst")], 2),
            f"SELECT src, dst, label FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY label DESC, dst) AS k FROM ({succ})) WHERE k <= 2",
        ),
        (
            "cube_degrees",
            lambda s, d: graph(s, d).select((F.col("src") % 3).alias("a"), (F.col("dst") % 3).alias("b"), "label").cube("a", "b").agg(F.count("*").alias("n"), F.sum("label").alias("total"), F.grouping_id().cast("long").alias("gid")),
            f"SELECT src % 3 AS a, dst % 3 AS b, count(*)::BIGINT AS n, sum(label)::BIGINT AS total, grouping(src % 3, dst % 3)::BIGINT AS gid FROM ({succ}) GROUP BY CUBE (src % 3, dst % 3)",
        ),
        (
            "rollup_degrees",
            lambda s, d: graph(s, d).select((F.col("src") % 3).alias("a"), (F.col("dst") % 3).alias("b")).rollup("a", "b").agg(F.count("*").alias("n")),
            f"SELECT src % 3 AS a, dst % 3 AS b, count(*)::BIGINT AS n FROM ({succ}) GROUP BY ROLLUP (src % 3, dst % 3)",
        ),
        (
            "pivot_degrees",
            lambda s, d: graph(s, d).select((F.col("src") % 3).alias("a"), (F.col("dst") % 3).alias("b")).groupBy("a").pivot("b", [0, 1, 2]).count().select("a", F.col("0").alias("b0"), F.col("1").alias("b1"), F.col("2").alias("b2")),
            f"SELECT src % 3 AS a, count(*) FILTER (WHERE dst % 3 = 0)::BIGINT AS b0, count(*) FILTER (WHERE dst % 3 = 1)::BIGINT AS b1, count(*) FILTER (WHERE dst % 3 = 2)::BIGINT AS b2 FROM ({succ}) GROUP BY 1",
        ),
        (
            "window_running",
            lambda s, d: graph(s, d).select(
                "src", "dst", F.sum("label").over(w := Window.partitionBy("src").orderBy("dst")).alias("running"), F.ntile(2).over(w).cast("long").alias("half"),
                F.max("label").over(w.rowsBetween(-1, 1)).alias("near"), F.first("dst").over(w).alias("first_dst"),
            ),
            f"SELECT src, dst, sum(label) OVER w::BIGINT AS running, ntile(2) OVER w AS half, max(label) OVER (PARTITION BY src ORDER BY dst ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING) AS near, first_value(dst) OVER w AS first_dst FROM ({succ}) WINDOW w AS (PARTITION BY src ORDER BY dst)",
        ),
        (
            "both_directions",
            lambda s, d: (g := graph(s, d).select("src", "dst")).intersect(g.select(F.col("dst").alias("src"), F.col("src").alias("dst"))),
            f"SELECT src, dst FROM ({succ}) INTERSECT SELECT dst, src FROM ({succ})",
        ),
        (
            "gcd_udf",
            lambda s, d: graph(s, d).select("src", "dst", gcd_pair(F.col("src") + 1, F.col("dst") + 1).alias("g")),
            f"SELECT src, dst, gcd(src + 1, dst + 1)::BIGINT AS g FROM ({succ})",
        ),
        (
            "gcd_udaf",
            lambda s, d: graph(s, d).where("label > 0").groupBy("src").agg(gcd_group("label").alias("g")),
            f"SELECT src, list_reduce(list(label), lambda a, b: gcd(a, b))::BIGINT AS g FROM ({succ}) WHERE label > 0 GROUP BY src",
        ),
        (
            "cogroup_node_info",
            lambda s, d: with_node_info(graph(s, d), X.table(s, d, "part").select(F.col("p_partkey").alias("node"), (F.col("p_partkey") % 7).alias("info"))),
            f"SELECT p_partkey AS node, p_partkey % 7 AS info, count(g.src)::BIGINT AS outdeg FROM part LEFT JOIN ({succ}) g ON g.src = p_partkey GROUP BY 1, 2",
        ),
        (
            "bitmap_round_trip",
            lambda s, d: from_bitmaps(union_bitmaps(to_bitmaps(graph(s, d)))),
            f"SELECT src, dst FROM ({succ})",
        ),
        (
            "bitmap_counts",
            lambda s, d: count_members(to_bitmaps(graph(s, d))),
            f"SELECT src, count(*)::BIGINT AS n FROM ({succ}) GROUP BY src",
        ),
        (
            "sketch_error",
            lambda s, d: reach_sketch(graph(s, d)).select((F.abs(F.col("sketch") - F.col("exact")) <= 0.1 * F.col("exact")).cast("long").alias("near"), (F.abs(F.col("hll") - F.col("exact")) <= 0.1 * F.col("exact")).cast("long").alias("hll_near")),
            "SELECT 1::BIGINT AS near, 1::BIGINT AS hll_near",
        ),
        (
            "json_sources",
            lambda s, d: ev(s, d).select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")),
            "SELECT event_id, json_extract_string(props, '$.k')::BIGINT AS k FROM events",
        ),
        (
            "grouping_sets_degrees",
            lambda s, d: graph(s, d).groupingSets([[F.col("src")], [F.col("label")], []], F.col("src"), F.col("label")).agg(F.count("*").alias("n")),
            f"SELECT src, label, count(*)::BIGINT AS n FROM ({succ}) GROUP BY GROUPING SETS ((src), (label), ())",
        ),
        (
            "hinted_joins",
            lambda s, d: hinted_counts(graph(s, d)),
            f"WITH g AS ({succ}), c AS (SELECT count(*)::BIGINT AS n FROM g a JOIN g b ON a.dst = b.src) SELECT unnest(['broadcast', 'merge', 'shuffle_hash']) AS hint, n FROM c",
        ),
        (
            "nested_loop_join",
            lambda s, d: X.table(s, d, "nation").select(F.col("n_nationkey").alias("a")).join(F.broadcast(X.table(s, d, "nation").select(F.col("n_nationkey").alias("b"), F.col("n_regionkey").alias("r"))), F.expr("a < b AND a % 5 <> r")),
            "SELECT x.n_nationkey AS a, y.n_nationkey AS b, y.n_regionkey AS r FROM nation x JOIN nation y ON x.n_nationkey < y.n_nationkey AND x.n_nationkey % 5 <> y.n_regionkey",
        ),
        (
            "sampled_arcs",
            lambda s, d: sampled(graph(s, d).select("src", "dst"), 0.5, 7),
            "SELECT 0::BIGINT AS foreign_arcs, 1::BIGINT AS near_half, 1::BIGINT AS same_again",
        ),
    ]
