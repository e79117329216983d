"""Graphs of the experiments: seeded random ones over ``part`` and natural ones in the tables.

Each fixture has a DataFrame form and an SQL form with the same rows.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from reachwork.sources.graphs import Graph

# Fixed values of the generator's arithmetic.
MODULUS = 2147483647
MULT_NODE, MULT_CHILD, MULT_SEED = 48271, 69621, 16807


@dataclass(frozen=True)
class RandomSpec:
    """``children`` draws for each of ``n`` ranks (all parts if None), at most ``locality``
    ranks away (n if None; n // 100 if "deep"), ahead only or on both sides."""

    children: int
    cyclic: bool = False
    n: int | None = None
    locality: int | str | None = None
    seed: int = 42
    labels: bool = False

    def reach(self, n: int) -> int:
        if self.locality == "deep":
            return max(1, n // 100)
        return n if self.locality is None else int(self.locality)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def random_graph(spark: SparkSession, sf_dir: str, spec: RandomSpec) -> Graph:
    part = table(spark, sf_dir, "part")
    n = part.count()
    n = min(n, spec.n) if spec.n else n
    return random_arcs(part.select((F.col("p_partkey") + 1).alias("i")).where(F.col("i") <= n), n, spec)


def random_arcs(ranks: DataFrame, n: int, spec: RandomSpec) -> Graph:
    """Arcs drawn for the given ranks ``i`` (1 to n): column arithmetic, no Python."""
    p, reach = F.lit(MODULUS), spec.reach(n)
    i, r = F.col("i").cast("long"), F.col("r").cast("long")
    x0 = (i * MULT_NODE + r * MULT_CHILD + spec.seed * MULT_SEED) % p
    draws = (
        ranks.select("i", F.explode(F.sequence(F.lit(1), F.lit(spec.children))).alias("r"))
        .withColumn("x0", x0)
        .withColumn("x1", (F.col("x0") * F.col("x0") + i) % p)
        .withColumn("x2", (F.col("x1") * F.col("x1") + r) % p)
        .withColumn("lo", F.greatest(F.lit(1), i - reach) if spec.cyclic else i + 1)
        .withColumn("hi", F.least(i + reach, F.lit(n)))
        .where("hi >= lo")
    )
    arcs = draws.select(i.alias("src"), (F.col("lo") + F.col("x2") % (F.col("hi") - F.col("lo") + 1)).cast("long").alias("dst")).where("src <> dst").distinct()
    if spec.labels:
        arcs = arcs.withColumn("label", (1 + (F.col("src") * 7919 + F.col("dst") * 104729) % 10).cast("long"))
    return Graph(arcs)


def random_sql(spec: RandomSpec) -> str:
    """The same arcs as a query body for the oracle."""
    n = f"least((SELECT count(*) FROM part), {spec.n})" if spec.n else "(SELECT count(*) FROM part)"
    reach = "greatest(1, n // 100)" if spec.locality == "deep" else "n" if spec.locality is None else str(spec.locality)
    lo = f"greatest(1, i - {reach})" if spec.cyclic else "i + 1"
    label = ", (1 + (src * 7919 + dst * 104729) % 10)::BIGINT AS label" if spec.labels else ""
    return f"""SELECT DISTINCT src, dst{label} FROM (
      SELECT i AS src, (lo + ((x1 * x1 + r) % {MODULUS}) % (hi - lo + 1))::BIGINT AS dst FROM (
        SELECT *, (x0 * x0 + i) % {MODULUS} AS x1 FROM (
          SELECT i, r, (i * {MULT_NODE} + r * {MULT_CHILD} + {spec.seed * MULT_SEED}) % {MODULUS} AS x0, {lo} AS lo, least(i + {reach}, n) AS hi
          FROM (SELECT (p_partkey + 1)::BIGINT AS i, ({n})::BIGINT AS n FROM part), (SELECT unnest(range(1, {spec.children + 1}))::BIGINT AS r)
          WHERE i <= n)) WHERE hi >= lo) WHERE src <> dst"""


# ---- natural graphs ------------------------------------------------------------------

def _least_greatest(arcs: DataFrame) -> DataFrame:
    return arcs.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), *[c for c in arcs.columns if c not in ("src", "dst")])


def part_succession(spark: SparkSession, sf_dir: str, acyclic: bool = False) -> Graph:
    """Consecutive distinct parts of any order; label: least quantity."""
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey")
    arcs = (
        table(spark, sf_dir, "lineitem")
        .select(F.col("l_partkey").alias("src"), F.lead("l_partkey").over(w).alias("dst"), F.col("l_quantity").cast("long").alias("label"))
        .where("dst IS NOT NULL AND src <> dst")
    )
    return Graph.from_table(_least_greatest(arcs) if acyclic else arcs, label="label")


def part_succession_sql(acyclic: bool = False) -> str:
    ends = "least(src, dst) AS src, greatest(src, dst) AS dst" if acyclic else "src, dst"
    return f"""SELECT src, dst, min(label) AS label FROM (SELECT {ends}, label FROM (
      SELECT l_partkey AS src, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey) AS dst, l_quantity::BIGINT AS label
      FROM lineitem) WHERE dst IS NOT NULL AND src <> dst) GROUP BY src, dst"""


def part_near_dag(spark: SparkSession, sf_dir: str) -> Graph:
    """Consecutive parts of any order at most 100 ids apart, smaller to larger; label: the gap."""
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey")
    arcs = (
        table(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("src"), F.lead("l_partkey").over(w).alias("dst"))
        .where("dst IS NOT NULL AND src <> dst AND abs(src - dst) <= 100").withColumn("label", F.abs(F.col("src") - F.col("dst")))
    )
    return Graph.from_table(_least_greatest(arcs), label="label")


PART_NEAR_SQL = """SELECT DISTINCT least(src, dst) AS src, greatest(src, dst) AS dst, abs(src - dst) AS label FROM (
  SELECT l_partkey AS src, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey) AS dst FROM lineitem)
  WHERE dst IS NOT NULL AND src <> dst AND abs(src - dst) <= 100"""


def order_chain(spark: SparkSession, sf_dir: str) -> Graph:
    """An order to the same customer's next; label: days between."""
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    arcs = table(spark, sf_dir, "orders").select(
        F.col("o_orderkey").alias("src"), F.lead("o_orderkey").over(w).alias("dst"),
        F.datediff(F.lead("o_orderdate").over(w), "o_orderdate").cast("long").alias("label"),
    ).where("dst IS NOT NULL")
    return Graph.from_table(arcs, label="label")


ORDER_CHAIN_SQL = """SELECT src, dst, label FROM (SELECT o_orderkey AS src, lead(o_orderkey) OVER w AS dst,
  date_diff('day', o_orderdate::DATE, (lead(o_orderdate) OVER w)::DATE)::BIGINT AS label
  FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)) WHERE dst IS NOT NULL AND src <> dst"""


#: Orders or lines of the groups that one kernel takes together, about.
GROUP_ROWS = 20_000


def _grouped(df: DataFrame, key: str, rows: int) -> DataFrame:
    """``df`` with ``part``: keys dealt to groups of ``GROUP_ROWS`` of the ``rows`` about."""
    return df.withColumn("part", F.pmod(F.xxhash64(key), F.lit(max(1, -(-rows // GROUP_ROWS)))))


def order_rings(spark: SparkSession, sf_dir: str) -> Graph:
    """An order to the same customer's next, the last one to the first; ``part``: whole rings."""
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    orders = table(spark, sf_dir, "orders")
    first = F.first("o_orderkey").over(w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    arcs = orders.select("o_custkey", F.col("o_orderkey").alias("src"), F.coalesce(F.lead("o_orderkey").over(w), first).alias("dst")).where("src <> dst")
    return Graph(_grouped(arcs, "o_custkey", orders.count()).select("src", "dst", "part"))


ORDER_RINGS_SQL = "SELECT o_custkey AS ring FROM orders QUALIFY count(*) OVER (PARTITION BY o_custkey) > 1"


def line_chains(spark: SparkSession, sf_dir: str) -> Graph:
    """The lines of an order as a chain (node: order times 1000 plus place); label: quantity; ``part``: whole orders."""
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_quantity")
    lines = table(spark, sf_dir, "lineitem")
    k = lines.select("l_orderkey", F.row_number().over(w).alias("k"), F.col("l_quantity").cast("long").alias("label"))
    at = F.col("l_orderkey") * 1000 + F.col("k")
    return Graph(_grouped(k, "l_orderkey", lines.count()).select(at.alias("src"), (at + 1).alias("dst"), "label", "part"))


LINE_CHAINS_SQL = """SELECT l_orderkey * 1000 + k AS src, l_orderkey * 1000 + k + 1 AS dst, label FROM (SELECT l_orderkey, l_quantity::BIGINT AS label,
  row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity) AS k FROM lineitem)"""


def user_handoff(spark: SparkSession, sf_dir: str) -> Graph:
    """User of an event to the user of the next one."""
    # the next event in time is a question about the whole table: answered by day, then the
    # day's last event is handed to the next day, so that no task sorts all events
    e = table(spark, sf_dir, "events").select("event_id", "user_id", "ts", F.to_date("ts").alias("day"))
    w = Window.partitionBy("day").orderBy("ts", "event_id")
    inside = e.withColumn("dst", F.lead("user_id").over(w)).withColumn("last", F.lead("event_id").over(w).isNull())
    firsts = e.groupBy("day").agg(F.min_by("user_id", F.struct("ts", "event_id")).alias("first_user"))
    after = firsts.select(F.lead("first_user").over(Window.orderBy("day")).alias("next_user"), "day")  # one row a day
    arcs = inside.join(after, "day").select(F.col("user_id").alias("src"), F.when(F.col("last"), F.col("next_user")).otherwise(F.col("dst")).alias("dst"))
    return Graph.from_table(arcs)


USER_HANDOFF_SQL = """SELECT DISTINCT src, dst FROM (SELECT event_id, user_id AS src, lead(user_id) OVER (ORDER BY ts, event_id) AS dst FROM events)
  WHERE dst IS NOT NULL AND src <> dst"""


def nation_trade(spark: SparkSession, sf_dir: str) -> Graph:
    """Supplier's nation to customer's nation; label: quantity."""
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_quantity")
    arcs = (
        li.join(table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
        .join(table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
        .join(table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))
        .select(F.col("s_nationkey").alias("src"), F.col("c_nationkey").alias("dst"), F.col("l_quantity").cast("long").alias("label"))
    )
    return Graph.from_table(arcs, label="label", fold="sum")


NATION_TRADE_SQL = """SELECT s_nationkey::BIGINT AS src, c_nationkey::BIGINT AS dst, sum(l_quantity::BIGINT)::BIGINT AS label
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey
  WHERE s_nationkey <> c_nationkey GROUP BY 1, 2"""


def geo_tree(spark: SparkSession, sf_dir: str) -> Graph:
    """Customer to nation to region; ids of a level are offset."""
    a = table(spark, sf_dir, "customer").select((F.col("c_custkey") + 1000).alias("src"), (F.col("c_nationkey") + 100).cast("long").alias("dst"))
    b = table(spark, sf_dir, "nation").select((F.col("n_nationkey") + 100).cast("long").alias("src"), F.col("n_regionkey").cast("long").alias("dst"))
    return Graph.from_table(a.unionByName(b).withColumn("label", F.lit(1).cast("long")), label="label")


GEO_TREE_SQL = """SELECT c_custkey + 1000 AS src, (c_nationkey + 100)::BIGINT AS dst, 1::BIGINT AS label FROM customer
  UNION SELECT (n_nationkey + 100)::BIGINT, n_regionkey::BIGINT, 1::BIGINT FROM nation"""


def turn_chain(spark: SparkSession, sf_dir: str) -> Graph:
    """A turn of a conversation to the next (id: conversation times 1000 plus turn)."""
    w = Window.partitionBy("conv_id").orderBy("turn")
    c = table(spark, sf_dir, "conversations").select("conv_id", "turn", F.lead("turn").over(w).alias("next")).where("next IS NOT NULL")
    return Graph.from_table(c.select((F.col("conv_id") * 1000 + F.col("turn")).alias("src"), (F.col("conv_id") * 1000 + F.col("next")).alias("dst")))


TURN_CHAIN_SQL = """SELECT DISTINCT conv_id * 1000 + turn AS src, conv_id * 1000 + next AS dst FROM (
  SELECT conv_id, turn, lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS next FROM conversations) WHERE next IS NOT NULL AND next <> turn"""


def knn_graph(spark: SparkSession, sf_dir: str, k: int = 3, block: int = 512) -> Graph:
    """Each vector to its k nearest by cosine (ties to the smaller id); label: similarity.

    Blocks of vectors meet in a grouped numpy product; only k rows a vector and block leave it."""
    import pandas as pd

    e = table(spark, sf_dir, "embeddings").select("vec_id", "embedding").withColumn("b", F.floor(F.col("vec_id") / block))
    ids = [r["b"] for r in e.select("b").distinct().collect()]
    left = e.withColumn("o", F.explode(F.array(*[F.lit(x) for x in ids]))).withColumn("side", F.lit(0))
    right = e.withColumn("o", F.col("b")).withColumn("b", F.explode(F.array(*[F.lit(x) for x in ids]))).withColumn("side", F.lit(1))

    def nearest(pdf: pd.DataFrame) -> pd.DataFrame:
        import numpy as np

        q, c = (pdf[pdf.side == s].sort_values("vec_id") for s in (0, 1))
        unit = lambda d: (m := np.stack(d.embedding.to_list()).astype(float)) / np.linalg.norm(m, axis=1, keepdims=True)
        s = np.round(unit(q) @ unit(c).T, 9)
        s[q.vec_id.to_numpy()[:, None] == c.vec_id.to_numpy()[None]] = -9
        at = np.argsort(-s, axis=1, kind="stable")[:, :k]
        out = pd.DataFrame({"src": np.repeat(q.vec_id.to_numpy(), at.shape[1]), "dst": c.vec_id.to_numpy()[at].ravel(), "label": np.take_along_axis(s, at, 1).ravel()})
        return out[out.label > -9]

    found = left.unionByName(right).groupBy("b", "o").applyInPandas(nearest, "src long, dst long, label double")
    w = Window.partitionBy("src").orderBy(F.desc("label"), "dst")
    return Graph(found.withColumn("n", F.row_number().over(w)).where(F.col("n") <= k).drop("n"))


def doc_shares_line(spark: SparkSession, sf_dir: str) -> Graph:
    """Consecutive documents (by id) that hold the same long line: lower id to higher."""
    lines = (
        table(spark, sf_dir, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where(F.char_length("line") >= 40)
        .select("doc_id", F.xxhash64("line").alias("h")).distinct()
    )
    shared = lines.join(lines.groupBy("h").agg(F.count("*").alias("n")).where("n > 1").select("h"), "h")
    w = Window.partitionBy("h").orderBy("doc_id")
    return Graph.from_table(shared.select(F.col("doc_id").alias("src"), F.lead("doc_id").over(w).alias("dst")).where("dst IS NOT NULL"))


def page_slug(spark: SparkSession, sf_dir: str) -> Graph:
    """A page to the slugs that it links to (ids: negative hashes): a leaf-heavy graph."""
    p = table(spark, sf_dir, "pages").select("page_id", F.explode(F.array_distinct(F.expr(r"regexp_extract_all(html, 'href=\"(/[^\"]*)\"', 1)"))).alias("slug"))
    return Graph.from_table(p.select(F.col("page_id").alias("src"), (-1 - F.abs(F.xxhash64("slug") % 1_000_000_007)).alias("dst")))


#: Eight nodes, one component that is found in pieces.
MINI_FRAMES = [(1, 2), (2, 3), (3, 4), (4, 2), (3, 5), (5, 6), (6, 7), (7, 5), (6, 8), (8, 1)]
#: Quantities along a chain: 1 holds 2 of 2, 2 holds 3 of 3, 3 holds 5 of 4.
MINI_CHAIN = [(1, 2, 2), (2, 3, 3), (3, 4, 5)]


def literal(spark: SparkSession, arcs: list[tuple]) -> Graph:
    schema = "src long, dst long" + (", label long" if arcs and len(arcs[0]) == 3 else "")
    return Graph(spark.createDataFrame(arcs, schema))
