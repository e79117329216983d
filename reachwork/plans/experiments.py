"""The experiment workloads: cells of (graph, method, pool, policy, blocking), one task each."""

from __future__ import annotations

import time
from dataclasses import dataclass, replace
from functools import partial

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from reachwork.functions.algebra import SHORTEST
from reachwork.operators import baselines, kernels, path_kernels
from reachwork.plans import pagesim
from reachwork.sources import fixtures
from reachwork.sources.fixtures import RandomSpec
from reachwork.sources.graphs import Graph
from reachwork.staging import stage

SEEDS = (42, 43, 44, 45, 46)
POLICIES = {"lru": pagesim.Lru(), "pending": pagesim.LeastPending()} | {f"pending_{int(f * 100)}": pagesim.LeastPending(f) for f in (0.5, 0.75, 1.0)} | {
    "lru_split_pending": pagesim.Lru(split="pending"), "pending_split_random": pagesim.LeastPending(split="random"),
}
REACH_METHODS = ("two_pass", "two_pass_inter", "two_pass_none", "eager_frames", "component_deferred")
PATH_METHODS = ("choice", "choice_none", "eager", "deferred")
#: Bytes of a labelled entry: half as much again.
LABELLED_BYTES = 6


@dataclass(frozen=True)
class Cell:
    method: str
    children: int
    cyclic: bool = False
    locality: str | None = None
    n: int = 2000
    seed: int = 42
    pool: int = 50
    entries: int = 15
    policy: str = "lru"


def local_arcs(n: int, spec: RandomSpec) -> list[tuple]:
    """Python twin of ``fixtures.random_arcs``; locality "tree": the complete tree, by levels."""
    if spec.locality == "tree":
        return [(i, j) for i in range(1, n + 1) for j in range(spec.children * (i - 1) + 2, min(spec.children * i + 1, n) + 1)]
    reach, p, out = spec.reach(n), fixtures.MODULUS, set()
    for i in range(1, n + 1):
        lo, hi = max(1, i - reach) if spec.cyclic else i + 1, min(i + reach, n)
        if hi < lo:
            continue
        for r in range(1, spec.children + 1):
            x0 = (i * fixtures.MULT_NODE + r * fixtures.MULT_CHILD + spec.seed * fixtures.MULT_SEED) % p
            x1 = (x0 * x0 + i) % p
            d = lo + (x1 * x1 + r) % p % (hi - lo + 1)
            if d != i:
                out.add((i, d))
    if spec.labels:
        return [(s, d, 1 + (s * 7919 + d * 104729) % 10) for s, d in sorted(out)]
    return sorted(out)


def graph_arcs(specs: list[tuple], parts: DataFrame) -> DataFrame:
    """``graph, src, dst, label``: arcs of all ``specs`` (children, cyclic, locality, n, seed), drawn from
    the rows of ``parts`` (``i``: rank from 1), the same as ``local_arcs`` draws; labels are 1 to 10."""
    spark = parts.sparkSession
    rows = [(k, b, cyclic, loc == "tree", n, RandomSpec(b, cyclic, n, None if loc == "tree" else loc, seed).reach(n), seed) for k, (b, cyclic, loc, n, seed) in enumerate(specs)]
    spec = spark.createDataFrame(rows, "graph int, children int, cyclic boolean, tree boolean, n long, reach long, seed long")
    p, i, r = F.lit(fixtures.MODULUS), F.col("i"), F.col("r").cast("long")
    draws = (
        parts.select(F.col("i").cast("long").alias("i")).join(F.broadcast(spec), F.col("i") <= F.col("n"))
        .withColumn("r", F.explode(F.sequence(F.lit(1), F.col("children"))))
        .withColumn("x0", (i * fixtures.MULT_NODE + r * fixtures.MULT_CHILD + F.col("seed") * fixtures.MULT_SEED) % p)
        .withColumn("x1", (F.col("x0") * F.col("x0") + i) % p)
        .withColumn("x2", (F.col("x1") * F.col("x1") + r) % p)
        .withColumn("lo", F.when(F.col("cyclic"), F.greatest(F.lit(1), i - F.col("reach"))).otherwise(i + 1))
        .withColumn("hi", F.least(i + F.col("reach"), F.col("n")))
    )
    drawn = F.when(F.col("hi") >= F.col("lo"), F.col("lo") + F.col("x2") % (F.col("hi") - F.col("lo") + 1))
    dst = F.when(F.col("tree"), F.col("children") * (i - 1) + 1 + r).otherwise(drawn)
    arcs = draws.select("graph", i.alias("src"), dst.cast("long").alias("dst"), "n").where("dst IS NOT NULL AND dst <= n AND src <> dst").drop("n").distinct()
    return arcs.withColumn("label", 1 + (F.col("src") * 7919 + F.col("dst") * 104729) % 10)


def run_cell(c: Cell, arcs: list[tuple] | None = None) -> dict:
    """Costs of one method on one graph (``arcs``; drawn here if there are none)."""
    path = c.method in path_kernels_names()
    spec = RandomSpec(c.children, c.cyclic, c.n, c.locality, c.seed, labels=path)
    arcs = local_arcs(c.n, spec) if arcs is None else arcs if path else [a[:2] for a in arcs]
    g = kernels.LocalGraph.build(arcs, seed=c.seed)
    degree = {i: len(ch) for i, ch in enumerate(g.children)}
    for ch in g.children:
        for j in ch:
            degree[j] = degree.get(j, 0) + 1
    layout = pagesim.Layout(c.entries, LABELLED_BYTES if path else pagesim.ENTRY_BYTES)
    store = pagesim.PageStore(c.pool, layout, POLICIES[c.policy], degree, seed=c.seed)
    count = kernels.Counters()
    num = kernels.number(g)
    began = time.process_time()
    if path:
        lab = path_kernels_names()[c.method](g, SHORTEST, pager=store, c=count)
        size = sum(map(len, lab))
    else:
        sets = kernels.METHODS[c.method](g, pager=store, c=count)
        size = sum(s.bit_count() for s in sets)
    cpu = time.process_time() - began
    first = pagesim.restructure_io(g.children, [v for v, _ in sorted(enumerate(num.visit), key=lambda x: x[1])], c.pool) if c.method.startswith("two_pass") or c.method.startswith("choice") else 0
    return {
        "reads": store.reads, "writes": store.writes, "restructure": first, "io": store.io + first, "merges": count.merges, "skipped": count.skipped, "probes": count.probes,
        "inserted": count.inserted, "hits": store.hits, "requests": store.requests, "splits": store.splits, "pages": len(store.pages), "closure": size, "depth": num.depth,
        "components": len(set(num.root)), "largest": max(pd.Series(num.root).value_counts(), default=0), "arcs": sum(map(len, g.children)), "frames_peak": count.frames_peak,
        "expansions": count.expansions, "unmarked": count.unmarked, "vector_rebuilds": store.rebuilds, "vector_entries": store.rebuilt_entries, "cpu_s": cpu,
    }


def path_kernels_names() -> dict:
    from reachwork.operators.paths import KERNELS

    return KERNELS


_OUT = "reads long, writes long, restructure long, io long, merges long, skipped long, probes long, inserted long, hits long, requests long, splits long, pages long, closure long, depth long, components long, largest long, arcs long, frames_peak long, expansions long, unmarked long, vector_rebuilds long, vector_entries long, cpu_s double"
_KEYS = "method string, children int, cyclic boolean, locality string, n int, seed int, pool int, entries int, policy string"


def run_cells(spark: SparkSession, cells: list[Cell], parts: DataFrame | None = None) -> DataFrame:
    """One row a cell; every cell is a task of its own, on a graph drawn from ``parts`` (``i``: rank from
    1; a made-up range if there are none)."""
    rows = [(k, c.method, c.children, c.cyclic, c.locality, c.n, c.seed, c.pool, c.entries, c.policy) for k, c in enumerate(cells)]
    parts = spark.range(1, max(c.n for c in cells) + 1).toDF("i") if parts is None else parts
    at = {g: k for k, g in enumerate(dict.fromkeys((c.children, c.cyclic, c.locality, c.n, c.seed) for c in cells))}
    graphs = graph_arcs(list(at), parts).groupBy("graph").agg(F.collect_list("src").alias("src"), F.collect_list("dst").alias("dst"), F.collect_list("label").alias("label"))
    rows = [(*r, at[c.children, c.cyclic, c.locality, c.n, c.seed]) for r, c in zip(rows, cells)]
    df = spark.createDataFrame(rows, "id int, " + _KEYS + ", graph int").join(graphs, "graph", "left").drop("graph").repartition(max(1, min(len(rows), 200)), "id")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        r = pdf.iloc[0]
        arcs = [] if r.src is None else list(zip(*(map(int, r[k]) for k in ("src", "dst", "label"))))
        c = Cell(r.method, int(r.children), bool(r.cyclic), r.locality, int(r.n), int(r.seed), int(r.pool), int(r.entries), r.policy)
        out = {k: getattr(c, k) for k in c.__dataclass_fields__} | run_cell(c, arcs)
        return pd.DataFrame([out])

    return df.groupBy("id").applyInPandas(run, _KEYS + ", " + _OUT)


_SETTING = ["method", "children", "cyclic", "locality", "n", "pool", "entries"]


def averaged(costs: DataFrame) -> DataFrame:
    """Means over seeds, then the better policy of each setting, then ratios over the best method."""
    mean = costs.groupBy(*_SETTING, "policy").agg(
        F.avg("io").alias("io"), F.avg("cpu_s").alias("cpu_s"), F.avg("closure").alias("closure"), F.avg("depth").alias("depth"), F.avg("merges").alias("merges"),
        F.avg("skipped").alias("skipped"), F.avg("components").alias("components"), F.avg("largest").alias("largest"), F.avg("arcs").alias("arcs"), F.avg("expansions").alias("expansions"),
        F.avg("restructure").alias("pass1_io"), F.avg(F.col("io") - F.col("restructure")).alias("pass2_io"), F.avg("frames_peak").alias("frames_peak"),
        F.avg("vector_rebuilds").alias("vector_rebuilds"), F.avg("vector_entries").alias("vector_entries"),
        F.avg(F.col("hits") / F.greatest(F.col("requests"), F.lit(1))).alias("hits_per_request"),
    )
    best = Window.partitionBy(*_SETTING).orderBy("io", "policy")
    mean = mean.withColumn("_k", F.row_number().over(best)).where("_k = 1").drop("_k")
    across = Window.partitionBy(*[c for c in _SETTING if c != "method"])
    return (
        mean.withColumn("io_ratio", F.round(F.col("io") / F.greatest(F.min("io").over(across), F.lit(1)), 3))
        .withColumn("cpu_ratio", F.round(F.col("cpu_s") / F.greatest(F.min("cpu_s").over(across), F.lit(1e-9)), 3))
        .withColumn("io_seconds", F.col("io") * pagesim.ACCESS_MS / 1000)
        .withColumn("io_bound", (F.col("io_seconds") > F.col("cpu_s")).cast("long"))
    )


def grid(base: Cell, seeds=SEEDS, policies=("lru", "pending"), **axes) -> list[Cell]:
    """All combinations of the axes' values with seeds and policies."""
    cells = [replace(base, seed=s, policy=p) for s in seeds for p in policies]
    for name, values in axes.items():
        cells = [replace(c, **{name: v}) for c in cells for v in values]
    return cells


def workload(name: str, n: int = 2000, seeds=SEEDS) -> list[Cell]:
    """Cells of a named workload, scaled to graphs of ``n`` nodes."""
    r, half, small = REACH_METHODS, max(20, n // 2), max(20, n // 10)
    four = tuple(m for m in r if m != "two_pass_inter")
    b5, b15 = Cell("two_pass", 5, n=n), (1, 2, 3, 4, 5)
    one = {
        "acyclic_point": lambda: grid(b5, seeds, method=r),
        "acyclic_pool": lambda: grid(b5, seeds, method=four, pool=(10, 20, 50)),
        "policy_map": lambda: grid(b5, seeds, children=b15, locality=(None, "deep"), pool=(10, 50)),
        "policy_cost": lambda: grid(replace(b5, locality="deep", pool=10), seeds, children=b15) + grid(b5, seeds, children=b15),
        "blocking": lambda: grid(b5, seeds, children=b15, entries=(5, 15)),
        "outdegree_shallow": lambda: grid(b5, seeds, method=four, children=b15),
        "outdegree_deep": lambda: grid(replace(b5, locality="deep"), seeds, method=four, children=b15),
        "cyclic_point": lambda: grid(replace(b5, cyclic=True, pool=10), seeds, method=four),
        "cyclic_pool": lambda: grid(replace(b5, cyclic=True), seeds, method=four, pool=(10, 20, 50)),
        "cyclic_outdegree": lambda: grid(replace(b5, cyclic=True, pool=10), seeds, method=four, children=b15),
        "census": lambda: grid(replace(b5, cyclic=True), seeds, ("lru",), children=b15),
        "reach_reference": lambda: grid(replace(b5, n=half), seeds, method=four, children=b15),
        "path_shallow": lambda: grid(replace(b5, n=half), seeds, method=PATH_METHODS, children=b15),
        "path_deep": lambda: grid(replace(b5, n=half, locality="deep"), seeds, method=PATH_METHODS, children=b15),
        "path_cyclic": lambda: grid(replace(b5, n=small, cyclic=True, pool=10), seeds, method=("choice", "choice_none"), children=b15),
        "size_half": lambda: grid(replace(b5, n=half), seeds, method=four, children=b15, cyclic=(False, True)),
        "trees": lambda: grid(replace(b5, locality="tree", pool=10), seeds, method=r, children=b15),  # seeds order the walk
        "choice_gain": lambda: grid(replace(b5, n=small, pool=10), seeds, ("lru",), method=("choice", "unmark"), children=b15, cyclic=(False, True)),
        "fraction_sweep": lambda: grid(b5, seeds, ("lru", "pending", "pending_50", "pending_75", "pending_100"), children=b15),
        "split_policy": lambda: grid(b5, seeds, ("lru", "lru_split_pending", "pending", "pending_split_random"), children=b15),
    }
    if name not in one:
        raise ValueError(f"unknown workload {name!r}; have {sorted(one)}")
    return one[name]()


WORKLOADS = (
    "acyclic_point", "acyclic_pool", "policy_map", "policy_cost", "blocking", "outdegree_shallow", "outdegree_deep", "cyclic_point", "cyclic_pool", "cyclic_outdegree",
    "census", "reach_reference", "path_shallow", "path_deep", "path_cyclic", "size_half", "choice_gain", "fraction_sweep", "split_policy", "trees",
)


def run_workload(spark: SparkSession, name: str, n: int = 2000, seeds=SEEDS, parts: DataFrame | None = None) -> DataFrame:
    """A workload's table: means, better policy, ratios."""
    return averaged(run_cells(spark, workload(name, n, seeds), parts))


def graphs_of_workloads(spark: SparkSession, n: int = 2000, seed: int = SEEDS[0], parts: DataFrame | None = None) -> DataFrame:
    """The graphs behind the tables, without their costs: ``family, children, arcs, closure,
    components, largest`` of one seed, as the kernels of the cost runs count them."""
    family = F.when(F.col("cyclic"), "cyclic").otherwise(F.coalesce("locality", F.lit("shallow")))
    cells = [Cell("two_pass", b, cyclic, loc, n, seed) for cyclic, loc in ((False, None), (False, "deep"), (False, "tree"), (True, None)) for b in range(1, 6)]
    return run_cells(spark, cells, parts).select(family.alias("family"), F.col("children").cast("long").alias("children"), "arcs", "closure", "components", "largest")


def by_policy(spark: SparkSession, name: str, n: int = 2000, seeds=SEEDS, parts: DataFrame | None = None) -> DataFrame:
    """Mean I/O of each policy by setting, its ratio over the best one, and the winner (0 or 1)."""
    mean = run_cells(spark, workload(name, n, seeds), parts).groupBy(*_SETTING, "policy").agg(F.avg("io").alias("io"))
    w = Window.partitionBy(*_SETTING)
    return mean.withColumn("ratio", F.round(F.col("io") / F.greatest(F.min("io").over(w), F.lit(1)), 3)).withColumn("wins", (F.col("io") == F.min("io").over(w)).cast("long"))


def graph_against_others(spark: SparkSession, n: int = 2000, seeds=SEEDS, parts: DataFrame | None = None) -> DataFrame:
    """Seconds of the two-pass method and of the baselines on the same graphs, drawn from ``parts``: CPU
    seconds of one kernel for the matrix methods (``cpu_s``), elapsed seconds of the distributed run for
    semi-naive (tasks over sources) and doubling (products of blocks; ``elapsed_s``)."""
    settings = [(c, s) for c in (False, True) for s in seeds]
    rows = [(k, m, c, s, g) for k, (m, (g, (c, s))) in enumerate((m, x) for m in ("two_pass", "warshall", "warren", "blocked_hybrid") for x in enumerate(settings))]
    parts = spark.range(1, n + 1).toDF("i") if parts is None else parts
    arcs = stage(graph_arcs([(5, c, None, n, s) for c, s in settings], parts).select("graph", "src", "dst"), "compared-graphs")
    graphs = arcs.groupBy("graph").agg(F.collect_list("src").alias("src"), F.collect_list("dst").alias("dst"))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        r = pdf.iloc[0]
        g = kernels.LocalGraph.build([] if r.src is None else sorted(zip(map(int, r.src), map(int, r.dst))))
        began = time.process_time()
        sets = kernels.METHODS[r.method](g, c=kernels.Counters())
        return pd.DataFrame([{"method": r.method, "cyclic": bool(r.cyclic), "seed": int(r.seed), "closure": sum(s.bit_count() for s in sets), "cpu_s": time.process_time() - began}])

    cells = spark.createDataFrame(rows, "id int, method string, cyclic boolean, seed int, graph int").join(graphs, "graph", "left").drop("graph").repartition(len(rows), "id")
    one = cells.groupBy("id").applyInPandas(run, "method string, cyclic boolean, seed int, closure long, cpu_s double")
    timed = []
    for name, method in (("semi_naive", partial(baselines.semi_naive, form="sources")), ("doubling", partial(baselines.doubling, form="bitmap"))):
        for k, (cyclic, seed) in enumerate(settings):
            g = Graph(arcs.where(F.col("graph") == k).select("src", "dst"))
            began = time.perf_counter()
            closure = method(g).count()
            timed.append((name, cyclic, seed, closure, None, time.perf_counter() - began))
    two = spark.createDataFrame(timed, "method string, cyclic boolean, seed int, closure long, cpu_s double, elapsed_s double")
    return one.withColumn("elapsed_s", F.lit(None).cast("double")).unionByName(two)
