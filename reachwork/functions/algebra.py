"""Path algebras: labels, concatenation along a path, aggregation over paths."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass
from itertools import product

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

INF = math.inf


@dataclass(frozen=True)
class Algebra:
    """``con`` and ``agg`` on Python labels, their Column twins, unit ``theta`` of ``con`` and
    unit ``phi`` of ``agg``; the flags are declared and can be tested with ``check``.

    ``absorptive``: going round a cycle never improves a label.  ``choice``: ``agg`` returns
    one of its arguments.  ``idempotent``: ``agg(a, a) = a``.
    """

    name: str
    con: Callable
    agg: Callable
    theta: object
    phi: object
    absorptive: bool
    idempotent: bool
    choice: bool
    col_con: Callable[[Column, Column], Column] | None = None
    col_agg: Callable[[Column], Column] | None = None
    kind: str = "long"
    samples: tuple = ()

    def better(self, new, old) -> bool:
        """Whether ``new`` changes what is known (``old`` None: nothing yet)."""
        return old is None or self.agg(old, new) != old


REACH = Algebra("reachability", lambda a, b: a and b, lambda a, b: a or b, True, False, True, True, True, lambda a, b: a & b, F.bool_or, "boolean", (False, True))
SHORTEST = Algebra("shortest", lambda a, b: a + b, min, 0, INF, True, True, True, lambda a, b: a + b, F.min, "long", (0, 1, 2, 5, INF))
LONGEST = Algebra("longest", lambda a, b: -INF if -INF in (a, b) else a + b, max, 0, -INF, False, True, True, lambda a, b: a + b, F.max, "long", (-INF, 0, 1, 3))
WIDEST = Algebra("widest", min, max, INF, 0, True, True, True, F.least, F.max, "long", (0, 1, 4, INF))
RELIABLE = Algebra("reliable", lambda a, b: a * b, max, 1, 0, True, True, True, lambda a, b: a * b, F.max, "double", (0, 0.25, 0.5, 1))
ROLLUP = Algebra("rollup", lambda a, b: 0 if 0 in (a, b) else a * b, lambda a, b: a + b, 1, 0, False, False, False, lambda a, b: a * b, F.sum, "decimal(38,0)", (0, 1, 2, 3))


def _gcd(a, b):
    return a if b == INF else b if a == INF else math.gcd(a, b)


def _gcd_column(x: Column) -> Column:
    """gcd of a group: a Euclid fold over its distinct labels, inside the JVM."""
    step = lambda p: F.struct(p["b"].alias("a"), F.when(p["b"] == 0, F.lit(0)).otherwise(p["a"] % p["b"]).cast("long").alias("b"))

    def gcd(a: Column, b: Column) -> Column:
        # 64-bit operands need 92 steps at most
        start = F.struct(a.cast("long").alias("a"), b.cast("long").alias("b"))
        return F.aggregate(F.sequence(F.lit(1), F.lit(92)), start, lambda p, _: F.when(p["b"] == 0, p).otherwise(step(p)), lambda p: p["a"])

    return F.aggregate(F.collect_set(x), F.lit(0).cast("long"), gcd)


GCD = Algebra("gcd", lambda a, b: INF if INF in (a, b) else a * b, _gcd, 1, INF, True, True, False, lambda a, b: a * b, _gcd_column, "long", (1, 2, 3, 4, 6))
LONGEST_PATH = Algebra("longest_path", lambda a, b: None if a is None or b is None else a + b, lambda a, b: b if a is None else a if b is None or len(a) >= len(b) else b, (), None, False, True, True, samples=((), (1,), (2, 3)))

ALGEBRAS = {a.name: a for a in (REACH, SHORTEST, LONGEST, WIDEST, RELIABLE, ROLLUP, GCD, LONGEST_PATH)}


def custom(name: str, con: Callable, agg: Callable, theta, phi, samples: tuple, **flags) -> Algebra:
    """A user's algebra; flags that are not declared are tested on the samples."""
    a = Algebra(name, con, agg, theta, phi, False, False, False, samples=samples)
    found = {c: ok for c, ok, _ in check(a)}
    flags = {"absorptive": found["absorptive"], "idempotent": found["idempotent"], "choice": found["choice"]} | flags
    return Algebra(name, con, agg, theta, phi, samples=samples, **flags)


def check(a: Algebra, samples: tuple | None = None) -> list[tuple[str, bool, object]]:
    """(condition, holds on the samples, counterexample or None)."""
    s = samples if samples is not None else a.samples
    con, agg = a.con, a.agg
    laws: list[tuple[str, int, Callable]] = [
        ("agg_commutative", 2, lambda x, y: agg(x, y) == agg(y, x)),
        ("agg_associative", 3, lambda x, y, z: agg(agg(x, y), z) == agg(x, agg(y, z))),
        ("con_associative", 3, lambda x, y, z: con(con(x, y), z) == con(x, con(y, z))),
        ("con_distributes", 3, lambda x, y, z: con(x, agg(y, z)) == agg(con(x, y), con(x, z)) and con(agg(y, z), x) == agg(con(y, x), con(z, x))),
        ("theta_unit", 1, lambda x: con(a.theta, x) == x and con(x, a.theta) == x),
        ("phi_unit", 1, lambda x: agg(a.phi, x) == x),
        ("phi_annihilates", 1, lambda x: con(a.phi, x) == a.phi and con(x, a.phi) == a.phi),
        ("absorptive", 1, lambda x: agg(a.theta, x) == a.theta),
        ("idempotent", 1, lambda x: agg(x, x) == x),
        ("choice", 2, lambda x, y: agg(x, y) in (x, y)),
    ]
    out = []
    for name, arity, law in laws:
        bad = next((v for v in product(s, repeat=arity) if not law(*v)), None)
        out.append((name, bad is None, bad))
    return out


def condition_table(spark: SparkSession, algebras: list[Algebra] | None = None, labels: DataFrame | None = None) -> DataFrame:
    """The checks of all algebras as rows ``algebra, condition, holds`` (0 or 1).

    With ``labels`` (whole numbers from 0, few distinct ones: the work grows with their cube) the laws
    must also hold on what is found in that table, one task an algebra."""
    chosen = {a.name: a for a in algebras or list(ALGEBRAS.values())}
    schema = "algebra string, condition string, holds long"
    if labels is None:
        return spark.createDataFrame([(a.name, c, int(ok)) for a in chosen.values() for c, ok, _ in check(a)], schema)

    def run(pdf):
        import pandas as pd

        a = chosen[pdf["algebra"].iloc[0]]
        found = check(a, tuple(dict.fromkeys((*a.samples, *labels_as(a, [int(x) for x in pdf["label"].dropna()])))))
        return pd.DataFrame([(a.name, c, int(ok)) for c, ok, _ in found], columns=["algebra", "condition", "holds"])

    names = spark.createDataFrame([(n,) for n in chosen], "algebra string")
    # the outer join keeps the algebras of an empty table
    values = labels.select(F.col(labels.columns[0]).cast("long").alias("label")).distinct()
    return F.broadcast(names).join(values, F.lit(True), "left").groupBy("algebra").applyInPandas(run, schema)


def labels_as(a: Algebra, values: list[int]) -> list:
    """Whole numbers as labels of an algebra: truth values, shares of a power of two (products of
    three are exact), sequences of different lengths, or as they are."""
    if a.kind == "boolean":
        return [x % 2 == 1 for x in values]
    if a.kind == "double":
        return [x / (1 << max(values).bit_length()) for x in values]
    if isinstance(a.theta, tuple):
        return [(x,) * x for x in values if x > max(map(len, a.samples), default=0)]
    return values


def implied(a: Algebra) -> dict[str, bool]:
    """What follows from the declared flags: an absorptive algebra is idempotent; choice makes
    it idempotent too.  Absorptive does not imply choice (gcd)."""
    return {"idempotent": a.absorptive or a.choice or a.idempotent, "choice": a.choice, "terminates_on_cycles": a.absorptive}


class Refused(ValueError):
    """A method may not run on this algebra and graph."""


def admit(a: Algebra, acyclic: bool, method: str = "auto") -> str:
    """The method that may run, or ``Refused``.

    ``choice`` (marks kept) needs a choosing AGG, and on cycles an absorptive algebra;
    ``unmark`` needs an idempotent AGG, and the same on cycles; ``eager`` and ``deferred``
    need an acyclic graph; ``rollup`` counts each path once and needs an acyclic graph."""
    idem = implied(a)["idempotent"]
    fine = {
        "choice": a.choice and (acyclic or a.absorptive),
        "unmark": idem and (acyclic or a.absorptive),
        "eager": acyclic and idem, "deferred": acyclic and idem, "rollup": acyclic,
    }
    if method == "auto":
        for m in ("choice", "unmark", "rollup"):
            if fine[m]:
                return m
        raise Refused(f"{a.name} has no finite answer on a cyclic graph")
    if method not in fine:
        raise ValueError(f"unknown method {method!r}")
    if not fine[method]:
        raise Refused(f"{method} is not sound for {a.name} on {'an acyclic' if acyclic else 'a cyclic'} graph")
    return method
