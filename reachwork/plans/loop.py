"""Driver loops over staged rounds: one write a round, its row count from the write itself."""

from __future__ import annotations

from collections.abc import Callable, Iterable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from reachwork.staging import fresh_path


@dataclass
class RoundStats:
    """Rows added in each round (the last one is empty)."""

    rows: list[int] = field(default_factory=list)

    @property
    def rounds(self) -> int:
        return len(self.rows)


class Deltas:
    """Rows that accumulate round by round: one folder a round, read together, never rewritten."""

    def __init__(self, spark: SparkSession, schema: str, name: str):
        self.spark, self.schema, self.name, self.paths = spark, schema, name, []
        self.rounds: list[str | None] = []

    def add(self, df: DataFrame) -> int:
        path = fresh_path(self.spark, self.name)
        df.write.parquet(path)
        n = self.spark.read.schema(self.schema).parquet(path).count()  # from the footers
        self.rounds.append(path if n else None)
        if n:
            self.paths.append(path)
        return n

    def at(self, rounds: Iterable[int]) -> DataFrame:
        """Rows of some rounds (from 0) only."""
        return self._read([p for k in sorted(set(rounds)) if (p := self.rounds[k])])

    def latest(self) -> DataFrame:
        return self._read(self.paths[-1:])

    def all(self) -> DataFrame:
        return self._read(self.paths)

    def _read(self, paths: list[str]) -> DataFrame:
        if not paths:
            return self.spark.createDataFrame([], self.schema)
        return self.spark.read.schema(self.schema).parquet(*paths)


def fixpoint(start: DataFrame, step: Callable[[DataFrame, DataFrame], DataFrame], schema: str, name: str, max_rounds: int = 100_000, stats: RoundStats | None = None) -> DataFrame:
    """Rows reached from ``start`` by ``step(latest, all)``, which must return new rows only."""
    stats = stats if stats is not None else RoundStats()
    seen = Deltas(start.sparkSession, schema, name)
    stats.rows.append(seen.add(start))
    while stats.rows[-1]:
        if stats.rounds > max_rounds:
            raise RuntimeError(f"no fixpoint after {max_rounds} rounds")
        stats.rows.append(seen.add(step(seen.latest(), seen.all())))
    return seen.all()
