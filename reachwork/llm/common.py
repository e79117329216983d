"""Helpers shared by the training-data operators."""

from __future__ import annotations

import contextlib
import ctypes
import gc

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from reachwork.staging import drop_path, fresh_path, shared_dir, stage, write_stage  # noqa: F401

#: Fixed value: what separates words (space, tab, line feed, vertical tab, form feed, return).
SPACES = r"[\x20\x09-\x0D]+"


def lean(run):
    """``run`` for a Python worker that lives on: Arrow buffers come from the system's
    allocator, and what a finished task has freed goes back to the machine."""

    def go(batches):
        pa.set_memory_pool(pa.system_memory_pool())
        try:
            yield from run(batches)
        finally:
            give_back()

    return go


def give_back() -> None:
    gc.collect()
    with contextlib.suppress(OSError, AttributeError):  # other C libraries have no such call
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_of(column: str = "text") -> Column:
    """The text, a null one as an empty one."""
    return F.coalesce(F.col(column).cast("string"), F.lit(""))


def fresh_names(columns: list[str], *names: str) -> list[str]:
    """``names`` for helper columns, each with as many more underscores in front as it takes to
    differ from ``columns`` and from one another (case does not count)."""
    taken, out = {c.lower() for c in columns}, []
    for n in names:
        while n.lower() in taken:
            n = "_" + n
        taken.add(n.lower())
        out.append(n)
    return out


def word_array(text: Column) -> Column:
    """Words of a text: longest runs without any of the six separators."""
    return F.array_remove(F.split(text, SPACES), "")
