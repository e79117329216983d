"""Sets of node ids as bitmap rows: ``bucket`` and 4 KB of bits for 32,768 ids.

The built-in functions number positions from 1, so ids are shifted by one on the way in and
back on the way out (id 0 would fall in a bucket of its own)."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

BITS = 32_768


def to_bitmaps(pairs: DataFrame, key: str | list[str] = "src", value: str = "dst") -> DataFrame:
    v = F.col(value) + 1
    return pairs.groupBy(*([key] if isinstance(key, str) else key), F.bitmap_bucket_number(v).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(v)).alias("bits"))


def union_bitmaps(df: DataFrame, key: str = "src") -> DataFrame:
    return df.groupBy(key, "bucket").agg(F.bitmap_or_agg("bits").alias("bits"))


#: Bitmap rows that are opened at once: 2 MB of bits, a byte each.
_OPEN_ROWS = 64


def from_bitmaps(df: DataFrame, key: str = "src", value: str = "dst") -> DataFrame:
    """Pairs of the members (whole-number keys): Arrow batches, ``_OPEN_ROWS`` bitmaps opened at once."""

    def run(batches):
        for batch in batches:
            keys, buckets, bits = (batch.column(k) for k in range(3))
            keys, buckets = keys.to_numpy(zero_copy_only=False), buckets.to_numpy(zero_copy_only=False)
            for a in range(0, len(keys), _OPEN_ROWS):
                some = bits.slice(a, _OPEN_ROWS).to_pylist()
                rows = np.frombuffer(b"".join(some), np.uint8).reshape(len(some), -1)
                i, j = np.nonzero(np.unpackbits(rows, axis=1, bitorder="little"))
                yield pa.RecordBatch.from_arrays([pa.array(keys[a + i].astype(np.int64)), pa.array((buckets[a + i] - 1) * BITS + j)], [key, value])

    return df.select(F.col(key).cast("long"), F.col("bucket").cast("long"), "bits").mapInArrow(run, f"{key} long, {value} long")


def count_members(df: DataFrame, key: str = "src") -> DataFrame:
    return df.groupBy(key).agg(F.sum(F.bitmap_count("bits")).cast("long").alias("n"))
