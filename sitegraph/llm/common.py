"""Small pieces that several operators share."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def crc_mod(id_col: str | Column, m: int) -> Column:
    """crc32 of the id's decimal text, modulo ``m`` (null id: null)."""
    c = F.col(id_col) if isinstance(id_col, str) else id_col
    return F.crc32(c.cast("string").cast("binary")) % F.lit(m)


def map_arrow(df: DataFrame, fn: Callable[[pa.RecordBatch], Iterator[pa.RecordBatch] | pa.RecordBatch | None], schema: str) -> DataFrame:
    """mapInArrow with a function of one batch."""

    def run(batches):
        for b in batches:
            out = fn(b)
            if out is None:
                continue
            if isinstance(out, pa.RecordBatch):
                yield out
            else:
                yield from out

    return df.mapInArrow(run, schema)


def bounded_sample(df: DataFrame, id_col: str, bound: int, salt: int = 7) -> DataFrame:
    """About ``bound`` rows of ``df`` by a hash of the id: every row if there are no more than that.

    The count is one pass over the id column; the choice is a filter, so nothing is shuffled."""
    n = df.count()
    if n <= bound:
        return df
    cut = int(bound / n * 1_000_000)
    return df.filter(F.pmod(F.xxhash64(F.col(id_col), F.lit(salt)), F.lit(1_000_000)) < F.lit(max(1, cut)))


#: Bits of a bitmap that is sent to all tasks: 16 a row, between these (1 and 64 MB).
LEAST_BITS, MOST_BITS = 1 << 23, 1 << 29


def bits_for(rows: int) -> int:
    bits = LEAST_BITS
    while bits < min(16 * rows, MOST_BITS):
        bits *= 2
    return bits


def bitmap(positions: DataFrame, bits: int) -> np.ndarray:
    """A bitmap of ``bits`` bits with those of the column ``p`` set, built by JVM aggregation: rows are dealt out by page (4 kB of
    the bitmap), so every page is made in one task and travels once; a repeated position costs a row."""
    spot = positions.select(F.expr("bitmap_bucket_number(p + 1)").alias("page"), F.expr("bitmap_bit_position(p + 1)").alias("at"))
    pages = spot.repartition("page").groupBy("page").agg(F.expr("bitmap_construct_agg(at)").alias("z")).collect()  # bits / 8 bytes at most
    full = np.zeros(max(bits, 1 << 15) // 8, np.uint8)
    for r in pages:
        z = np.frombuffer(bytes(r["z"]), np.uint8)
        full[(r["page"] - 1) * 4096 : (r["page"] - 1) * 4096 + len(z)] = z
    return full


def in_bitmap(bit: np.ndarray, p: np.ndarray) -> np.ndarray:
    """Whether the bits at ``p`` are set."""
    return ((bit[p >> 3] >> (p & 7).astype(np.uint8)) & 1).astype(bool)


def spot_of(id_col: str, bits: int) -> Column:
    """Position of an id in a bitmap; -1 for a null id."""
    return F.when(F.col(id_col).isNull(), F.lit(-1)).otherwise(F.pmod(F.xxhash64(id_col), F.lit(bits))).cast("long")
