"""Space-filling keys and small geometry, as column expressions (no Python on the hot path)."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def morton_key(x: Column, y: Column, bits: int = 16) -> Column:
    """Interleaved bits of two cell coordinates, x in the even places."""
    key = F.lit(0).cast("long")
    for b in range(bits):
        for c, at in ((x, 2 * b), (y, 2 * b + 1)):
            bit = F.shiftright(c.cast("long"), b).bitwiseAND(F.lit(1).cast("long"))
            key = key.bitwiseOR(F.shiftleft(bit, at))
    return key


def hilbert_key(x: Column, y: Column, bits: int = 8) -> Column:
    """Distance along the curve of order ``bits``; a fold over the bits, so the expression does not grow with the square of them."""
    start = F.struct(x.cast("long").alias("x"), y.cast("long").alias("y"), F.lit(0).cast("long").alias("d"))

    def step(s: Column, b: Column) -> Column:
        half = F.call_function("shiftleft", F.lit(1).cast("long"), b)
        rx = F.when(s["x"].bitwiseAND(half) > 0, F.lit(1)).otherwise(F.lit(0)).cast("long")
        ry = F.when(s["y"].bitwiseAND(half) > 0, F.lit(1)).otherwise(F.lit(0)).cast("long")
        d = s["d"] + half * half * (3 * rx).bitwiseXOR(ry)
        px, py = s["x"] % half, s["y"] % half
        fx, fy = F.when(rx == 1, half - 1 - px).otherwise(px), F.when(rx == 1, half - 1 - py).otherwise(py)
        turn = ry == 0
        return F.struct(F.when(turn, fy).otherwise(px).alias("x"), F.when(turn, fx).otherwise(py).alias("y"), d.alias("d"))

    return F.aggregate(F.array(*[F.lit(b) for b in reversed(range(bits))]), start, step)["d"]


def dist2(ax: Column, ay: Column, bx: Column, by: Column) -> Column:
    return (ax - bx) * (ax - bx) + (ay - by) * (ay - by)


def path_string(*sites: Column) -> Column:
    return F.concat_ws(">", *[s.cast("string") for s in sites])
