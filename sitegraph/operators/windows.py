"""Window reduction of keyed snapshot rows: which keys are present in at least m of K snapshots, and the sums of their properties.

``rows`` hold (snap, *keys, *sums); repeats of a key within a snapshot count once, their properties add up. A window [w, w + K) is full
if it ends by ``last``."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

METHODS = ("differential", "frame", "ringbuffer", "pairwise")


def starts(k: int, last: int):
    """Starts of the full windows that hold a row's snapshot."""
    return F.sequence(F.greatest(F.col("snap") - (k - 1), F.lit(0)).cast("int"), F.least(F.col("snap"), F.lit(last - k + 1)).cast("int"))


def one_per_snapshot(rows: DataFrame, keys: list[str], sums: list[str]) -> DataFrame:
    d = rows.select("snap", *keys, *sums)
    return d.groupBy("snap", *keys).agg(*[F.sum(c).alias(c) for c in sums]) if sums else d.distinct()


def signed_rows(rows: DataFrame, keys: list[str], k: int, sums: list[str]) -> DataFrame:
    """A key enters with its snapshot and leaves K later: one union and one subtraction a slide. (*keys, at, c, *sums)."""
    enter = F.struct(F.col("snap").alias("at"), F.lit(1).alias("c"), *[F.col(x) for x in sums])
    leave = F.struct((F.col("snap") + k).alias("at"), F.lit(-1).alias("c"), *[(-F.col(x)).alias(x) for x in sums])
    return rows.select(*keys, F.explode(F.array(enter, leave)).alias("e")).select(*keys, "e.*")


def window_counts(rows: DataFrame, keys: list[str], k: int, last: int, method: str = "differential", least: int | None = None, unique: bool = False, sums: list[str] | None = None) -> DataFrame:
    """(win, *keys, cnt, *sums) for every full window and key present in at least ``least`` (default K) of its snapshots.

    ``unique``: the caller knows that a key comes once a snapshot. The differential and frame forms then shuffle once, each row once,
    whatever K is: everything after the repartitioning is by the keys. Without it repeats are first combined by (snapshot, key), map-side
    before their shuffle, so a key with a third of all rows is a row a task and snapshot."""
    m, sums = least or k, sums or []
    if method not in METHODS:
        raise ValueError(f"method is one of {METHODS}")
    if k > last + 1:
        return rows.limit(0).select(F.lit(0).alias("win"), *keys, F.lit(0).cast("long").alias("cnt"), *sums)
    d = rows.select("snap", *keys, *sums) if unique else one_per_snapshot(rows, keys, sums)
    if method == "differential":
        delta = signed_rows(d.repartition(*keys), keys, k, sums).groupBy(*keys, "at").agg(*[F.sum(c).alias(c) for c in ("c", *sums)])
        w = Window.partitionBy(*keys).orderBy("at")
        run = delta.select(*keys, "at", F.sum("c").over(w).alias("cnt"), *[F.sum(c).over(w).alias(c) for c in sums], F.lead("at", 1, last + 1).over(w).alias("until"))
        # the values hold for the windows that end from here to the next change
        lo, hi = F.greatest(F.col("at"), F.lit(k - 1)) - (k - 1), F.least(F.col("until") - 1, F.lit(last)) - (k - 1)
        run = run.filter((F.col("cnt") >= m) & (lo <= hi))
        return run.select(F.explode(F.sequence(lo.cast("int"), hi.cast("int"))).alias("win"), *keys, "cnt", *sums)
    if method == "frame":
        if m != k:
            raise ValueError("a range frame sees only keys present now: least must be K")
        w = Window.partitionBy(*keys).orderBy("snap").rangeBetween(-(k - 1), 0)
        d = d.repartition(*keys).select("snap", *keys, F.count(F.lit(1)).over(w).alias("cnt"), *[F.sum(c).over(w).alias(c) for c in sums])
        return d.filter((F.col("cnt") >= m) & (F.col("snap") >= k - 1)).select((F.col("snap") - (k - 1)).cast("int").alias("win"), *keys, "cnt", *sums)
    if method == "ringbuffer":
        full = d.select(F.explode(starts(k, last)).alias("win"), *keys, *sums)
        return full.groupBy("win", *keys).agg(F.count(F.lit(1)).alias("cnt"), *[F.sum(c).alias(c) for c in sums]).filter(F.col("cnt") >= m)
    if m != k:
        raise ValueError("chained intersections keep keys present in every snapshot: least must be K")
    parts = [d.select((F.col("snap") - j).alias("win"), *keys, *[F.col(c).alias(f"{c}_{j}") for c in sums]) for j in range(k)]
    out = reduce(lambda a, b: a.join(b, ["win", *keys]), parts)
    total = [sum((F.col(f"{c}_{j}") for j in range(1, k)), F.col(f"{c}_0")).alias(c) for c in sums]
    return out.filter((F.col("win") >= 0) & (F.col("win") <= last - k + 1)).select(F.col("win").cast("int").alias("win"), *keys, F.lit(k).cast("long").alias("cnt"), *total)


def operations_per_slide(method: str, k: int) -> int:
    """Graph operations for one slide: intersections pairwise, a union and a subtraction differentially, unions in the ring buffer."""
    return {"pairwise": k - 1, "differential": 2, "ringbuffer": k - 1, "frame": 1}[method]


def last_snap(rows: DataFrame) -> int:
    r = rows.agg(F.max("snap")).first()[0]
    return -1 if r is None else int(r)
