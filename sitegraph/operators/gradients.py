"""Traffic gradients and flash crowds.

A hand-over s to d adds to each site b within the radius of s (b other than s): its speed towards b times its throughput over the distance of s
and b. With dist(s,d)/hours as the speed this is ((d - s) . (b - s)) / |b - s|^2 * throughput / hours: no root is needed. It is a product of
a factor of (s, d, b) and one of the hand-over, so hand-overs are summed per (snap, s, d) before the radius join.
Sums of doubles depend on their order in the last digits: gradients are rounded to 2 digits, normalised ones to 4."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from sitegraph.operators.radius import radius_hops, radius_naive, radius_pairs


def rates(hops: DataFrame) -> DataFrame:
    """(snap, src, dst, w): throughput per hour of each hand-over; simultaneous records have no speed and go."""
    us = F.unix_micros(F.col("t_arrive").cast("timestamp")) - F.unix_micros(F.col("t_leave").cast("timestamp"))
    h = hops.select("snap", "src", "dst", "thrpt", us.alias("us")).filter("us > 0")
    return h.select("snap", "src", "dst", (F.col("thrpt").cast("double") / (F.col("us").cast("double") / 3.6e9)).alias("w"))


def traffic_gradients(hops: DataFrame, sites: DataFrame, r2: int, method: str = "direct", preaggregate: bool = True, direction: str = "signed", normalise: bool = False, adj: DataFrame | None = None) -> DataFrame:
    """(snap, site, gradient, n_msgs). method: direct (grid cells, one round), hops (baseline), naive (theta join)."""
    if method == "direct":
        pairs = radius_pairs(sites, r2)
    elif method == "hops":
        pairs = radius_hops(sites, adj, r2)[0]
    elif method == "naive":
        pairs = radius_naive(sites, r2)
    else:
        raise ValueError("method is direct, hops or naive")
    pos = lambda n: sites.select(F.col("site").alias(n), F.col("x").alias(f"{n}_x"), F.col("y").alias(f"{n}_y"))
    h = rates(hops)
    if preaggregate:
        h = h.groupBy("snap", "src", "dst").agg(F.sum("w").alias("w"), F.count("*").alias("m"))
    else:
        h = h.withColumn("m", F.lit(1).cast("long"))
    j = h.join(pairs.select(F.col("origin").alias("src"), "target", "d2"), "src").join(pos("src"), "src").join(pos("dst"), "dst").join(pos("target"), "target")
    dot = (F.col("dst_x") - F.col("src_x")) * (F.col("target_x") - F.col("src_x")) + (F.col("dst_y") - F.col("src_y")) * (F.col("target_y") - F.col("src_y"))
    if direction == "towards":
        dot = F.greatest(dot, F.lit(0))
    g = F.sum(F.col("w") * dot / F.col("d2"))
    if normalise:  # over the weights throughput / distance
        speedless = F.sum(F.col("w") / F.sqrt(F.col("d2")))
        return j.groupBy("snap", F.col("target").alias("site")).agg(F.round(g / speedless, 4).alias("gradient"), F.sum("m").alias("n_msgs"))
    return j.groupBy("snap", F.col("target").alias("site")).agg(F.round(g, 2).alias("gradient"), F.sum("m").alias("n_msgs"))


def top_gradients(grad: DataFrame, k: int = 5) -> DataFrame:
    w = Window.partitionBy("snap").orderBy(F.desc("gradient"), "site")
    return grad.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k)


def flash_crowds(load: DataFrame, ratio: int = 2, least: int = 4) -> DataFrame:
    """Sites whose users grow ``ratio``-fold over the preceding snapshot (absent: none) and reach ``least``."""
    w = Window.partitionBy("site").orderBy("snap")
    prev = F.when(F.lag("snap").over(w) == F.col("snap") - 1, F.lag("n_ues").over(w)).otherwise(F.lit(0))
    return load.select("snap", "site", "n_ues", prev.cast("long").alias("before")).filter((F.col("n_ues") >= ratio * F.col("before")) & (F.col("n_ues") >= least))

