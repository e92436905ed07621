"""Radius broadcast by grid cells, its hop-by-hop baseline, and spatial roll-up."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sitegraph.functions.curve import dist2
from sitegraph.session import materialize


def _cells(c: Column, r: int, cell: int) -> Column:
    return F.sequence(F.floor((c - r) / cell), F.floor((c + r) / cell))


def radius_broadcast(msgs: DataFrame, sites: DataFrame, r2: int, cell: int | None = None) -> DataFrame:
    """One round: every message (origin, x, y, ...) to every other site within the radius. An equi-join on grid cells of the
    radius' size with an exact filter; a message goes to at most 9 cells. The small side is broadcast by its size, not by a hint."""
    r = math.isqrt(r2 - 1) + 1 if r2 > 0 else 1
    cell = cell or max(1, r)
    m = msgs.withColumn("cx", F.explode(_cells(F.col("x"), r, cell))).withColumn("cy", F.explode(_cells(F.col("y"), r, cell)))
    s = sites.select(F.col("site").alias("target"), F.col("x").alias("tx"), F.col("y").alias("ty"), F.floor(F.col("x") / cell).alias("cx"), F.floor(F.col("y") / cell).alias("cy"))
    j = m.join(s, ["cx", "cy"]).withColumn("d2", dist2(F.col("x"), F.col("y"), F.col("tx"), F.col("ty")))
    return j.filter((F.col("d2") <= r2) & (F.col("target") != F.col("origin"))).drop("cx", "cy")


def radius_pairs(sites: DataFrame, r2: int) -> DataFrame:
    return radius_broadcast(sites.select(F.col("site").alias("origin"), "x", "y"), sites, r2).select("origin", "target", "d2")


def radius_naive(sites: DataFrame, r2: int) -> DataFrame:
    """Theta join, for tests on small layouts."""
    a, b = sites.alias("a"), sites.alias("b")
    d = dist2(F.col("a.x"), F.col("a.y"), F.col("b.x"), F.col("b.y"))
    return a.join(b, (F.col("a.site") != F.col("b.site")) & (d <= r2)).select(F.col("a.site").alias("origin"), F.col("b.site").alias("target"), d.alias("d2"))


def radius_hops(sites: DataFrame, adj: DataFrame, r2: int, limit: int = 100) -> tuple[DataFrame, int]:
    """Baseline: messages spread along adjacency edges, a site takes a message once, none goes beyond the radius of its origin.
    Returns the pairs and the number of rounds; joins grow with the rounds."""
    both = adj.select("a", "b").unionByName(adj.select(F.col("b").alias("a"), F.col("a").alias("b")))
    pos = sites.select("site", "x", "y")
    seen = materialize(pos.select(F.col("site").alias("origin"), F.col("site").alias("target"), F.lit(0).alias("d2"), F.col("x").alias("ox"), F.col("y").alias("oy")), "hops")
    front, rounds = seen, 0
    while rounds < limit:
        step = front.join(both, front.target == both.a).select("origin", F.col("b").alias("target"), "ox", "oy").distinct()
        step = step.join(pos.withColumnRenamed("site", "target"), "target").withColumn("d2", dist2(F.col("ox"), F.col("oy"), F.col("x"), F.col("y"))).filter(F.col("d2") <= r2)
        front = materialize(step.join(seen, ["origin", "target"], "left_anti").select("origin", "target", "d2", "ox", "oy"), "hops")
        rounds += 1
        if front.isEmpty():
            break
        seen = materialize(seen.unionByName(front), "hops")
    return seen.filter("origin <> target").select("origin", "target", "d2"), rounds


def spatial_rollup(vertices: DataFrame, edges: DataFrame, area: DataFrame, v_aggs: list[Column], e_aggs: list[Column]) -> tuple[DataFrame, DataFrame]:
    """Group vertices by area and edges by the areas of their ends; edges within an area stay, as its self-edge.
    ``area``: site, cc; a site without one falls to area -1."""
    cc = lambda n: F.coalesce(F.col(n), F.lit(-1))
    v = vertices.join(area, "site", "left").groupBy(cc("cc").alias("cc")).agg(*v_aggs) if v_aggs else None
    a, b = area.select(F.col("site").alias("src"), F.col("cc").alias("_a")), area.select(F.col("site").alias("dst"), F.col("cc").alias("_b"))
    e = edges.join(a, "src", "left").join(b, "dst", "left").groupBy(cc("_a").alias("cc_src"), cc("_b").alias("cc_dst")).agg(*e_aggs)
    return v, e
