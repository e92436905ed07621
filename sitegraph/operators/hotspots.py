"""Hot sites, hotspot graphs, persistent hotspots and their tracking."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sitegraph.operators import components as cc
from sitegraph.operators import windows


def hot_sites(load: DataFrame, n_sites: int, metric: str = "vol", threshold: str | int = "mean") -> DataFrame:
    """Sites above a threshold in their snapshot; in integers, so exact.

    metric: vol, n (signalling) or failures (share of failed records above the snapshot's share). threshold: ``mean`` (of all ``n_sites`` of
    the layout in the snapshot), a fixed number, or ``profile`` (``load`` has an ``hour``; the mean of the same site at the same
    hour of the day, for its rows): snap, site, and then hour."""
    if metric == "failures":
        t = load.groupBy("snap").agg(F.sum("n").alias("tn"), F.sum("n_failed").alias("tf"))
        return load.join(t, "snap").filter(F.col("n_failed") * F.col("tn") > F.col("n") * F.col("tf")).select("snap", "site")
    if threshold == "profile":
        t = load.groupBy("site", "hour").agg(F.sum(metric).alias("t"), F.count("*").alias("k"))
        return load.join(t, ["site", "hour"]).filter(F.col(metric) * F.col("k") > F.col("t")).select("snap", "hour", "site")
    if threshold != "mean":
        return load.filter(F.col(metric) > threshold).select("snap", "site")
    t = load.groupBy("snap").agg(F.sum(metric).alias("t"))
    return load.join(t, "snap").filter(F.col(metric) * n_sites > F.col("t")).select("snap", "site")


def hotspot_edges(hot: DataFrame, adj: DataFrame) -> DataFrame:
    """(snap, a, b): neighbouring sites that are both hot. Adjacency has a few rows a site; its size decides the join."""
    l = hot.select("snap", F.col("site").alias("a"))
    r = hot.select("snap", F.col("site").alias("b"))
    return l.join(adj.select("a", "b"), "a").join(r, ["snap", "b"]).select("snap", "a", "b")


def persistent_edges(edges: DataFrame, k: int, last: int, method: str = "differential", least: int | None = None) -> DataFrame:
    """(win_start, a, b) of edges hot in all (or ``least``) of the K snapshots of a window. An edge's ends are persistent with it,
    so vertices need no join of their own. ``hotspot_edges`` gives an edge once a snapshot, which is asked for here: one shuffle."""
    return windows.window_counts(edges, ["a", "b"], k, last, method, least, unique=True).select(F.col("win").alias("win_start"), "a", "b")


def persistent_sites(hot: DataFrame, k: int, last: int, method: str = "differential", least: int | None = None) -> DataFrame:
    return windows.window_counts(hot, ["site"], k, last, method, least, unique=True).select(F.col("win").alias("win_start"), "site")


def persistent_hotspots(hot: DataFrame, edges: DataFrame, k: int, last: int, method: str = "differential", least: int | None = None, way: str | None = None, min_size: int = 2, most_sites: int = 50_000) -> DataFrame:
    """(win_start, site, comp): components of the sites and edges that persist. A window's graph is solved in one task (``grouped``) where the
    layout has no more than ``most_sites`` sites, which bounds it; larger ones by rounds of ``star``."""
    e = persistent_edges(edges, k, last, method, least).withColumnRenamed("win_start", "win")
    v = persistent_sites(hot, k, last, method, least).select(F.col("win_start").alias("win"), F.col("site").alias("id"))
    way = way or ("grouped" if hot.agg(F.approx_count_distinct("site")).first()[0] <= most_sites else "star")
    return _sized(cc.WAYS[way](v, e), min_size)


def _sized(comp: DataFrame, min_size: int) -> DataFrame:
    c = comp
    if min_size > 1:
        c = c.join(c.groupBy("win", "comp").agg(F.count("*").alias("m")).filter(F.col("m") >= min_size), ["win", "comp"], "left_semi")
    return c.select(F.col("win").alias("win_start"), F.col("id").cast("int").alias("site"), F.col("comp").cast("int").alias("comp"))


def hotspot_union(hot: DataFrame, edges: DataFrame, k: int, last: int, min_size: int = 2) -> DataFrame:
    """Components of the plain union of a window's graphs: sites that were ever hot together. A different question."""
    return persistent_hotspots(hot, edges, k, last, "ringbuffer", 1, min_size=min_size)


def snapshot_components(hot: DataFrame, edges: DataFrame, way: str = "grouped") -> DataFrame:
    """(snap, site, comp) of every snapshot's hotspot graph."""
    c = cc.WAYS[way](hot.select(F.col("snap").alias("win"), F.col("site").alias("id")), edges.withColumnRenamed("snap", "win"))
    return c.select(F.col("win").alias("snap"), F.col("id").cast("int").alias("site"), F.col("comp").cast("int").alias("comp"))


def track_hotspots(comps: DataFrame) -> DataFrame:
    """(snap, comp, next_comp, overlap): components of consecutive snapshots that share sites."""
    nxt = comps.select((F.col("snap") - 1).alias("snap"), "site", F.col("comp").alias("next_comp"))
    return comps.join(nxt, ["snap", "site"]).groupBy("snap", "comp", "next_comp").agg(F.count("*").alias("overlap"))


def fates(comps: DataFrame) -> DataFrame:
    """(snap, comp, fate): kept, merged, split or died, by the overlaps with the next snapshot; born ones have snap + 1."""
    t = track_hotspots(comps)
    fwd = t.groupBy("snap", "comp").agg(F.count("*").alias("outs"), F.min("next_comp").alias("to"))
    back = t.groupBy("snap", F.col("next_comp").alias("to")).agg(F.count("*").alias("ins"))
    last = windows.last_snap(comps)
    old = comps.filter(F.col("snap") < last).select("snap", "comp").distinct().join(fwd, ["snap", "comp"], "left").join(back, ["snap", "to"], "left")
    f = F.when(F.col("outs").isNull(), "died").when(F.col("outs") > 1, "split").when(F.col("ins") > 1, "merged").otherwise("kept")
    born = comps.select("snap", "comp").distinct().join(t.select((F.col("snap") + 1).alias("snap"), F.col("next_comp").alias("comp")).distinct(), ["snap", "comp"], "left_anti")
    return old.select("snap", "comp", f.alias("fate")).unionByName(born.select("snap", "comp", F.lit("born").alias("fate")))
