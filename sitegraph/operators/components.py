"""Connected components of keyed groups of small graphs, or of one large graph; four ways.

Input: vertices (win, id) and edges (win, a, b). Output: (win, id, comp), comp the smallest id of the component."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sitegraph.session import discard, materialize


def components_grouped(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """Union-find inside each group: one shuffle by group, no rounds. For graphs that fit a task (a site graph does)."""
    rows = vertices.select("win", F.col("id").cast("long").alias("a"), F.col("id").cast("long").alias("b")).unionByName(edges.select("win", F.col("a").cast("long").alias("a"), F.col("b").cast("long").alias("b")))

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        up: dict[int, int] = {}

        def find(v: int) -> int:
            while up.setdefault(v, v) != v:
                up[v] = up[up[v]]
                v = up[v]
            return v

        for a, b in zip(pdf["a"].tolist(), pdf["b"].tolist(), strict=True):
            x, y = find(a), find(b)
            if x != y:
                up[max(x, y)] = min(x, y)
        ids = sorted(up)
        return pd.DataFrame({"win": pdf["win"].iloc[0], "id": ids, "comp": [find(v) for v in ids]})

    win = edges.schema["win"].dataType.simpleString()
    return rows.groupBy("win").applyInPandas(solve, f"win {win}, id long, comp long")


def _both(edges: DataFrame) -> DataFrame:
    return edges.select("win", "a", "b").unionByName(edges.select("win", F.col("b").alias("a"), F.col("a").alias("b"))).filter("a <> b")


def _finish(vertices: DataFrame, lab: DataFrame) -> DataFrame:
    v = vertices.select("win", "id").distinct()
    return v.join(lab, ["win", "id"], "left").select("win", F.col("id").cast("long").alias("id"), F.coalesce("comp", "id").cast("long").alias("comp"))


def components_propagate(vertices: DataFrame, edges: DataFrame, limit: int = 1000) -> DataFrame:
    """Minimum labels travel along edges, from changed vertices only; as many rounds as the longest shortest path."""
    both = materialize(_both(edges).distinct(), "cc-edges")
    lab = materialize(both.select("win", F.col("a").alias("id"), F.col("a").alias("comp")).distinct(), "cc-labels")
    changed = lab
    for _ in range(limit):
        msg = changed.join(both, (changed.win == both.win) & (changed.id == both.a)).groupBy(both.win, both.b.alias("id")).agg(F.min("comp").alias("m"))
        nxt = materialize(lab.join(msg, ["win", "id"], "left").select("win", "id", F.least("comp", F.coalesce("m", "comp")).alias("comp"), (F.col("m") < F.col("comp")).alias("new")), "cc-labels")
        lab, changed = nxt.drop("new"), nxt.filter("new").drop("new")
        if changed.isEmpty():
            break
    return _finish(vertices, lab)


def _star_step(e: DataFrame, by: list[str], large: bool) -> DataFrame:
    """Large star: link a vertex's neighbours above it to the least that it knows; small star: link it and those below it.

    An aggregation of minima (combined map-side) and a join back, whose hot keys adaptive execution splits; no group is collected."""
    if large:
        n = e.unionByName(e.select(*by, F.col("b").alias("a"), F.col("a").alias("b")))
    else:
        n = e.select(*by, F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    low = n.groupBy(*by, "a").agg(F.min("b").alias("m")).withColumn("m", F.least("a", "m"))
    j = n.join(low, [*by, "a"])
    if large:
        out = j.filter("b > a").select(*by, F.col("b").alias("a"), F.col("m").alias("b"))
    else:
        out = j.select(*by, F.col("b").alias("a"), F.col("m").alias("b")).unionByName(low.select(*by, "a", F.col("m").alias("b")))
    return out.filter("a <> b").distinct()


def star_labels(edges: DataFrame, by: list[str] | None = None, name: str = "cc-star", limit: int = 60) -> DataFrame:
    """(by.., id, comp): the smallest id reachable from each vertex of ``edges`` (by.., a, b); loops and repeats are fine. Rounds grow with
    the logarithm of a component; each is written to the shared folder, and the one before deleted."""
    by = by or []
    e = materialize(edges.filter("a <> b").select(*by, F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), name)
    mark = None
    for _ in range(limit):
        last, e = e, materialize(_star_step(_star_step(e, by, True), by, False), name)
        discard(last)
        r = e.agg(F.count("*"), F.sum(F.xxhash64(*by, "a", "b").cast("decimal(38,0)"))).first()
        if tuple(r) == mark:
            own = e.select(*by, F.col("b").alias("id"), F.col("b").alias("comp")).distinct()
            return e.select(*by, F.col("a").alias("id"), F.col("b").alias("comp")).unionByName(own)
        mark = tuple(r)
    raise RuntimeError("components did not settle")


def components_star(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """Alternating large-star and small-star steps, for large graphs."""
    return _finish(vertices, star_labels(edges, ["win"]))


def components_joins(vertices: DataFrame, edges: DataFrame, limit: int = 1000) -> DataFrame:
    """Plain join dataflow (the form known as inefficient): all (root, vertex) pairs by repeated joins, then the least root."""
    both = materialize(_both(edges).distinct(), "cc-edges")
    reach = materialize(both.select("win", F.col("a").alias("root"), F.col("a").alias("id")).distinct(), "cc-reach")
    front = reach
    for _ in range(limit):
        step = front.join(both, (front.win == both.win) & (front.id == both.a)).select(front.win, "root", F.col("b").alias("id")).distinct()
        front = materialize(step.join(reach, ["win", "root", "id"], "left_anti"), "cc-reach")
        if front.isEmpty():
            break
        reach = materialize(reach.unionByName(front), "cc-reach")
    return _finish(vertices, reach.groupBy("win", "id").agg(F.min("root").alias("comp")))


WAYS = {"grouped": components_grouped, "star": components_star, "propagate": components_propagate, "joins": components_joins}
