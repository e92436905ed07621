"""Snapshot graphs as two DataFrames: the algebra of union, intersection and subtraction, and reduction over a series.

``SiteGraph``: vertices (id, properties...), edges (src, dst, properties...). ``SnapshotSeries``: the same two with a ``snap``
column, one row set for all snapshots; operations on the series are operations on columns, never a loop over graphs.

Users are vertices too: ids of sites are their numbers, those of users ``ue_vertex`` of theirs (below zero). An edge is a connection
(user to site) or a hand-over (site to site)."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sitegraph.operators import windows

V, E = ["id"], ["src", "dst"]
#: Combines a property of two vertices or edges; a function, or one for each property.
Combine = Callable[[Column, Column], Column] | dict[str, Callable[[Column, Column], Column]]


def add(x: Column, y: Column) -> Column:
    return x + y


def ue_vertex(ue: Column) -> Column:
    return -ue.cast("long") - 1


def _with(f: Combine, c: str) -> Callable[[Column, Column], Column]:
    return f.get(c, add) if isinstance(f, dict) else f


def _props(df: DataFrame, keys: list[str]) -> list[str]:
    return [c for c in df.columns if c not in (*keys, "snap")]


def _sides(a: DataFrame, b: DataFrame, keys: list[str], how: str, f: Combine) -> DataFrame:
    """Keys of both sides joined, properties combined where both have them, taken from the one that does elsewhere."""
    l = a.select(*keys, F.struct(*_props(a, keys)).alias("l"))
    r = b.select(*keys, F.struct(*_props(a, keys)).alias("r"))
    out = []
    for c in _props(a, keys):
        x, y = F.col(f"l.{c}"), F.col(f"r.{c}")
        both = _with(f, c)(x, y)
        out.append((both if how == "inner" else F.when(F.col("r").isNull(), x).when(F.col("l").isNull(), y).otherwise(both)).alias(c))
    return l.join(r, keys, how).select(*keys, *out)


@dataclass
class SiteGraph:
    vertices: DataFrame
    edges: DataFrame

    def validate(self) -> None:
        for df, keys in ((self.vertices, V), (self.edges, E)):
            missing = [k for k in keys if k not in df.columns]
            if missing:
                raise ValueError(f"columns {missing} are missing")

    def intersect(self, other: SiteGraph, fv: Combine = add, fe: Combine = add) -> SiteGraph:
        """Common vertices and edges, properties combined by ``fv`` and ``fe``."""
        return SiteGraph(_sides(self.vertices, other.vertices, V, "inner", fv), _sides(self.edges, other.edges, E, "inner", fe))

    def union(self, other: SiteGraph, fv: Combine = add, fe: Combine = add) -> SiteGraph:
        """All vertices and edges, properties combined where common. Sums need no join: a union of rows and one aggregation with
        map-side combining."""

        def both(a: DataFrame, b: DataFrame, keys: list[str], f: Combine) -> DataFrame:
            if f is not add:
                return _sides(a, b, keys, "full_outer", f)
            return a.unionByName(b).groupBy(*keys).agg(*[F.sum(c).alias(c) for c in _props(a, keys)])

        return SiteGraph(both(self.vertices, other.vertices, V, fv), both(self.edges, other.edges, E, fe))

    def subtract(self, other: SiteGraph, fv: Combine | None = None, fe: Combine | None = None) -> SiteGraph:
        """Properties less the other's; keys that the other lacks stay, keys at zero (or below) in every property go. ``fv``, ``fe``: how to
        take one from the other instead of the difference of counters, from null where the other lacks the key."""

        def less(a: DataFrame, b: DataFrame, keys: list[str], f: Combine | None) -> DataFrame:
            vals = _props(a, keys)
            if f is None:
                out = a.select(*keys, *vals).unionByName(b.select(*keys, *[(-F.col(c)).alias(c) for c in vals])).groupBy(*keys).agg(*[F.sum(c).alias(c) for c in vals])
            else:
                r = b.select(*keys, F.struct(*vals).alias("r"))
                out = a.select(*keys, F.struct(*vals).alias("l")).join(r, keys, "left").select(*keys, *[F.when(F.col("r").isNull(), F.col(f"l.{c}")).otherwise(_with(f, c)(F.col(f"l.{c}"), F.col(f"r.{c}"))).alias(c) for c in vals])
            return out.filter(F.greatest(*[F.col(c) for c in vals]) > 0 if len(vals) > 1 else F.col(vals[0]) > 0)

        return SiteGraph(less(self.vertices, other.vertices, V, fv), less(self.edges, other.edges, E, fe))

    def sites_only(self) -> SiteGraph:
        """Sites and hand-overs, without users and their connections."""
        return SiteGraph(self.vertices.filter("id >= 0"), self.edges.filter("src >= 0 and dst >= 0"))

    def subgraph(self, v_pred: Column | None = None, e_pred: Column | None = None) -> SiteGraph:
        """Vertices and edges that satisfy the predicates; an edge also needs both ends."""
        v = self.vertices.filter(v_pred) if v_pred is not None else self.vertices
        e = self.edges.filter(e_pred) if e_pred is not None else self.edges
        if v_pred is not None:
            ids = v.select("id")
            e = e.join(ids.withColumnRenamed("id", "src"), "src", "left_semi").join(ids.withColumnRenamed("id", "dst"), "dst", "left_semi")
        return SiteGraph(v, e)

    def map_vertices(self, **cols: Column) -> SiteGraph:
        return SiteGraph(self.vertices.withColumns(cols), self.edges)

    def map_edges(self, **cols: Column) -> SiteGraph:
        return SiteGraph(self.vertices, self.edges.withColumns(cols))

    def join_vertices(self, df: DataFrame) -> SiteGraph:
        return SiteGraph(self.vertices.join(df, "id", "left"), self.edges)

    def join_edges(self, df: DataFrame) -> SiteGraph:
        return SiteGraph(self.vertices, self.edges.join(df, E, "left"))

    def triplets(self) -> DataFrame:
        v = [c for c in self.vertices.columns if c != "id"]
        end = lambda k: self.vertices.select(F.col("id").alias(k), *[F.col(c).alias(f"{k}_{c}") for c in v])
        return self.edges.join(end("src"), "src").join(end("dst"), "dst")

    def degrees(self) -> DataFrame:
        e = self.edges.select(F.explode(F.array("src", "dst")).alias("id"))
        return e.groupBy("id").agg(F.count("*").alias("degree"))

    def aggregate_messages(self, value: Column, agg) -> DataFrame:
        """Messages from src to dst of every triplet, aggregated at dst."""
        return self.triplets().select(F.col("dst").alias("id"), value.alias("m")).groupBy("id").agg(agg("m").alias("m"))


@dataclass
class SnapshotSeries:
    vertices: DataFrame  # snap, id, ...
    edges: DataFrame  # snap, src, dst, ...

    @classmethod
    def from_records(cls, records: DataFrame) -> SnapshotSeries:
        """The graph of every interval: sites and users with their sums, connections of users to sites, hand-overs between sites.

        Properties vol, n, n_failed of all of them; two shuffles with map-side combining, and the one by user of the hand-overs."""
        from sitegraph.operators.handoffs import handoffs

        agg = [F.sum("vol").alias("vol"), F.count("*").alias("n"), F.sum(F.col("failed").cast("long")).alias("n_failed")]
        r = records.select("snap", F.col("site").cast("long").alias("site"), ue_vertex(F.col("ue")).alias("u"), "vol", "failed")
        v = r.select("snap", F.explode(F.array("site", "u")).alias("id"), "vol", "failed").groupBy("snap", "id").agg(*agg)
        conn = r.groupBy("snap", F.col("u").alias("src"), F.col("site").alias("dst")).agg(*agg)
        h = handoffs(records).select("snap", F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"), F.col("thrpt").alias("vol"), "failed")
        return cls(v, conn.unionByName(h.groupBy("snap", "src", "dst").agg(*agg)))

    def vertex_frame(self) -> DataFrame:
        """Vertices as keyed rows: snap, id, properties."""
        return self.vertices

    def edge_frame(self) -> DataFrame:
        return self.edges

    def sites_only(self) -> SnapshotSeries:
        return SnapshotSeries(self.vertices.filter("id >= 0"), self.edges.filter("src >= 0 and dst >= 0"))

    def map(self, v: Callable[[DataFrame], DataFrame] | None = None, e: Callable[[DataFrame], DataFrame] | None = None) -> SnapshotSeries:
        """A function of the vertex and of the edge frame, for all snapshots at once."""
        return SnapshotSeries(v(self.vertices) if v else self.vertices, e(self.edges) if e else self.edges)

    def subgraph(self, v_pred: Column | None = None, e_pred: Column | None = None) -> SnapshotSeries:
        """``SiteGraph.subgraph`` of every snapshot: an edge needs its predicate and both ends in its own snapshot."""
        v = self.vertices.filter(v_pred) if v_pred is not None else self.vertices
        e = self.edges.filter(e_pred) if e_pred is not None else self.edges
        if v_pred is not None:
            ids = v.select("snap", "id").distinct()
            for end in E:
                e = e.join(ids.withColumnRenamed("id", end), ["snap", end], "left_semi")
        return SnapshotSeries(v, e.select(*self.edges.columns))

    def at(self, snap: int) -> SiteGraph:
        return SiteGraph(self.vertices.filter(F.col("snap") == snap).drop("snap"), self.edges.filter(F.col("snap") == snap).drop("snap"))

    def reduce(self, fv: dict[str, Callable] | None = None, fe: dict[str, Callable] | None = None) -> SiteGraph:
        """All snapshots merged by one aggregation each: sums, or the aggregate that ``fv`` / ``fe`` names for a property (F.max, ...).

        A combine function of two values is given as the aggregate that it is a step of; associative ones without such a form
        go through ``SiteGraph.union`` pair by pair."""
        red = lambda d, keys, f: d.groupBy(*keys).agg(*[(f or {}).get(c, F.sum)(c).alias(c) for c in _props(d, keys)])
        return SiteGraph(red(self.vertices, V, fv), red(self.edges, E, fe))

    def evict(self, before: int) -> SnapshotSeries:
        """Snapshots from ``before`` on; a filter that prunes folders of a series partitioned by snapshot."""
        return SnapshotSeries(self.vertices.filter(F.col("snap") >= before), self.edges.filter(F.col("snap") >= before))

    def window(self, *, size: int, slide: int = 1, last: int | None = None, partial: bool = False) -> SnapshotSeries:
        """Snapshots grouped in windows [w, w + size): a ``win`` column; full windows only unless ``partial``."""
        last = windows.last_snap(self.vertices) if last is None else last
        hi = last if partial else last - size + 1
        starts = F.filter(F.sequence(F.greatest(F.col("snap") - (size - 1), F.lit(0)), F.col("snap")), lambda w: (w % slide == 0) & (w <= hi))
        ex = lambda d: d.withColumn("win", F.explode(starts))
        return SnapshotSeries(ex(self.vertices), ex(self.edges))

    def reduce_by_window(self, *, size: int, slide: int = 1, fv: dict[str, Callable] | None = None, fe: dict[str, Callable] | None = None, inverse: bool = True, method: str | None = None, least: int = 1, last: int | None = None) -> SnapshotSeries:
        """One graph for each full window, with ``cnt`` (snapshots that hold the key, at least ``least``) and the properties reduced.

        Sums have an inverse, so by default a window follows from the last one by adding a snapshot and subtracting one (``differential``).
        Aggregates without one (``fv``, ``fe``; or ``inverse=False``, the form without a subtraction function) recombine the window's
        snapshots. ``slide == size`` is the tumbling, incremental mode: every snapshot is in one window, nothing is subtracted."""
        last = windows.last_snap(self.vertices) if last is None else last
        sides = []
        for d, keys, f in ((self.vertices, V, fv), (self.edges, E, fe)):
            props = _props(d, keys)
            if slide == size or f or not inverse:
                if slide == size:
                    w = d.withColumn("win", (F.floor(F.col("snap") / size) * size).cast("int")).filter(F.col("win") + size - 1 <= last)
                else:
                    w = d.withColumn("win", F.explode(windows.starts(size, last)))
                r = w.groupBy("win", *keys).agg(F.countDistinct("snap").alias("cnt"), *[(f or {}).get(c, F.sum)(c).alias(c) for c in props])
                sides.append(r.filter(F.col("cnt") >= least))
            else:
                sides.append(windows.window_counts(d, keys, size, last, method or "differential", least, sums=props))
        return SnapshotSeries(*[d.filter(F.col("win") % slide == 0) for d in sides])
