"""The engine's queries: a key for every method, variant, baseline, measure and workload, over the given tables."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from sitegraph.functions import curve, extras
from sitegraph.operators import components as cc
from sitegraph.operators import gradients as gr
from sitegraph.operators import handoffs as ho
from sitegraph.operators import hotspots as hs
from sitegraph.operators import radius as ra
from sitegraph.operators import records as rc
from sitegraph.operators import windows as wi
from sitegraph.operators.snapshot import SiteGraph, SnapshotSeries
from sitegraph.plans import measures, placement
from sitegraph.session import materialize, ship, table, work_dir
from sitegraph.sources import adapters as ad
from sitegraph.sources import sinks
from sitegraph.streaming import streams as st

Query = Callable[[SparkSession, str], DataFrame]
K, R2, PARTS, N_SITES, TOP = 3, 9, 8, 100, 20
_Q: dict[str, Query] = {}


def query(name: str):
    def add(fn: Query) -> Query:
        _Q[name] = fn
        return fn

    return add


class Base:
    """The tables that most queries start from, lazily."""

    def __init__(self, spark: SparkSession, sf_dir: str, days: int = 1):
        ship(spark)
        self.spark, self.dir = spark, sf_dir
        self.rec = ad.from_events(spark, sf_dir, days)
        self.sites = ad.lattice(spark)

    @property
    def seen(self) -> DataFrame:
        return ad.seen_sites(self.rec)

    @property
    def load(self) -> DataFrame:
        return rc.site_load(self.rec)

    @property
    def adj(self) -> DataFrame:
        return ad.adjacency(self.sites)

    @property
    def hot(self) -> DataFrame:
        return hs.hot_sites(self.load, N_SITES)

    @property
    def hot_edges(self) -> DataFrame:
        return hs.hotspot_edges(self.hot, self.adj)

    @property
    def last(self) -> int:
        return wi.last_snap(self.rec)

    @property
    def hops(self) -> DataFrame:
        return ho.handoffs(self.rec)

    @property
    def area_records(self) -> DataFrame:
        return ho.to_areas(self.rec, self.sites)

    @property
    def area_hops(self) -> DataFrame:
        return ho.handoffs(self.area_records)


def base(name: str):
    """Register a query of the base tables."""

    def add(fn):
        _Q[name] = lambda spark, sf_dir: fn(Base(spark, sf_dir))
        return fn

    return add


# ---- records, sites, reports ----


@base("records_canonical")
def _(b):
    return b.rec.drop("ts")


@base("failed_records")
def _(b):
    return b.rec.filter("failed").select("rec_id", "ue", "site")


@query("scan_events")
def _(spark, d):
    return table(spark, d, "events").filter(F.col("event_type").like("%ur%") & (F.col("value") > 50)).select("event_id", "value")


@base("site_geometry")
def _(b):
    return b.seen.select("site", "x", "y", "ta", "region")


@base("morton_keys")
def _(b):
    return b.seen.select("site", "sfc")


@base("hilbert_keys")
def _(b):
    return b.seen.select("site", curve.hilbert_key(F.col("x"), F.col("y"), 4).alias("sfc"))


@base("adjacency")
def _(b):
    return ad.adjacency(b.seen)


@base("site_load")
def _(b):
    return b.load


@base("volume_rollup")
def _(b):
    return rc.volume_report(b.rec.join(b.sites, "site"), ["region", "ta", "site"], "rollup")


@base("volume_cube")
def _(b):
    return rc.volume_report(b.rec.join(b.sites, "site"), ["region", "proc"], "cube")


@base("volume_sets")
def _(b):
    b.rec.join(b.sites, "site").createOrReplaceTempView("volume_sets_in")
    return b.spark.sql("SELECT region, snap, proc, sum(vol) AS vol FROM volume_sets_in GROUP BY GROUPING SETS ((region, snap), (proc), ())")


@base("volume_pivot")
def _(b):
    procs = ["click", "error", "purchase", "signup", "view"]
    return b.rec.groupBy("snap").pivot("proc", procs).agg(F.sum("vol"))


@base("active_ues")
def _(b):
    return rc.active_ues(b.area_records.withColumnRenamed("site", "ta"), ["snap", "ta"])


@base("active_ues_approx")
def _(b):
    return rc.active_ues(b.area_records.withColumnRenamed("site", "ta"), ["snap"], approx=True)


@base("load_percentiles")
def _(b):
    return b.rec.groupBy("site").agg(F.expr("percentile_disc(0.5) within group (order by vol)").cast("long").alias("p50"), F.expr("percentile_disc(0.95) within group (order by vol)").cast("long").alias("p95"))


@base("top_sites_per_snapshot")
def _(b):
    w = Window.partitionBy("snap").orderBy(F.desc("vol"), "site")
    return b.load.withColumn("rank", F.row_number().over(w)).filter("rank <= 3").select("snap", "site", "vol", "rank")


@base("load_rank")
def _(b):
    w = Window.partitionBy("snap").orderBy(F.desc("n"))
    return b.load.select("snap", "site", "n", F.rank().over(w).alias("rnk"), F.dense_rank().over(w).alias("dense"))


@base("site_load_moving")
def _(b):
    w = Window.partitionBy("site").orderBy("snap").rangeBetween(-(K - 1), 0)
    return b.load.select("snap", "site", F.sum("vol").over(w).alias("vol"))


@base("busy_hours")
def _(b):
    return b.rec.groupBy(F.hour("ts").alias("hour")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "hour").limit(10)


@base("alarms")
def _(b):
    return rc.alarms(b.load, ["site"]).select("snap", "site", "vol")


@base("last_seen")
def _(b):
    return rc.last_seen(b.rec).join(b.sites.select("site", "ta"), "site").select("ue", "site", "ta")


@base("sessions")
def _(b):
    return rc.sessions(b.rec).select("ue", F.unix_micros(F.col("start").cast("timestamp")).alias("start_us"), F.unix_micros(F.col("end").cast("timestamp")).alias("end_us"), "n")


@base("rank_failures")
def _(b):
    return rc.rank_failures(b.rec, ["site"]).select("site", "n", "n_failed", F.round("lift", 4).alias("lift"))


@query("rank_failures_site_proc")
def _(spark, d):
    """Site and procedure: supplier and priority of the order; a returned line is a failure."""
    li, o = table(spark, d, "lineitem").select("l_orderkey", "l_suppkey", "l_returnflag"), table(spark, d, "orders").select("o_orderkey", "o_orderpriority")
    r = li.join(o, li.l_orderkey == o.o_orderkey).select(F.col("l_suppkey").alias("site"), F.col("o_orderpriority").alias("proc"), (F.col("l_returnflag") == "R").alias("failed"))
    return rc.rank_failures(r, ["site", "proc"]).select("site", "proc", "n", "n_failed", F.round("lift", 4).alias("lift"))


@base("element_stats")
def _(b):
    return rc.element_stats(b.rec, "6 hours").select(F.unix_micros("start").alias("start_us"), "site", "n", "n_ues", "n_failed", "vol")


@base("alarms_by_hour")
def _(b):
    return rc.alarms(rc.hourly_load(b.rec), ["site", "hour"], 1).select("snap", "hour", "site", "vol")


@query("merge_records")
def _(spark, d):
    """Copies of a document as parts of one record: its collectors are the sources."""
    t = table(spark, d, "documents").select(F.md5("text").alias("key"), F.col("doc_id").alias("first_id"), F.col("doc_id").alias("last_id"), "n_chars", F.col("source").alias("reason"))
    return rc.merge_records(t, "key", "first_id", "last_id", "n_chars", "reason")


@query("merge_bearers")
def _(spark, d):
    """Bearers whose parts (lines of an order) come from several collectors; a returned line has a failure reason."""
    li = table(spark, d, "lineitem").select(F.col("l_orderkey").alias("bearer_id"), F.col("l_shipdate").alias("start"), F.expr("l_shipdate + make_dt_interval(l_linenumber)").alias("end"), F.col("l_quantity").cast("long").alias("vol"), F.when(F.col("l_returnflag") == "R", F.concat(F.lit("line-"), F.col("l_linenumber").cast("string"))).alias("reason"))
    return rc.merge_records(li, "bearer_id", "start", "end", "vol", "reason").select("bearer_id", F.datediff("start", F.lit("1990-01-01").cast("date")).alias("start"), F.datediff("end", F.lit("1990-01-01").cast("date")).alias("end"), "vol", "reason", "n_parts")


def _flows(spark, d):
    li, o = table(spark, d, "lineitem"), table(spark, d, "orders")
    flows = li.join(o, li.l_orderkey == o.o_orderkey).select(F.col("o_custkey").alias("ue"), F.col("l_shipdate").alias("t")).groupBy("ue", "t").agg(F.count("*").alias("n")).select(F.concat_ws("/", "ue", F.date_format("t", "yyyyMMdd")).alias("flow_id"), "ue", "t")
    bearers = o.select(F.col("o_orderkey").alias("bearer_id"), F.col("o_custkey").alias("ue"), F.col("o_orderdate").alias("start"), (F.col("o_orderdate") + F.expr("interval 30 days")).alias("end"))
    return flows, bearers


@query("attach_flows_interval")
def _(spark, d):
    return rc.attach_flows(*_flows(spark, d), how="interval").select("flow_id", "bearer_id")


@query("attach_flows_asof")
def _(spark, d):
    return rc.attach_flows(*_flows(spark, d), how="asof").select("flow_id", "bearer_id")


@query("bearer_star")
def _(spark, d):
    r = ad.from_orders(spark, d)
    s = table(spark, d, "supplier").select(F.col("s_suppkey").alias("site"), F.col("s_nationkey").alias("area"))
    c = table(spark, d, "customer").select(F.col("c_custkey").alias("ue"), F.col("c_mktsegment").alias("segment"))
    return r.select("site", "ue", "vol").join(s, "site").join(c, "ue").groupBy("area", "segment").agg(F.sum("vol").alias("vol"), F.count("*").alias("n"))


@query("order_handoffs")
def _(spark, d):
    ship(spark)
    h = ho.handoffs(ad.from_orders(spark, d))
    return h.groupBy("src", "dst").agg(F.count("*").alias("n"), F.countDistinct("ue").alias("n_ues")).filter("n_ues > 1")


@query("roaming_share")
def _(spark, d):
    r = ad.from_orders(spark, d).select("site", "ue")
    s = table(spark, d, "supplier").select(F.col("s_suppkey").alias("site"), F.col("s_nationkey").alias("area"))
    c = table(spark, d, "customer").select(F.col("c_custkey").alias("ue"), F.col("c_nationkey").alias("home"))
    return r.join(s, "site").join(c, "ue").agg(F.count("*").alias("n"), F.sum((F.col("area") != F.col("home")).cast("long")).alias("n_roaming"))


@base("ues_failing_semi")
def _(b):
    return b.rec.select("ue").distinct().join(b.rec.filter("failed and vol > 9000").select("ue"), "ue", "left_semi")


@base("ues_static_anti")
def _(b):
    return b.rec.select("ue").distinct().join(b.hops.select("ue"), "ue", "left_anti")


# ---- graph algebra ----


def _half(b, lo, hi):
    h = b.hops.filter((F.col("snap") >= lo) & (F.col("snap") < hi))
    e = h.groupBy("src", "dst").agg(F.count("*").alias("n"))
    return SiteGraph(e.select(F.col("src").alias("id"), "n").groupBy("id").agg(F.sum("n").alias("n")), e)


@base("graph_union_counts")
def _(b):
    return _half(b, 0, 15).union(_half(b, 15, 30)).edges


@base("graph_intersect")
def _(b):
    return _half(b, 0, 15).intersect(_half(b, 15, 30)).edges


@base("graph_subtract")
def _(b):
    return _half(b, 0, 15).subtract(_half(b, 15, 30)).edges


@base("hot_edges_intersect")
def _(b):
    e = b.hot_edges
    return e.filter("snap = 3").select("a", "b").intersect(e.filter("snap = 4").select("a", "b"))


@base("hot_sites_except")
def _(b):
    h = b.hot
    return h.filter("snap = 3").select("site").exceptAll(h.filter("snap = 4").select("site"))


@base("degrees")
def _(b):
    return _half(b, 0, b.last + 1).degrees()


@base("triplet_messages")
def _(b):
    return _half(b, 0, b.last + 1).aggregate_messages(F.col("n") * F.col("src_n"), F.sum)


def _series(b):
    return SnapshotSeries.from_records(b.rec)


@base("graph_union_max")
def _(b):
    return _half(b, 0, 15).union(_half(b, 15, 30), fe=F.greatest).edges


@base("graph_subtract_presence")
def _(b):
    """Subtraction by a function: an edge's count where the other graph lacks it, nothing where it has it."""
    return _half(b, 0, 15).subtract(_half(b, 15, 30), fe=lambda x, y: x - x).edges


@base("series_vertices")
def _(b):
    return _series(b).vertex_frame()


@base("series_edges")
def _(b):
    return _series(b).edge_frame()


@base("series_triplets")
def _(b):
    return _series(b).at(4).triplets().select("src", "dst", "n", "src_vol", "dst_vol")


@base("series_subgraph")
def _(b):
    """Busy vertices and the unfailed edges between them, in every snapshot."""
    return _series(b).subgraph(F.col("vol") > 8_000, F.col("n_failed") == 0).edge_frame().select("snap", "src", "dst", "n")


@base("series_properties")
def _(b):
    """Properties mapped and joined: mean volume of a site, its area, whether an edge stays in the area."""
    ta = b.sites.select(F.col("site").cast("long").alias("id"), "ta")
    g = _series(b).sites_only().at(5).map_vertices(mean=F.floor(F.col("vol") / F.col("n"))).join_vertices(ta)
    pairs = ra.radius_pairs(b.sites, 2).select(F.col("origin").cast("long").alias("src"), F.col("target").cast("long").alias("dst"), "d2")
    g = g.map_edges(bad=F.col("n_failed") > 0).join_edges(pairs)
    return g.triplets().select("src", "dst", "n", "bad", "d2", "src_mean", "src_ta", "dst_ta")


@base("series_reduce")
def _(b):
    return _series(b).reduce(fv={"vol": F.max}).vertices


@base("series_reduce_edges")
def _(b):
    return _series(b).reduce().edges


@base("series_windows")
def _(b):
    """Enumeration of windows of 4 snapshots every 2: vertices and edges in each."""
    w = _series(b).sites_only().window(size=4, slide=2, last=b.last)
    v, e = (d.groupBy("win").agg(F.count("*").alias(c)) for d, c in ((w.vertices, "n_vertices"), (w.edges, "n_edges")))
    return v.join(e, "win").select(F.col("win").cast("int").alias("win"), "n_vertices", "n_edges")


@base("series_tumbling")
def _(b):
    return _series(b).sites_only().reduce_by_window(size=5, slide=5, last=b.last).edges


for _m in wi.METHODS:
    _Q[f"series_sliding_{_m}"] = lambda s, d, m=_m: (lambda b: _series(b).sites_only().reduce_by_window(size=K, method=m, least=K, last=b.last).vertices)(Base(s, d))


@base("series_sliding_any")
def _(b):
    """Cumulative graph of each window: keys present in any of its snapshots, by a union and a subtraction a slide."""
    return _series(b).sites_only().reduce_by_window(size=K, last=b.last).edges


@base("series_sliding_max")
def _(b):
    """Reduction without an inverse: the window's snapshots are recombined."""
    return _series(b).sites_only().reduce_by_window(size=K, fv={"vol": F.max}, last=b.last).vertices


@base("series_evicted")
def _(b):
    return _series(b).evict(25).vertex_frame().groupBy("snap").agg(F.count("*").alias("n_vertices"), F.sum("vol").alias("vol"))


# ---- hotspots ----


@base("hot_sites")
def _(b):
    return b.hot


@base("hotspot_edges")
def _(b):
    return b.hot_edges


for _way in cc.WAYS:
    _Q[f"hotspot_components_{_way}"] = lambda s, d, w=_way: (lambda b: hs.snapshot_components(materialize(b.hot, "hot"), materialize(b.hot_edges, "hot-edges"), w))(Base(s, d))
for _m in wi.METHODS:
    _Q[f"persistent_{_m}_k3"] = lambda s, d, m=_m: (lambda b: hs.persistent_edges(b.hot_edges, K, b.last, m))(Base(s, d))


@base("persistent_components_k3")
def _(b):
    return hs.persistent_hotspots(b.hot, b.hot_edges, K, b.last)


@base("persistent_2of3")
def _(b):
    return hs.persistent_edges(b.hot_edges, K, b.last, "differential", 2)


@base("hotspot_union")
def _(b):
    return hs.hotspot_union(b.hot, b.hot_edges, K, b.last)


@base("hot_sites_fixed")
def _(b):
    return hs.hot_sites(b.load, N_SITES, threshold=20_000)


@base("hot_sites_profile")
def _(b):
    return hs.hot_sites(rc.hourly_load(b.rec), N_SITES, threshold="profile")


@base("hotspot_failrate")
def _(b):
    return hs.hot_sites(b.load, N_SITES, "failures")


@base("hotspot_signals")
def _(b):
    return hs.hot_sites(b.load, N_SITES, "n")


@base("hotspot_tracking")
def _(b):
    return hs.track_hotspots(materialize(hs.snapshot_components(b.hot, b.hot_edges), "comps"))


@base("hotspot_fates")
def _(b):
    return hs.fates(materialize(hs.snapshot_components(b.hot, b.hot_edges), "comps")).groupBy("fate").agg(F.count("*").alias("n"))


# ---- hand-overs and sequences ----


@base("handoffs")
def _(b):
    return b.hops.select("ue", "hop_no", "src", "dst", "snap", "failed")


@base("handoff_matrix")
def _(b):
    return b.hops.groupBy("src", "dst").agg(F.count("*").alias("n"), F.countDistinct("ue").alias("n_ues"), F.sum(F.col("failed").cast("long")).alias("n_failed"))


@base("handoff_failures")
def _(b):
    return ho.handoff_failures(b.hops, b.sites)


@base("paths_singlepass")
def _(b):
    return ho.count_sequences(ho.paths_singlepass(b.area_hops))


@base("paths_iterative")
def _(b):
    return ho.count_sequences(ho.paths_iterative(b.area_hops)[0])


def _incremental(b):
    hops = b.area_hops.select("ue", "hop_no", "src", "dst", "snap", "failed")
    path = work_dir(b.spark, "hops")
    hops.repartition("snap").write.partitionBy("snap").parquet(path)  # a sub-window reads its own snapshots
    return ho.paths_incremental(b.spark.read.schema(hops.schema).parquet(path), b.last + 1, 5)


@base("paths_incremental")
def _(b):
    return ho.count_sequences(_incremental(b))


@base("paths_split_naive_w10")
def _(b):
    return ho.count_sequences(ho.paths_split_naive(b.area_hops, 10))


@base("missed_sequences")
def _(b):
    h = materialize(b.area_hops, "hops")
    return measures.sequence_error(ho.count_sequences(ho.paths_split_naive(h, 10)), ho.count_sequences(ho.paths_singlepass(h)), ["seq", "len"])


@base("paths_prefix")
def _(b):
    return ho.paths_prefix(b.area_records, 10).select("win", "ue", "seq")


@base("paths_maximal")
def _(b):
    return ho.paths_maximal(b.area_hops, 10).select("win", "ue", "seq")


@base("popular_sequences")
def _(b):
    return ho.popular_sequences(ho.count_sequences(ho.paths_singlepass(b.area_hops)), TOP)


@base("popular_sequences_by_window")
def _(b):
    """Top five of each window of ten snapshots, sequences inside the window."""
    h = b.area_hops.withColumn("win", F.floor(F.col("snap") / 10).cast("int"))
    return ho.popular_sequences(ho.count_sequences(ho.paths_singlepass(h, by=["win"]), ["win"]), 5, ["win"])


@base("popular_sequences_site2")
def _(b):
    return ho.popular_sequences(ho.count_sequences(ho.paths_singlepass(b.hops, 2)), TOP)


for _m in ("lists", "edges", "ringbuffer"):
    _Q[f"sliding_sequences_{_m}"] = lambda s, d, m=_m: (lambda b: ho.sliding_sequences(b.area_hops, K, b.last, m))(Base(s, d))


@base("failing_sequences")
def _(b):
    return ho.failing_sequences(ho.paths_singlepass(b.area_hops))


@base("ping_pong")
def _(b):
    return ho.ping_pong(b.hops)


@base("ping_pong_within_day")
def _(b):
    return ho.ping_pong(b.hops, "1 day")


@base("unexpected_hops")
def _(b):
    return ho.unexpected_hops(b.hops, b.adj)


@base("ue_path")
def _(b):
    return ho.ue_path(b.hops, 7, end="2024-01-11 00:00:00").select("ue", "hop_no", "src", "dst")


@base("sequence_metric")
def _(b):
    return ho.sequence_metric(b.area_hops)


@query("role_sequences")
def _(spark, d):
    ship(spark)
    return ho.count_sequences(ho.paths_singlepass(ho.handoffs(ad.from_conversations(spark, d))))


# ---- radius, gradients, roll-up ----


@base("radius_direct")
def _(b):
    return ra.radius_pairs(b.seen, R2)


@base("radius_naive")
def _(b):
    return ra.radius_naive(b.seen, R2)


@base("radius_hops")
def _(b):
    return ra.radius_hops(b.sites, b.adj, R2)[0]


@query("radius_scatter")
def _(spark, d):
    return ra.radius_pairs(ad.from_embeddings(spark, d), 2500)


for _m in ("direct", "hops", "naive"):
    _Q[f"gradients_{_m}"] = lambda s, d, m=_m: (lambda b: gr.traffic_gradients(b.hops, b.sites, R2, m, preaggregate=False, adj=b.adj))(Base(s, d))


@base("gradients_preagg")
def _(b):
    return gr.traffic_gradients(b.hops, b.sites, R2)


@base("gradients_towards")
def _(b):
    return gr.traffic_gradients(b.hops, b.sites, R2, direction="towards")


@base("gradients_normalised")
def _(b):
    return gr.traffic_gradients(b.hops, b.sites, R2, normalise=True)


@base("top_gradients")
def _(b):
    return gr.top_gradients(gr.traffic_gradients(b.hops, b.sites, R2)).select("snap", "site", "rank")


@base("flash_crowds")
def _(b):
    return gr.flash_crowds(b.load)


def _areas(b, level):
    return ra.spatial_rollup(b.sites, b.hops, b.sites.select("site", F.col(level).alias("cc")), [F.count("*").alias("n_sites")], [F.count("*").alias("n")])


@base("area_handoffs_ta")
def _(b):
    return _areas(b, "ta")[1]


@base("area_handoffs_region")
def _(b):
    return _areas(b, "region")[1]


@base("spatial_rollup")
def _(b):
    a = b.sites.select("site", F.col("ta").alias("cc"))
    return ra.spatial_rollup(b.load, b.hops, a, [F.sum("vol").alias("vol"), F.countDistinct("site").alias("n_sites")], [F.count("*").alias("n")])[0]


# ---- placement and measures ----


def _report(b, edges, strategies=tuple(x for x in placement.STRATEGIES if x != "greedy_cut")):
    return placement.placement_report(materialize(edges, "edges"), materialize(b.sites, "sites"), PARTS, strategies)


@base("placement_report_greedy")
def _(b):
    """The sequential greedy cut over neighbouring sites; its order of choice has no SQL form."""
    return _report(b, b.adj.select(F.col("a").alias("src"), F.col("b").alias("dst")), ("greedy_cut",))


def _placed(b, strategy):
    """Hand-overs co-partitioned by their part, in a bucketed table sorted by user."""
    placed = placement.place_hops(b.hops, materialize(b.sites, "sites"), strategy, PARTS)
    return placement.save_copartitioned(placed, f"placed_{strategy}_{uuid.uuid4().hex[:8]}", "part", PARTS, ["ue", "hop_no"])


PLACED = ("balanced", "grid2d", "hash", "morton", "hilbert")
for _m in PLACED:
    _Q[f"placement_sequences_{_m}"] = lambda s, d, m=_m: ho.count_sequences(placement.paths_placed(_placed(Base(s, d), m))[0])


@base("placement_crossings")
def _(b):
    """Messages of the sequence search that cross parts, by strategy, over all hand-overs and over short ones."""
    near = ra.radius_pairs(b.sites, R2).select(F.col("origin").alias("src"), F.col("target").alias("dst"))
    hops, sites, out = materialize(b.hops.drop("t_leave", "t_arrive"), "hops"), materialize(b.sites, "sites"), None
    short = hops.join(near, ["src", "dst"], "left_semi")
    for what, h in (("all", hops), ("short", short)):
        for m in PLACED:
            r = placement.paths_placed(placement.place_hops(h, sites, m, PARTS))[1].agg(F.count("*").alias("crossed")).select(F.lit(what).alias("hops"), F.lit(m).alias("strategy"), "crossed")
            out = r if out is None else out.unionByName(r)
    return out


@base("site_routing")
def _(b):
    return placement.routing_table(b.seen, PARTS)


@base("distributed_load")
def _(b):
    """Rows moved by ranges of the curve and indexed by site within parts; the sums do not depend on it."""
    r = placement.index_edges(placement.distribute(b.hops.join(b.sites.select(F.col("site").alias("src"), "sfc"), "src"), "sfc", PARTS))
    return r.groupBy("src").agg(F.count("*").alias("n"), F.sum("thrpt").alias("vol"))


@base("messages_per_round")
def _(b):
    """Messages of each superstep of the iterative search, up to sequences of five areas."""
    sent = ho.paths_iterative(b.area_hops, 5)[1]
    return b.spark.createDataFrame([(k + 1, n) for k, n in enumerate(sent)], "round int, messages long")


@base("joins_per_broadcast")
def _(b):
    """Joins that a broadcast within the radius takes: one directly, as many as its rounds by hops."""
    sites, adj = materialize(b.sites, "sites"), materialize(b.adj, "adj")
    rows = []
    for r2 in (2, 9, 25):
        rows.append((r2, measures.joins_per_broadcast(ra.radius_pairs(sites, r2)), ra.radius_hops(sites, adj, r2)[1]))
    return b.spark.createDataFrame(rows, "r2 int, direct int, hops int")


@base("placement_report_adjacency")
def _(b):
    return _report(b, b.adj.select(F.col("a").alias("src"), F.col("b").alias("dst")))


@base("placement_report_shorthops")
def _(b):
    near = ra.radius_pairs(b.sites, R2)
    return _report(b, b.hops.join(near, (F.col("src") == near.origin) & (F.col("dst") == near.target)).groupBy("src", "dst").agg(F.count("*").alias("n")).select("src", "dst"))


@base("placement_report_handoffs")
def _(b):
    return _report(b, b.hops.select("src", "dst").distinct())


@base("cross_messages_hops")
def _(b):
    out = None
    for s in ("morton", "hilbert", "hash"):
        r = placement.cross_messages(placement.edge_parts(b.hops.select("src", "dst"), b.sites, s, PARTS)).select(F.lit(s).alias("strategy"), "n_edges", "cross")
        out = r if out is None else out.unionByName(r)
    return out


@base("ops_per_slide")
def _(b):
    """Graph operations of a slide, counted: joins in the plan of chained intersections; signed rows that the differential form makes of
    a row (its union and its subtraction)."""
    e = materialize(b.hot_edges, "hot-edges")
    n, rows = e.count(), []
    for k in range(2, 11):
        joins = measures.logical_nodes(wi.window_counts(e, ["a", "b"], k, 29, "pairwise", unique=True), "Join")
        rows.append((k, joins, wi.signed_rows(e, ["a", "b"], k, []).count() // max(1, n)))
    return b.spark.createDataFrame(rows, "k int, pairwise int, differential int")


# ---- a graph without space; the general surface ----


@query("page_degrees")
def _(spark, d):
    e = ad.page_edges(spark, d)
    return e.groupBy("src").agg(F.count("*").alias("n_links"), F.countDistinct("dst").alias("n_targets"))


@query("page_components")
def _(spark, d):
    """Vertices are host names; their numbers are hashes, of which two names with one number are refused."""
    ship(spark)
    e = materialize(ad.page_edges(spark, d).distinct(), "pages").select(F.lit(0).alias("win"), F.col("src").alias("a"), F.col("dst").alias("b"))
    ids = materialize(e.select(F.explode(F.array("a", "b")).alias("name")).distinct().withColumn("id", F.xxhash64("name")), "page-ids")
    if not ids.groupBy("id").count().filter("count > 1").isEmpty():
        raise RuntimeError("two names have one hash")
    k = lambda c: ids.select(F.col("name").alias(c), F.col("id").alias(f"{c}_id"))
    e = e.join(k("a"), "a").join(k("b"), "b").select("win", F.col("a_id").alias("a"), F.col("b_id").alias("b"))
    c = cc.components_star(ids.select(F.lit(0).alias("win"), "id"), e)
    return c.join(ids, "id").groupBy("comp").agg(F.min("name").alias("first_host"), F.count("*").alias("n")).select("first_host", "n")


@query("path_strings")
def _(spark, d):
    p = F.split(F.regexp_replace("url", r"^https?://[^/]+/", ""), "/")
    return table(spark, d, "pages").select("page_id", F.concat_ws(">", F.slice(p, 1, 2)).alias("path"), F.size(p).alias("depth"))


@query("props_map")
def _(spark, d):
    return extras.props_map(table(spark, d, "events"))


@base("sql_hotspots")
def _(b):
    extras.register_views(b.spark, b.rec, b.sites, b.adj, b.hops)
    return b.spark.sql("WITH l AS (SELECT snap, site, sum(vol) AS vol FROM records GROUP BY snap, site), t AS (SELECT snap, sum(vol) AS t FROM l GROUP BY snap) SELECT s.region, count(*) AS n_hot FROM l JOIN t USING (snap) JOIN sites s USING (site) WHERE vol * 100 > t GROUP BY s.region")


@base("udtf_disc_cells")
def _(b):
    extras.register(b.spark)
    b.seen.createOrReplaceTempView("disc_sites")
    return b.spark.sql("SELECT site, cx, cy FROM disc_sites, LATERAL disc_cells(x, y, 2, 3)")


@base("udaf_gradient")
def _(b):
    return b.load.groupBy("site").agg(F.round(extras.weighted_mean(F.col("vol").cast("double"), F.col("n").cast("double")), 3).alias("vol_by_n"))


@base("sink_roundtrip")
def _(b):
    out = None
    for fmt in ("parquet", "orc", "json", "csv"):
        r = sinks.roundtrip(b.load, fmt).select(F.lit(fmt).alias("fmt"), "snap", "site", "vol")
        out = r if out is None else out.unionByName(r)
    return out.groupBy("fmt").agg(F.count("*").alias("n"), F.sum("vol").alias("vol"))


# ---- streams, closed windows only ----


def _feed(b, df=None, late=0):
    """A feed of a file an interval, read in micro-batches of some files."""
    df = b.rec if df is None else df
    return st.read_feed(b.spark, st.as_files(df, late=late), df.schema)


def _day(c):
    return F.datediff(c, F.lit(ad.EPOCH)).cast("int")


def _closed_load(b, r):
    return r.select(_day(F.col("start")).alias("snap"), "site", "vol", "n").filter(F.col("snap") <= b.last - 2)


@base("stream_site_load")
def _(b):
    return _closed_load(b, st.run_to_end(st.site_load(_feed(b))))


@base("stream_restarted_load")
def _(b):
    """Half of the feed, a stop, the other half from the checkpoint."""
    half, base = F.col("snap") < 15, work_dir(b.spark, "stream")
    path = st.as_files(b.rec.filter(half))
    st.run_reported(st.site_load(st.read_feed(b.spark, path, b.rec.schema)), base)
    st.as_files(b.rec.filter(~half), path=path)
    return _closed_load(b, st.run_reported(st.site_load(st.read_feed(b.spark, path, b.rec.schema)), base)[0])


@base("stream_late_load")
def _(b):
    """Every second interval comes two files late, within the watermark's delay."""
    return _closed_load(b, st.run_to_end(st.site_load(_feed(b, late=2), delay="4 days"))).filter(F.col("snap") <= b.last - 6)


@base("stream_area_load")
def _(b):
    r = st.run_to_end(st.area_load(_feed(b), b.sites))
    return r.select(_day(F.col("start")).alias("snap"), "ta", "vol", "n").filter(F.col("snap") <= b.last - 2)


@base("stream_preceding")
def _(b):
    """Failed records and the same user's records in the six hours before, two feeds joined."""
    return st.run_to_end(st.preceding(_feed(b, b.rec.filter("failed")), _feed(b, b.rec.filter("not failed"))))


@base("stream_components")
def _(b):
    both = b.hot_edges.unionByName(b.hot.select("snap", F.col("site").alias("a"), F.col("site").alias("b")))
    return st.hotspot_components(_feed(b, both))


@base("stream_sliding_load")
def _(b):
    r = st.run_to_end(st.site_load(_feed(b), "3 days", "1 day"))
    r = r.select((_day(F.col("start"))).alias("win"), "site", "vol", "n")
    return r.filter((F.col("win") >= 0) & (F.col("win") <= b.last - 4))


@base("stream_sessions")
def _(b):
    r = st.run_to_end(st.sessions(_feed(b)))
    return r.filter(_day(F.col("end")) <= b.last - 2).select("ue", F.unix_micros("start").alias("start_us"), "n")


@base("stream_dedupe")
def _(b):
    twice = b.rec.unionByName(b.rec.filter("site % 2 = 0"))
    return st.run_to_end(st.dedupe(_feed(b, twice))).groupBy("snap").agg(F.count("*").alias("n"), F.sum("vol").alias("vol"))


@base("stream_persistent_edges")
def _(b):
    return st.run_to_end(st.persistent_edges(_feed(b, b.hot_edges), K))


def _stream_paths(b, late=0, delay="1 day"):
    r = b.area_records.select("ue", "site", "ts", "rec_id", "snap")
    return st.run_to_end(st.paths(_feed(b, r, late), delay=delay))


@base("stream_paths")
def _(b):
    """Sequences that the watermark has passed: all that end two days before the last."""
    return ho.count_sequences(_stream_paths(b).filter(F.col("last_snap") <= b.last - 2))


@base("stream_paths_late")
def _(b):
    return ho.count_sequences(_stream_paths(b, 2, "4 days").filter(F.col("last_snap") <= b.last - 6))


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Flagship: persistent hotspot edges, K = 3 snapshots of five days, by differential updates."""
    b = Base(spark, sf_dir, days=5)
    return hs.persistent_edges(b.hot_edges, K, b.last, "differential")


def queries() -> dict[str, Query]:
    return dict(_Q)
