"""Worked examples, equivalences, negative baselines and plans of the engine."""

import os

import duckdb
import pytest
from conftest import rows
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from sitegraph.functions import curve
from sitegraph.operators import components as cc
from sitegraph.operators import gradients as gr
from sitegraph.operators import handoffs as ho
from sitegraph.operators import hotspots as hs
from sitegraph.operators import radius as ra
from sitegraph.operators import records as rc
from sitegraph.operators import windows as wi
from sitegraph.operators.snapshot import SiteGraph, SnapshotSeries
from sitegraph.plans import catalogue, measures, oracles, placement
from sitegraph.sources import adapters as ad
from sitegraph.streaming import streams as st

SF = "/root/testdata/sf0.001"


def edges(spark, hot):
    out = [(t, a, b) for t, s in enumerate(hot) for a in s for b in s if a < b]
    return spark.createDataFrame(out, "snap int, a int, b int"), spark.createDataFrame([(t, s) for t, x in enumerate(hot) for s in x], "snap int, site int")


def test_counting_windows(spark):
    e, h = edges(spark, [{1, 2}, {1, 2, 3}, {1, 2}])
    counts = rows(wi.window_counts(e, ["a", "b"], 3, 2, "differential", 1), "a", "b", "cnt")
    assert counts == [(1, 2, 3), (1, 3, 1), (2, 3, 1)]
    assert rows(hs.persistent_hotspots(h, e, 3, 2)) == [(0, 1, 1), (0, 2, 1)]
    assert rows(hs.hotspot_union(h, e, 3, 2)) == [(0, 1, 1), (0, 2, 1), (0, 3, 1)]
    e, h = edges(spark, [{1, 2}, {1, 2, 3}, {1, 2}, {2, 3}])
    assert rows(hs.persistent_edges(e, 3, 3).filter("win_start = 1")) == []
    assert rows(hs.persistent_sites(h, 3, 3).filter("win_start = 1")) == [(1, 2)]
    assert rows(hs.persistent_edges(e, 3, 3, least=2).filter("win_start = 1")) == [(1, 1, 2), (1, 2, 3)]


def test_gap_breaks_persistence(spark):
    e, _ = edges(spark, [{1, 2}, set(), {1, 2}, {1, 2}])
    for m in wi.METHODS:
        assert rows(hs.persistent_edges(e, 3, 3, m)) == []
        assert rows(hs.persistent_edges(e, 2, 3, m)) == [(2, 1, 2)]
    assert rows(hs.persistent_edges(e, 5, 3)) == []


@pytest.mark.parametrize("k", [1, 2, 3, 5])
def test_window_methods_agree(spark, k):
    b = catalogue.Base(spark, SF, 5)
    e, last = b.hot_edges.cache(), b.last
    base = rows(wi.window_counts(e, ["a", "b"], k, last, "pairwise"))
    for m in ("differential", "frame", "ringbuffer"):
        assert rows(wi.window_counts(e, ["a", "b"], k, last, m)) == base
    assert rows(wi.window_counts(e, ["a", "b"], k, last, "differential", 1)) == rows(wi.window_counts(e, ["a", "b"], k, last, "ringbuffer", 1))


PATHS = [(1, [1, 2, 3]), (2, [1, 2, 3]), (3, [2, 3, 1, 2])]


def records(spark, paths, day=lambda i: i):
    out = [(u * 100 + i, u, s, day(i), i, 10, False) for u, p in paths for i, s in enumerate(p)]
    d = spark.createDataFrame(out, "rec_id long, ue long, site int, snap int, h int, vol long, failed boolean")
    return d.withColumn("ts", F.expr("timestamp_ntz'2024-01-01 00:00:00' + make_interval(0, 0, 0, 0, h)"))


def test_paths(spark):
    h = ho.handoffs(records(spark, PATHS))
    c = {r["seq"]: r["n_ues"] for r in ho.count_sequences(ho.paths_singlepass(h)).collect()}
    assert c == {"1>2": 3, "2>3": 3, "3>1": 1, "1>2>3": 2, "2>3>1": 1, "3>1>2": 1}
    single = rows(ho.paths_singlepass(h), "ue", "hop_no", "seq")
    it, sent = ho.paths_iterative(h)
    assert rows(it, "ue", "hop_no", "seq") == single and sent == [7, 4]
    for part in (1, 2, 3):
        assert rows(ho.paths_incremental(h, 4, part), "ue", "hop_no", "seq") == single
    naive = rows(ho.paths_split_naive(h, 2).filter("len = 3"), "seq")
    assert naive == [("3>1>2",)]
    with pytest.raises(ValueError):
        ho.paths_incremental(h, 2, 3)
    maximal = [r[2] for r in rows(ho.paths_maximal(h, 10), "win", "ue", "seq")]
    assert maximal == ["1>2>3", "1>2>3", "2>3>1>2"]
    prefix = [r[1] for r in rows(ho.paths_prefix(records(spark, PATHS), 10), "ue", "seq")]
    assert sorted(prefix) == ["1>2", "1>2", "1>2>3", "1>2>3", "2>3", "2>3>1"]
    for k in (1, 2, 3):
        a = rows(ho.sliding_sequences(h, k, 3, "lists"))
        assert a == rows(ho.sliding_sequences(h, k, 3, "ringbuffer")) == rows(ho.sliding_sequences(h, k, 3, "edges"))


def test_ping_pong(spark):
    h = ho.handoffs(records(spark, [(4, [1, 2, 1]), (5, [1, 1, 2])]))
    assert rows(ho.ping_pong(h)) == [(1, 2, 1)]
    assert rows(h.filter("ue = 5"), "src", "dst") == [(1, 2)]


def layout(spark, pts):
    return spark.createDataFrame([(i + 1, x, y) for i, (x, y) in enumerate(pts)], "site int, x int, y int")


def test_gradient(spark):
    s = layout(spark, [(0, 0), (1, 0), (-2, 0), (3, 4), (6, 0)])
    h = ho.handoffs(records(spark, [(1, [1, 2])]))
    g = {r["site"]: r["gradient"] for r in gr.traffic_gradients(h, s, 25).collect()}
    assert g == {2: 10.0, 3: -5.0, 4: 1.2}
    g = {r["site"]: r["gradient"] for r in gr.traffic_gradients(h, s, 25, direction="towards").collect()}
    assert g == {2: 10.0, 3: 0.0, 4: 1.2}
    g = {r["site"]: r["gradient"] for r in gr.traffic_gradients(h, s, 25, normalise=True).collect()}
    assert g == {2: 1.0, 3: -1.0, 4: 0.6}


def test_radius(spark):
    s = layout(spark, [(0, 0), (1, 0), (3, 0)])
    adj = ad.adjacency(s, 1)
    assert rows(ra.radius_pairs(s, 9).filter("origin = 1"), "target") == [(2,), (3,)]
    assert rows(ra.radius_hops(s, adj, 9)[0].filter("origin = 1"), "target") == [(2,)]
    lat = ad.lattice(spark).cache()
    direct = rows(ra.radius_pairs(lat, 9))
    hops, rounds = ra.radius_hops(lat, ad.adjacency(lat), 9)
    assert rounds * 3 > measures.joins_per_broadcast(ra.radius_pairs(lat, 9)) == 1
    assert len(direct) == 2116 and direct == rows(ra.radius_naive(lat, 9)) == rows(hops, "origin", "target", "d2")



def test_rollup(spark):
    s = spark.createDataFrame([(1,), (2,), (3,), (9,)], "site int")
    e = spark.createDataFrame([(1, 2), (1, 2), (2, 3), (3, 1), (9, 1)], "src int, dst int")
    area = spark.createDataFrame([(1, 0), (2, 0), (3, 1)], "site int, cc int")
    v, r = ra.spatial_rollup(s, e, area, [F.count("*").alias("n")], [F.count("*").alias("n")])
    assert rows(r) == [(-1, 0, 1), (0, 0, 2), (0, 1, 1), (1, 0, 1)] and rows(v) == [(-1, 1), (0, 2), (1, 1)]


def graph(spark, v, e):
    return SiteGraph(spark.createDataFrame(v, "id int, n long"), spark.createDataFrame(e, "src int, dst int, n long"))


def test_algebra(spark):
    a, b = graph(spark, [(1, 1), (2, 1)], [(1, 2, 1)]), graph(spark, [(2, 2), (3, 1)], [(2, 3, 1)])
    u = a.union(b)
    assert rows(u.vertices) == [(1, 1), (2, 3), (3, 1)] and rows(u.edges) == [(1, 2, 1), (2, 3, 1)]
    i = a.intersect(b)
    assert rows(i.vertices) == [(2, 3)] and rows(i.edges) == []
    back = u.subtract(b)
    assert rows(back.vertices) == rows(a.vertices) and rows(back.edges) == rows(a.edges)
    assert rows(u.subgraph(F.col("id") > 1).edges, "src", "dst", "n") == [(2, 3, 1)]
    assert rows(u.degrees()) == [(1, 1), (2, 2), (3, 1)]


def test_algebra_by_functions(spark):
    a, b = graph(spark, [(1, 4), (2, 7)], [(1, 2, 5)]), graph(spark, [(2, 2), (3, 9)], [(1, 2, 3), (2, 3, 1)])
    assert rows(a.union(b, fv=F.greatest, fe=lambda x, y: x * y).vertices) == [(1, 4), (2, 7), (3, 9)]
    assert rows(a.union(b, fe={"n": lambda x, y: x * y}).edges) == [(1, 2, 15), (2, 3, 1)]
    assert rows(a.intersect(b, fv=F.least, fe=F.greatest).edges) == [(1, 2, 5)]
    assert rows(a.subtract(b, fv=lambda x, y: x - x).vertices) == [(1, 4)]
    assert rows(a.union(b).edges) == rows(b.union(a).edges) and rows(a.union(b).subtract(b).edges) == rows(a.edges)


def test_series_with_users(spark):
    rec = spark.createDataFrame([(1, 7, 1, 0, 10, False), (2, 7, 2, 0, 5, True), (3, 8, 2, 1, 1, False), (4, 7, 1, 1, 2, False)], "rec_id long, ue long, site int, snap int, vol long, failed boolean").withColumn("ts", (F.lit(1_700_000_000) + F.col("rec_id") * 60).cast("timestamp"))
    s = SnapshotSeries.from_records(rec)
    assert rows(s.vertices, "snap", "id", "vol", "n") == [(0, -8, 15, 2), (0, 1, 10, 1), (0, 2, 5, 1), (1, -9, 1, 1), (1, -8, 2, 1), (1, 1, 2, 1), (1, 2, 1, 1)]
    assert rows(s.edges, "snap", "src", "dst", "n_failed") == [(0, -8, 1, 0), (0, -8, 2, 1), (0, 1, 2, 1), (1, -9, 2, 0), (1, -8, 1, 0), (1, 2, 1, 0)]
    assert rows(s.sites_only().edges, "snap", "src", "dst") == [(0, 1, 2), (1, 2, 1)]
    assert rows(s.subgraph(F.col("vol") > 4).edges, "snap", "src", "dst") == [(0, -8, 1), (0, -8, 2), (0, 1, 2)]
    assert rows(s.reduce(fv={"vol": F.max}).vertices.filter("id = -8"), "vol", "n") == [(10 + 5, 3)]
    assert rows(s.evict(1).vertices.select("snap").distinct()) == [(1,)]
    w = s.sites_only().reduce_by_window(size=2, last=1)
    assert rows(w.vertices, "win", "id", "cnt", "vol") == [(0, 1, 2, 12), (0, 2, 2, 6)]
    for m in wi.METHODS:
        assert rows(s.reduce_by_window(size=2, least=2, method=m, last=1).vertices, "win", "id", "cnt", "vol") == [(0, -8, 2, 17), (0, 1, 2, 12), (0, 2, 2, 6)]
    assert rows(s.reduce_by_window(size=2, least=2, inverse=False, last=1).vertices, "win", "id", "cnt", "vol") == rows(s.reduce_by_window(size=2, least=2, last=1).vertices, "win", "id", "cnt", "vol")


def test_window_enumeration(spark):
    v = spark.createDataFrame([(t, 1, 1) for t in range(7)], "snap int, id int, n long")
    s = SnapshotSeries(v, v.select("snap", F.col("id").alias("src"), F.col("id").alias("dst"), "n"))
    assert [r[0] for r in rows(s.window(size=5).vertices.select("win").distinct())] == [0, 1, 2]
    assert [r[0] for r in rows(s.reduce_by_window(size=3, slide=3).vertices, "win")] == [0, 3]
    assert rows(s.reduce().vertices) == [(1, 7)]


def test_curves(spark):
    g = spark.range(256).select((F.col("id") % 16).alias("x"), F.floor(F.col("id") / 16).alias("y"))
    m = {(r.x, r.y): r.m for r in g.select("x", "y", curve.morton_key(F.col("x"), F.col("y")).alias("m")).collect()}
    assert [m[0, 0], m[1, 0], m[0, 1], m[1, 1], m[2, 0], m[3, 3]] == [0, 1, 2, 3, 4, 15]
    h = {r.h: (r.x, r.y) for r in g.select("x", "y", curve.hilbert_key(F.col("x"), F.col("y"), 4).alias("h")).collect()}
    assert sorted(h) == list(range(256))
    assert all(abs(h[i][0] - h[i + 1][0]) + abs(h[i][1] - h[i + 1][1]) == 1 for i in range(255))
    one = g.filter("x < 2 and y < 2").select("x", "y", curve.hilbert_key(F.col("x"), F.col("y"), 1).alias("h"))
    assert rows(one, "h", "x", "y") == [(0, 0, 0), (1, 0, 1), (2, 1, 1), (3, 1, 0)]


def test_bearers(spark):
    d = spark.createDataFrame([("b", 0, 5, 3, None), ("b", 2, 9, 4, "radio")], "id string, s int, e int, vol long, why string")
    assert rows(rc.merge_records(d, "id", "s", "e", "vol", "why")) == [("b", 0, 9, 7, "radio", 2)]
    f = spark.createDataFrame([(1, 1, 3), (2, 1, 10), (3, 2, 3)], "flow_id int, ue int, t int")
    b = spark.createDataFrame([(7, 1, 0, 10)], "bearer_id int, ue int, start int, end int")
    for how in ("interval", "asof"):
        assert {r["flow_id"]: r["bearer_id"] for r in rc.attach_flows(f, b, how).collect()} == {1: 7, 2: None, 3: None}


def test_components_agree(spark):
    e = spark.createDataFrame([(w, i, i + 1) for w in (0, 1) for i in range(20) if (i + w) % 7], "win int, a long, b long")
    v = spark.createDataFrame([(w, i) for w in (0, 1) for i in range(22)], "win int, id long")
    base = rows(cc.components_grouped(v, e), "win", "id", "comp")
    for f in (cc.components_star, cc.components_propagate, cc.components_joins):
        assert rows(f(v, e), "win", "id", "comp") == base


def test_plans(spark):
    b = catalogue.Base(spark, SF)
    texts = {m: measures.plan_stats(hs.persistent_edges(b.hot_edges, 3, 29, m)) for m in ("differential", "pairwise")}
    assert texts["differential"]["python"] == 0 and texts["differential"]["joins"] < texts["pairwise"]["joins"]
    assert measures.plan_stats(hs.persistent_edges(b.hot_edges, 8, 29))["joins"] == texts["differential"]["joins"]
    assert [measures.operations_per_slide("pairwise", k) for k in (2, 10)] == [1, 9]
    # one shuffle of the rows, whatever K: what comes before it are those of the hot sites themselves
    e = spark.createDataFrame([(t, x, x + 1) for t in range(30) for x in range(5)], "snap int, a int, b int")
    for k in (2, 10):
        assert measures.plan_stats(hs.persistent_edges(e, k, 29))["exchanges"] == 1
        assert measures.plan_stats(hs.persistent_edges(e, k, 29, "frame"))["exchanges"] == 1
        assert measures.logical_nodes(hs.persistent_edges(e, k, 29, "pairwise"), "Join") == k - 1
    assert measures.joins_per_broadcast(ra.radius_pairs(b.sites, 9)) == 1
    p = measures.plan_text(ra.radius_pairs(b.sites, 9))
    assert "Cartesian" not in p and "NestedLoop" not in p


def test_placement(spark):
    lat = ad.lattice(spark).cache()
    e = ad.adjacency(lat).select(F.col("a").alias("src"), F.col("b").alias("dst"))
    r = {x["strategy"]: x for x in placement.placement_report(e, lat).collect()}
    assert r["morton"]["cross"] < r["hash"]["cross"] and r["hilbert"]["cross"] < r["balanced"]["cross"]
    assert all(x["n_edges"] == 342 for x in r.values())


def test_placed_sequences(spark):
    """Whatever the placement, the sequences are those of one pass; a bucketed table needs no shuffle to find a user's next hand-over."""
    b = catalogue.Base(spark, SF)
    hops = b.hops.cache()
    want = rows(ho.count_sequences(ho.paths_singlepass(hops)))
    for m in ("balanced", "morton"):
        placed = placement.save_copartitioned(placement.place_hops(hops, b.sites, m, 4), f"placed_test_{m}", "part", 4, ["ue", "hop_no"])
        paths, crossed = placement.paths_placed(placed)
        assert rows(ho.count_sequences(paths)) == want
        assert crossed.count() > 0
        near = placed.select(F.lead("hop_no").over(Window.partitionBy("part", "ue").orderBy("hop_no")))
        assert measures.plan_stats(near)["exchanges"] == 0
    with pytest.raises(ValueError):
        placement._greedy(ad.adjacency(b.sites).select(F.col("a").alias("src"), F.col("b").alias("dst")), 4, most=10)


def test_runs_end(spark):
    assert measures.run_within(spark, lambda: spark.range(10), 60)["status"] == "completed"
    assert measures.run_within(spark, lambda: ho.paths_incremental(catalogue.Base(spark, SF).area_hops, 5, 9), 60)["status"] == "invalid"
    slow = spark.range(0, 4, 1, 4).mapInPandas(lambda it: (__import__("time").sleep(20) or x for x in it), "id long")
    r = measures.run_within(spark, lambda: slow, 3)
    assert r["status"] == "timeout" and r["seconds"] < 15
    before = measures.shuffled_mb(spark)
    measures.timed(spark.range(10_000).repartition(3))
    assert measures.shuffled_mb(spark) > before
    d = spark.range(5)
    assert measures.same_rows(d, spark.range(5)) and not measures.same_rows(d, spark.range(6)) and measures.throughput(10, 2) == 5


def test_merge_and_metric(spark):
    parts = spark.createDataFrame([("b1", 5, 9, 10, None), ("b1", 3, 6, 1, "lost"), ("b1", 3, 4, 2, "gone"), ("b2", 1, 2, 4, None)], "k string, s int, e int, v long, r string")
    assert rows(rc.merge_records(parts, "k", "s", "e", "v", "r"), "k", "s", "e", "v", "r", "n_parts") == [("b1", 3, 9, 13, "gone", 3), ("b2", 1, 2, 4, None, 1)]
    hops = spark.createDataFrame([(1, 1, 1, 2, 4), (1, 2, 2, 3, 8), (2, 1, 1, 2, 6)], "ue long, hop_no int, src int, dst int, thrpt long")
    assert rows(ho.sequence_metric(hops), "seq", "n", "total", "mean") == [("1>2", 2, 10, 5.0), ("1>2>3", 1, 12, 6.0), ("2>3", 1, 8, 8.0)]


def test_streams_in_batches(spark):
    """Several micro-batches, state kept and dropped, a restart, rows late within the delay (kept) and beyond it (dropped)."""
    b = catalogue.Base(spark, SF)
    path = st.as_files(b.rec)
    got, progress = st.run_reported(st.site_load(st.read_feed(spark, path, b.rec.schema)))
    full = [p for p in progress if p["numInputRows"] > 0]
    assert len(full) >= 3 and measures.state_rows(progress) > 0
    kept = catalogue.queries()["stream_late_load"](spark, SF)
    assert rows(kept, "snap", "site", "vol") == rows(b.load.filter(F.col("snap") <= b.last - 6), "snap", "site", "vol")
    early = F.col("snap") <= b.last - 12
    total = lambda late: st.run_to_end(st.site_load(st.read_feed(spark, st.as_files(b.rec, late=late), b.rec.schema, 3), delay="1 hour")).filter(F.datediff("start", F.lit("2024-01-01")) <= b.last - 12).agg(F.sum("n")).first()[0]
    assert total(11) < total(0) == b.rec.filter(early).count()


def test_stream_twins(spark):
    e, _ = edges(spark, [{1, 2}, {1, 2, 3}, {1, 2}, {2, 3}, {2, 3}, {2, 3}])
    path = st.as_files(e)
    got = st.run_to_end(st.persistent_edges(st.read_feed(spark, path, e.schema), 3))
    assert rows(got) == rows(hs.persistent_edges(e, 3, 5), "win_start", "a", "b")


KEYS = ["series_edges", "series_sliding_differential", "series_sliding_max", "series_tumbling", "placement_report_adjacency", "placement_crossings", "messages_per_round", "merge_bearers", "element_stats", "alarms_by_hour", "popular_sequences_by_window", "stream_paths_late", "stream_restarted_load", "stream_preceding", "stream_components", "handoff_matrix", "ues_static_anti", "records_canonical", "site_load", "persistent_differential_k3", "persistent_components_k3", "paths_incremental", "sliding_sequences_lists", "gradients_preagg", "handoff_failures", "hotspot_fates", "missed_sequences", "attach_flows_asof", "hilbert_keys"]


@pytest.mark.parametrize("key", KEYS)
def test_oracle(spark, key):
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.sql(f"create view {f[:-8]} as select * from '{SF}/{f}'")
    got = catalogue.queries()[key](spark, SF)
    cols = sorted(got.columns)
    exp = con.sql(f"select {', '.join(f'{chr(34)}{c}{chr(34)}' for c in cols)} from ({oracles.oracle_sql()[key]})").fetchall()
    norm = lambda t: tuple(None if v is None else float(v) if isinstance(v, (int, float)) and not isinstance(v, bool) else v for v in t)
    key_of = lambda t: tuple((v is None, str(v)) for v in t)
    assert sorted(map(norm, map(tuple, got.select(*cols).collect())), key=key_of) == sorted(map(norm, exp), key=key_of)


SEEN = ["adjacency", "hilbert_keys", "morton_keys", "radius_direct", "radius_naive", "site_geometry", "site_routing", "udtf_disc_cells"]


@pytest.mark.parametrize("key", SEEN)
def test_sites_of_the_records(spark, tmp_path, key):
    """The layout is that of the sites in the feed: those that it does not name are not there, new ones are."""
    feed = spark.range(60).select(F.col("id").alias("event_id"), F.lit(1).cast("long").alias("user_id"), F.expr("timestamp_ntz'2024-01-02 00:00:00'").alias("ts"), F.lit("view").alias("event_type"), F.lit(1.0).alias("value"), F.when(F.col("id") < 55, F.format_string('{"k": %d}', F.when(F.col("id") < 50, F.col("id") % 40).otherwise(F.col("id") + 60))).otherwise(F.lit("{}")).alias("props"))
    feed.coalesce(1).write.parquet(f"{tmp_path}/events.parquet")
    con = duckdb.connect()
    con.sql(f"create view events as select * from '{tmp_path}/events.parquet/*.parquet'")
    got = catalogue.queries()[key](spark, str(tmp_path))
    first = got.columns[0]
    assert {r[first] for r in got.collect()} <= {*range(40), *range(110, 115)} >= {r[0] for r in got.filter(F.col(first) >= 110).collect()} != set()
    assert rows(got) == sorted(con.sql(f"select {', '.join(got.columns)} from ({oracles.oracle_sql()[key]})").fetchall())


def test_incremental_over_a_longer_feed(spark, tmp_path):
    e = spark.read.parquet(f"{SF}/events.parquet")
    late = F.when(F.col("event_id") % 2 == 0, F.expr("interval 20 days")).otherwise(F.expr("interval 0 days"))
    e.withColumn("ts", F.col("ts") + late).write.parquet(f"{tmp_path}/events.parquet")
    q = catalogue.queries()
    assert rows(q["paths_incremental"](spark, str(tmp_path))) == rows(q["paths_singlepass"](spark, str(tmp_path)))
