"""Headline queries and experiments at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

``experiments`` holds, for each workload, the baseline's time over the optimised form's (ratios above 1 favour the latter) by window length, sub-window,
K, radius or data size, and what stands beside the times: messages across parts, shuffled MB, joins, rounds, completion."""

import json
import os
import sys
import tempfile
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

from sitegraph.operators import gradients as gr  # noqa: E402
from sitegraph.operators import handoffs as ho  # noqa: E402
from sitegraph.operators import hotspots as hs  # noqa: E402
from sitegraph.operators import radius as ra  # noqa: E402
from sitegraph.operators import windows as wi  # noqa: E402
from sitegraph.plans import catalogue, measures, placement  # noqa: E402
from sitegraph.session import materialize, ship  # noqa: E402
from sitegraph.sources import adapters as ad  # noqa: E402

HEADLINE = ["site_load", "handoffs", "hotspot_edges", "persistent_differential_k3", "persistent_pairwise_k3", "persistent_ringbuffer_k3", "persistent_frame_k3", "persistent_components_k3", "paths_singlepass", "paths_iterative", "paths_incremental", "sliding_sequences_lists", "sliding_sequences_ringbuffer", "gradients_preagg", "gradients_direct", "gradients_hops", "radius_direct", "bearer_star", "attach_flows_asof", "volume_cube"]
LIMIT = 120.0  # seconds of one run


class Bench:
    def __init__(self, spark: SparkSession, sf: str):
        self.spark, self.b, self.ex = spark, catalogue.Base(spark, sf), {}
        b = self.b
        self.sf, self.last = sf, b.last
        self.hot = materialize(b.hot_edges, "bench-hot")
        self.area_hops = materialize(b.area_hops, "bench-area-hops")
        self.hops = materialize(b.hops, "bench-hops")
        self.sites, self.adj = materialize(b.sites, "bench-sites"), materialize(b.adj, "bench-adj")

    def best(self, make, times: int = 2) -> float | None:
        """Least seconds of some runs, each planned anew; None if one does not complete."""
        runs = [measures.run_within(self.spark, make, LIMIT) for _ in range(times)]
        return min(r["seconds"] for r in runs) if all(r["status"] == "completed" for r in runs) else None

    def ratio(self, name: str, baseline: float | None, optimised: float | None) -> None:
        self.ex[name] = round(measures.speedup(baseline, optimised), 2) if baseline and optimised else "not completed"

    def placement(self, parts: int = 8) -> None:
        """E1: sequences by placement and window; the stored layout is made before the clock starts."""
        near = ra.radius_pairs(self.sites, 9).select(F.col("origin").alias("src"), F.col("target").alias("dst"))
        short = materialize(self.hops.join(near, ["src", "dst"], "left_semi").select(*self.hops.columns), "bench-short")
        for what, hops in (("all", self.hops), ("short", short)):
            for days in (1, 10, 30):
                took = {}
                for s in ("balanced", "grid2d", "hash", "morton"):
                    name = f"bench_{what}_{days}_{s}"
                    placed = placement.save_copartitioned(placement.place_hops(hops.filter(F.col("snap") < days), self.sites, s, parts), name, "part", parts, ["ue", "hop_no"])
                    took[s] = self.best(lambda p=placed: ho.count_sequences(placement.paths_placed(p)[0]))
                    self.ex[f"placement_{what}_{days}d_{s}_crossed"] = placement.paths_placed(placed)[1].count()
                for s in ("balanced", "grid2d", "hash"):
                    self.ratio(f"placement_{what}_{days}d_{s}_over_morton", took[s], took["morton"])

    def incremental(self, size: int = 30) -> None:
        """E2: one run over the window when it closes, against what is left of the sub-windows' work then (and all of it)."""
        cols = ["ue", "hop_no", "src", "dst", "snap", "failed"]
        hops = self.area_hops.select(*cols)
        path = tempfile.mkdtemp(prefix="bench-hops-")
        hops.repartition("snap").write.mode("overwrite").partitionBy("snap").parquet(path)
        stored = self.spark.read.schema(hops.schema).parquet(path)
        whole = self.best(lambda: ho.paths_iterative(stored, 3)[0], 1)
        single = self.best(lambda: ho.paths_singlepass(stored, 3))
        for part in (1, 5, 10, 15):
            steps = []
            t = time.perf_counter()
            for p in ho.incremental_steps(stored, size, part, 3, self.last):
                measures.timed(p)
                steps.append(time.perf_counter() - t)
                t = time.perf_counter()
            self.ratio(f"incremental_w{part}_iterative_over_last_step", whole, steps[-1])
            self.ratio(f"incremental_w{part}_singlepass_over_last_step", single, steps[-1])
            self.ratio(f"incremental_w{part}_iterative_over_all_steps", whole, sum(steps))
        self.ex["incremental_w40_of_30"] = measures.run_within(self.spark, lambda: ho.paths_incremental(stored, 30, 40, 3, self.last), LIMIT)["status"]

    def sliding(self) -> None:
        """E3, E4: hotspots, hand-over edges and sequences by K; shuffled MB where rows are many."""
        moves = materialize(self.hops.select("snap", "src", "dst"), "bench-moves")
        for k in (2, 4, 6, 8, 10):
            diff = self.best(lambda: hs.persistent_edges(self.hot, k, self.last, "differential"))
            for m in ("pairwise", "ringbuffer"):
                self.ratio(f"hotspots_k{k}_{m}_over_differential", self.best(lambda m=m: hs.persistent_edges(self.hot, k, self.last, m)), diff)
            took, mb = {}, {}
            for m in ("differential", "ringbuffer", "pairwise"):
                before = measures.shuffled_mb(self.spark)
                took[m] = self.best(lambda m=m: wi.window_counts(moves, ["src", "dst"], k, self.last, m))
                mb[m] = round((measures.shuffled_mb(self.spark) - before) / 2, 2)
            for m in ("pairwise", "ringbuffer"):
                self.ratio(f"handover_edges_k{k}_{m}_over_differential", took[m], took["differential"])
            self.ex[f"handover_edges_k{k}_shuffled_mb"] = mb
            lists = self.best(lambda: ho.sliding_sequences(self.area_hops, k, self.last, "lists"))
            self.ratio(f"sequences_k{k}_ringbuffer_over_lists", self.best(lambda: ho.sliding_sequences(self.area_hops, k, self.last, "ringbuffer")), lists)
            self.ex[f"operations_k{k}"] = {"joins_pairwise": measures.logical_nodes(wi.window_counts(self.hot, ["a", "b"], k, self.last, "pairwise", unique=True), "Join"), "differential": wi.operations_per_slide("differential", k)}
        self.ex["hotspots_differential_plan"] = measures.plan_stats(hs.persistent_edges(self.hot, 10, self.last))

    def gradients(self) -> None:
        """E5: radius broadcast against hops, by data size and by radius, both from a cold plan; and on a scattered layout."""
        for days, r2 in ((1, 9), (10, 9), (30, 9), (30, 4), (30, 25)):
            h = self.hops.filter(F.col("snap") < days)
            direct = self.best(lambda: gr.traffic_gradients(h, self.sites, r2, preaggregate=False))
            summed = self.best(lambda: gr.traffic_gradients(h, self.sites, r2))
            hop = self.best(lambda: gr.traffic_gradients(h, self.sites, r2, "hops", preaggregate=False, adj=self.adj))
            self.ratio(f"gradients_{days}d_r2_{r2}_hops_over_direct", hop, direct)
            self.ratio(f"gradients_{days}d_r2_{r2}_direct_over_preaggregated", direct, summed)
        scattered = materialize(ad.from_embeddings(self.spark, self.sf), "bench-scattered")
        adj = materialize(ad.adjacency(scattered, 400), "bench-scattered-adj")
        direct = self.best(lambda: ra.radius_pairs(scattered, 2500), 1)
        self.ratio("radius_scattered_hops_over_direct", self.best(lambda: ra.radius_hops(scattered, adj, 2500)[0], 1), direct)


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").config("spark.sql.warehouse.dir", tempfile.mkdtemp(prefix="bench-warehouse-")).getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    ship(spark)
    q, took = catalogue.queries(), {}
    measures.timed(q["site_load"](spark, sf))  # warm-up
    records = catalogue.Base(spark, sf).rec.count()
    for name in HEADLINE:
        t = time.perf_counter()
        measures.timed(q[name](spark, sf))
        took[name] = round(time.perf_counter() - t, 3)
    bench = Bench(spark, sf)
    bench.ex["site_load_records_per_second"] = round(measures.throughput(records, took["site_load"]))
    for part in (bench.placement, bench.incremental, bench.sliding, bench.gradients):
        part()
    print(json.dumps({"metric": "headline queries, total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(sf.rstrip("/")), "experiments": bench.ex}))
    spark.stop()


if __name__ == "__main__":
    main()
