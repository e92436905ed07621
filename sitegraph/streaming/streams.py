"""Structured Streaming forms of the windowed operators; each has a batch twin.

Records arrive as files of an interval. Event time is a TIMESTAMP (the feed's TIMESTAMP_NTZ is cast in UTC); rows later than the watermark are
dropped, closed windows are emitted in append mode, state lives in the session's state store with a checkpoint folder."""

from __future__ import annotations

import json
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from sitegraph.session import work_dir
from sitegraph.sources.sinks import to_folder


FILES = 8


def as_files(df: DataFrame, by: str = "snap", path: str | None = None, late: int = 0) -> str:
    """Folder with a file for each interval, as a feed would leave it: file times follow the intervals, which is the order in which a
    stream takes them. ``late``: every row of an odd interval comes that many files later."""
    spark = df.sparkSession
    path = path or work_dir(spark, "feed")
    at = F.col(by) + (F.when(F.col(by) % 2 == 1, late).otherwise(0) if late else 0)
    df.withColumn("_file", at).repartition("_file").sortWithinPartitions("_file").write.mode("append").partitionBy("_file").parquet(path)
    jvm = spark.sparkContext._jvm
    root = jvm.org.apache.hadoop.fs.Path(path)
    fs = root.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    for d in fs.listStatus(root):
        if "=" in d.getPath().getName() and "__HIVE" not in d.getPath().getName():
            t = 1_700_000_000_000 + int(d.getPath().getName().split("=")[1]) * 60_000
            for f in fs.listStatus(d.getPath()):
                fs.setTimes(f.getPath(), t, -1)
    return path


def read_feed(spark: SparkSession, path: str, schema, files_per_trigger: int | None = FILES) -> DataFrame:
    """The feed in micro-batches of so many files."""
    r = spark.readStream.schema(schema).option("recursiveFileLookup", True).option("pathGlobFilter", "*.parquet")
    if files_per_trigger:
        r = r.option("maxFilesPerTrigger", files_per_trigger)
    return r.parquet(path)


def run_reported(df: DataFrame, base: str | None = None) -> tuple[DataFrame, list]:
    """Run a stream over what is there into Parquet: the result, and the progress of each micro-batch. A run with the ``base`` of an
    earlier one goes on from its checkpoint."""
    spark = df.sparkSession
    base = base or work_dir(spark, "stream")
    q = to_folder(df, f"{base}/out", f"{base}/checkpoint").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{base}/out"), list(q.recentProgress)


def run_to_end(df: DataFrame) -> DataFrame:
    return run_reported(df)[0]


def timed_records(feed: DataFrame, delay: str = "1 day") -> DataFrame:
    return feed.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)


def site_load(feed: DataFrame, size: str = "1 day", slide: str | None = None, delay: str = "1 day") -> DataFrame:
    """Load of each site in tumbling or sliding windows: start, site, vol, n."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return timed_records(feed, delay).groupBy(w.alias("w"), "site").agg(F.sum("vol").alias("vol"), F.count("*").alias("n")).select(F.col("w.start").alias("start"), "site", "vol", "n")


def sessions(feed: DataFrame, gap: str = "12 hours", delay: str = "1 day") -> DataFrame:
    return timed_records(feed, delay).groupBy(F.session_window("ts", gap).alias("w"), "ue").agg(F.count("*").alias("n")).select("ue", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def dedupe(feed: DataFrame, key: str = "rec_id", delay: str = "1 day") -> DataFrame:
    """One record of each id, whatever number of collectors sent it."""
    return timed_records(feed, delay).dropDuplicatesWithinWatermark([key])


def persistent_edges(feed: DataFrame, k: int, days: int = 1, delay: str = "1 day") -> DataFrame:
    """feed: snap, a, b (hot edges). State of an edge: the last snapshot and a bit for each of the last K; a union and a subtraction are
    a shift and an or. Emits (win_start, a, b) whenever all K bits are set. A key that has been silent for K snapshots is dropped by an
    event-time timeout."""
    full = (1 << k) - 1
    start = F.timestamp_seconds(F.unix_date(F.lit("2024-01-01").cast("date")).cast("long") * 86_400 + F.col("snap").cast("long") * (86_400 * days))

    def step(key: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        bits, last = state.get if state.exists else (0, -1)
        out, latest = [], 0
        for p in parts:
            latest = max(latest, int(p["ts"].max().timestamp() * 1000))
            for snap in sorted({int(s) for s in p["snap"]}):
                if snap <= last - k:
                    continue
                if snap > last:
                    bits = ((bits << min(snap - last, 62)) & full) | 1 if last >= 0 else 1
                    last = snap
                else:
                    bits |= 1 << (last - snap)
                if bits & full == full:
                    out.append(last - k + 1)
        state.update((bits, last))
        state.setTimeoutTimestamp(max(latest + (k + 1) * days * 86_400_000, state.getCurrentWatermarkMs() + 1))
        if out:
            yield pd.DataFrame({"win_start": out, "a": int(key[0]), "b": int(key[1])})

    timed = feed.withColumn("ts", start).withWatermark("ts", delay)
    return timed.groupBy("a", "b").applyInPandasWithState(step, "win_start int, a int, b int", "bits long, last long", "append", GroupStateTimeout.EventTimeTimeout)


def paths(feed: DataFrame, max_len: int = 3, delay: str = "1 day", silence_days: int = 60) -> DataFrame:
    """feed: ue, site, ts, rec_id, snap, in any order within the watermark's delay. State of a user: the last max_len sites, and the records
    that the watermark has not passed yet, in order; they become hops once it has, so late ones find their place. Emits (ue, seq,
    len, last_snap); a user silent for ``silence_days`` is forgotten."""

    def step(key: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        tail, kept = state.get if state.exists else ("", "[]")
        tail = [int(x) for x in tail.split(">") if x]
        wait = [tuple(x) for x in json.loads(kept)]
        for p in parts:
            wait += zip(p["us"].tolist(), p["rec_id"].tolist(), p["site"].tolist(), p["snap"].tolist(), strict=True)
        wait.sort()
        now = state.getCurrentWatermarkMs()
        if state.hasTimedOut and not wait:
            state.remove()
            return
        out, done = [], 0
        for us, _, site, snap in wait:
            if us >= now * 1000:
                break
            done += 1
            if tail and tail[-1] == site:
                continue
            tail = [*tail, site][-max_len:]
            out += [(">".join(map(str, tail[-n:])), n, snap) for n in range(2, len(tail) + 1)]
        last = wait[-1][0] if wait else 0
        wait = wait[done:]
        state.update((">".join(map(str, tail)), json.dumps(wait)))
        nxt = wait[0][0] // 1000 + 1 if wait else last // 1000 + silence_days * 86_400_000
        state.setTimeoutTimestamp(max(nxt, now + 1))
        if out:
            seq, n, snap = zip(*out, strict=True)
            yield pd.DataFrame({"ue": int(key[0]), "seq": seq, "len": n, "last_snap": snap})

    timed = timed_records(feed.select("ue", "site", "ts", "rec_id", "snap"), delay).withColumn("us", F.unix_micros("ts"))
    return timed.groupBy("ue").applyInPandasWithState(step, "ue long, seq string, len int, last_snap int", "tail string, wait string", "append", GroupStateTimeout.EventTimeTimeout)


def area_load(feed: DataFrame, sites: DataFrame, size: str = "1 day", delay: str = "1 day") -> DataFrame:
    """Stream–static join: load of each area, the layout read as a table."""
    j = timed_records(feed, delay).join(sites.select("site", "ta"), "site")
    return j.groupBy(F.window("ts", size).alias("w"), "ta").agg(F.sum("vol").alias("vol"), F.count("*").alias("n")).select(F.col("w.start").alias("start"), "ta", "vol", "n")


def preceding(feed: DataFrame, other: DataFrame, hours: int = 6, delay: str = "1 day") -> DataFrame:
    """Stream–stream interval join: (rec_id, before) of records of ``feed`` and those of the same user in ``other`` up to ``hours`` before. Both
    watermarks and the time bounds let either side's state be dropped."""
    l = timed_records(feed.select("rec_id", "ue", "ts"), delay)
    r = timed_records(other.select(F.col("rec_id").alias("before"), F.col("ue").alias("o_ue"), F.col("ts")), delay).withColumnRenamed("ts", "o_ts")
    return l.join(r, (F.col("ue") == F.col("o_ue")) & (F.col("o_ts") < F.col("ts")) & (F.col("o_ts") >= F.col("ts") - F.expr(f"interval {hours} hours"))).select("rec_id", "before")


def hotspot_components(feed: DataFrame) -> DataFrame:
    """foreachBatch: components of the snapshots that a batch brings (whole snapshots, a file each), added to a table; (snap, site,
    comp). feed: snap, a, b; hot edges, and every hot site as the edge to itself. A batch that is run again overwrites its own folder."""
    from sitegraph.operators.hotspots import snapshot_components

    out = work_dir(feed.sparkSession, "components")

    def handle(batch: DataFrame, no: int) -> None:
        own = batch.filter("a = b").select("snap", F.col("a").alias("site"))
        snapshot_components(own, batch.filter("a <> b")).write.mode("overwrite").parquet(f"{out}/batch={no}")

    on_batches(feed, handle)
    return feed.sparkSession.read.schema("snap int, site int, comp int, batch long").parquet(out).drop("batch")


def on_batches(df: DataFrame, handle: Callable[[DataFrame, int], None]) -> None:
    """foreachBatch over what is there, e.g. components of the windows that a batch closed."""
    base = work_dir(df.sparkSession, "batches")
    df.writeStream.foreachBatch(handle).option("checkpointLocation", base).trigger(availableNow=True).start().awaitTermination()
