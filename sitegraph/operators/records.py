"""Record preparation and monitoring."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def site_load(records: DataFrame) -> DataFrame:
    """(snap, site): volume, records, failures, distinct users."""
    return records.groupBy("snap", "site").agg(F.sum("vol").alias("vol"), F.count("*").alias("n"), F.sum(F.col("failed").cast("long")).alias("n_failed"), F.countDistinct("ue").alias("n_ues"))


def merge_records(df: DataFrame, key: str, start: str, end: str, volume: str, reason: str) -> DataFrame:
    """One record for the parts that several collectors hold: earliest start, latest end, summed volume, the reason of the earliest part that
    has one (of the least name among equals), n_parts. One aggregation with map-side combining."""
    first = F.min(F.when(F.col(reason).isNotNull(), F.struct(F.col(start).alias("s"), F.col(reason).alias("r"))))
    return df.groupBy(key).agg(F.min(start).alias(start), F.max(end).alias(end), F.sum(volume).alias(volume), first.alias("_r"), F.count("*").alias("n_parts")).select(key, start, end, volume, F.col("_r.r").alias(reason), "n_parts")


def element_stats(records: DataFrame, window: str = "1 hour") -> DataFrame:
    """Counters of each network element by time window: start (of the window), site, records, users, failed records, volume."""
    g = records.groupBy(F.window(F.col("ts").cast("timestamp"), window).alias("w"), "site")
    return g.agg(F.count("*").alias("n"), F.countDistinct("ue").alias("n_ues"), F.sum(F.col("failed").cast("long")).alias("n_failed"), F.sum("vol").alias("vol")).select(F.col("w.start").alias("start"), "site", "n", "n_ues", "n_failed", "vol")


def hourly_load(records: DataFrame) -> DataFrame:
    """(snap, hour, site): volume and records by hour of the day."""
    return records.groupBy("snap", F.hour("ts").alias("hour"), "site").agg(F.sum("vol").alias("vol"), F.count("*").alias("n"))


def attach_flows(flows: DataFrame, bearers: DataFrame, how: str = "interval") -> DataFrame:
    """flows (flow_id, ue, t) to bearers (bearer_id, ue, start, end), half-open: (flow_id, ue, t, bearer_id or null).

    interval: the matching bearer that starts first; asof: the one that started last, by one sort of the merged time line."""
    if how == "interval":
        j = flows.join(bearers.withColumnRenamed("ue", "b_ue"), (F.col("ue") == F.col("b_ue")) & (F.col("t") >= F.col("start")) & (F.col("t") < F.col("end")), "left")
        return j.groupBy("flow_id", "ue", "t").agg(F.min_by("bearer_id", F.struct("start", "bearer_id")).alias("bearer_id"))
    if how != "asof":
        raise ValueError("how is interval or asof")
    b = bearers.select("ue", F.col("start").alias("t"), F.lit(0).alias("side"), F.struct("start", "bearer_id", "end").alias("b"), F.lit(None).cast(flows.schema["flow_id"].dataType).alias("flow_id"))
    f = flows.select("ue", "t", F.lit(1).alias("side"), F.lit(None).cast(b.schema["b"].dataType).alias("b"), "flow_id")
    w = Window.partitionBy("ue").orderBy("t", "side", F.col("b.bearer_id")).rowsBetween(Window.unboundedPreceding, 0)
    t = b.unionByName(f).withColumn("last_b", F.last("b", ignorenulls=True).over(w)).filter("side = 1")
    return t.select("flow_id", "ue", "t", F.when(F.col("t") < F.col("last_b.end"), F.col("last_b.bearer_id")).alias("bearer_id"))


def volume_report(records: DataFrame, by: list[str], mode: str = "group") -> DataFrame:
    agg = F.sum("vol").alias("vol")
    if mode == "group":
        return records.groupBy(*by).agg(agg)
    if mode == "rollup":
        return records.rollup(*by).agg(agg)
    if mode == "cube":
        return records.cube(*by).agg(agg)
    if mode == "pivot":
        return records.groupBy(*by[:-1]).pivot(by[-1]).agg(F.sum("vol"))
    raise ValueError("mode is group, rollup, cube or pivot")


def alarms(load: DataFrame, by: list[Column | str], z: int = 2) -> DataFrame:
    """Rows above mean + z standard deviations of their group, in exact integer form:
    v > mean + z * sd with n values, sum s and square sum q is (n v - s > 0) and (n v - s)^2 > z^2 (n q - s^2)."""
    g = load.groupBy(*by).agg(F.count("*").alias("_n"), F.sum("vol").alias("_s"), F.sum((F.col("vol") * F.col("vol")).cast("decimal(38,0)")).alias("_q"))
    d = F.col("_n") * F.col("vol") - F.col("_s")
    dec = lambda c: c.cast("decimal(18,0)")
    var = F.col("_n").cast("decimal(10,0)") * F.col("_q").cast("decimal(27,0)") - dec(F.col("_s")) * dec(F.col("_s"))
    return load.join(g, by).filter((d > 0) & (dec(d) * dec(d) > F.lit(z * z).cast("decimal(4,0)") * var.cast("decimal(33,0)"))).select(*load.columns)


def active_ues(records: DataFrame, by: list[str], approx: bool = False, rsd: float = 0.05) -> DataFrame:
    c = F.approx_count_distinct("ue", rsd) if approx else F.countDistinct("ue")
    return records.groupBy(*by).agg(c.alias("n_ues"))


def last_seen(records: DataFrame) -> DataFrame:
    """Last site of each user: the serving site of an active one, the paging area of an idle one."""
    return records.groupBy("ue").agg(F.max_by("site", F.struct("ts", "rec_id")).alias("site"))


def sessions(records: DataFrame, gap_hours: int = 12) -> DataFrame:
    """Gap-separated sessions of each user: ue, session, start, end, n."""
    w = Window.partitionBy("ue").orderBy("ts", "rec_id")
    far = F.col("ts") - F.lag("ts").over(w) > F.expr(f"interval {gap_hours} hours")
    r = records.withColumn("new", F.coalesce(far, F.lit(True)).cast("long")).withColumn("session", F.sum("new").over(w))
    return r.groupBy("ue", "session").agg(F.min("ts").alias("start"), F.max("ts").alias("end"), F.count("*").alias("n"))


def rank_failures(records: DataFrame, by: list[str], least: int = 5) -> DataFrame:
    """Groups by their share of failures over the whole feed's share (lift), groups of at least ``least`` records."""
    g = records.groupBy(*by).agg(F.count("*").alias("n"), F.sum(F.col("failed").cast("long")).alias("n_failed")).filter(F.col("n") >= least)
    t = records.agg(F.count("*").alias("tn"), F.sum(F.col("failed").cast("long")).alias("tf"))
    return g.crossJoin(F.broadcast(t)).withColumn("lift", F.round(F.col("n_failed") * F.col("tn") / (F.col("n") * F.col("tf")), 6)).drop("tn", "tf")  # t: one row
