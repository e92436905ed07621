"""Adapters: given tables to canonical records, site layouts and adjacency.

Canonical record: rec_id long, ue long, site int, ts timestamp_ntz, snap int, proc string, vol long (centi-units), failed boolean."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from sitegraph.functions.curve import dist2, morton_key
from sitegraph.session import table

EPOCH = "2024-01-01"


def snap_of(ts: Column, days: int = 1, epoch: str = EPOCH) -> Column:
    """Number of the interval of ``days`` days since the epoch."""
    return F.floor(F.datediff(ts, F.lit(epoch).cast("date")) / days).cast("int")


def from_events(spark: SparkSession, sf_dir: str, days: int = 1) -> DataFrame:
    """Control-plane records of the event feed; four columns are read, one JSON field is parsed."""
    return canonical(table(spark, sf_dir, "events"), days)


def canonical(events: DataFrame, days: int = 1) -> DataFrame:
    return events.select(
        F.col("event_id").alias("rec_id"),
        F.col("user_id").alias("ue"),
        F.get_json_object("props", "$.k").cast("int").alias("site"),
        "ts",
        snap_of(F.col("ts"), days).alias("snap"),
        F.col("event_type").alias("proc"),
        F.round(F.col("value") * 100).cast("long").alias("vol"),
        (F.col("event_type") == "error").alias("failed"),
    ).filter("site is not null")


def from_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Flow feed: lineitems of a customer at suppliers; rec_no breaks ties of its day-long time stamps."""
    li, o = table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "orders")
    j = li.select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_quantity", "l_returnflag").join(o.select("o_orderkey", "o_custkey"), li.l_orderkey == o.o_orderkey)
    return j.select(
        F.struct("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey").alias("rec_id"),
        F.col("o_custkey").alias("ue"),
        F.col("l_suppkey").cast("int").alias("site"),
        F.col("l_shipdate").alias("ts"),
        snap_of(F.col("l_shipdate"), 1, "1995-01-01").alias("snap"),
        F.lit("flow").alias("proc"),
        F.col("l_quantity").cast("long").alias("vol"),
        (F.col("l_returnflag") == "R").alias("failed"),
    )


def from_conversations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Paths over a tiny alphabet: roles of a conversation in order."""
    c = table(spark, sf_dir, "conversations")
    code = F.when(F.col("role") == "system", 0).when(F.col("role") == "user", 1).when(F.col("role") == "assistant", 2)
    return c.select(F.col("turn").alias("rec_id"), F.col("conv_id").alias("ue"), code.cast("int").alias("site"), F.col("turn").alias("ts"), F.lit(0).alias("snap"), F.col("role").alias("proc"), F.length("text").cast("long").alias("vol"), F.lit(False).alias("failed"))


def page_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A graph without space: page host to link target; a relative link's target is its first path step."""
    p = table(spark, sf_dir, "pages").select("url", F.explode(F.regexp_extract_all("html", F.lit(r'href="([^"]*)"'), F.lit(1))).alias("href"))
    host = lambda c: F.regexp_extract(c, r"^https?://([^/?#]+)", 1)
    to = F.when(F.col("href").startswith("http"), host(F.col("href"))).otherwise(F.regexp_extract("href", r"^(/[^/?#]+)", 1))
    return p.select(host(F.col("url")).alias("src"), to.alias("dst")).filter("src <> '' and dst <> ''")


def lattice(spark: SparkSession, sites: int = 100, side: int = 10) -> DataFrame:
    """Site layout: a square lattice with tracking areas of 2 x 2 sites and regions of two columns."""
    return _on_lattice(spark.range(sites).select(F.col("id").cast("int").alias("site")), side)


def seen_sites(rec: DataFrame, side: int = 10) -> DataFrame:
    """Site layout of the sites that records name, each at its number's place on the lattice."""
    return _on_lattice(rec.select("site").distinct(), side)


def _on_lattice(sites: DataFrame, side: int) -> DataFrame:
    i = F.col("site")
    x, y = (i % side).cast("int"), F.floor(i / side).cast("int")
    half = side // 2
    return sites.select("site", x.alias("x"), y.alias("y"), (F.floor(x / 2) + half * F.floor(y / 2)).cast("int").alias("ta"), F.floor(x / 2).cast("int").alias("region"), morton_key(x, y, 8).alias("sfc"))


def from_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scattered layout: the first two components of each vector, in thousandths."""
    e = table(spark, sf_dir, "embeddings")
    at = lambda k: F.round(F.col("embedding")[k].cast("double") * 1000).cast("int")
    return e.select(F.col("vec_id").cast("int").alias("site"), at(0).alias("x"), at(1).alias("y"), F.col("label").alias("ta"))


def adjacency(sites: DataFrame, d2_max: int = 2) -> DataFrame:
    """Pairs a < b of sites at a squared distance of at most ``d2_max``, by a join on cells of that size."""
    from sitegraph.operators.radius import radius_pairs

    p = radius_pairs(sites, d2_max)
    return p.filter("origin < target").select(F.col("origin").alias("a"), F.col("target").alias("b"), "d2")


def site_geometry(spark: SparkSession) -> DataFrame:
    return lattice(spark).select("site", "x", "y", "ta", "region")


__all__ = ["adjacency", "canonical", "dist2", "from_conversations", "from_embeddings", "from_events", "from_orders", "lattice", "page_edges", "seen_sites", "site_geometry", "snap_of"]
