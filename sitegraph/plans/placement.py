"""Placement strategies for edges and what they cost in messages across partitions.

``assign`` gives the part of every site or edge as a column (so measures are the same everywhere); ``distribute`` moves the rows."""

from __future__ import annotations

import heapq

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from sitegraph.functions.curve import hilbert_key
from sitegraph.session import work_dir

STRATEGIES = ("morton", "hilbert", "hash", "balanced", "grid2d", "edge_cut", "greedy_cut")


def _h(c: Column, n: int) -> Column:
    """A portable multiplicative hash into n parts."""
    return ((c.cast("long") * 2654435761) % 4294967296 % n).cast("int")


def site_parts(sites: DataFrame, strategy: str, n: int) -> DataFrame:
    """(site, part). Curves split the sorted key space in n equal ranges; ranks are over sites, a table of thousands of rows."""
    if strategy == "hash":
        return sites.select("site", _h(F.col("site"), n).alias("part"))
    if strategy in ("morton", "hilbert"):
        key = F.col("sfc") if strategy == "morton" else hilbert_key(F.col("x"), F.col("y"), 8)
        r = sites.select("site", (F.ntile(n).over(Window.orderBy(key, "site")) - 1).alias("part"))
        return r
    if strategy == "edge_cut":
        # recursive bisection in two levels: columns of sites, then rows within
        side = max(1, int(n**0.5))
        cols = sites.withColumn("c", F.ntile(side).over(Window.orderBy("x", "y", "site")) - 1)
        return cols.select("site", (F.col("c") * (n // side) + F.ntile(n // side).over(Window.partitionBy("c").orderBy("y", "x", "site")) - 1).alias("part"))
    raise ValueError(strategy)


def edge_parts(edges: DataFrame, sites: DataFrame, strategy: str, n: int) -> DataFrame:
    """Edges (src, dst) with their part and those of their ends' home: an edge lives with its source, except under the
    strategies that ignore sites."""
    if strategy == "balanced":  # edges dealt out evenly without a look at where they are: a hash of both ends
        home = site_parts(sites, "hash", n)
        e = edges.withColumn("part", _h(F.col("src") * 65_537 + F.col("dst") + 3, n))
    elif strategy == "grid2d":
        side = max(1, int(n**0.5))
        home = site_parts(sites, "hash", n)
        e = edges.withColumn("part", (_h(F.col("src"), side) * side + _h(F.col("dst") + 7, side)).cast("int"))
    elif strategy == "greedy_cut":
        return _greedy(edges, n)
    else:
        home = site_parts(sites, strategy, n)
        e = edges.join(home.select(F.col("site").alias("src"), "part"), "src")
    a = home.select(F.col("site").alias("src"), F.col("part").alias("p_src"))
    b = home.select(F.col("site").alias("dst"), F.col("part").alias("p_dst"))
    return e.join(a, "src").join(b, "dst").select("src", "dst", "part", "p_src", "p_dst")


def _greedy(edges: DataFrame, n: int, most: int = 200_000) -> DataFrame:
    """Greedy vertex cut, sequential by nature: on the driver, for a site graph of up to ``most`` distinct edges (refused beyond)."""
    if edges.select("src", "dst").distinct().limit(most + 1).count() > most:
        raise ValueError(f"the greedy cut is sequential: it takes {most} distinct edges at most")
    where: dict[int, set[int]] = {}
    load = [(0, p) for p in range(n)]
    heapq.heapify(load)
    size, rows = [0] * n, []
    for r in edges.select("src", "dst").distinct().orderBy("src", "dst").collect():
        a, b = where.setdefault(r["src"], set()), where.setdefault(r["dst"], set())
        pool = (a & b) or (a | b) or set(range(n))
        p = min(pool, key=lambda x: (size[x], x))
        size[p] += 1
        a.add(p)
        b.add(p)
        rows.append((r["src"], r["dst"], p))
    spark = edges.sparkSession
    own = spark.createDataFrame(rows, "src int, dst int, part int")
    home = spark.createDataFrame([(v, min(ps, key=lambda x: (size[x], x))) for v, ps in where.items() if ps], "site int, p int")
    e = edges.join(own, ["src", "dst"])
    return e.join(home.select(F.col("site").alias("src"), F.col("p").alias("p_src")), "src").join(home.select(F.col("site").alias("dst"), F.col("p").alias("p_dst")), "dst").select("src", "dst", "part", "p_src", "p_dst")


def cross_messages(parts: DataFrame) -> DataFrame:
    """Messages that cross partitions: along an edge when its ends' homes differ."""
    return parts.agg(F.count("*").alias("n_edges"), F.sum((F.col("p_src") != F.col("p_dst")).cast("long")).alias("cross"))


def placement_report(edges: DataFrame, sites: DataFrame, n: int = 8, strategies: tuple[str, ...] = STRATEGIES) -> DataFrame:
    """strategy, n_parts, n_edges, cross, copies (sum of the parts that a vertex's edges lie in), vertices, largest part."""
    out = None
    for s in strategies:
        p = edge_parts(edges, sites, s, n)
        v = p.select(F.explode(F.array("src", "dst")).alias("id"), "part").distinct().agg(F.count("*").alias("copies"), F.countDistinct("id").alias("vertices"))
        largest = p.groupBy("part").agg(F.count("*").alias("m")).agg(F.max("m").alias("largest"))
        row = cross_messages(p).crossJoin(v).crossJoin(largest).select(F.lit(s).alias("strategy"), F.lit(n).alias("n_parts"), "n_edges", "cross", "copies", "vertices", "largest")  # one row each
        out = row if out is None else out.unionByName(row)
    return out


def distribute(df: DataFrame, key: str, n: int, strategy: str = "curve") -> DataFrame:
    """Move rows: by ranges of the space-filling key, by hash, or round robin."""
    if strategy == "curve":
        return df.repartitionByRange(n, key)
    return df.repartition(n, key) if strategy == "hash" else df.repartition(n)


def index_edges(df: DataFrame) -> DataFrame:
    """Edges sorted by source within partitions, so file statistics skip what a site's query does not need."""
    return df.sortWithinPartitions("src")


def save_copartitioned(df: DataFrame, name: str, key: str, buckets: int, sort: list[str] | None = None) -> DataFrame:
    """A bucketed table in the shared folder, the same split for every snapshot: windows and joins on the key need no shuffle."""
    spark = df.sparkSession
    w = df.write.mode("overwrite").option("path", work_dir(spark, name)).bucketBy(buckets, key).sortBy(*(sort or [key]))
    w.saveAsTable(name)
    return spark.table(name)


def routing_table(sites: DataFrame, n: int, strategy: str = "morton") -> DataFrame:
    """(site, part): one table for all snapshots, a row a site."""
    return site_parts(sites, strategy, n)


def place_hops(hops: DataFrame, sites: DataFrame, strategy: str, n: int) -> DataFrame:
    """Hand-overs with the part where each lives: that of its source site (a user is where its serving site is), or of a hash of the
    edge where the strategy is blind to sites."""
    h = hops.select("ue", "hop_no", "src", "dst", "snap", "failed")
    if strategy == "balanced":
        return h.withColumn("part", _h(F.col("src") * 65_537 + F.col("dst") + 3, n))
    if strategy == "grid2d":
        side = max(1, int(n**0.5))
        return h.withColumn("part", (_h(F.col("src"), side) * side + _h(F.col("dst") + 7, side)).cast("int"))
    return h.join(routing_table(sites, n, strategy).select(F.col("site").alias("src"), "part"), "src").select(*h.columns, "part")


def paths_placed(placed: DataFrame, max_len: int = 3) -> tuple[DataFrame, DataFrame]:
    """Sequences of 2 and 3 sites over hand-overs that lie in parts: (sequences, messages that crossed parts).

    A user's next hand-over is found within the part by a window over (part, user), for which a table bucketed by part needs no
    shuffle. Only a hand-over whose next one lies elsewhere sends a message, a row of the one exchange by (user, number) that
    finds it there."""
    if max_len != 3:
        raise ValueError("max_len is 3: a message makes one step")
    w = Window.partitionBy("part", "ue").orderBy("hop_no")
    near = F.lead(F.struct("hop_no", "dst", "snap", "failed")).over(w)
    before = F.lag("hop_no").over(w)
    t = placed.select("ue", "hop_no", "src", "dst", "snap", "failed", near.alias("n"), (before == F.col("hop_no") - 1).alias("fed"))
    here = F.col("n.hop_no") == F.col("hop_no") + 1
    seq = lambda d: F.concat_ws(">", "src", "dst", d)
    pair = t.select("ue", "hop_no", F.concat_ws(">", "src", "dst").alias("seq"), F.lit(2).alias("len"))
    local = t.filter(here).select("ue", "hop_no", seq("n.dst").alias("seq"), F.lit(3).alias("len"))
    out = t.filter(~F.coalesce(here, F.lit(False))).select("ue", "hop_no", "src", "dst", (F.col("hop_no") + 1).alias("at"))
    heads = t.filter(~F.coalesce(F.col("fed"), F.lit(False)) & (F.col("hop_no") > 1)).select("ue", F.col("hop_no").alias("at"), F.col("dst").alias("d"))
    far = out.join(heads, ["ue", "at"]).select("ue", "hop_no", seq("d").alias("seq"), F.lit(3).alias("len"))
    return pair.unionByName(local).unionByName(far), far
