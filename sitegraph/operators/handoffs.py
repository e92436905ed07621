"""Hand-overs and hand-over sequences: single pass, iterative, incremental, naive split, sliding; and what is asked of them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from sitegraph.operators import windows
from sitegraph.session import materialize


def handoffs(records: DataFrame) -> DataFrame:
    """Successive records of a user at different sites: ue, hop_no, src, dst, t_leave, t_arrive, snap (of the arrival), thrpt, failed.

    One shuffle and one sort by user; numbering reuses both."""
    w = Window.partitionBy("ue").orderBy("ts", "rec_id")
    nxt = F.lead(F.struct("site", "ts", "snap", "vol", "failed")).over(w)
    h = records.select("ue", "site", "ts", "rec_id", nxt.alias("n")).filter("n.site <> site")
    return h.select("ue", F.row_number().over(w).alias("hop_no"), F.col("site").alias("src"), F.col("n.site").alias("dst"), F.col("ts").alias("t_leave"), F.col("n.ts").alias("t_arrive"), F.col("n.snap").alias("snap"), F.col("n.vol").alias("thrpt"), F.col("n.failed").alias("failed"))


def to_areas(records: DataFrame, sites: DataFrame, level: str = "ta") -> DataFrame:
    """Records with the area in place of the site; hand-overs are then between areas."""
    return records.join(sites.select("site", level), "site").drop("site").withColumnRenamed(level, "site")


def _grams(w, max_len: int, keep: list[str]) -> list[Column]:
    """Per hop: sequences of 2 .. max_len sites that start with it (null where the user's hops end)."""
    out, path = [], [F.col("src"), F.col("dst")]
    for n in range(2, max_len + 1):
        if n > 2:
            path.append(F.lead("dst", n - 2).over(w))
        last = F.col("snap") if n == 2 else F.lead("snap", n - 2).over(w)
        bad = F.col("failed") if n == 2 else F.lead("failed", n - 2).over(w)
        ok = path[-1].isNotNull()
        out.append(F.when(ok, F.struct(F.concat_ws(">", *[p.cast("string") for p in path]).alias("seq"), F.lit(n).alias("len"), last.alias("last_snap"), bad.alias("failed"))))
    return out


def paths_singlepass(hops: DataFrame, max_len: int = 3, by: list[str] | None = None) -> DataFrame:
    """Every run of 2 .. max_len sites: (by.., ue, hop_no, seq, len, first_snap, last_snap, failed). One sort, no rounds."""
    by = by or []
    w = Window.partitionBy(*by, "ue").orderBy("hop_no")
    g = hops.select(*by, "ue", "hop_no", F.col("snap").alias("first_snap"), F.array(*_grams(w, max_len, by)).alias("g"))
    return g.select(*by, "ue", "hop_no", "first_snap", F.explode("g").alias("p")).filter("p is not null").select(*by, "ue", "hop_no", "p.seq", "p.len", "first_snap", "p.last_snap", "p.failed")


def paths_iterative(hops: DataFrame, max_len: int = 3) -> tuple[DataFrame, list[int]]:
    """Superstep form: messages move over the user's next hop and grow by a site, until none is left or max_len is reached.
    Returns the same rows as the single pass, and the number of messages of each round."""
    h = materialize(hops.select("ue", "hop_no", "src", "dst", "snap", "failed"), "paths-hops")
    front = h.select("ue", "hop_no", F.col("hop_no").alias("at"), F.concat_ws(">", "src", "dst").alias("seq"), F.lit(2).alias("len"), F.col("snap").alias("first_snap"), F.col("snap").alias("last_snap"), "failed")
    out, sent, n = front, [front.count()], 2
    nxt = h.select("ue", F.col("hop_no").alias("at"), F.col("dst").alias("d"), F.col("snap").alias("s"), F.col("failed").alias("f"))
    while n < max_len and sent[-1]:
        n += 1
        front = materialize(front.withColumn("at", F.col("at") + 1).join(nxt, ["ue", "at"]).select("ue", "hop_no", "at", F.concat_ws(">", "seq", "d").alias("seq"), F.lit(n).alias("len"), "first_snap", F.col("s").alias("last_snap"), F.col("f").alias("failed")), "paths")
        sent.append(front.count())
        out = out.unionByName(front)
    return out.drop("at").select("ue", "hop_no", "seq", "len", "first_snap", "last_snap", "failed"), sent


def paths_incremental(hops: DataFrame, size: int, part: int, max_len: int = 3, last: int | None = None) -> DataFrame:
    """Sub-windows of ``part`` snapshots, each seeded with what the previous left (a user's last max_len - 2 hops): the same rows
    as one run over the whole window of ``size`` snapshots."""
    last = windows.last_snap(hops) if last is None else last
    out = None
    for p in incremental_steps(hops, size, part, max_len, last):
        out = p if out is None else out.unionByName(p)
    return out


def incremental_steps(hops: DataFrame, size: int, part: int, max_len: int, last: int):
    """The new sequences of each sub-window in turn, what a feed would run as each one closes. Only the tail of the hops before is kept, a
    row a user and hop, in a written table; the step reads its own snapshots (folders are pruned where ``hops`` is partitioned by snap)."""
    if part > size:
        raise ValueError("a sub-window cannot be longer than the window")
    cols = ["ue", "hop_no", "src", "dst", "snap", "failed"]
    carry = None
    for lo in range(0, max(1, min(size, last + 1)), part):
        new = hops.filter((F.col("snap") >= lo) & (F.col("snap") < min(size, lo + part))).select(*cols)
        rows = new if carry is None else new.unionByName(carry)
        yield paths_singlepass(rows, max_len).filter(F.col("last_snap") >= lo)  # sequences that end before were found before
        if max_len > 2 and lo + part < min(size, last + 1):
            back = Window.partitionBy("ue").orderBy(F.desc("hop_no"))
            carry = materialize(rows.withColumn("r", F.row_number().over(back)).filter(F.col("r") <= max_len - 2).select(*cols), "paths-carry")


def paths_split_naive(hops: DataFrame, part: int, max_len: int = 3) -> DataFrame:
    """Independent sub-windows put together: loses what straddles a border. A baseline that is wrong on purpose."""
    return paths_singlepass(hops.withColumn("block", F.floor(F.col("snap") / part)), max_len, ["block"])


def paths_prefix(records: DataFrame, size: int, max_len: int = 3) -> DataFrame:
    """Anchored at a window's start: the first sites of each user in each window of ``size`` snapshots."""
    h = handoffs(records).withColumn("win", F.floor(F.col("snap") / size).cast("int"))
    p = paths_singlepass(h, max_len, ["win"])
    first = p.withColumn("first_hop", F.min("hop_no").over(Window.partitionBy("win", "ue")))
    return first.filter("hop_no = first_hop").select("win", "ue", "seq", "len")


def paths_maximal(hops: DataFrame, size: int) -> DataFrame:
    """Whole path of each user in each window of ``size`` snapshots."""
    h = hops.withColumn("win", F.floor(F.col("snap") / size).cast("int"))
    g = h.groupBy("win", "ue").agg(F.min_by("src", "hop_no").alias("s"), F.sort_array(F.collect_list(F.struct("hop_no", "dst"))).alias("p"))
    return g.select("win", "ue", F.concat_ws(">", F.col("s").cast("string"), F.array_join(F.transform("p", lambda x: x["dst"].cast("string")), ">")).alias("seq"), (F.size("p") + 1).alias("len"))


def count_sequences(paths: DataFrame, by: list[str] | None = None) -> DataFrame:
    """Observations and users of each sequence."""
    return paths.groupBy(*(by or []), "seq", "len").agg(F.count("*").alias("n_obs"), F.countDistinct("ue").alias("n_ues"))


def popular_sequences(counts: DataFrame, n: int = 20, by: list[str] | None = None) -> DataFrame:
    """The n sequences with most users, of the whole or of each group ``by`` (a window); ties by more observations, then name. A top-k:
    Spark keeps n rows a task and group before anything is sorted as a whole."""
    order = [F.desc("n_ues"), F.desc("n_obs"), F.col("seq")]
    if not by:
        return counts.orderBy(*order).limit(n)
    w = Window.partitionBy(*by).orderBy(*order)
    return counts.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= n)


def sliding_sequences(hops: DataFrame, k: int, last: int, method: str = "lists", max_len: int = 3) -> DataFrame:
    """(win, seq, n_ues) for full windows of K snapshots; a sequence counts in the windows that hold all of its hops.

    lists: (seq, ue) multiplicities as signed rows and one running sum, expanded where they hold; edges: hops of the window's cumulative
    graph, then mined; ringbuffer: every window recombined from its K snapshots, then mined."""
    full = last - k + 1
    if method == "lists":
        p = paths_singlepass(hops, max_len).filter((F.col("last_snap") - F.col("first_snap") < k) & (F.col("last_snap") - (k - 1) <= full))
        lo, hi = F.greatest(F.col("last_snap") - (k - 1), F.lit(0)), F.least(F.col("first_snap"), F.lit(full))
        d = p.filter(lo <= hi).select("seq", "ue", F.explode(F.array(F.struct(lo.alias("at"), F.lit(1).alias("c")), F.struct((hi + 1).alias("at"), F.lit(-1).alias("c")))).alias("e"))
        d = d.groupBy("seq", "ue", F.col("e.at").alias("at")).agg(F.sum("e.c").alias("c"))
        w = Window.partitionBy("seq", "ue").orderBy("at")
        run = d.withColumn("m", F.sum("c").over(w)).withColumn("until", F.lead("at").over(w)).filter("m > 0")
        out = run.select("seq", F.explode(F.sequence(F.col("at"), F.col("until") - 1)).alias("win"))
        return out.groupBy("win", "seq").agg(F.count("*").alias("n_ues")).select(F.col("win").cast("int").alias("win"), "seq", "n_ues")
    starts = F.sequence(F.greatest(F.col("snap") - (k - 1), F.lit(0)), F.least(F.col("snap"), F.lit(full)))
    h = hops.filter(F.greatest(F.col("snap") - (k - 1), F.lit(0)) <= full)
    if method == "edges":  # the window's hops as counted edges (each once), first graph of the window subtracted by its expiry
        e = windows.window_counts(h.select("snap", "ue", "hop_no", "src", "dst"), ["ue", "hop_no", "src", "dst"], k, last, "differential", 1)
        rows = e.select("win", "ue", "hop_no", "src", "dst", F.lit(0).alias("snap"), F.lit(False).alias("failed"))
    elif method == "ringbuffer":
        rows = h.withColumn("win", F.explode(starts)).select("win", "ue", "hop_no", "src", "dst", "snap", "failed")
    else:
        raise ValueError("method is lists, edges or ringbuffer")
    p = paths_singlepass(rows, max_len, ["win"])
    return p.groupBy("win", "seq").agg(F.countDistinct("ue").alias("n_ues")).select(F.col("win").cast("int").alias("win"), "seq", "n_ues")


def failing_sequences(paths: DataFrame, least: int = 5, lift: tuple[int, int] = (3, 2)) -> DataFrame:
    """Sequences whose last hop fails more often than ``lift`` times the rate of all: seq, n_obs, n_failed; exact in integers."""
    f = F.sum(F.col("failed").cast("long"))
    g = paths.groupBy("seq", "len").agg(F.count("*").alias("n_obs"), f.alias("n_failed"))
    t = paths.groupBy("len").agg(F.count("*").alias("tn"), f.alias("tf"))
    return g.join(F.broadcast(t), "len").filter((F.col("n_obs") >= least) & (F.col("n_failed") * F.col("tn") * lift[1] > F.col("tf") * F.col("n_obs") * lift[0])).select("seq", "n_obs", "n_failed")  # t: a row a length


def ping_pong(hops: DataFrame, max_gap: str | None = None) -> DataFrame:
    """A > B > A, optionally back within an interval: a, b, n."""
    w = Window.partitionBy("ue").orderBy("hop_no")
    h = hops.select("ue", "src", "dst", "t_leave", F.lead("dst").over(w).alias("back"), F.lead("t_arrive").over(w).alias("t_back")).filter("back = src")
    if max_gap:
        h = h.filter(F.col("t_back") - F.col("t_leave") <= F.expr(f"interval {max_gap}"))
    return h.groupBy(F.col("src").alias("a"), F.col("dst").alias("b")).agg(F.count("*").alias("n"))


def unexpected_hops(hops: DataFrame, adj: DataFrame, n: int = 20) -> DataFrame:
    """Pairs that are not neighbours, by users."""
    both = adj.select(F.col("a").alias("src"), F.col("b").alias("dst")).unionByName(adj.select(F.col("b").alias("src"), F.col("a").alias("dst")))
    c = hops.join(both, ["src", "dst"], "left_anti").groupBy("src", "dst").agg(F.countDistinct("ue").alias("n_ues"), F.count("*").alias("n"))
    return c.orderBy(F.desc("n_ues"), F.desc("n"), "src", "dst").limit(n)


def ue_path(hops: DataFrame, ue: int, start: str | None = None, end: str | None = None) -> DataFrame:
    h = hops.filter(F.col("ue") == ue)
    for bound, op in ((start, ">="), (end, "<")):
        if bound:
            h = h.filter(F.expr(f"t_arrive {op} timestamp_ntz'{bound}'"))
    return h.orderBy("hop_no")


def handoff_failures(hops: DataFrame, sites: DataFrame) -> DataFrame:
    """Failed hand-overs by source area and kind: within an area, across areas, across regions; with all totals."""
    s = sites.select(F.col("site").alias("src"), F.col("ta").alias("ta_s"), F.col("region").alias("r_s"))
    d = sites.select(F.col("site").alias("dst"), F.col("ta").alias("ta_d"), F.col("region").alias("r_d"))
    kind = F.when(F.col("ta_s") == F.col("ta_d"), "area").when(F.col("r_s") == F.col("r_d"), "region").otherwise("network")
    j = hops.join(s, "src").join(d, "dst").select(F.col("r_s").alias("region"), kind.alias("kind"), "failed")
    return j.cube("region", "kind").agg(F.count("*").alias("n"), F.sum(F.col("failed").cast("long")).alias("n_failed"))


def sequence_metric(hops: DataFrame, max_len: int = 3, metric: str = "thrpt") -> DataFrame:
    """A metric of the hops averaged along each sequence: seq, len, n (observations), total (over their hops), mean (total by hops). The
    sort by user that finds the sequences gives the metric too; nothing is joined."""
    w = Window.partitionBy("ue").orderBy("hop_no")
    runs, path, total = [], [F.col("src"), F.col("dst")], F.col(metric)
    for n in range(2, max_len + 1):
        if n > 2:
            path.append(F.lead("dst", n - 2).over(w))
            total = total + F.lead(metric, n - 2).over(w)
        runs.append(F.when(path[-1].isNotNull(), F.struct(F.concat_ws(">", *[p.cast("string") for p in path]).alias("seq"), F.lit(n).alias("len"), total.alias("total"))))
    p = hops.select(F.array(*runs).alias("g")).select(F.explode("g").alias("p")).filter("p is not null").select("p.*")
    g = p.groupBy("seq", "len").agg(F.count("*").alias("n"), F.sum("total").alias("total"))
    return g.withColumn("mean", F.round(F.col("total") / (F.col("n") * (F.col("len") - 1)), 4))
