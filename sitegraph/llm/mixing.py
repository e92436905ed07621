"""Mixing sources to target weights by soft domain membership; DataFrame functions only.

1. A naive Bayes classifier over hashed words is counted from a labelled table (about ``learn_rows`` rows; doc_id, domain); its log weights,
   ``domains x FEATURES`` numbers, are literals of the plan. Every document gets the posterior of each domain from its whole text
   (evidence tempered to ``EVIDENCE`` words, so long texts are not all 0 or 1).
2. With n_i the words of document i and p_id its posteriors, rates r_i >= 0 should give the expected totals sum_i r_i n_i p_id = T_d.
   Projected, scaled gradient steps minimise the squared misses: r_i <- clip(r_i - sum_d g_d a_id, 0, cap), a_id = n_i p_id.
   Each step is one aggregation of D sums over all documents; what the driver keeps is D numbers a step. A document's rate follows from
   these numbers by the same recursion, so nothing of the size of the corpus is collected or rewritten.
3. ``sample`` turns rates into copies: the whole part, plus one more by a hash of the id with the rest as its chance.

A gradient step is scaled by the inverse of the Gram matrix (D x D) of the documents whose rates are not at a bound, summed in the
same aggregation; usually under 10 steps reach a relative miss of ``tolerance``. Steps end there, or where ``patience`` of them in
a row bring nothing (targets that cannot be met); every row carries the largest relative miss (``missed``).

Defined results: null or empty text: no words, posterior = the domains' shares in the labels, rate 1, no effect on totals; targets for a
domain without any tokens cannot be met; ``mix`` warns of targets missed by over 1 %, with the totals (so also where a ``cap`` binds); repeated rows are documents of their own;
empty table: no rows; an empty labelled table raises ValueError."""

from __future__ import annotations

import math
import warnings

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sitegraph.llm.common import bounded_sample
from sitegraph.session import materialize

FEATURES = 1024
EVIDENCE = 40.0


def _words(c: Column) -> Column:
    return F.filter(F.split(F.lower(F.coalesce(c, F.lit(""))), r"[^\p{L}\p{N}]+"), lambda w: w != "")


def _feature(w: Column) -> Column:
    return F.pmod(F.xxhash64(w), F.lit(FEATURES)).cast("int")


def learn(docs: DataFrame, labelled: DataFrame, learn_rows: int = 4000) -> tuple[list[str], list[float], list[list[float]]]:
    """Domains, their shares, and for each the log probability of every feature. ``labelled``: doc_id, domain."""
    own = bounded_sample(labelled.filter("domain is not null and doc_id is not null").select("doc_id", "domain"), "doc_id", learn_rows)
    rows = docs.select("doc_id", "text").join(F.broadcast(own), "doc_id")  # about learn_rows rows
    grouped = rows.select("domain", F.explode(_words(F.col("text"))).alias("w")).groupBy("domain", _feature(F.col("w")).alias("f")).agg(F.count("*").alias("n")).collect()  # domains x FEATURES
    share = {r["domain"]: r["count"] for r in own.groupBy("domain").count().collect()}
    if not share:
        raise ValueError("no labelled rows")
    domains = sorted(share)
    n = {d: [0.5] * FEATURES for d in domains}
    for r in grouped:
        n[r["domain"]][r["f"]] += r["n"]
    total = sum(share.values())
    return domains, [share[d] / total for d in domains], [[math.log(x / sum(n[d])) for x in n[d]] for d in domains]


def memberships(docs: DataFrame, model: tuple[list[str], list[float], list[list[float]]], keep: list[str]) -> DataFrame:
    """``keep`` columns, n_tokens, post (array<double> in the order of the domains)."""
    domains, share, logp = model
    k = len(domains)
    # one array of k weights a feature; differences to the first domain keep the sums small
    table = F.array(*[F.array(*[F.lit(round(logp[d][f] - logp[0][f], 6)) for d in range(1, k)]) for f in range(FEATURES)]) if k > 1 else None
    base = docs.select(*keep, _words(F.col("text")).alias("_w"))
    base = base.withColumn("n_tokens", F.size("_w").cast("long"))
    if k == 1:
        return base.select(*keep, "n_tokens", F.array(F.lit(1.0)).alias("post"))
    spark = docs.sparkSession
    side = spark.range(1).select(table.alias("_t"))  # one row of k * FEATURES numbers
    base = base.crossJoin(F.broadcast(side))
    zero = F.array(*[F.lit(0.0)] * (k - 1))
    row = lambda w: F.element_at(F.col("_t"), _feature(w) + 1)
    add = lambda acc, w: F.zip_with(acc, row(w), lambda a, b: a + b)
    if k <= 4:  # plain sums are cheaper than array steps
        names = [f"s{d}" for d in range(1, k)]
        start = F.struct(*[F.lit(0.0).alias(x) for x in names])
        s = F.aggregate("_w", start, lambda acc, w: F.struct(*[(acc[x] + row(w)[i]).alias(x) for i, x in enumerate(names)]))
        sums = F.array(*[F.col("_s")[x] for x in names])
    else:
        s, sums = F.aggregate("_w", zero, add), F.col("_s")
    b = base.select(*keep, "n_tokens", s.alias("_s")).withColumn("_s", sums)
    temper = F.least(F.lit(1.0), F.lit(EVIDENCE) / F.greatest(F.col("n_tokens"), F.lit(1)))
    score = F.array(*[F.lit(math.log(share[0]))] + [F.element_at("_s", d) * temper + F.lit(math.log(share[d])) for d in range(1, k)])
    b = b.withColumn("_l", score).withColumn("_m", F.array_max("_l")).withColumn("_e", F.transform("_l", lambda x: F.exp(x - F.col("_m"))))
    b = b.withColumn("_z", F.aggregate("_e", F.lit(0.0), lambda a, x: a + x))
    return b.select(*keep, "n_tokens", F.transform("_e", lambda x: F.round(x / F.col("_z"), 6)).alias("post"))


def _a(i: int) -> Column:
    return F.col("n_tokens") * F.element_at("post", i + 1)


def _rate(history: list[list[float]], cap: float, unit: float) -> Column:
    """A document's rate after the steps in ``history``: the projected recursion over a literal list."""
    steps = F.array(*[F.array(*[F.lit(float(x)) for x in g]) for g in history]) if history else None
    if steps is None:
        return F.lit(1.0)
    k = len(history[0])

    def step(r, g):
        move = sum((g[i] * _a(i) for i in range(1, k)), g[0] * _a(0)) / F.lit(unit)
        return F.greatest(F.lit(0.0), F.least(F.lit(cap), r - move))

    return F.aggregate(steps, F.lit(1.0), step)


def fit_rates(members: DataFrame, targets: list[float], cap: float = math.inf, tolerance: float = 1e-3, patience: int = 8) -> tuple[list[list[float]], float, list[float]]:
    """Step vectors for ``_rate``, its unit, and the totals that the rates give. ``members`` should be materialised."""
    k = len(targets)
    pairs = [(i, j) for i in range(k) for j in range(i, k)]
    unit = float(members.agg(F.sum("n_tokens")).first()[0] or 1)
    history: list[list[float]] = []
    best, kept, since = math.inf, ([], []), 0
    while True:
        r = members.select(_rate(history, cap, unit).alias("r"), "n_tokens", "post")
        free = ((F.col("r") > 0) & (F.col("r") < cap)).cast("double")
        row = r.agg(*[F.sum(F.col("r") * _a(i)).alias(f"t{i}") for i in range(k)], *[F.sum(free * _a(i) * _a(j)).alias(f"g{i}_{j}") for i, j in pairs]).first()
        got = [float(row[f"t{i}"] or 0) for i in range(k)]
        worst = relative_miss(got, targets)
        since = 0 if worst < 0.99 * best else since + 1
        if worst < best:
            best, kept = worst, (list(history), got)
        if worst <= tolerance or since >= patience:
            return kept[0], unit, kept[1]
        miss = [g - t for g, t in zip(got, targets, strict=True)]
        h = np.zeros((k, k))
        for i, j in pairs:
            h[i, j] = h[j, i] = float(row[f"g{i}_{j}"] or 0) / unit
        ridge = 1e-9 * max(1e-9, h.trace())
        history.append(np.linalg.solve(h + ridge * np.eye(k), np.array(miss)).tolist())


def relative_miss(got: list[float], targets: list[float]) -> float:
    return max(abs(g - t) / max(1.0, t) for g, t in zip(got, targets, strict=True))


def mix(docs: DataFrame, labelled: DataFrame, weights: dict[str, float], budget: float | None = None, keep: list[str] | None = None, learn_rows: int = 4000, cap: float | None = None) -> DataFrame:
    """``keep`` columns, n_tokens, post, rate, copies and missed (the largest relative miss of a target) for every document.

    ``weights``: target share of each domain in the mixture (normalised over the domains that the labels have);
    ``budget``: tokens of the mixture, by default as many as the documents have; ``cap``: highest rate, by default no limit."""
    cap = math.inf if cap is None else cap
    keep = keep or ["doc_id"]
    model = learn(docs, labelled, learn_rows)
    full = materialize(memberships(docs, model, keep), "mix-members")
    slim = full.select("n_tokens", "post")
    total = float(slim.agg(F.sum("n_tokens")).first()[0] or 0)
    w = [max(0.0, weights.get(d, 0.0)) for d in model[0]]
    s = sum(w) or 1.0
    targets = [(budget if budget is not None else total) * x / s for x in w]
    history, unit, got = fit_rates(slim, targets, cap)
    missed = [f"{d}: {g:.0f} of {t:.0f}" for d, g, t in zip(model[0], got, targets, strict=True) if abs(g - t) > 0.01 * max(1.0, t)]
    if missed:
        warnings.warn(f"mixture targets missed (tokens, expected of target; highest rate {cap}): {', '.join(missed)}", stacklevel=2)
    out = full.withColumn("rate", _rate(history, cap, unit)).withColumn("missed", F.lit(round(relative_miss(got, targets), 6)))
    return out.withColumn("copies", copies(F.col("rate"), F.col("doc_id")))


def copies(rate: Column, doc_id: Column) -> Column:
    part = F.pmod(F.xxhash64(doc_id, F.lit(29)), F.lit(1_000_000)) / F.lit(1_000_000.0)
    return (F.floor(rate) + F.when(part < rate - F.floor(rate), 1).otherwise(0)).cast("int")


def achieved(mixed: DataFrame, domains: list[str]) -> DataFrame:
    """One row: documents, copies, expected tokens of each domain at the fitted rates."""
    return mixed.agg(F.count("*").alias("docs"), F.sum("copies").alias("copies"), *[F.sum(F.col("rate") * _a(i)).alias(f"tokens_{d}") for i, d in enumerate(domains)])


#: The query's domains (from the labels) and target shares.
TARGETS = {"clean": 0.90, "low": 0.08, "toxic": 0.02}


def domain_labels(labels: DataFrame) -> DataFrame:
    d = F.when(F.col("toxic") == 1, "toxic").when(F.col("quality") == 0, "low").when((F.col("quality") == 1) & (F.col("toxic") == 0), "clean")
    return labels.select("doc_id", d.alias("domain"))
