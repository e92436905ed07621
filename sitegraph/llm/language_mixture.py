"""Language identification by multilingual mixture inference.

Every language has a multinomial over hashed byte 4-grams (lower-cased ASCII, every
non-letter a blank), learned from labelled documents. A text is a mixture of
languages: expectation-maximisation estimates its proportions, and the language set grows
greedily while the penalised likelihood ``log L - penalty * log(n) * |set|`` rises. The step is
skipped when a bound shows that it cannot pay: with mixture ``q`` and language ``m``, no
mixture over ``set + m`` gains more than ``n * log(mean(P_m / q))``.

Defined results: null text or text without a letter: ``und``, score 0; a text with letters but too
short for a 4-gram: the most frequent learned language, score = its share; an empty learning table:
``und`` for all; null id: ``held_out`` false and not learned from; repeated rows: a row each;
extra columns are ignored. Memory is bounded by the slice size or the longest text.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sitegraph.llm import arrowtext as A
from sitegraph.llm.common import crc_mod

BUCKETS = 1 << 14
#: Letters of ASCII to lower case, all other ASCII to blank, bytes of multi-byte characters unchanged.
FOLD = np.full(256, 32, np.uint8)
FOLD[97:123] = np.arange(97, 123)
FOLD[65:91] = np.arange(97, 123)
FOLD[128:] = np.arange(128, 256)


@dataclass
class Model:
    langs: list[str]
    share: np.ndarray
    prob: np.ndarray  # BUCKETS x languages
    penalty: float = 6.0
    rounds: int = 25
    evidence: float = 60.0

    @property
    def logp(self) -> np.ndarray:
        return np.log(self.prob)


def grams(data: np.ndarray) -> np.ndarray:
    """Bucket of the 4-gram at each byte (the last three have none); -1 for blanks only."""
    b = FOLD[data].astype(np.uint32)
    if len(b) < 4:
        return np.empty(0, np.int32)
    key = b[:-3] | (b[1:-2] << 8) | (b[2:-1] << 16) | (b[3:] << 24)
    h = ((key * np.uint32(2654435761)) >> np.uint32(18)).astype(np.int32)
    h[key == 0x20202020] = -1
    return h


def _has_letter(raw: np.ndarray) -> bool:
    if (((raw | 32) >= 97) & ((raw | 32) <= 122) & (raw < 128)).any():
        return True
    return bool((raw >= 128).any()) and any(map(str.isalpha, raw.tobytes().decode("utf-8", "replace")))


def fair_shares(counts: dict[str, int], rows: int) -> dict[str, int]:
    """Of each language's rows, how many in a million to learn from: all of the rare ones, equal numbers of the others."""
    left, out = rows, {}
    for k, (lang, n) in enumerate(sorted(counts.items(), key=lambda x: (x[1], x[0]))):
        take = min(n, left / (len(counts) - k))
        out[lang] = math.ceil(take / n * 1_000_000)
        left -= take
    return out


def fit(documents: DataFrame, learn_rows: int = 20_000, penalty: float = 6.0) -> Model:
    """Learn from about ``learn_rows`` rows whose language is known (all if there are fewer), as many of each language where they have
    them, so a rare one is learned too. The languages of a corpus are some hundreds; the model has a column for each."""
    rows = documents.filter("lang is not null and text is not null and doc_id is not null").select("doc_id", "text", "lang")
    share = fair_shares({r["lang"]: r["count"] for r in rows.groupBy("lang").count().collect()}, learn_rows)
    if share:
        cut = F.create_map(*[F.lit(x) for pair in share.items() for x in pair])
        rows = rows.filter(F.pmod(F.xxhash64("doc_id", F.lit(7)), F.lit(1_000_000)) < cut[F.col("lang")])

    def count(batches):
        total: dict[str, np.ndarray] = {}
        for batch in batches:
            langs = batch.column("lang").to_pylist()
            for i, j, data, offs in A.slices(batch.column("text")):
                g = grams(data)
                for k in range(i, j):
                    part = g[offs[k - i] : max(offs[k - i], offs[k - i + 1] - 3)]
                    acc = total.setdefault(langs[k], np.zeros(BUCKETS + 1, np.int64))
                    acc[:BUCKETS] += np.bincount(part[part >= 0], minlength=BUCKETS)
                    acc[BUCKETS] += 1
        for lang, acc in total.items():
            at = np.flatnonzero(acc)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(at)), pa.array(at.astype(np.int32)), pa.array(acc[at])], ["lang", "bucket", "n"])

    got = rows.mapInArrow(count, "lang string, bucket int, n long").groupBy("lang", "bucket").agg(F.sum("n").alias("n")).toPandas()
    langs = sorted(set(got["lang"]))
    if not langs:
        return Model([], np.zeros(0), np.zeros((BUCKETS, 0)), penalty)
    c, docs = np.zeros((BUCKETS, len(langs))), np.zeros(len(langs))
    for k, lang in enumerate(langs):
        own = got[got["lang"] == lang]
        full = np.zeros(BUCKETS + 1)
        full[own["bucket"]] = own["n"]
        c[:, k], docs[k] = full[:-1], full[-1]
    c += 0.2 + 2.0 * c.mean(axis=1, keepdims=True) / max(1.0, c.sum() / max(1, len(langs)) / BUCKETS) * 0.05
    return Model(langs, docs / max(1.0, docs.sum()), c / c.sum(axis=0, keepdims=True), penalty)


def infer(c: np.ndarray, p: np.ndarray, logp: np.ndarray, m: Model) -> tuple[np.ndarray, float, float]:
    """Proportions over all languages, posterior of the best single language, its mean log-likelihood."""
    n = float(c.sum())
    ll = c @ logp
    best = int(np.argmax(ll))
    scaled = (ll - ll[best]) * min(1.0, m.evidence / n)
    post = 1.0 / np.exp(scaled).sum()
    chosen, w, q, cur = [best], np.ones(1), p[:, best], ll[best]
    pen = m.penalty * np.log(n + 1)
    while len(chosen) < p.shape[1]:
        ratio = (c / q) @ p / n
        ratio[chosen] = 0
        add = int(np.argmax(ratio))
        if ratio[add] <= 1 or n * np.log(ratio[add]) <= pen:
            break
        trial, tw = [*chosen, add], np.append(w * 0.9, 0.1)
        sub = p[:, trial]
        for _ in range(m.rounds):
            r = sub * tw
            tw = (c / r.sum(axis=1)) @ r / n
        tq = sub @ tw
        new = float(c @ np.log(tq))
        if new - cur <= pen:
            break
        chosen, w, q, cur = trial, tw, tq, new
    out = np.zeros(p.shape[1])
    out[chosen] = w
    return out, post, ll[best] / n


def predict(documents: DataFrame, model: Model, keep: list[str] | None = None) -> DataFrame:
    """Per row: ``keep`` columns, lang_pred, score, mixture (``lang:share`` joined by ``|``), fit (mean log-likelihood)."""
    keep = keep or ["doc_id"]
    spark = documents.sparkSession
    shared = spark.sparkContext.broadcast((model, model.logp))  # languages x 2**14 numbers, whatever the input

    def run(batches):
        m, logp = shared.value
        for batch in batches:
            n = batch.num_rows
            pred, score, mixture, fit_ = ["und"] * n, np.zeros(n), [None] * n, np.full(n, np.nan)
            for i, j, data, offs in A.slices(batch.column("text")):
                g = grams(data)
                for k in range(i, j) if m.langs else ():
                    a, b = offs[k - i], offs[k - i + 1]
                    if a == b or not _has_letter(data[a:b]):
                        continue
                    part = g[a : max(a, b - 3)]
                    cnt = np.bincount(part[part >= 0], minlength=BUCKETS) if len(part) else np.zeros(1, int)
                    f = np.flatnonzero(cnt)
                    if not len(f):
                        top = int(np.argmax(m.share))
                        pred[k], score[k], mixture[k] = m.langs[top], m.share[top], f"{m.langs[top]}:1.00"
                        continue
                    w, post, fit_[k] = infer(cnt[f].astype(float), m.prob[f], logp[f], m)
                    top = int(np.argmax(w))
                    pred[k], score[k] = m.langs[top], min(1.0, float(w[top]) * post)
                    mixture[k] = "|".join(f"{m.langs[x]}:{w[x]:.2f}" for x in np.argsort(-w, kind="stable") if w[x] > 0)
            yield pa.RecordBatch.from_arrays([batch.column(c) for c in keep] + [pa.array(pred), pa.array(score), pa.array(mixture, pa.string()), pa.array(fit_)], [*keep, "lang_pred", "score", "mixture", "fit"])

    own = [documents.schema[c] for c in keep]
    schema = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in own] + ["lang_pred string, score double, mixture string, fit double"])
    cols = keep + [c for c in ["text"] if c not in keep]
    return documents.select(*cols).mapInArrow(run, schema)


def learning_rows(documents: DataFrame) -> DataFrame:
    """Rows that the query may learn from: crc32(doc_id) mod 3 is not 1."""
    return documents.filter(crc_mod("doc_id", 3) != 1)


def identify(documents: DataFrame, learn_rows: int = 20_000) -> DataFrame:
    """The query's form: doc_id, held_out, lang_pred, score, mixture."""
    model = fit(learning_rows(documents), learn_rows)
    out = predict(documents, model)
    return out.select("doc_id", F.coalesce(crc_mod("doc_id", 3) == 1, F.lit(False)).alias("held_out"), "lang_pred", "score", "mixture")
