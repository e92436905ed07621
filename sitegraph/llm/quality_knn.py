"""Quality classifier: nearest-neighbour voting in a latent semantic space.

A text becomes a TF-IDF vector over hashed tokens: words, word shapes (case, length, edge
bytes), pairs of neighbouring shapes, and repeats of a word one to three places back. A randomised
SVD of the labelled sample gives the latent space. The labelled vectors (``learn_rows`` x ``rank``
float32, so bounded by parameters) are broadcast, every document gets its exact cosine with each of
them by blocked matrix products, and the ``neighbours`` nearest vote with weight cosine**``power``.

Defined results: a null or empty text has a zero vector and scores the share of label 1 in the
sample; an empty label table gives 0.5; ties between neighbours go to the lower row of the sample
(by doc_id); repeated rows: a row each; null id: ``held_out`` false; extra columns are ignored."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sitegraph.llm import arrowtext as A
from sitegraph.llm import latent
from sitegraph.llm.common import bounded_sample, crc_mod

BUCKETS = 1 << 14
_UP = np.zeros(256, np.int64)
_UP[65:91] = 1
_LETTER = np.zeros(256, np.int64)
_LETTER[65:91] = _LETTER[97:123] = _LETTER[128:] = 1


def token_buckets(data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Feature buckets (four columns a word: word, shape, shape pair, repeat) and words per text."""
    wh, s, e, per = A.words(data, offs)
    if not len(s):
        return np.empty((0, 4), np.int64), per, s
    up, let = np.concatenate(([0], np.cumsum(_UP[data]))), np.concatenate(([0], np.cumsum(_LETTER[data])))
    n, u, le = e - s, up[e] - up[s], let[e] - let[s]
    tail = np.where(_LETTER[data[e - 1]] > 0, 0, data[e - 1].astype(np.int64))
    head = np.where(_LETTER[data[s]] > 0, _UP[data[s]], data[s].astype(np.int64))
    shape = tail + 256 * head + 65536 * (np.minimum(n, 12) // 3) + (1 << 20) * (u > 1) + (1 << 21) * ((u == le) & (le > 1)) + (1 << 22) * np.minimum(n - le, 4)
    sh = A.mix(shape.astype(np.uint64), 11)
    first = np.zeros(len(s), bool)
    at = np.cumsum(per) - per
    first[at[per > 0]] = True
    pair = np.empty_like(sh)
    pair[0] = sh[0]
    with np.errstate(over="ignore"):
        pair[1:] = A.mix(sh[:-1] * np.uint64(3) + sh[1:], 12)
        pair[first] = A.mix(sh[first], 13)
    owner = np.repeat(np.arange(len(per)), per)
    rep = np.zeros(len(s), np.uint64)
    for k in (3, 2, 1):
        same = np.zeros(len(s), bool)
        same[k:] = (wh[k:] == wh[:-k]) & (owner[k:] == owner[:-k])
        rep[same] = np.uint64(k)
    out = np.stack([wh, sh, pair, A.mix(rep, 14)], axis=1)
    return (out >> np.uint64(50)).astype(np.int64), per, s


def vectors(arr: pa.Array):
    """Per text of an Arrow array: (row, buckets, counts), whole texts."""
    for i, j, data, offs in A.slices(arr):
        feat, per, _ = token_buckets(data, offs)
        at = np.concatenate(([0], np.cumsum(per)))
        for k in range(i, j):
            own = feat[at[k - i] : at[k - i + 1]].ravel()
            c = np.bincount(own, minlength=BUCKETS) if len(own) else np.zeros(BUCKETS, int)
            f = np.flatnonzero(c)
            yield k, f, c[f]


@dataclass
class Model:
    idf: np.ndarray
    basis: np.ndarray
    points: np.ndarray
    labels: np.ndarray
    neighbours: int = 15
    power: float = 4.0


def _unit(x: np.ndarray) -> np.ndarray:
    return x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-12)


def _embed(f_list, c_list, idf, basis) -> np.ndarray:
    ptr = np.concatenate(([0], np.cumsum([len(f) for f in f_list]))).astype(np.int64)
    if ptr[-1] == 0:
        return np.zeros((len(f_list), basis.shape[1]), np.float32)
    idx = np.concatenate(f_list)
    val = ((1 + np.log(np.concatenate(c_list))) * idf[idx]).astype(np.float32)
    norm = np.sqrt(np.add.reduceat(np.append(val * val, 0), np.minimum(ptr[:-1], len(val)))) if len(val) else np.ones(len(f_list))
    x = latent.sparse_dot(idx, val, ptr, basis) / np.maximum(norm, 1e-12)[:, None]
    return _unit(np.where((np.diff(ptr) > 0)[:, None], x, 0)).astype(np.float32)


def fit(labelled: DataFrame, learn_rows: int = 4000, rank: int = 48, neighbours: int = 15) -> Model:
    """``labelled``: doc_id, text, label (0/1). A sample of about ``learn_rows`` rows is used."""
    from sitegraph.session import materialize

    rows = bounded_sample(labelled.filter("label is not null and doc_id is not null").select("doc_id", "text", "label"), "doc_id", learn_rows)

    def tf(batches):
        for b in batches:
            idx, val = [], []
            for _, f, c in vectors(b.column("text")):
                idx.append(f.astype(np.int32))
                val.append((1 + np.log(np.maximum(c, 1))).astype(np.float32))
            ptr = np.concatenate(([0], np.cumsum([len(x) for x in idx]))).astype(np.int32)
            cat = lambda xs, t: np.concatenate(xs) if xs else np.empty(0, t)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("label"), pa.ListArray.from_arrays(pa.array(ptr), pa.array(cat(idx, np.int32))), pa.ListArray.from_arrays(pa.array(ptr), pa.array(cat(val, np.float32)))], ["doc_id", "label", "idx", "val"])

    raw = materialize(rows.mapInArrow(tf, "doc_id long, label int, idx array<int>, val array<float>"), "quality-tf")
    n = raw.count()
    idf = np.zeros(BUCKETS, np.float32)
    for r in raw.select(F.explode("idx").alias("b")).groupBy("b").count().collect():  # 2**14 rows at most
        idf[r["b"]] = np.log((1 + n) / (1 + r["count"])) + 1

    def weigh(batches):
        for b in batches:
            i, v = b.column("idx"), b.column("val")
            ptr = np.asarray(i.offsets, np.int64) - i.offsets[0].as_py()
            idx = np.asarray(i.flatten(), np.int64)
            val = np.asarray(v.flatten(), np.float32) * idf[idx]
            norm = np.sqrt(np.bincount(np.repeat(np.arange(len(ptr) - 1), np.diff(ptr)), val * val, len(ptr) - 1))
            val = (val / np.repeat(np.maximum(norm, 1e-12), np.diff(ptr))).astype(np.float32)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("label"), i, pa.ListArray.from_arrays(i.offsets, pa.array(val))], ["doc_id", "label", "idx", "val"])

    matrix = raw.mapInArrow(weigh, raw.schema.simpleString()[7:-1].replace(":", " "))
    if n == 0:
        return Model(idf, np.zeros((BUCKETS, 1), np.float32), np.zeros((0, 1), np.float32), np.zeros(0), neighbours)
    basis, _ = latent.randomized_svd(matrix, BUCKETS, rank)

    def project(batches):
        for b in batches:
            if b.num_rows:
                x = _unit(latent.sparse_dot(*latent._lists(b), basis))
                yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("label"), pa.array([r.astype(np.float32).tobytes() for r in x])], ["doc_id", "label", "x"])

    got = matrix.mapInArrow(project, "doc_id long, label int, x binary").orderBy("doc_id", "label", "x").collect()  # the bounded sample
    return Model(idf, basis, np.stack([np.frombuffer(r["x"], np.float32) for r in got]), np.array([r["label"] for r in got], float), neighbours)


def vote(x: np.ndarray, m: Model) -> np.ndarray:
    """Scores of a block of unit vectors."""
    if not len(m.labels):
        return np.full(len(x), 0.5)
    n, k = len(m.labels), min(m.neighbours, len(m.labels))
    cos = x @ m.points.T
    key = np.round(cos.astype(np.float64) * 1e5).astype(np.int64) * n - np.arange(n)  # no ties
    near = np.argpartition(-key, k - 1, axis=1)[:, :k]
    w = np.maximum(np.take_along_axis(cos, near, 1).astype(float), 0) ** m.power
    total = w.sum(axis=1)
    s = (w * m.labels[near]).sum(axis=1) / np.maximum(total, 1e-12)
    return np.clip(np.where(total > 1e-9, s, m.labels.mean()), 0, 1)


def score(documents: DataFrame, model: Model, block: int = 256) -> DataFrame:
    """doc_id, score for every row."""
    shared = documents.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        m = shared.value
        for b in batches:
            out = np.zeros(b.num_rows)
            rows, fs, cs = [], [], []

            def flush():
                if rows:
                    out[rows] = vote(_embed(fs, cs, m.idf, m.basis), m)
                    rows.clear(), fs.clear(), cs.clear()

            for k, f, c in vectors(b.column("text")):
                rows.append(k), fs.append(f), cs.append(c)
                if len(rows) >= block:
                    flush()
            flush()
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(out)], ["doc_id", "score"])

    return documents.select("doc_id", "text").mapInArrow(run, "doc_id long, score double")


def classify(documents: DataFrame, labels: DataFrame, learn_rows: int = 4000) -> DataFrame:
    """The query's form: doc_id, held_out, score, predicted (1 if score >= 0.3)."""
    own = labels.filter((crc_mod("doc_id", 5) != 0) & F.col("quality").isNotNull()).select("doc_id", F.col("quality").cast("int").alias("label"))
    own = bounded_sample(own, "doc_id", learn_rows)
    train = documents.select("doc_id", "text").join(F.broadcast(own), "doc_id")  # own: about learn_rows rows
    s = score(documents, fit(train, learn_rows))
    return s.select("doc_id", F.coalesce(crc_mod("doc_id", 5) == 0, F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))
