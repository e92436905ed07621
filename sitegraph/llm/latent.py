"""Latent semantic space: distributed randomised SVD of a sparse TF-IDF matrix.

The matrix is a DataFrame with a row per passage (``idx`` array<int>, ``val`` array<float>). Subspace
iteration on the Gram matrix: a ``buckets x rank`` basis is sent out, every task returns its part
of ``A^T (A Q)`` in blocks of rows, blocks are summed in a tree, and the small result is
orthonormalised on the driver. What travels is ``buckets * rank`` numbers a task, whatever
the number of passages."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame

BLOCK = 2048
#: Partial sums that one task adds up.
FAN = 64


def sparse_dot(idx: np.ndarray, val: np.ndarray, ptr: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Rows of the sparse matrix times ``q``; empty rows give zeros."""
    n = len(ptr) - 1
    out = np.zeros((n, q.shape[1]), np.float32)
    full = np.flatnonzero(ptr[1:] > ptr[:-1])
    step = 4096
    for a in range(0, len(full), step):
        rows = full[a : a + step]
        lo, hi = ptr[rows[0]], ptr[rows[-1] + 1]
        out[rows] = np.add.reduceat(q[idx[lo:hi]] * val[lo:hi, None], ptr[rows] - lo, axis=0)
    return out


def _lists(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    i, v = batch.column("idx"), batch.column("val")
    ptr = np.asarray(i.offsets, np.int64)
    return np.asarray(i.flatten(), np.int64), np.asarray(v.flatten(), np.float32), ptr - ptr[0]


def gram_step(matrix: DataFrame, q: np.ndarray) -> np.ndarray:
    """A^T A q, summed over all tasks."""
    buckets, rank = q.shape
    shared = matrix.sparkSession.sparkContext.broadcast(q)

    def part(batches):
        q = shared.value
        z, any_ = np.zeros(q.shape, np.float32), False
        for batch in batches:
            if not batch.num_rows:
                continue
            idx, val, ptr = _lists(batch)
            y = sparse_dot(idx, val, ptr, q)
            row = np.repeat(np.arange(len(ptr) - 1), np.diff(ptr))
            order = np.argsort(idx, kind="stable")
            i = idx[order]
            if not len(i):
                continue
            any_ = True
            for a in range(0, len(i), 200_000):
                o, own = order[a : a + 200_000], i[a : a + 200_000]
                cut = np.flatnonzero(np.concatenate(([True], own[1:] != own[:-1])))
                z[own[cut]] += np.add.reduceat(y[row[o]] * val[o, None], cut, axis=0)
        if any_:
            from pyspark import TaskContext

            at = TaskContext.get().partitionId() // FAN
            for b in range(0, q.shape[0], BLOCK):
                yield pa.RecordBatch.from_arrays([pa.array([at], pa.int32()), pa.array([b], pa.int32()), pa.array([z[b : b + BLOCK].astype(np.float64).tobytes()])], ["part", "block", "z"])

    got = tree_sum(matrix.select("idx", "val").mapInArrow(part, SUMS), matrix.rdd.getNumPartitions())
    out = np.zeros((buckets, rank))
    for block, z in got.items():
        z = z.reshape(-1, rank)
        out[block : block + len(z)] = z
    return out


SUMS = "part int, block int, z binary"


def tree_sum(sums: DataFrame, tasks: int) -> dict[int, np.ndarray]:
    """The total of each block over ``tasks`` tasks, whose ``part`` is their number by FAN: no sum has more than FAN parts."""

    def add(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        total = sum(np.frombuffer(x, np.float64) for x in pdf["z"])
        return pd.DataFrame({"part": [key[0] // FAN], "block": [key[1]], "z": [total.tobytes()]})

    while True:
        sums = sums.groupBy("part", "block").applyInPandas(add, SUMS)
        tasks = -(-tasks // FAN)
        if tasks <= 1:
            break
    t = sums.select("block", "z").toArrow()  # rows would be pickled, copied and unpickled
    out = {}
    for b in t.to_batches():
        out |= {k: np.frombuffer(z.as_buffer(), np.float64) for k, z in zip(b.column(0).to_pylist(), b.column(1), strict=True)}
    return out


def orthonormal(a: np.ndarray) -> np.ndarray:
    """Q of a QR factorisation, in the place of ``a`` (blocks of rows first, then their R's): whole copies would fill the driver's memory."""
    if len(a) <= BLOCK:
        a[:] = np.linalg.qr(a)[0]
        return a
    r, blocks = [], range(0, len(a), BLOCK)
    for x in blocks:
        q, top = np.linalg.qr(a[x : x + BLOCK])
        a[x : x + BLOCK, : q.shape[1]] = q
        r.append(top)
    top, at = np.linalg.qr(np.vstack(r))[0], 0
    for x, own in zip(blocks, r, strict=True):
        a[x : x + BLOCK] = a[x : x + BLOCK, : len(own)] @ top[at : at + len(own)]
        at += len(own)
    return a


def nystrom(y: np.ndarray, q: np.ndarray, rank: int) -> np.ndarray:
    """Leading eigenvectors (buckets x rank, float32; zero where there are no more) of a Gram matrix G from y = G q alone, q orthonormal."""
    w, v = np.linalg.eigh(q.T @ y)
    ok = w > 1e-9 * max(float(w[-1]), 1e-30)
    half = v[:, ok] / np.sqrt(w[ok])  # b = y half, made twice in blocks of rows rather than kept
    blocks = [slice(x, x + BLOCK) for x in range(0, len(y), BLOCK)]
    gram = np.zeros((half.shape[1],) * 2)
    for x in blocks:
        b = y[x] @ half
        gram += b.T @ b
    val, vec = np.linalg.eigh(gram)
    top = np.argsort(-val)[:rank]
    top = top[val[top] > 1e-12 * max(float(val[-1]), 1e-30)] if len(val) else top
    out = np.zeros((len(y), rank), np.float32)
    for x in blocks:
        out[x, : len(top)] = y[x] @ half @ vec[:, top] / np.sqrt(val[top])
    return out


def randomized_svd(matrix: DataFrame, buckets: int, rank: int, rounds: int = 2, seed: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Right singular vectors (buckets x rank, float32) and singular values."""
    over = rank + 8
    q = np.linalg.qr(np.random.default_rng(seed).standard_normal((buckets, over)))[0].astype(np.float32)
    for _ in range(rounds):
        q = np.linalg.qr(gram_step(matrix, q))[0].astype(np.float32)
    z = gram_step(matrix, q)
    val, vec = np.linalg.eigh(q.T.astype(np.float64) @ z)
    top = np.argsort(-val)[:rank]
    return (q @ vec[:, top]).astype(np.float32), np.sqrt(np.maximum(val[top], 0))
