"""Toxicity: subsequence string kernel, Nystrom landmarks, linear support vector machine.

* **Kernel.** K(s, t) sums, over the subsequences of ``ORDER`` characters that s and t share, decay
  ** (length of the stretch in s + length of the stretch in t): gaps cost, they do not break a match,
  so ``id*iot`` and ``idxiot`` stay close to ``idiot``. Here it is taken between the words of a text
  (and runs of single-character words, joined, and words without their inner punctuation: ``i.d.i.o.t``)
  and landmark strings, divided by the square root of K(s, s) K(t, t).
* **Landmarks.** Of the word beginnings and whole words that the G-squared statistic ties most to the toxic label in
  the learning rows, a greedy choice of those that cover toxic texts few earlier ones do. A landmark that alone tells
  a toxic row (``SURE``) is a learning text of its own, plain and with a character put in, as often as toxic rows hold it:
  toxic rows mostly hold several insults, and one must do.
* **Document.** The highest kernel value of any of its words with each landmark; the Nystrom map
  K_LL^(-1/2) turns this into features, a linear SVM (squared hinge) separates them, a logistic
  function of its margin gives the score. Whole texts are read; the order of words does not matter.

A word reaches the kernel only if at least ``gate`` of a landmark's neighbouring letter pairs occur in
it with at most two characters between; any other word counts as 0 for this landmark.

Defined results: null or empty text: the score of a text without any landmark (low, the same for
all); no labelled rows, or only one class: 0.0 for every row; repeated rows: a row each; null id:
``held_out`` false and not learned from; extra columns are ignored."""

from __future__ import annotations

import math
import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sitegraph.llm import arrowtext as A
from sitegraph.llm.common import bounded_sample, crc_mod
from sitegraph.session import materialize

ORDER, DECAY = 5, 0.9
#: The kernel is raised to this power (a product of kernels is a kernel): a whole landmark stays 1, chance likeness fades.
POWER = 3
#: Least share of toxic rows among those that hold a landmark (less 3.84 rows, the 95 % bound where none is clean) to be a learning text.
SURE = 0.9
#: Longer words are read in pieces of PIECE bytes, STEP apart: any stretch of PIECE - STEP bytes lies in one, and a landmark strewn over more
#: has at most DECAY ** (PIECE - STEP - 14), cubed below 0.001, of the kernel of a whole one.
PIECE, STEP = 56, 16
#: Most cells (pairs x bytes x bytes) of a table of the kernel's recursion.
CELLS = 400_000


def ssk(a: np.ndarray, la: np.ndarray, b: np.ndarray, lb: np.ndarray, order: int = 3, decay: float = 0.7) -> np.ndarray:
    """Kernel of many pairs at once: rows of ``a`` (n x A bytes, length la) with rows of ``b`` (n x B)."""
    most = max(1, CELLS // max(1, a.shape[1] * b.shape[1]))
    if len(a) > most:
        return np.concatenate([ssk(a[k : k + most], la[k : k + most], b[k : k + most], lb[k : k + most], order, decay) for k in range(0, len(a), most)])
    n, wa, wb = len(a), a.shape[1], b.shape[1]
    eq = a.T[:, None, :] == b.T[None, :, :]
    eq &= (np.arange(wa)[:, None] < la)[:, None, :] & (np.arange(wb)[:, None] < lb)[None, :, :]
    eq = eq.astype(float)
    prior = np.ones((wa + 1, wb + 1, n))  # K' of one order less, over prefixes
    for _ in range(order - 1):
        cur = np.zeros_like(prior)
        step = decay * decay * prior[:wa, :wb] * eq
        for j in range(wb):
            cur[1:, j + 1] = decay * cur[1:, j] + step[:, j]
        for i in range(wa):
            cur[i + 1] += decay * cur[i]
        prior = cur
    return decay * decay * (prior[:wa, :wb] * eq).sum(axis=(0, 1))


def _kernel(a: np.ndarray, la: np.ndarray, b: np.ndarray, lb: np.ndarray) -> np.ndarray:
    return ssk(a, la, b, lb, ORDER, DECAY)


def _pad(items: list[bytes], width: int) -> tuple[np.ndarray, np.ndarray]:
    out = np.zeros((len(items), width), np.uint8)
    for k, x in enumerate(items):
        out[k, : min(len(x), width)] = np.frombuffer(x[:width], np.uint8)
    return out, np.array([min(len(x), width) for x in items])


@dataclass
class Model:
    marks: list[bytes]
    bit: np.ndarray  # 65536: letter pair to column, -1 if no landmark has it
    pairs: np.ndarray  # columns x landmarks
    need: np.ndarray
    pad: np.ndarray
    length: np.ndarray
    own: np.ndarray
    white: np.ndarray | None = None
    weight: np.ndarray | None = None
    bias: float = 0.0
    slope: float = 1.0
    shift: float = 0.0


def _landmark_model(marks: list[bytes], gate: float = 0.66) -> Model:
    seqs = [[x[i] << 8 | x[i + 1] for i in range(len(x) - 1)] for x in marks]
    cols = {c: k for k, c in enumerate(sorted({c for s in seqs for c in s}))}
    bit = np.full(65536, -1, np.int16)
    pairs = np.zeros((len(cols), len(marks)), np.float32)
    for m, s in enumerate(seqs):
        for c in s:
            bit[c], pairs[cols[c], m] = cols[c], 1
    pad, length = _pad(marks, max(map(len, marks)))
    return Model(marks, bit, pairs, np.ceil(gate * pairs.sum(axis=0) - 1e-6), pad, length, _kernel(pad, length, pad, length))


def _singles(data: np.ndarray, s: np.ndarray, e: np.ndarray, owner: np.ndarray) -> tuple[list[bytes], list[int]]:
    """Runs of at least four one-letter words of a text, joined (s p a c e d)."""
    one = ((e - s) == 1) | (((e - s) == 2) & (data[s] >= 0xC2))
    run_s, run_e, _ = A.spans(one, np.flatnonzero(np.concatenate(([True], owner[1:] != owner[:-1], [True])))) if len(s) else ([], [], [])
    out, at = [], []
    for a, b in zip(run_s, run_e, strict=True):
        for x in range(a, b, STEP) if b - a >= 4 else ():  # overlapping pieces
            out.append(b"".join(data[s[k] : e[k]].tobytes() for k in range(x, min(b, x + PIECE))))
            at.append(int(owner[a]))
    return out, at


def _values(m: Model, items: np.ndarray, s: np.ndarray, e: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(word, landmark, kernel) for the words items[s:e] that pass the gate; bytes in lower case."""
    n = len(s)
    word = np.repeat(np.arange(n), e - s)
    inside = np.arange(len(word)) - np.repeat(np.cumsum(e - s) - (e - s), e - s)
    pos = np.repeat(s, e - s) + inside
    end = np.repeat(e, e - s)
    w_, c_ = [], []
    ends = len(items)
    for d in (1, 2, 3):
        ok = pos + d < end
        p = pos[ok]
        col = m.bit[(items[p].astype(np.int32) << 8) | items[np.minimum(p + d, ends - 1)]]
        hit = col >= 0
        w_.append(word[ok][hit])
        c_.append(col[hit])
    w, c = np.concatenate(w_), np.concatenate(c_).astype(np.int64)
    if not len(w):
        z = np.empty(0, np.int64)
        return z, z, np.empty(0)
    least = int(m.need.min())
    key = np.unique(w * len(m.pairs) + c)
    w, c = key // len(m.pairs), key % len(m.pairs)
    uw, inv, cnt = np.unique(w, return_inverse=True, return_counts=True)
    live = cnt >= least
    new = np.cumsum(live) - 1
    take = live[inv]
    uw = uw[live]
    has = np.zeros((len(uw), len(m.pairs)), np.float32)
    has[new[inv[take]], c[take]] = 1
    a, b = np.nonzero(has @ m.pairs >= m.need)
    out = np.zeros(len(a))
    lens = (e - s)[uw]
    used = np.unique(a)
    own = np.ones(len(uw))
    for at in range(0, len(o := used[np.argsort(lens[used], kind="stable")]), 1024):
        txt, ln = _cells(items, s[uw[o[at : at + 1024]]], lens[o[at : at + 1024]])
        own[o[at : at + 1024]] = _kernel(txt, ln, txt, ln)
    own[own == 0] = 1  # shorter than ORDER: like no landmark
    order = np.argsort(lens[a], kind="stable")
    for at in range(0, len(order), 4096):
        o = order[at : at + 4096]
        txt, ln = _cells(items, s[uw[a[o]]], lens[a[o]])
        out[o] = _kernel(txt, ln, m.pad[b[o]], m.length[b[o]]) / np.sqrt(own[a[o]] * m.own[b[o]])
    return uw[a], b, out


def _cells(items: np.ndarray, s: np.ndarray, ln: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The strings of length ``ln`` at ``s``, a row each, padded with 0."""
    width = int(ln.max())
    idx = s[:, None] + np.arange(width)
    return np.where(np.arange(width) < ln[:, None], items[np.minimum(idx, len(items) - 1)], 0), ln


_PUNCT = np.zeros(256, bool)
_PUNCT[[*range(33, 48), *range(58, 65), *range(91, 97), *range(123, 127)]] = True


def _framed(data: np.ndarray, s: np.ndarray, e: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The words data[s:e] without ASCII punctuation at their ends, each between edge bytes, in a buffer of their own."""
    s, e = s.copy(), e.copy()
    while (more := (s < e) & _PUNCT[data[np.minimum(s, len(data) - 1)]]).any():
        s[more] += 1
    while (more := (s < e) & _PUNCT[data[np.maximum(e, 1) - 1]]).any():
        e[more] -= 1
    n = e - s + 2
    end = np.cumsum(n)
    start = end - n
    out = np.empty(int(end[-1]) if len(end) else 0, np.uint8)
    inside = np.arange(len(out)) - np.repeat(start, n)
    out[:] = data[np.clip(np.repeat(s, n) + inside - 1, 0, len(data) - 1)]
    out[start], out[end - 1] = OPEN[0], CLOSE[0]
    return out, start, end


def _closed(data: np.ndarray, s: np.ndarray, e: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """The framed words data[s:e] that hold ASCII punctuation, without it: their positions, and buffer, starts and ends."""
    n = e - s
    pos = np.repeat(s - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
    word = np.repeat(np.arange(len(s)), n)
    bad = _PUNCT[data[pos]]
    at = np.unique(word[bad])
    keep = np.isin(word, at) & ~bad
    end = np.cumsum(np.bincount(word[keep], minlength=len(s))[at])
    return at, data[pos[keep]], np.concatenate(([0], end[:-1])).astype(np.int64), end


def features(arr: pa.Array, m: Model):
    """(row, vector of the best kernel value with each landmark), rows without any left out. Words
    longer than ``PIECE`` bytes are cut into overlapping pieces, so no part of a text is skipped."""
    for i, j, data, offs in A.slices(arr):
        low = A.LOWER[data]  # letters beyond ASCII keep their case: both forms are learned
        s, e, per = A.spans(~A.IS_SEP[data], offs)
        owner = np.repeat(np.arange(j - i), per)
        extra, extra_at = _singles(low, s, e, owner)
        if len(s) and (e - s).max() > PIECE:
            ps, pe, po = [], [], []
            for k in np.flatnonzero(e - s > PIECE):
                for x in range(int(s[k]), int(e[k]), STEP):
                    ps.append(x), pe.append(min(x + PIECE, int(e[k]))), po.append(owner[k])
            short = e - s <= PIECE
            s, e, owner = np.append(s[short], ps).astype(np.int64), np.append(e[short], pe).astype(np.int64), np.append(owner[short], po).astype(np.int64)
        z = np.zeros((j - i, len(m.marks)))
        if len(s):
            h = A.span_hashes(low, s, e, False)
            _, first, inv = np.unique(h, return_index=True, return_inverse=True)
            framed = _framed(low, s[first], e[first])
            w, b, v = _values(m, *framed)
            at, *closed = _closed(*framed)
            if len(at):
                w2, b2, v2 = _values(m, *closed)
                w, b, v = np.append(w, at[w2]), np.append(b, b2), np.append(v, v2)
            if len(w):
                order = np.argsort(inv, kind="stable")
                cut = np.searchsorted(inv[order], np.arange(len(first) + 1))
                for x, y, val in zip(w, b, v, strict=True):
                    rows = owner[order[cut[x] : cut[x + 1]]]
                    z[rows, y] = np.maximum(z[rows, y], val)
        if extra:
            buf = np.frombuffer(b"".join(extra), np.uint8)
            en = np.cumsum([len(x) for x in extra])
            w, b, v = _values(m, *_framed(buf, np.concatenate(([0], en[:-1])), en))
            for x, y, val in zip(w, b, v, strict=True):
                z[extra_at[x], y] = max(z[extra_at[x], y], val)
        for k in np.flatnonzero(z.any(axis=1)):
            yield i + int(k), z[k]


#: Edges of a word, so that a landmark can ask for a beginning or an end.
OPEN, CLOSE = b"\x02", b"\x03"
_EDGE = re.compile(rb"^[!-/:-@\[-`{-~]+|[!-/:-@\[-`{-~]+$")


def word_grams(text: str) -> set[bytes]:
    """Landmark candidates of a text: beginnings of 4 to 9 bytes of its words, and whole words of 3 to 12 (the kernel needs ORDER bytes with the edges)."""
    out = set()
    for w in set(text.lower().encode().split()):
        w = _EDGE.sub(b"", w)
        out.update(OPEN + w[:k] for k in range(ORDER - 1, 10) if len(w) > k)
        if 3 <= len(w) <= 12:
            out.add(OPEN + w + CLOSE)
    return out


def _pick_landmarks(train: DataFrame, n_pos: int, n_neg: int, count: int) -> list[tuple[bytes, int, int]]:
    """Landmarks, and how many toxic and clean rows hold each."""
    def grams(batches):
        tally: dict[bytes, list[int]] = {}
        for batch in batches:
            lab = batch.column("label").to_pylist()
            for text, y in zip(batch.column("text").to_pylist(), lab, strict=True):
                for g in word_grams(text or ""):
                    tally.setdefault(g, [0, 0])[y] += 1
            if len(tally) > 400_000:
                yield _batch(tally)
                tally = {}
        yield _batch(tally)

    def _batch(t):
        return pa.RecordBatch.from_arrays([pa.array(list(t), pa.binary()), pa.array([v[1] for v in t.values()], pa.int64()), pa.array([v[0] for v in t.values()], pa.int64())], ["g", "pos", "neg"])

    c = train.mapInArrow(grams, "g binary, pos long, neg long").groupBy("g").agg(F.sum("pos").alias("pos"), F.sum("neg").alias("neg"))
    c = c.filter((F.col("pos") >= 3) & (F.col("pos") * n_neg > F.col("neg") * n_pos * 4))
    e1 = (F.col("pos") + F.col("neg")) * n_pos / (n_pos + n_neg)
    c = c.withColumn("g2", F.col("pos") * F.log(F.col("pos") / e1)).orderBy(F.desc("g2"), F.desc(F.length("g")), "g").limit(count * 40)  # a top-k list: the landmarks' pool
    pool = [(bytes(r["g"]), r["pos"], r["neg"]) for r in c.collect()]
    at = {g: k for k, (g, _, _) in enumerate(pool)}

    def holds(batches):
        for batch in batches:
            out = []
            for text in batch.column("text").to_pylist():
                out.append(sorted(at[g] for g in word_grams(text or "") if g in at))
            yield pa.RecordBatch.from_arrays([pa.array(out, pa.list_(pa.int32()))], ["at"])

    cover: list[set[int]] = [set() for _ in pool]
    for k, r in enumerate(train.filter("label = 1").select("text").mapInArrow(holds, "at array<int>").collect()):  # the bounded sample
        for x in r["at"]:
            cover[x].add(k)
    marks: list[tuple[bytes, int, int]] = []
    least = max(3.0, n_pos / 400)
    worth = np.ones(max((max(cv) for cv in cover if cv), default=-1) + 1)
    live = [k for k in range(len(pool)) if cover[k]]
    lists = [np.fromiter(cv, np.int64) for cv in cover]
    while len(marks) < count and live:
        # toxic texts, each worth half after every landmark that covers it, less the clean texts touched; then the longer string
        gain = {k: worth[lists[k]].sum() - pool[k][2] for k in live}
        best = max(live, key=lambda k: (round(gain[k], 6), len(pool[k][0]), pool[k][0]))
        if gain[best] < least:
            break
        marks.append(pool[best])
        worth[lists[best]] *= 0.5
        live = [k for k in live if len(cover[k] & cover[best]) < 0.9 * len(cover[k])]  # else it marks the same texts
    return marks


def _alone(m: Model) -> tuple[np.ndarray, np.ndarray]:
    """Kernel values of the landmarks as texts: plain, and with a character (0) put into their middle."""
    out = []
    for texts in (m.marks, [x[: (k := 1 + max(1, len(x.strip(OPEN + CLOSE)) // 2))] + b"\0" + x[k:] for x in m.marks]):
        pad, length = _pad(texts, max(map(len, texts)))
        g = len(texts)
        k = _kernel(np.repeat(pad, g, axis=0), np.repeat(length, g), np.tile(m.pad, (g, 1)), np.tile(m.length, g)).reshape(g, g)
        out.append(k / np.sqrt(np.outer(_kernel(pad, length, pad, length), m.own)))
    return out[0], out[1]


def _svm(x: np.ndarray, y: np.ndarray, count: np.ndarray, reg: float = 1e-3, rounds: int = 400) -> tuple[np.ndarray, float]:
    """Linear SVM with squared hinge, classes weighted equally, by accelerated gradient steps; row k comes ``count[k]`` times."""
    sign = np.where(y > 0, 1.0, -1.0)
    share = count * np.where(y > 0, 0.5 / max(1, count[y > 0].sum()), 0.5 / max(1, count[y <= 0].sum()))
    xb = np.hstack([x, np.ones((len(x), 1))])
    w = np.zeros(xb.shape[1])
    step = 1.0 / (2 * np.linalg.eigvalsh((xb * share[:, None]).T @ xb)[-1] + reg)
    v, t = w.copy(), 1.0
    for _ in range(rounds):
        slack = np.maximum(0, 1 - sign * (xb @ v))
        g = -2 * xb.T @ (share * sign * slack) + reg * np.append(v[:-1], 0)
        nw = v - step * g
        nt = (1 + math.sqrt(1 + 4 * t * t)) / 2
        v, w, t = nw + (t - 1) / nt * (nw - w), nw, nt
    return w[:-1], float(w[-1])


def fit(train: DataFrame, landmarks: int = 64) -> Model | None:
    """``train``: text, label (0/1); bounded by the caller."""
    n = {r["label"]: r["count"] for r in train.groupBy("label").count().collect()}
    if not n.get(0) or not n.get(1):
        return None
    picked = _pick_landmarks(train, n[1], n[0], landmarks)
    if not picked:
        return None
    m = _landmark_model([x for x, _, _ in picked])

    def vec(batches):
        for batch in batches:
            z = np.zeros((batch.num_rows, len(m.marks)), np.float32)
            for k, v in features(batch.column("text"), m):
                z[k] = v
            yield pa.RecordBatch.from_arrays([pa.array([r.tobytes() for r in z]), batch.column("label")], ["z", "label"])

    got = train.select("text", "label").mapInArrow(vec, "z binary, label int").groupBy("z", "label").count().orderBy("z", "label").collect()  # the bounded sample
    z = np.stack([np.frombuffer(r["z"], np.float32) for r in got]).astype(float)
    y, reps = np.array([r["label"] for r in got]), np.array([r["count"] for r in got])
    plain, gapped = _alone(m)
    pos, neg = np.array([p for _, p, _ in picked]), np.array([q for _, _, q in picked])
    sure = pos >= SURE * (pos + neg + 3.84)
    z = np.vstack([z, plain[sure], gapped[sure]]) ** POWER
    y, reps = np.append(y, np.ones(2 * sure.sum(), int)), np.concatenate([reps, pos[sure], pos[sure]])
    g = len(m.marks)
    kll = plain**POWER
    val, vec_ = np.linalg.eigh(kll + 0.05 * np.eye(g))
    m.white = (vec_ / np.sqrt(np.maximum(val, 1e-3))) @ vec_.T
    m.weight, m.bias = _svm(z @ m.white, y, reps)
    f = z @ m.white @ m.weight + m.bias
    slope, shift = 1.0, 0.0  # logistic fit of the margin by damped Newton steps
    for _ in range(60):
        p = 1 / (1 + np.exp(-np.clip(slope * f + shift, -30, 30)))
        q = reps * (p * (1 - p) + 1e-9)
        h = np.array([[(q * f * f).sum() + 1e-2, (q * f).sum()], [(q * f).sum(), q.sum() + 1e-2]])
        d = np.linalg.solve(h, np.array([(reps * (y - p) * f).sum() - 1e-2 * slope, (reps * (y - p)).sum()]))
        d *= min(1.0, 2.0 / max(1e-9, np.abs(d).max()))
        slope, shift = slope + d[0], shift + d[1]
    m.slope, m.shift = float(slope), float(shift)
    return m


def margin_score(m: Model, z: np.ndarray) -> np.ndarray:
    f = z**POWER @ m.white @ m.weight + m.bias
    return 1 / (1 + np.exp(-np.clip(m.slope * f + m.shift, -30, 30)))


def score(documents: DataFrame, model: Model | None) -> DataFrame:
    shared = documents.sparkSession.sparkContext.broadcast(model)  # landmarks x landmarks numbers

    def run(batches):
        m = shared.value
        none = 0.0 if m is None else float(margin_score(m, np.zeros((1, len(m.marks))))[0])
        for b in batches:
            out = np.full(b.num_rows, none)
            if m is not None:
                for k, z in features(b.column("text"), m):
                    out[k] = margin_score(m, z[None])[0]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(out)], ["doc_id", "score"])

    return documents.select("doc_id", "text").mapInArrow(run, "doc_id long, score double")


def classify(documents: DataFrame, labels: DataFrame, learn_rows: int = 15_000, landmarks: int = 64) -> DataFrame:
    """The query's form: doc_id, held_out, score, predicted (1 if score >= 0.7)."""
    own = labels.filter((crc_mod("doc_id", 3) != 1) & F.col("toxic").isNotNull()).select("doc_id", F.col("toxic").cast("int").alias("label"))
    own = bounded_sample(own, "doc_id", learn_rows)
    train = documents.select("doc_id", "text").join(F.broadcast(own), "doc_id")  # own: about learn_rows rows
    train = materialize(train, "toxicity-train")  # read several times
    s = score(documents, fit(train, landmarks))
    return s.select("doc_id", F.coalesce(crc_mod("doc_id", 3) == 1, F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))
