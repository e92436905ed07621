"""Benchmark decontamination by latent semantic retrieval.

* Document frequencies of hashed words are counted over every document; a passage is ``WINDOW`` words, every ``STRIDE`` (in items,
  every ``WINDOW``; some passage of a text is then within half a stride of each).
* A distributed randomised SVD of TF-IDF passages, those of the benchmark and of every document (one pass, ``latent.nystrom``; each
  word in one passage), gives a space of ``rank`` dimensions. Every passage of every document is then placed in it.
* Candidates are the (passage, item) pairs whose cosine is at least ``cosine`` (a product of the passage matrix with the item
  matrix in blocks, items being the stated query set) and whose passage holds ``need`` of the item's weight (idf). The second
  condition loses nothing: a match has ``WEIGHT`` of the item's weight in a stretch that ceil(blocks / 2) passages cover, so one of
  these holds that share of it.
* A candidate is checked in order: within some stretch of ``SPREAD`` times the item's length (so words strewn over a page are no match)
  the longest common subsequence with the item must cover ``LCS`` of its words, the words in common ``WEIGHT`` of its weight, and the
  answer (the item's ``answer_words`` rarest words, which carry its content) must occur there, ``answer`` of it. Every stretch
  around the candidate passages is tried.

Items of more words than a passage are queried by each of their passages; the check is always on the whole item.

Defined results: null or empty texts and items match nothing; repeated items are reported one by one, also those with a null item_id;
repeated rows are a row each; an empty benchmark gives no rows; extra columns are ignored (``clean`` keeps them). Memory follows the
longest text; a benchmark of more than ``block`` items is searched in several passes, so what is broadcast has a bound."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sitegraph.llm import arrowtext as A
from sitegraph.llm import latent
from sitegraph.session import give_back

BUCKETS = 1 << 15
WINDOW, STRIDE = 20, 10
_ALNUM = np.zeros(256, bool)
_ALNUM[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = True


def word_stream(data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of runs of letters and digits (ASCII lower case), and words per text."""
    s, e, per = A.spans(_ALNUM[data], offs)
    return A.span_hashes(data, s, e), per


def bucket(h: np.ndarray) -> np.ndarray:
    return (h >> np.uint64(49)).astype(np.int64)


def windows(n: int, step: int = STRIDE) -> np.ndarray:
    """Starts of the passages of an item of ``n`` words; the last reaches the end."""
    if n <= 0:
        return np.empty(0, np.int64)
    if n <= WINDOW:
        return np.zeros(1, np.int64)
    out = np.arange(0, n - WINDOW + 1, step)
    return out if out[-1] + WINDOW == n else np.append(out, n - WINDOW)


def _words_of(text: str) -> np.ndarray:
    raw = np.frombuffer((text or "").encode(), np.uint8)
    return word_stream(raw, np.array([0, len(raw)], np.int64))[0]


@dataclass
class Space:
    idf: np.ndarray
    basis: np.ndarray  # BUCKETS x rank, already times idf
    items: list[tuple[int, np.ndarray, np.ndarray]]  # id, words, answer words
    points: np.ndarray  # item passages x rank
    owner: np.ndarray  # item of each item passage
    need: np.ndarray  # weight of an item that one passage of a match holds at least


def _firsts(x: np.ndarray) -> np.ndarray:
    """Where runs of equal values begin."""
    return np.flatnonzero(np.concatenate((np.ones(min(1, len(x)), bool), x[1:] != x[:-1])))


#: Rows of a word that are added up side by side with those of the other words; further ones are added word by word.
SIDE = 16


def add_by_word(z: np.ndarray, words: np.ndarray, y: np.ndarray) -> None:
    """z[w] += y[p] for every word w of every passage p (``words``: passages x words), all of them."""
    order = np.argsort(words.ravel(), kind="stable")
    own = words.ravel()[order]
    cut = _firsts(own)
    n = np.diff(np.append(cut, len(own)))
    by = np.argsort(-n, kind="stable")  # words that have a k-th row are a beginning of the list
    cut, n, row = cut[by], n[by], order // words.shape[1]
    acc = y.take(row[cut], axis=0)
    for k in range(1, SIDE):
        m = int(np.searchsorted(-n, -k, "left"))
        if not m:
            break
        acc[:m] += y.take(row[cut[:m] + k], axis=0)
    for s in range(int(np.searchsorted(-n, -SIDE, "left"))):
        acc[s] += y.take(row[cut[s] + SIDE : cut[s] + n[s]], axis=0).sum(axis=0)
    z[own[cut]] += acc


def document_frequencies(docs: DataFrame) -> tuple[np.ndarray, int]:
    """Documents that hold a word of each bucket, over all rows; and the number of rows."""

    def run(batches):
        df, rows = np.zeros(BUCKETS, np.int64), 0
        for b in batches:
            rows += b.num_rows
            for i, j, data, offs in A.slices(b.column("text")):
                h, per = word_stream(data, offs)
                kind = np.uint32 if j - i <= 1 << 17 else np.uint64  # a row's number and 15 bits of bucket
                key = np.repeat(np.arange(j - i, dtype=kind), per) * kind(BUCKETS) + bucket(h).astype(kind)
                key.sort()
                df += np.bincount((key[_firsts(key)] % kind(BUCKETS)).astype(np.int64), minlength=BUCKETS)
        at = np.flatnonzero(df)
        yield pa.RecordBatch.from_arrays([pa.array(np.append(at, -1).astype(np.int32)), pa.array(np.append(df[at], rows))], ["bucket", "n"])

    got = docs.select("text").mapInArrow(run, "bucket int, n long").groupBy("bucket").agg(F.sum("n").alias("n")).collect()  # 2**15 rows at most
    df, rows = np.zeros(BUCKETS, np.int64), 0
    for r in got:
        if r["bucket"] < 0:
            rows = r["n"]
        else:
            df[r["bucket"]] = r["n"]
    return df, rows


def _unit(x: np.ndarray) -> np.ndarray:
    return x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-9)


def _place(b: np.ndarray, at: np.ndarray, basis: np.ndarray) -> np.ndarray:
    """Unit latent vectors of the passages b[at : at + WINDOW]: sums of the words' rows by running totals."""
    x = np.zeros((len(b) + 1, basis.shape[1]), np.float64)
    np.cumsum(basis[b], axis=0, out=x[1:], dtype=np.float64)
    return _unit(x[np.minimum(at + WINDOW, len(b))] - x[at]).astype(np.float32)


#: Least share of an item's words in the common subsequence; length of a stretch in item lengths; least share of the item's weight.
LCS, SPREAD, WEIGHT = 0.6, 1.5, 0.5


def covering_passages(words: int) -> int:
    """Passages that cover any stretch for an item of ``words`` words: S words touch at most ceil((S - 1) / STRIDE) + 1 blocks of
    STRIDE words, and a passage is two neighbouring blocks."""
    stretch = int(np.ceil(SPREAD * words))
    return -(-(-(-(stretch - 1) // STRIDE) + 1) // 2)


def passage_gram(texts: DataFrame, idf: np.ndarray, q: np.ndarray) -> tuple[np.ndarray, int]:
    """(A^T A q, passages) for the unit TF-IDF passages A of every text: pieces of WINDOW words, each word in one of them.

    A task sends one sum of BUCKETS x columns, whatever it has read, so there are some tasks a core, not one a file split."""
    spark = texts.sparkSession
    columns = q.shape[1]
    rows = np.zeros((BUCKETS + 1, columns), np.float32)
    np.multiply(q, idf[:, None], out=rows[:-1], casting="same_kind")
    shared = spark.sparkContext.broadcast((rows, np.append(idf, 0).astype(np.float32) ** 2))
    del rows

    def run(batches):
        rows, square = shared.value
        z, n = np.zeros((BUCKETS + 1, columns)), 0
        for b in batches:
            for i, j, data, offs in A.slices(b.column("text")):
                h, per = word_stream(data, offs)
                if not len(h):
                    continue
                bk, base = bucket(h).astype(np.uint16), np.concatenate(([0], np.cumsum(per)))
                pieces = -(-per // WINDOW)
                doc = np.repeat(np.arange(j - i), pieces)
                first = np.concatenate(([0], np.cumsum(pieces)))
                start = base[:-1][doc] + (np.arange(len(doc)) - first[:-1][doc]) * WINDOW
                stop = base[1:][doc]
                n += len(doc)
                for c in range(0, len(doc), 1024):
                    at = start[c : c + 1024, None] + np.arange(WINDOW)
                    words = np.sort(np.where(at < stop[c : c + 1024, None], bk[np.minimum(at, len(bk) - 1)], np.uint16(BUCKETS)), axis=1)
                    w = square[words]
                    norm = w.sum(axis=1)
                    for lag in range(1, WINDOW):  # a word that comes m times counts m * m
                        more = (w[:, lag:] * (words[:, lag:] == words[:, :-lag])).sum(axis=1)
                        if not more.any():
                            break
                        norm += 2 * more
                    y = np.zeros((len(words), columns), np.float32)
                    for r in range(WINDOW):
                        y += rows.take(words[:, r], axis=0)
                    y /= np.maximum(norm, 1e-12)[:, None]
                    add_by_word(z, words, y)
        if n:
            from pyspark import TaskContext

            z = z[:BUCKETS] * idf[:, None]
            at = TaskContext.get().partitionId() // latent.FAN
            blocks = range(0, BUCKETS, latent.BLOCK)
            sums = [np.array([float(n)]), *(z[x : x + latent.BLOCK] for x in blocks)]
            yield pa.RecordBatch.from_arrays([pa.array([at] * len(sums), pa.int32()), pa.array([-1, *blocks], pa.int32()), pa.array([x.tobytes() for x in sums])], ["part", "block", "z"])

    most = max(16, 3 * spark.sparkContext.defaultParallelism)
    got = latent.tree_sum(texts.select("text").coalesce(most).mapInArrow(run, latent.SUMS), most)
    shared.destroy()
    out = np.zeros((BUCKETS, columns))
    for x in range(0, BUCKETS, latent.BLOCK):
        if x in got:
            out[x : x + latent.BLOCK] = got[x].reshape(-1, columns)
    return out, int(got[-1][0]) if -1 in got else 0


def fit_basis(docs: DataFrame, bench: DataFrame, rank: int = 48) -> tuple[np.ndarray, np.ndarray]:
    """(idf, basis of the latent space, already times idf), from every passage of every document and item.

    The items' own space is where the one pass over the documents starts from."""
    df, rows = document_frequencies(docs)
    idf = (np.log((1 + rows) / (1 + df)) + 0.1).astype(np.float32)
    q = latent.orthonormal(np.random.default_rng(5).standard_normal((BUCKETS, rank + 8)))
    for _ in range(2):
        q = latent.orthonormal(passage_gram(bench, idf, q)[0])
    own, items = passage_gram(bench, idf, q)
    every, passages = passage_gram(docs, idf, q)
    # items weigh as much as the documents, so the space has room for what tells them apart
    own *= max(1.0, passages / max(1, items))
    every += own
    del own
    basis = latent.nystrom(every, q, rank)
    del every, q
    basis *= idf[:, None]
    give_back()
    return idf, basis


def place_items(bench: DataFrame, idf: np.ndarray, basis: np.ndarray, answer_words: int = 5) -> Space:
    """The items of one block in the space."""
    items, pts, owner = [], [], []
    for r in bench.select("item_id", "text").orderBy("item_id", "text").collect():  # about a block of items
        w = _words_of(r["text"])
        if not len(w):
            continue
        rare = w[np.lexsort((w, -idf[bucket(w)]))]
        _, first = np.unique(rare, return_index=True)
        items.append((r["item_id"], w, rare[np.sort(first)][:answer_words]))
        p = _place(bucket(w), windows(len(w), WINDOW), basis)
        pts.append(p)
        owner += [len(items) - 1] * len(p)
    return Space(idf, basis, items, np.concatenate(pts) if pts else np.zeros((0, basis.shape[1]), np.float32), np.array(owner, np.int64), np.array([WEIGHT * idf[bucket(w)].sum(dtype=np.float64) / covering_passages(len(w)) for _, w, _ in items]) * (1 - 1e-6))


def lcs_length(a: np.ndarray, b: np.ndarray) -> int:
    """Longest common subsequence of two word sequences, bit-parallel over ``a``."""
    pos: dict[int, int] = {}
    for k, x in enumerate(a.tolist()):
        pos[x] = pos.get(x, 0) | 1 << k
    full = (1 << len(a)) - 1
    v = full
    for x in b.tolist():
        m = pos.get(x)
        if m is not None:
            u = v & m
            v = ((v + u) | (v - u)) & full
    return len(a) - v.bit_count()


def shared_weight(item: np.ndarray, words: np.ndarray, idf: np.ndarray) -> float:
    """Share of the item's weight in the words that both hold (each as often as both do)."""
    u, n = np.unique(item, return_counts=True)
    v, m = np.unique(words, return_counts=True)
    both, x, y = np.intersect1d(u, v, assume_unique=True, return_indices=True)
    return float((idf[bucket(both)] * np.minimum(n[x], m[y])).sum() / max(1e-9, float((idf[bucket(u)] * n).sum())))


def check(item: np.ndarray, answer: np.ndarray, text: np.ndarray, lo: int, hi: int, idf: np.ndarray, answer_part: float = 0.4) -> tuple[float, float, int, int] | None:
    """(share of the item in the LCS, share of the answer found, start, end) of the best stretch of text[lo:hi], or None.

    A stretch begins at a word of the item. From one whose LCS is n, a stretch of ``goal`` needs goal - n more of the item's words
    at its end, so the starts before that are passed over without loss."""
    own = set(item.tolist())
    known = np.flatnonzero(np.fromiter((x in own for x in text[lo:hi].tolist()), bool, hi - lo))
    goal = max(1, int(np.ceil(LCS * len(item) - 1e-9)))
    if len(known) < goal or lcs_length(item, text[lo + known]) < goal:
        return None
    ends = np.searchsorted(known, known + int(np.ceil(SPREAD * len(item))))  # after the last known word of each stretch
    best, k = None, 0
    while k < len(known):
        z = int(ends[k])
        if z - k >= goal:
            words = text[lo + known[k:z]]
            n = lcs_length(item, words)
            if n >= goal:
                found = float(np.isin(answer, words).mean()) if len(answer) else 1.0
                if found >= answer_part and shared_weight(item, words, idf) >= WEIGHT:
                    best, goal = (n / len(item), found, lo + int(known[k]), lo + int(known[z - 1]) + 1), n + 1
                    if n == len(item):
                        break
                k += 1
                continue
        else:
            n = z - k
        k = max(k + 1, int(np.searchsorted(ends, z + goal - n)))
    return best


ITEM_BLOCK = 1024
_SCHEMA = "item_id long, cosine double, lcs double, answer double, first_word long, last_word long"


def _hits(sp: Space, rows_of: np.ndarray, has: list[np.ndarray], col: pa.Array, cosine: float, answer: float):
    """(row, item id, cosine, lcs, answer, first word, last word) of every match in a column of texts."""
    weight = np.append(sp.idf, np.float32(0))
    for i, j, data, offs in A.slices(col, 1 << 18) if sp.items else ():
        h, per = word_stream(data, offs)
        bk, base = bucket(h), np.concatenate(([0], np.cumsum(per)))
        if not len(bk):
            continue
        # a passage is two neighbouring blocks of STRIDE words, so every word is added up once
        blocks = -(-per // STRIDE)
        doc = np.repeat(np.arange(j - i), blocks)
        first = np.concatenate(([0], np.cumsum(blocks)))
        start = base[:-1][doc] + (np.arange(len(doc)) - first[:-1][doc]) * STRIDE
        stop = np.minimum(start + WINDOW, base[1:][doc])
        v = np.zeros((len(doc), rows_of.shape[1]), np.float32)
        for r in range(STRIDE):
            word = np.where(start + r < stop, bk[np.minimum(start + r, len(bk) - 1)], BUCKETS)
            v += rows_of.take(word, axis=0)
        more = np.flatnonzero(np.append(doc[1:] == doc[:-1], False))
        v[more] += v[more + 1]  # the right-hand side is read before anything is written
        v = _unit(v).astype(np.float32)
        best: dict[tuple[int, int], float] = {}
        tried: dict[tuple[int, int], list] = {}
        for c in range(0, len(v), 4096):
            lo = 0
            for block in has:
                own = slice(*np.searchsorted(sp.owner, (lo, lo + len(block))))  # passages of the block's items
                near = np.flatnonzero(v[c : c + 4096] @ sp.points[own].T >= cosine)
                if not len(near):
                    lo += len(block)
                    continue
                pw, pi = np.divmod(near, own.stop - own.start)
                pi += own.start
                met, back = np.unique(pw, return_inverse=True)
                at = start[c + met, None] + np.arange(WINDOW)
                words = np.where(at < stop[c + met, None], bk[np.minimum(at, len(bk) - 1)], BUCKETS)  # BUCKETS: no word
                item = sp.owner[pi]
                ok = np.zeros(len(pw), bool)
                for x in range(0, len(pw), 1 << 16):  # so many pairs at a time
                    y = slice(x, x + (1 << 16))
                    ok[y] = (block[(item[y] - lo)[:, None], words[back[y]]] * weight[words[back[y]]]).sum(axis=1) >= sp.need[item[y]]
                for w, p, it in zip((c + pw[ok]).tolist(), pi[ok].tolist(), item[ok].tolist(), strict=True):
                    key = (int(doc[w]), it)
                    best[key] = max(best.get(key, 0.0), float(v[w] @ sp.points[p]))
                    tried.setdefault(key, []).append(int(start[w]))
                lo += len(block)
        for (d, it), starts in sorted(tried.items()):
            iid, words, ans = sp.items[it]
            lo, hi = int(base[d]), int(base[d + 1])
            reach = int(np.ceil(SPREAD * len(words)))
            hit, a, z = None, -1, -1
            for s in [*sorted(set(starts)), None]:  # what overlaps is one region
                if s is not None and a >= 0 and s - reach <= z:
                    z = min(hi, s + WINDOW + reach)
                    continue
                if a >= 0:
                    got = check(words, ans, h, a, z, sp.idf, answer)
                    if got and (hit is None or got[0] > hit[0]):
                        hit = got
                if s is not None:
                    a, z = max(lo, s - reach), min(hi, s + WINDOW + reach)
            if hit:
                yield i + d, iid, best[d, it], hit[0], hit[1], hit[2] - lo, hit[3] - lo


def _open(sp: Space) -> tuple[np.ndarray, list[np.ndarray]]:
    """Word vectors with a last row that stands for no word; which buckets each item has, in blocks of items."""
    rows_of = np.vstack([sp.basis, np.zeros((1, sp.basis.shape[1]), np.float32)])
    has = []
    for lo in range(0, len(sp.items), ITEM_BLOCK):
        part = sp.items[lo : lo + ITEM_BLOCK]
        own = np.zeros((len(part), BUCKETS + 1), bool)
        for k, (_, w, _) in enumerate(part):
            own[k, bucket(w)] = True
        has.append(own)
    return rows_of, has


def search(docs: DataFrame, space: Space, cosine: float = 0.65, answer: float = 0.4) -> DataFrame:
    """doc_id, item_id, cosine, lcs, answer, first_word, last_word: a row per contaminated (row, item)."""
    shared = docs.sparkSession.sparkContext.broadcast(space)
    types = [pa.int64(), pa.float64(), pa.float64(), pa.float64(), pa.int64(), pa.int64()]

    def run(batches):
        sp = shared.value
        rows_of, has = _open(sp)
        for b in batches:
            c = list(zip(*_hits(sp, rows_of, has, b.column("text"), cosine, answer), strict=True)) or [[]] * 7
            yield pa.RecordBatch.from_arrays([b.column("doc_id").take(pa.array(c[0], pa.int64())), *(pa.array(x, t) for x, t in zip(c[1:], types, strict=True))], ["doc_id", "item_id", "cosine", "lcs", "answer", "first_word", "last_word"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, " + _SCHEMA)


def _spaces(docs: DataFrame, bench: DataFrame, block: int):
    """A space for each block of about ``block`` items."""
    blocks = max(1, -(-bench.count() // block))
    idf, basis = fit_basis(docs, bench)
    own = F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks))
    for k in range(blocks):
        yield place_items(bench.filter(own == k) if blocks > 1 else bench, idf, basis)


def contaminated(docs: DataFrame, bench: DataFrame, block: int = 10_000) -> DataFrame:
    """The query's form: every contaminated (doc_id, item_id) with its measures. A pass over the texts for each block of items."""
    out = None
    for space in _spaces(docs, bench, block):
        found = search(docs, space)
        out = found if out is None else out.unionByName(found)
    return out


def clean(docs: DataFrame, bench: DataFrame, block: int = 10_000, cosine: float = 0.65, answer: float = 0.4) -> DataFrame:
    """The rows of ``docs``, all columns, whose text holds no item: decided row by row, whatever the ids."""
    for space in _spaces(docs, bench, block):
        shared = docs.sparkSession.sparkContext.broadcast(space)

        def run(batches, shared=shared):
            sp = shared.value
            rows_of, has = _open(sp)
            for b in batches:
                stay = np.ones(b.num_rows, bool)
                stay[[x[0] for x in _hits(sp, rows_of, has, b.column("text"), cosine, answer)]] = False
                yield b.filter(pa.array(stay))

        docs = docs.mapInArrow(run, docs.schema)
    return docs
