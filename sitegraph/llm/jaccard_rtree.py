"""Similarity join on word shingles with R-trees over count vectors.

A text's distinct shingles (64-bit hashes) are hashed into groups. Group contents give exact routing, group counts give
points, and an R-tree over the points finds the pairs whose overlap bound suffices:

1. **Sets.** Texts with the same shingle set form one class (keyed by the set's hash), so exact copies never multiply.
2. **Routing.** If J(A, B) >= t, A and B differ in at most d = (|A|+|B|)(1-t)/(1+t) shingles. With d+1 groups one group is the same
   in both (pigeonhole), so its content hash is a key they share. Sets are grouped by size class; a set also takes the keys of
   every larger class in which a set linked to it may lie. Some groups to spare make up for empty ones; a set with more empty groups than
   that adds the keys of a second hashing (third, ...), so shared emptiness is never the only thing in common.
3. **Pivots.** In each of a few rounds every key draws one member as its pivot (an aggregation with map-side combining: a key that
   holds a third of all rows costs a row a task). Members of other components are linked to it if the bound and the
   exact check allow; components are united, and keys left with one component go.
4. **R-tree search.** Only keys whose members are still in several components remain. Their members are points (counts in
   ``DIMS`` groups) in a packed R-tree; a search descends into a node only if the sum over coordinates of
   min(point, node maximum) reaches the overlap that t asks for and the node holds another component. A large set's point has more
   coordinates (``level_of``: each of ``DIMS`` is split in 2, 4, ...), for chance overlap in few coordinates grows with the size; pairs
   that pass by ``DIMS`` are bounded again by the finest that both have. Keys with many members
   are cut into blocks, each pair of blocks a task of its own. Of the keys that hold just the same classes one stays, and a pair
   that meets at many keys is left to the least, where its members' least keys show it: what comes out grows with the pairs, not
   with the keys they share.
5. **Check.** Surviving pairs are compared by their whole sets; components again. No link is lost: a linked pair shares a key, and
   at that key it is in one component already or passes the (necessary) bound.

Defined results: null, empty and blank texts have no shingles and are alone; a text with fewer than ``k`` words has its whole
sequence as one shingle; repeated rows are copies; a null doc_id is in its class
and links others (also where no row of the class has an id) but never names it; an empty table gives no rows."""

from __future__ import annotations

from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sitegraph.llm import arrowtext as A
from sitegraph.llm.common import bitmap, bits_for, in_bitmap, spot_of
from sitegraph.operators.components import star_labels
from sitegraph.session import discard, materialize, release, small_batches, tidy

DIMS = 128
CLASS_RATIO = 1.5
BLOCK = 1024
SEEDS = 6
_EMPTY = -(2**63)


def size_classes(limit: int = 1 << 40) -> np.ndarray:
    """Lower ends of the size classes: 1, 2, 3, ... then by CLASS_RATIO."""
    out = [1]
    while out[-1] < limit:
        out.append(max(out[-1] + 1, int(out[-1] * CLASS_RATIO)))
    return np.array(out, np.int64)


CLASSES = size_classes()


@lru_cache(maxsize=512)
def groups_of_class(c: int, num: int, den: int) -> tuple[int, int]:
    """(groups, slack) of class ``c``, t = num / den. With d shingles at most in which two linked sets differ, d + 1 + slack groups leave
    1 + slack that are the same; a set with no more than ``slack`` empty groups then shares one that is not empty."""
    d = 2 * (int(CLASSES[c + 1]) - 1) * (den - num) // (den + num)
    least = max(1, int(CLASSES[c]) * num // den)
    for slack in range(d + 2):
        g = d + 1 + slack
        if slack >= 1.5 * g * np.exp(-least / g) + (d > 0):
            return g, slack
    slack = d // 3 + 1
    return d + 1 + slack, slack


def _cuts(n: int) -> np.ndarray:
    """Lower ends of n equal ranges of 64-bit words."""
    return np.array([(i << 64) // n for i in range(n)], np.uint64)


_CUTS: dict[int, np.ndarray] = {}


def _ranges(s: np.ndarray, n: int) -> np.ndarray:
    """Start of each of n hash ranges in the sorted ``s``, and the end."""
    if n not in _CUTS:
        _CUTS[n] = _cuts(n)
    return np.append(np.searchsorted(s, _CUTS[n]), len(s))


def _keys(s: np.ndarray, c: int, num: int, den: int) -> np.ndarray:
    """Routing keys of the sorted set ``s`` in class ``c``."""
    g, slack = groups_of_class(c, num, den)
    out = []
    for seed in range(SEEDS):
        if seed:
            s = np.sort(A.mix(s, 100 + seed))
        at = _ranges(s, g)
        full = np.flatnonzero(at[1:] > at[:-1])
        with np.errstate(over="ignore"):
            body = np.add.reduceat(A.mix(s, 50 + seed), at[full])
            tag = np.uint64((c * 64 + seed) * 0x9E3779B97F4A7C15 & 0xFFFFFFFFFFFFFFFF)
            out.append(A.mix(body * np.uint64(31) + full.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93) + tag, 60))
            if g - len(full) <= slack:
                break
            if seed == SEEDS - 1:  # still too many empty groups: emptiness is a key
                out.append(A.mix(np.flatnonzero(at[1:] == at[:-1]).astype(np.uint64) + tag, 61))
    return np.concatenate(out)


def _sets(arr: pa.Array, k: int):
    """(row, sorted distinct shingle hashes) of every text."""
    for i, j, data, offs in A.slices(arr):
        wh, _, _, per = A.words(data, offs)
        h, n = A.shingle_hashes(wh, per, k)
        at = np.concatenate(([0], np.cumsum(n)))
        for r in range(i, j):
            s = np.sort(h[at[r - i] : at[r - i + 1]])
            if len(s) > 1:
                s = s[np.concatenate(([True], s[1:] != s[:-1]))]
            yield r, s


def _set_id(s: np.ndarray) -> int:
    with np.errstate(over="ignore"):
        h = A.mix(np.array([A.mix(s, 1).sum(dtype=np.uint64) + A.mix(s, 2).sum(dtype=np.uint64) * np.uint64(0xD6E8FEB86659FD93) + np.uint64(len(s))], np.uint64), 3)
    return int(h.astype(np.int64)[0])


def _describe(docs: DataFrame, k: int) -> DataFrame:
    """A row per text: doc_id, n, cid (class), point (DIMS counts; at a class's first text in the task)."""

    def run(batches):
        seen: set[int] = set()
        for b in batches:
            n, cid, pts = [], [], []
            for _, s in _sets(b.column("text"), k):
                n.append(len(s))
                c = _set_id(s) if len(s) else None
                cid.append(c)
                if c is None or c in seen:
                    pts.append(None)
                    continue
                _remember(seen, c)
                level = level_of(len(s))
                pts.append(_pack(np.diff(_ranges(s, DIMS << level)), level))
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(n, pa.int64()), pa.array(cid, pa.int64()), pa.array(pts, pa.binary())], ["doc_id", "n", "cid", "point"])

    return docs.select("doc_id", "text").mapInArrow(tidy(run), "doc_id long, n long, cid long, point binary")


def _remember(seen: set[int], c: int) -> None:
    if len(seen) > 500_000:
        seen.clear()  # bounds a task's memory; a class may then come twice
    seen.add(c)


def _own_keys(docs_batches, k: int, num: int, den: int):
    """(class, routing keys) of every class once a task, text by text."""
    seen: set[int] = set()
    for b in docs_batches:
        for _, s in _sets(b.column("text"), k):
            if not len(s) or (c := _set_id(s)) in seen:
                continue
            _remember(seen, c)
            x = int(np.searchsorted(CLASSES, len(s), "right")) - 1
            own = [_keys(s, x, num, den)]
            while len(s) * den >= int(CLASSES[x + 1]) * num:  # a linked set may be so large
                x += 1
                own.append(_keys(s, x, num, den))
            yield c, np.concatenate(own).view(np.int64)


#: Keys that a task combines before it sends them on.
COMBINE = 400_000


def _several(docs: DataFrame, k: int, num: int, den: int) -> DataFrame:
    """(key) of the keys that come more than once. Tasks combine COMBINE keys at a time and send a repeated one twice, so a key that a third of
    all texts share is two rows of each such lot; a count column is not needed."""

    def run(batches):
        held, n = [], 0

        def out():
            u, c = np.unique(np.concatenate(held), return_counts=True)
            return pa.RecordBatch.from_arrays([pa.array(np.concatenate((u, u[c > 1])))], ["key"])

        for _, own in _own_keys(batches, k, num, den):
            held.append(own)
            n += len(own)
            if n >= COMBINE:
                yield out()
                held, n = [], 0
        if held:
            yield out()

    keys = docs.select("text").mapInArrow(tidy(run), "key long")
    return keys.repartition("key").groupBy("key").agg(F.count("*").alias("c")).filter("c > 1").select("key")


def _routing(docs: DataFrame, k: int, num: int, den: int, bits: np.ndarray) -> DataFrame:
    """(cid, key) of every class, once a task, for keys whose bit is set.

    Keys are computed twice rather than written: they are the bulk of the data."""
    shared = docs.sparkSession.sparkContext.broadcast(bits)

    def run(batches):
        bit = shared.value
        low = len(bit) * 8 - 1
        cids, keys, held = [], [], 0

        def out():
            rows = np.repeat(np.array(cids, np.int64), [len(x) for x in keys])
            rb = pa.RecordBatch.from_arrays([pa.array(rows), pa.array(np.concatenate(keys))], ["cid", "key"])
            cids.clear(), keys.clear()
            return rb

        for c, own in _own_keys(batches, k, num, den):
            own = own[in_bitmap(bit, own & low)]
            if len(own):
                cids.append(c), keys.append(own)
                held += len(own)
                if held >= 50_000:
                    yield out()
                    held = 0
        if cids:
            yield out()

    return docs.select("text").mapInArrow(tidy(run), "cid long, key long")


def _told_apart(members: DataFrame) -> DataFrame:
    """``members`` (key, cid) without keys of one class, and of the keys that hold just the same classes one only: copies with a change
    share hundreds of them, and each would find the same pairs. Equal member sets are known by 128 bits and their size."""
    sets = members.groupBy("key").agg(*[F.bit_xor(F.xxhash64("cid", F.lit(i))).alias(f"x{i}") for i in (1, 2)], F.count("*").alias("m"))
    return members.join(sets.filter("m > 1").groupBy("x1", "x2", "m").agg(F.min("key").alias("key")).select("key"), "key")


def level_of(n: int) -> int:
    """Splits of the coordinates for a set of ``n``: they hold 4 shingles each at most, on average."""
    return max(0, n.bit_length() - 9)


def _pack(counts: np.ndarray, level: int) -> bytes:
    """A point as bytes: its level and width, then a byte a count where all fit, else four."""
    wide = counts.max() > 255
    return bytes([2 * level + wide]) + counts.astype(np.uint32 if wide else np.uint8).tobytes()


class Points:
    """Points of several levels: ``coarse`` (rows x DIMS) for all; finer ones by row."""

    def __init__(self, col: pa.Array | list[bytes]):
        raw = col if isinstance(col, list) else col.to_pylist()
        self.level = np.array([x[0] >> 1 for x in raw], np.int8)
        self.fine: dict[int, np.ndarray] = {}
        if all(x[0] == 0 for x in raw):
            self.coarse = np.frombuffer(b"".join(raw), np.uint8).reshape(-1, DIMS + 1)[:, 1:]
            return
        self.coarse = np.empty((len(raw), DIMS), np.uint32)
        for k, x in enumerate(raw):
            p = np.frombuffer(x, np.uint32 if x[0] & 1 else np.uint8, offset=1).astype(np.uint32)
            self.coarse[k] = p.reshape(DIMS, -1).sum(axis=1)
            if x[0] > 1:
                self.fine[k] = p

    def at(self, rows: np.ndarray, level: int) -> np.ndarray:
        """Points of rows that have at least this level, in its coordinates."""
        return np.stack([self.fine[k].reshape(DIMS << level, -1).sum(axis=1) for k in rows.tolist()])


def _finer(x: Points, a: np.ndarray, y: Points, b: np.ndarray, na: np.ndarray, nb: np.ndarray, num: int, den: int) -> np.ndarray:
    """Which pairs (row a of ``x``, row b of ``y``) pass the bound in the finest coordinates that both have."""
    ok = np.ones(len(a), bool)
    if not x.fine or not y.fine:
        return ok
    level = np.minimum(x.level[a], y.level[b])
    for v in np.unique(level[level > 0]).tolist():
        at = np.flatnonzero(level == v)
        step = max(1, (1 << 20) // (DIMS << v))
        for i in range(0, len(at), step):
            j = at[i : i + step]
            ua, ia = np.unique(a[j], return_inverse=True)
            ub, ib = np.unique(b[j], return_inverse=True)
            ok[j] = bound(x.at(ua, v)[ia], y.at(ub, v)[ib], na[j], nb[j], num, den)
    return ok


def bound(x: np.ndarray, y: np.ndarray, nx: np.ndarray, ny: np.ndarray, num: int, den: int) -> np.ndarray:
    """Whether rows of ``x`` and ``y`` (points) may be linked: den*I >= num*U needs I >= num/(num+den) * (nx+ny)."""
    return (num + den) * np.minimum(x, y).sum(axis=1, dtype=np.int64) >= num * (nx + ny)


def _passes(q: np.ndarray, a: np.ndarray, y: np.ndarray, b: np.ndarray, nq: np.ndarray, ny: np.ndarray, num: int, den: int) -> np.ndarray:
    """bound() of the rows q[a] and y[b], some thousands at a time."""
    out = np.zeros(len(a), bool)
    for i in range(0, len(a), 8192):
        x, z = a[i : i + 8192], b[i : i + 8192]
        out[i : i + 8192] = bound(q[x], y[z], nq[x], ny[z], num, den)
    return out


class RTree:
    """Packed R-tree over count vectors: leaves of ``fan`` points sorted by size and first coordinates."""

    def __init__(self, pts: np.ndarray, n: np.ndarray, comp: np.ndarray, fan: int = 16):
        self.order = np.lexsort((pts[:, 1], pts[:, 0], n))
        self.pts, self.n, self.comp, self.fan = pts[self.order], n[self.order], comp[self.order], fan
        self.levels = []  # from the leaves up: (max vector, min size, max size, the one component or the mark of several)
        hi, lo_n, hi_n, one = self.pts, self.n, self.n, self.comp
        while len(lo_n) > 1:
            cut = np.arange(0, len(lo_n), fan)
            cmin, cmax = np.minimum.reduceat(one, cut), np.maximum.reduceat(one, cut)
            hi, lo_n, hi_n = np.maximum.reduceat(hi, cut, axis=0), np.minimum.reduceat(lo_n, cut), np.maximum.reduceat(hi_n, cut)
            one = np.where((cmin == cmax), cmin, _EMPTY)
            self.levels.append((hi, lo_n, hi_n, one))

    def search(self, q: np.ndarray, nq: np.ndarray, cq: np.ndarray, num: int, den: int) -> tuple[np.ndarray, np.ndarray]:
        """(query row, point row) of every pair in different components that passes the bound."""
        a = np.repeat(np.arange(len(q)), len(self.levels[-1][1]) if self.levels else len(self.n))
        b = np.tile(np.arange(len(self.levels[-1][1]) if self.levels else len(self.n)), len(q))
        for hi, lo_n, hi_n, one in reversed(self.levels):
            ok = (one[b] != cq[a]) & (hi_n[b] * den >= num * nq[a]) & (nq[a] * den >= num * lo_n[b])
            a, b = a[ok], b[ok]
            ok = _passes(q, a, hi, b, nq, lo_n, num, den)
            a, b = a[ok], b[ok]
            kids = len(self.n) if hi is self.levels[0][0] else len(self.levels[[x[0] is hi for x in self.levels].index(True) - 1][1])
            first = b * self.fan
            m = np.minimum(first + self.fan, kids) - first
            a = np.repeat(a, m)
            b = np.repeat(first, m) + np.arange(int(m.sum())) - np.repeat(np.cumsum(m) - m, m)
        ok = (self.comp[b] != cq[a]) & (self.n[b] * den >= num * nq[a]) & (nq[a] * den >= num * self.n[b])
        a, b = a[ok], b[ok]
        ok = _passes(q, a, self.pts, b, nq, self.n, num, den)
        return a[ok], self.order[b[ok]]


#: Least keys of a class that its rows carry in the search.
LOW = 16


def _rows_of(col: pa.ChunkedArray) -> np.ndarray:
    """Lists of LOW keys at most as rows of a matrix, filled up with the largest number."""
    col = col.combine_chunks() if isinstance(col, pa.ChunkedArray) else col
    col = pa.concat_arrays(col.chunks) if isinstance(col, pa.ChunkedArray) else col
    at = np.asarray(col.offsets, np.int64)
    n = np.diff(at)
    out = np.full((len(n), LOW), np.iinfo(np.int64).max)
    out[np.arange(LOW) < n[:, None]] = np.asarray(col.flatten(), np.int64)
    return out


def _met_before(x: np.ndarray, a: np.ndarray, y: np.ndarray, b: np.ndarray, key: int) -> np.ndarray:
    """Which pairs (row a of ``x``, row b of ``y``) have a key below ``key`` in common among their least."""
    out = np.zeros(len(a), bool)
    for i in range(0, len(a), 4096):
        p, q = x[a[i : i + 4096], :, None], y[b[i : i + 4096], None, :]
        out[i : i + 4096] = ((p == q) & (p < key)).any(axis=(1, 2))
    return out


def _search_keys(rows: DataFrame, num: int, den: int) -> DataFrame:
    """Candidate pairs (a, b) of classes; ``rows``: key, side, cid, comp, n, point, low, sorted by key within partitions.

    side 0: search among themselves; 1 and 2: two blocks, searched against each other. A pair that shares many keys meets at each of them
    and passes at all or none; where both have one of their least keys (``low``) in common that is smaller than this one, it is left to that."""

    def run(batches):
        def emit(key_rows):
            (key, side, cid, comp, n), pts, low, at = key_rows
            if len(cid) < 2 or comp.min() == comp.max():
                return None
            alone = bool((side == 0).all())
            l, r = (np.arange(len(cid)),) * 2 if alone else (np.flatnonzero(side == 1), np.flatnonzero(side == 2))
            if not len(l) or not len(r):
                return None
            t = RTree(pts.coarse[at + r], n[r], comp[r])
            out_a, out_b = [], []
            for x in range(0, len(l), 128):
                lx = l[x : x + 128]
                a, b = t.search(pts.coarse[at + lx], n[lx], comp[lx], num, den)
                ok = _finer(pts, at + lx[a], pts, at + r[b], n[lx[a]], n[r[b]], num, den)
                a, b = a[ok], b[ok]
                ok = ~_met_before(low[at + lx], a, low[at + r], b, key[0])
                out_a.append(cid[lx[a[ok]]])
                out_b.append(cid[r[b[ok]]])
            a, b = np.concatenate(out_a), np.concatenate(out_b)
            if not len(a):
                return None
            p = np.unique(np.stack([np.minimum(a, b), np.maximum(a, b)], axis=1), axis=0)
            return p[p[:, 0] != p[:, 1]]

        held: list[pa.RecordBatch] = []
        done, size = [], 0

        def flush(last: bool):
            """Search every key in hand; the last one may go on in the next batch."""
            nonlocal held, size
            t = pa.Table.from_batches(held).combine_chunks()
            key, blk = t.column("key").to_numpy(), t.column("blk").to_numpy()
            cut = np.flatnonzero(np.concatenate(([True], (key[1:] != key[:-1]) | (blk[1:] != blk[:-1]), [True])))
            stop = len(cut) - 1 if last else len(cut) - 2
            if stop > 0:
                cols = [t.column(c).to_numpy() for c in ("key", "side", "cid", "comp", "n")]
                pts, low = Points(t.column("point")), _rows_of(t.column("low"))
                for x, y in zip(cut[:stop], cut[1 : stop + 1], strict=True):
                    p = emit(([c[x:y] for c in cols], pts, low, x))
                    if p is not None and len(p):
                        done.append(p)
            rest = t.slice(cut[stop]) if not last else t.slice(len(key))
            held, size = rest.to_batches(), rest.num_rows

        def out():
            p = np.concatenate(done)
            done.clear()
            return pa.RecordBatch.from_arrays([pa.array(p[:, 0]), pa.array(p[:, 1])], ["a", "b"])

        for batch in batches:
            if batch.num_rows:
                held.append(batch)
                size += batch.num_rows
            if size >= 10_000:
                flush(False)
                if done:
                    yield out()
        if held:
            flush(True)
            if done:
                yield out()

    return rows.mapInArrow(tidy(run), "a long, b long")


def _class_sets(docs: DataFrame, need: DataFrame, reps: DataFrame, k: int, nameless: bool) -> DataFrame:
    """(cid, s): the whole shingle sets of the classes in ``need`` (cid). ``reps``: cid, rep (a doc_id of the class; null if
    none of its rows has one). ``nameless``: there are such rows; their sets are found by the class, not by the id."""
    spark = docs.sparkSession
    want = need.join(reps, "cid").select("cid", "rep")
    # bitmaps of bounded size keep the other texts out before anything is shuffled; at worst they let all pass
    bits = bits_for(want.count())
    full = bitmap(want.filter("rep is not null").select(spot_of("rep", bits).alias("p")), bits)
    alone = bitmap(want.filter("rep is null").select(F.col("cid").bitwiseAND(F.lit(bits - 1)).alias("p")), bits) if nameless else None
    shared = spark.sparkContext.broadcast((full, alone))

    def run(batches):
        bit, by_class = shared.value
        seen: set[int] = set()
        for b in batches:
            p = b.column("p").to_numpy()
            hit = np.flatnonzero((p < 0) | in_bitmap(bit, np.maximum(p, 0)))
            if not len(hit):
                continue
            sub = b.take(pa.array(hit))
            cid, sets, ptr, took = [], [], [0], []
            for j, (_, s) in enumerate(_sets(sub.column("text"), k)):
                c = _set_id(s) if len(s) else None
                if p[hit[j]] < 0:  # a row without an id: once a task, if its class has no other
                    at = (c or 0) & (bits - 1)
                    if c is None or c in seen or not by_class[at >> 3] >> (at & 7) & 1:
                        continue
                    _remember(seen, c)
                took.append(j)
                cid.append(c)
                sets.append(s.view(np.int64))
                ptr.append(ptr[-1] + len(s))
            if not took:
                continue
            sub = sub.take(pa.array(took))
            yield pa.RecordBatch.from_arrays([pa.array(cid, pa.int64()), sub.column("doc_id"), pa.ListArray.from_arrays(pa.array(ptr, pa.int32()), pa.array(np.concatenate(sets)))], ["cid", "doc_id", "s"])

    texts = (docs if nameless else docs.filter("doc_id is not null")).select("doc_id", "text", spot_of("doc_id", bits).alias("p"))
    sets = texts.mapInArrow(tidy(run), "cid long, doc_id long, s array<long>")
    named = reps.join(need, "cid", "left_semi").select(F.col("cid").alias("c"), "rep")
    return sets.join(named, (F.col("cid") == F.col("c")) & F.col("doc_id").eqNullSafe(F.col("rep"))).dropDuplicates(["cid"]).select("cid", "s")


def _verified(pairs: DataFrame, sets: DataFrame, num: int, den: int) -> DataFrame:
    """The rows of ``pairs`` (a, b, ...) whose whole sets are linked."""
    j = pairs.join(sets.select(F.col("cid").alias("a"), F.col("s").alias("sa")), "a").join(sets.select(F.col("cid").alias("b"), F.col("s").alias("sb")), "b")
    j = j.withColumn("i", F.size(F.array_intersect("sa", "sb")))
    return j.filter((num + den) * F.col("i").cast("long") >= num * (F.size("sa") + F.size("sb")).cast("long")).select(*pairs.columns)


def _bounded(pairs: DataFrame, points: DataFrame, num: int, den: int) -> DataFrame:
    """The rows of ``pairs`` (a, b, ca, cb) whose points allow a link."""

    def run(batches):
        for b in batches:
            if not b.num_rows:
                continue
            x, y, na, nb = Points(b.column("pa")), Points(b.column("pb")), b.column("na").to_numpy(), b.column("nb").to_numpy()
            ok = bound(x.coarse, y.coarse, na, nb, num, den)
            at = np.flatnonzero(ok)
            ok[at] = _finer(x, at, y, at, na[at], nb[at], num, den)
            ok = pa.array(ok)
            yield pa.RecordBatch.from_arrays([b.column(c).filter(ok) for c in ("a", "b", "ca", "cb")], ["a", "b", "ca", "cb"])

    j = pairs.join(points.select(F.col("cid").alias("a"), F.col("n").alias("na"), F.col("point").alias("pa")), "a")
    j = j.join(points.select(F.col("cid").alias("b"), F.col("n").alias("nb"), F.col("point").alias("pb")), "b")
    return j.mapInArrow(tidy(run), "a long, b long, ca long, cb long")


#: Pairs up to which components are found on the driver: a few MB; a round over the cluster costs some dozen tiny jobs.
FEW = 100_000


def _components(links: DataFrame) -> DataFrame:
    """(id, comp): the smallest id reachable from each vertex of the links (a, b)."""
    e = materialize(links.filter("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "jaccard-edges")
    if e.count() > FEW:
        out = star_labels(e, name="jaccard-cc")
        discard(e)
        return out
    t = e.toArrow()
    a, b = t.column("a").to_numpy(), t.column("b").to_numpy()
    ids, at = np.unique(np.concatenate((a, b)), return_inverse=True)
    a, b = at[: len(a)], at[len(a) :]
    comp, last = np.arange(len(ids)), None
    while last is None or (comp != last).any():  # minima over links, then labels of labels
        last = comp.copy()
        low = np.minimum(comp[a], comp[b])
        for side in (a, b):
            np.minimum.at(comp, last[side], low)
            np.minimum.at(comp, side, low)
        comp = comp[comp]
    discard(e)
    out = links.sparkSession.createDataFrame(pa.table({"id": pa.array(ids, pa.int64()), "comp": pa.array(ids[comp], pa.int64())}), "id long, comp long")
    return materialize(out, "jaccard-cc")


def _relabel(lab: DataFrame, found: DataFrame) -> DataFrame:
    """``lab`` with the components that ``found`` (ca, cb) links united."""
    comp = _components(found.select(F.col("ca").alias("a"), F.col("cb").alias("b")))
    new = lab.join(comp.select(F.col("id").alias("comp"), F.col("comp").alias("to")), "comp", "left")
    return new.withColumn("comp", F.coalesce("to", "comp")).select(*lab.columns)


def _blocks(lab: DataFrame) -> DataFrame:
    """Members of the keys that hold several components, dealt out as search tasks: key, blk, side, cid, comp.

    Members of the largest component need no search among themselves: they lie in blocks of BLOCK rows that the others meet."""
    per = lab.groupBy("key", "comp").agg(F.count("*").alias("m"))
    per = per.groupBy("key").agg(F.max_by("comp", F.struct("m", "comp")).alias("major"), F.max("m").alias("mm"), F.sum("m").alias("total")).filter("total > mm")
    per = materialize(per, "jaccard-open")
    mixed = lab.join(per, "key").withColumn("out", F.col("comp") != F.col("major"))
    mixed = mixed.withColumn("ko", F.ceil((F.col("total") - F.col("mm")) / BLOCK).cast("int")).withColumn("km", F.ceil(F.col("mm") / BLOCK).cast("int"))
    own = F.pmod(F.xxhash64("cid", F.lit(17)), F.col("ko")).cast("int")
    mine = F.pmod(F.xxhash64("cid", F.lit(17)), F.col("km")).cast("int")
    spot = lambda blk, side: F.struct(blk.cast("long").alias("blk"), side.cast("int").alias("side"))
    seq = lambda c: F.sequence(F.lit(0), F.col(c) - 1)
    pair = lambda i, j: F.least(i, j).cast("long") * (1 << 31) + F.greatest(i, j)
    cross = lambda i, j: -2 - (i.cast("long") * (1 << 31) + j)
    outsider = F.concat(
        F.transform(seq("km"), lambda j: spot(cross(j, own), F.lit(1))),
        F.transform(F.filter(seq("ko"), lambda j: j != own), lambda j: spot(pair(j, own), F.when(own < j, 1).otherwise(2))),
        F.array(spot(pair(own, own), F.lit(0))),
    )
    spots = F.when(F.col("total") <= BLOCK, F.array(spot(F.lit(-1), F.lit(0)))).when(F.col("out"), outsider).otherwise(F.transform(seq("ko"), lambda i: spot(cross(mine, i), F.lit(2))))
    return mixed.select("key", "cid", "comp", F.explode(spots).alias("s")).select("key", "s.blk", "s.side", "cid", "comp")


def link(docs: DataFrame, k: int = 3, num: int = 90, den: int = 100, rounds: int = 3, scratch: list[DataFrame] | None = None) -> DataFrame:
    """doc_id, n_shingles, component_id: components of the links J >= num / den on ``k``-word shingles.

    The result reads written tables; they are appended to ``scratch`` for a caller who deletes them once it is written itself."""
    with small_batches(docs.sparkSession):  # all that runs Python is written here; the result only joins
        return _link(docs, k, num, den, rounds, scratch)


def _link(docs: DataFrame, k: int, num: int, den: int, rounds: int, scratch: list[DataFrame] | None) -> DataFrame:
    spark = docs.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    described = materialize(_describe(docs, k), "jaccard-classes")
    d = described.select("doc_id", "n", "cid")
    reps = materialize(d.filter("cid is not null").groupBy("cid").agg(F.min("doc_id").alias("rep")), "jaccard-reps")
    nameless = not d.filter("cid is not null and doc_id is null").isEmpty()
    # keys that come twice (of several classes, or of one class from several tasks)
    several = materialize(_several(docs, k, num, den), "jaccard-several")
    release(spark)  # its shuffle files
    bits = bits_for(several.count())
    keyed = _routing(docs, k, num, den, bitmap(several.select(F.col("key").bitwiseAND(F.lit(bits - 1)).alias("p")), bits))
    every = materialize(keyed.join(several, "key").distinct(), "jaccard-keyed")
    discard(several)
    lab = materialize(_told_apart(every).withColumn("comp", F.col("cid")), "jaccard-members")
    discard(every)
    points = described.filter("point is not null").select("cid", "n", "point").dropDuplicates(["cid"])
    points = materialize(points.join(lab.select("cid").distinct(), "cid", "left_semi"), "jaccard-points")
    release(spark)

    def verified(pairs: DataFrame) -> DataFrame:
        """The rows of ``pairs`` (a, b, ...) that are links; only the sets of classes in them are read."""
        need = materialize(pairs.select(F.explode(F.array("a", "b")).alias("cid")).distinct(), "jaccard-needed")
        sets = materialize(_class_sets(docs, need, reps, k, nameless), "jaccard-sets")
        out = materialize(_verified(pairs, sets, num, den), "jaccard-links")
        discard(need, sets)
        release(spark)
        return out

    united = []  # links between classes that led to a union
    first = 0
    for r in range(rounds):
        low = F.min_by(F.struct("cid", "comp"), F.xxhash64("cid", F.lit(r)))
        pivot = lab.groupBy("key").agg(low.alias("p"), F.min("comp").alias("lo"), F.max("comp").alias("hi")).filter("lo <> hi").select("key", F.col("p.cid").alias("b"), F.col("p.comp").alias("cb"))
        pivot = materialize(pivot, "jaccard-pivots")  # a table of its own: the join below may then split a hot key's members
        # a key whose members are in one component has nothing left to find and goes
        lab_p = lab.join(pivot, "key")
        pairs = lab_p.filter(F.col("comp") != F.col("cb")).select(F.col("cid").alias("a"), "b", F.col("comp").alias("ca"), "cb").distinct()
        pairs = materialize(_bounded(pairs, points, num, den), "jaccard-pairs")
        found = verified(pairs)
        united.append(found)
        n = found.count()
        new = materialize(_relabel(lab_p.select("key", "cid", "comp"), found) if n else lab_p.select("key", "cid", "comp"), "jaccard-members")
        discard(lab, pivot, pairs)
        lab, first = new, first or n
        pivot = lab_p = pairs = None
        release(spark)
        if n * 20 <= first:  # pivots bring little more; the search below finds the rest
            break
    low = lab.groupBy("cid").agg(F.slice(F.array_sort(F.collect_set("key")), 1, LOW).alias("low"))  # a class has no more keys than some for each shingle
    rows = _blocks(lab).join(points.join(low, "cid"), "cid").select("key", "blk", "side", "cid", "comp", "n", "point", "low")
    rows = rows.repartition(parts, "key", "blk").sortWithinPartitions("key", "blk")
    more = materialize(_search_keys(rows, num, den).distinct(), "jaccard-candidates")
    links = verified(more)
    for u in united:
        links = links.unionByName(u.select("a", "b"))
    final = _components(links)
    discard(lab, points, more, *united)
    release(spark)

    comp_of = reps.join(final.withColumnRenamed("id", "cid"), "cid", "left").withColumn("comp", F.coalesce("comp", "cid"))
    name = comp_of.groupBy("comp").agg(F.min("rep").alias("component_id"))
    comp_of = comp_of.select("cid", "comp").join(name, "comp").select("cid", "component_id")
    linked = d.filter("cid is not null").join(comp_of, "cid", "left").select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id"))
    alone = d.filter("cid is null").select("doc_id", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id"))
    if scratch is not None:
        scratch += [described, reps]
    return linked.unionByName(alone)
