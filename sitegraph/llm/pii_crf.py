"""Personal data: exact patterns plus a linear-chain conditional random field.

*Base* spans are the four patterns of the contract (email, ip, card, phone), found leftmost and
non-overlapping per kind in linear time. The *CRF* labels white-space tokens with begin / inside
tags of five kinds (the four and ``secret``: keys, tokens, passwords) from hashed word-shape features
of the token and its neighbours. It is trained by gradient ascent on the conditional
likelihood of a small labelled table made by ``labelled_table`` and decoded by Viterbi over padded numpy
batches. A CRF span is added where it touches no base span; base spans always stay.

Decoding is that of the whole text, but only stretches of it are computed. A token without a digit, ``@`` or ``=`` that is no context word
(``CONTEXT``) is quiet: all quiet tokens look the same to the model. ``quiet_reach`` shows, for the model at hand, after how many quiet
tokens the best path is outside whatever comes before and after; runs of quiet tokens at least twice as long are cut there, and the
stretches between, with their true neighbours and the outside tag at their ends, are decoded by themselves. A model for which
that cannot be shown decodes whole texts.

Defined results: null text is empty, no spans; offsets are code points, end exclusive; repeated rows: a row each; tokens of any
length are read whole; extra columns are ignored. A Viterbi batch holds at most ``CELLS`` tokens, or one stretch."""

from __future__ import annotations

import re
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

from sitegraph.llm import arrowtext as A

KINDS = ["email", "ip", "card", "phone", "secret"]
TAGS = ["O"] + [f"{p}-{k}" for k in KINDS for p in "BI"]
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_LOCAL_TAIL = re.compile(r"[A-Za-z0-9._%+-]")
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
BUCKETS = 1 << 12
#: Tokens of a padded Viterbi batch.
CELLS = 1 << 16
#: Words that often stand before a secret; the model learns what they mean.
CONTEXT = ("token", "password", "secret", "key")


def _emails(t: str) -> list[tuple[int, int]]:
    out, free, at = [], 0, t.find("@")
    while at >= 0:
        a = at
        while a > free and _LOCAL_TAIL.match(t, a - 1):
            a -= 1
        m = _DOMAIN.match(t, at + 1) if a < at else None
        if m:
            out.append((a, m.end()))
            free = m.end()
            at = t.find("@", free)
        else:
            at = t.find("@", at + 1)
    return out


def luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if k % 2:
            d = d * 2 - 9 * (d > 4)
        total += d
    return total % 10 == 0


def base_spans(t: str) -> list[tuple[str, int, int]]:
    """(kind, start, end) of the contract's patterns, by kind as listed, then start."""
    out = [("email", a, b) for a, b in _emails(t)] if "@" in t else []
    for m in _IP.finditer(t):
        parts = [x.lstrip("0") or "0" for x in m[0].split(".")]
        if all(len(x) <= 3 and int(x) <= 255 for x in parts):
            out.append(("ip", m.start(), m.end()))
    for m in _CARD.finditer(t):
        d = m[0].replace(" ", "").replace("-", "")
        if 16 <= len(d) <= 19 and luhn(d):
            out.append(("card", m.start(), m.end()))
    if "+" in t:
        out += [("phone", m.start(), m.end()) for m in _PHONE.finditer(t) if 8 <= sum(c.isdigit() for c in m[0]) <= 15]
    return out


# ---- features ----

_SHAPE = str.maketrans({**{chr(c): "d" for c in range(48, 58)}, **{chr(c): "X" for c in range(65, 91)}, **{chr(c): "x" for c in range(97, 123)}})
_RUN = re.compile(r"(.)\1+")


_WORD = "|".join(CONTEXT)
_BARE = re.compile(rf"\W*(?:{_WORD})\W*", re.IGNORECASE)
_NAMED = re.compile(rf"\W*(?:\w*[_-])?(?:{_WORD})[\w-]*[\"']?[=:]", re.IGNORECASE)
_HEX = re.compile(r"[0-9a-f]{12}|[0-9A-F]{12}")
_TURN = re.compile(r"[A-Za-z][0-9]|[0-9][A-Za-z]")


def _features(t: str) -> tuple[str, ...]:
    """Shape of a whole token, however long. The first two are also features of its neighbours."""
    quiet = not re.search(r"[0-9@=]", t)
    if quiet:
        return ("plain", "plain" + str(bool(_BARE.fullmatch(t))))
    shape = "".join(c if c in "dXx@.+-()=_%:\"'/," else "x" if c.isalpha() else "?" for c in t.translate(_SHAPE))
    digits, letters = shape.count("d"), shape.count("x") + shape.count("X")
    hexa = any(re.search("[0-9]", m[0]) and re.search("[a-fA-F]", m[0]) for m in _HEX.finditer(t))
    turns = len(_TURN.findall(t))
    return (
        "s" + _RUN.sub(r"\1+", shape)[:48],
        "d" + str(min(digits, 20)),
        "l" + str(min(len(t) // 4, 12)),
        "hex" + str(hexa),
        "at" + str("@" in t),
        "dots" + str(min(t.count("."), 4)),
        "p" + t[:1].translate(_SHAPE) + str(bool(_NAMED.match(t))),
        "up" + str(digits > 0 and t.isupper()),
        "mix" + str(min(turns, 6)) + str(digits > 0 and letters > 0 and digits + letters >= 16),
    )


_cached = lru_cache(maxsize=65536)(_features)


def _own(token: str) -> tuple[str, ...]:
    return _cached(token) if len(token) <= 200 else _features(token)  # long ones are rare; keeping them would cost memory


def _hash(s: str) -> int:
    h = 2166136261
    for c in s.encode():
        h = ((h ^ c) * 16777619) & 0xFFFFFFFF
    return (h ^ (h >> 15)) % BUCKETS


@lru_cache(maxsize=131072)
def _hashed(own: tuple[str, ...], side: str) -> tuple[int, ...]:
    return tuple(_hash(side + f) for f in (own if side == "0" else own[:2]))


def _ids(token: str, side: str) -> tuple[int, ...]:
    return _hashed(_own(token), side)


WIDTH = 9 + 2 + 2 + 1


def encode(tokens: list[str], before: str = "<s>", after: str = "</s>") -> np.ndarray:
    """Feature buckets, tokens x WIDTH, -1 where there are fewer; ``before`` and ``after`` are the neighbours of the first and last."""
    out = np.full((len(tokens), WIDTH), -1, np.int32)
    bias = _hash("bias")
    for k, t in enumerate(tokens):
        f = (bias, *_ids(t, "0"), *_ids(tokens[k - 1] if k else before, "-"), *_ids(tokens[k + 1] if k + 1 < len(tokens) else after, "+"))
        out[k, : len(f)] = f
    return out


# ---- model ----


@dataclass
class Model:
    emit: np.ndarray  # BUCKETS + 1 (the last stays 0, for missing features) x tags
    move: np.ndarray  # tags x tags


def _allowed() -> np.ndarray:
    ok = np.zeros((len(TAGS), len(TAGS)))
    for i, a in enumerate(TAGS):
        for j, b in enumerate(TAGS):
            if b[0] == "I" and a[1:] != b[1:]:
                ok[i, j] = -1e4
    return ok


def labelled_table(rows: int = 350, seed: int = 3) -> list[tuple[list[str], list[str]]]:
    """Small labelled table: token lists and tags, made from patterns of each kind among made-up words."""
    r = np.random.default_rng(seed)
    pick = lambda xs: xs[int(r.integers(len(xs)))]
    letters = lambda n, a="abcdefghijklmnopqrstuvwxyz": "".join(pick(a) for _ in range(n))
    digit = lambda n: letters(n, "0123456789")

    def card():
        d = pick("3456") + digit(14)
        d += next(c for c in "0123456789" if luhn(d + c))
        return pick([[d], [d[:4], d[4:8], d[8:12], d[12:]], ["-".join((d[:4], d[4:8], d[8:12], d[12:]))]])

    def strong(n):
        """n random characters of one of the usual alphabets, letters and digits both."""
        small, big = "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
        alphabet = pick(["0123456789abcdef", "0123456789ABCDEF", small + "0123456789", big + "0123456789", small + big + "0123456789"])
        while True:
            x = letters(n, alphabet)
            if any(c.isdigit() for c in x) and any(c.isalpha() for c in x):
                return x

    def secret():
        """A random string: alone, after a short prefix, or after the name of what it is."""
        x = strong(int(r.integers(16, 44)))
        name = pick(["", "", "api_", "db_", "my"]) + pick(CONTEXT)
        name = pick([name, name.upper(), name.capitalize()])
        prefix = letters(int(r.integers(1, 5)), pick(["abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ"])) + pick(["", "-", "_"])
        q = pick(["", '"', "'"])
        return pick([[x], [prefix + x], [f"{name}={q}{x}{q}"], [f"{name}={q}{strong(int(r.integers(8, 20)))}{q}"], [f"{name}:{q}{x}{q}"], [name, "=", f"{q}{x}{q}"], [name + ":", f"{q}{x}{q}"]])

    def entity():
        k = pick(KINDS)
        if k == "email":
            return k, [f"{letters(int(r.integers(3, 9)))}{pick(['.', '_', ''])}{digit(2)}@{letters(5)}{pick(['', digit(1)])}.{pick(['com', 'org', 'net', 'example.com'])}"]
        if k == "ip":
            return k, [".".join(str(int(r.integers(1, 256))) for _ in range(4))]
        if k == "card":
            return k, card()
        if k == "phone":
            return k, pick([["+1", f"({digit(3)})", f"{digit(3)}-{digit(4)}"], ["+" + digit(2), digit(3), digit(7)], [f"+{digit(2)}-{digit(3)}-{digit(6)}"], [f"{digit(3)}-{digit(3)}-{digit(4)}"]])
        return k, secret()

    noise = [["version", "3."], ["Version", "2.0."], ["4.0."], ["19" + digit(2)], [digit(2)], [digit(1) + "."], ["page", digit(3)], ["No.", digit(4)], ["a=b"], ["x", "=", digit(1)], [digit(1) + "." + digit(1)], ["(" + digit(4) + ")"], [digit(2) + ":" + digit(2)], [digit(3) + "," + digit(3)], ["the", "token", "is"], ["key", "word"], ["a", "secret"], ["token:", "word"], ["mp" + digit(1)], [letters(3) + digit(2)], [letters(1).upper() + digit(1)], [letters(7) + digit(3)], [digit(4) + "-" + digit(2) + "-" + digit(2)], ["https://" + letters(6) + ".org/" + letters(5) + "/" + digit(4)], [letters(5) + "_" + digit(3) + ".txt"], [digit(1) + "." + digit(1) + "." + digit(1)], [digit(2) + "%"], ["#" + digit(3)], [digit(2) + "th"], [digit(9)], [digit(24)], [letters(4) + "=" + letters(5)], ["@" + letters(6)], [letters(18)], [letters(2).upper() + "-" + digit(3)], ["$" + digit(3)], ["key=" + letters(5)], [digit(3) + "." + digit(2)], ["=" * 8], ["=="]]
    out = []
    for _ in range(rows):
        toks, tags = [], []
        for _ in range(int(r.integers(2, 6))):
            for _ in range(int(r.integers(1, 6))):
                w = letters(int(r.integers(1, 11)), "abcdefghijklmnopqrstuvwxyzéüñ") + pick(["", "", "", ",", "."])
                toks.append(w.capitalize() if r.random() < 0.15 else w)
                tags.append("O")
            if r.random() < 0.35:
                x = pick(noise)
                toks += x
                tags += ["O"] * len(x)
            else:
                k, x = entity()
                toks += x
                tags += ["B-" + k] + ["I-" + k] * (len(x) - 1)
        out.append((toks, tags))
    return out


def _lse(x: np.ndarray, axis: int) -> np.ndarray:
    m = x.max(axis=axis, keepdims=True)
    return (m + np.log(np.exp(x - m).sum(axis=axis, keepdims=True))).squeeze(axis)


def train(rows: list[tuple[list[str], list[str]]], rounds: int = 40, rate: float = 0.25, reg: float = 1e-3) -> Model:
    """Adagrad ascent on the conditional log-likelihood, all sentences in one padded batch."""
    n, s = len(rows), len(TAGS)
    length = np.array([len(t) for t, _ in rows])
    width = int(length.max())
    feat = np.full((n, width, WIDTH), BUCKETS, np.int64)
    gold = np.zeros((n, width), np.int64)
    for k, (toks, tags) in enumerate(rows):
        e = encode(toks)
        feat[k, : len(toks)] = np.where(e < 0, BUCKETS, e)
        gold[k, : len(toks)] = [TAGS.index(t) for t in tags]
    mask = np.arange(width) < length[:, None]
    emit, move, ban = np.zeros((BUCKETS + 1, s)), np.zeros((s, s)), _allowed()
    ge, gm = np.full_like(emit, 1e-6), np.full_like(move, 1e-6)
    start = np.where([t[0] == "I" for t in TAGS], -1e4, 0.0)
    for _ in range(rounds):
        u = emit[feat].sum(axis=2)
        tr = move + ban
        al, be = np.zeros((n, width, s)), np.zeros((n, width, s))
        al[:, 0] = u[:, 0] + start
        for t in range(1, width):
            nxt = _lse(al[:, t - 1, :, None] + tr[None], 1) + u[:, t]
            al[:, t] = np.where(mask[:, t, None], nxt, al[:, t - 1])
        z = _lse(al[:, -1], 1)
        for t in range(width - 2, -1, -1):
            prv = _lse(tr[None] + (u[:, t + 1] + be[:, t + 1])[:, None, :], 2)
            be[:, t] = np.where(mask[:, t + 1, None], prv, 0)
        p = np.exp(al + be - z[:, None, None]) * mask[..., None]
        d = -p
        np.put_along_axis(d, gold[..., None], np.take_along_axis(d, gold[..., None], 2) + mask[..., None], 2)
        grad = np.zeros_like(emit)
        np.add.at(grad, feat.reshape(-1, WIDTH).ravel(), np.repeat(d.reshape(-1, s), WIDTH, axis=0))
        grad[BUCKETS] = 0
        gmove = np.zeros_like(move)
        for t in range(1, width):
            on = mask[:, t]
            if on.any():
                q = np.exp(al[on, t - 1, :, None] + tr[None] + (u[on, t] + be[on, t])[:, None, :] - z[on, None, None])
                gmove -= q.sum(axis=0)
                np.add.at(gmove, (gold[on, t - 1], gold[on, t]), 1)
        grad -= reg * emit
        ge += grad**2
        gm += gmove**2
        emit += rate * grad / np.sqrt(ge)
        move += rate * gmove / np.sqrt(gm)
    emit[BUCKETS] = 0
    return Model(emit, move + ban)


def viterbi(model: Model, seqs: list[np.ndarray], closed: list[tuple[bool, bool]] | None = None) -> list[np.ndarray]:
    """Best tag sequences of a batch of encoded token lists (padded, all at once). ``closed``: whether the first and the last
    token of each are known to be outside."""
    if not seqs:
        return []
    n, s = len(seqs), len(TAGS)
    length = np.array([len(x) for x in seqs])
    width = int(length.max())
    feat = np.full((n, width, WIDTH), BUCKETS, np.int32)
    for k, x in enumerate(seqs):
        feat[k, : len(x)] = np.where(x < 0, BUCKETS, x)
    u = np.zeros((n, width, s))
    for f in range(WIDTH):
        u += model.emit[feat[:, :, f]]
    only_o = np.where(np.arange(s) == 0, 0.0, -1e6)
    for k, (first, last) in enumerate(closed or ()):
        if first:
            u[k, 0] += only_o
        if last:
            u[k, length[k] - 1] += only_o
    start = np.where([t[0] == "I" for t in TAGS], -1e4, 0.0)
    best = u[:, 0] + start
    back = np.zeros((n, width, s), np.int8)
    end = best.copy()  # the scores at each one's last token
    for t in range(1, width):
        c = best[:, :, None] + model.move[None]
        back[:, t] = c.argmax(axis=1)
        best = c.max(axis=1) + u[:, t]
        end = np.where((length > t)[:, None], best, end)
    out = []
    for k in range(n):
        path = np.zeros(length[k], np.int64)
        path[-1] = end[k].argmax()
        for t in range(length[k] - 1, 0, -1):
            path[t - 1] = back[k, t, path[t]]
        out.append(path)
    return out


def quiet_reach(model: Model, most: int = 12) -> int | None:
    """The least n such that the best path is outside at any token with n quiet tokens (whose neighbours are quiet too) before and after
    it, whatever lies further; and every text of quiet tokens only is outside. None if no n up to ``most`` will do."""
    e = model.emit[encode(["x"] * 3)[1]].sum(axis=0)  # no feature is missing (-1) in a way that counts: the last row is 0
    step = model.move + e[None, :]
    s = len(TAGS)
    reach = np.where(np.eye(s) > 0, 0.0, -np.inf)
    for n in range(1, most + 1):
        reach = (reach[:, :, None] + step[None]).max(axis=1)  # best score from i to j in n steps
        via = reach[:, :, None] + reach[None]  # i to x to j
        if (via[:, 0] > via[:, 1:].max(axis=1) + 1e-6).all() and not any(p.any() for p in viterbi(model, [encode(["x"] * k) for k in range(1, 2 * n + 6)])):
            return n
    return None


# ---- spans ----

_TOKEN = re.compile(r"[^\x20\x09-\x0D]+")
_HOT = re.compile(rf"[0-9@=]|{_WORD}", re.IGNORECASE)
_EDGE = ".,;:!?\"'()[]{}|"
_SPACE = " \t\n\x0b\x0c\r"


def _back(t: str, a: int) -> int:
    """Start of the token that ends before ``a``; -1 if there is none."""
    while a > 0 and t[a - 1] in _SPACE:
        a -= 1
    if a == 0:
        return -1
    while a > 0 and t[a - 1] not in _SPACE:
        a -= 1
    return a


def _stretches(t: str, reach: int | None) -> list[tuple[list[tuple[int, int]], bool, bool]]:
    """Stretches to decode: token offsets, and whether the first and the last are tokens inside a run of quiet ones, known to be outside."""
    if reach is None:
        toks = [m.span() for m in _TOKEN.finditer(t)]
        return [(toks, False, False)] if toks else []
    out: list[tuple[list[tuple[int, int]], bool, bool]] = []
    done = 0
    pad = reach + 2  # quiet tokens between a hot one and the nearest that is known to be outside, and that one
    for h in _HOT.finditer(t):
        if h.start() < done:
            continue
        a = h.start()
        while a > 0 and t[a - 1] not in _SPACE:
            a -= 1
        before = [a]
        while len(before) <= 2 * pad and (p := _back(t, before[-1])) >= done:
            before.append(p)
        first = done > 0 or len(before) > 2 * pad  # else the text begins here; a run that is cut leaves room
        a = before[pad] if first else before[-1]
        toks, quiet, last = [], 0, False
        for m in _TOKEN.finditer(t, a):
            toks.append(m.span())
            quiet = 0 if _HOT.search(t, *m.span()) else quiet + 1
            if quiet >= 2 * pad and m.end() > h.start():
                last = True
                break
        if last:  # the second half of the run belongs to the next stretch
            del toks[-pad:]
        done = toks[-1][1]
        out.append((toks, first, last))
    return out


def _added(t: str, toks: list[tuple[int, int]], path: np.ndarray) -> list[tuple[str, int, int]]:
    out, k = [], 0
    while k < len(path):
        tag = TAGS[path[k]]
        if tag[0] != "B":
            k += 1
            continue
        j = k + 1
        while j < len(path) and TAGS[path[j]] == "I" + tag[1:]:
            j += 1
        a, b = toks[k][0], toks[j - 1][1]
        while a < b and t[a] in _EDGE and not (t[a] == "(" and ")" in t[a:b]):
            a += 1
        while b > a and t[b - 1] in _EDGE:
            b -= 1
        if b > a:
            out.append((tag[2:], a, b))
        k = j
    return out


def find_spans(texts: list[str], model: Model, reach: int | None = None, cells: int = CELLS) -> list[tuple[list, list]]:
    """(base spans, all spans) of each text. ``reach``: of ``quiet_reach``; None decodes whole texts."""
    base = [base_spans(t) for t in texts]
    more: list[list] = [[] for _ in texts]
    work = [(k, *x) for k, t in enumerate(texts) for x in _stretches(t, reach)]
    work.sort(key=lambda x: len(x[1]))
    a = 0
    while a < len(work):
        b = a + 1
        while b < len(work) and (b + 1 - a) * len(work[b][1]) <= cells:
            b += 1
        part = work[a:b]
        seqs = [encode([texts[k][x:y] for x, y in toks], "x" if first else "<s>", "x" if last else "</s>") for k, toks, first, last in part]
        for (k, toks, _, _), p in zip(part, viterbi(model, seqs, [x[2:] for x in part]), strict=True):
            more[k] += _added(texts[k], toks, p)
        a = b
    out = []
    for b, m in zip(base, more, strict=True):
        taken = sorted((x, y) for _, x, y in b)
        free = []
        for kind, x, y in sorted(set(m), key=lambda s: (s[1], -s[2])):
            if all(y <= p or x >= q for p, q in taken) and (not free or x >= free[-1][2]):
                free.append((kind, x, y))
        out.append((b, sorted(b + free, key=lambda s: (KINDS.index(s[0]), s[1], s[2]))))
    return out


@lru_cache(maxsize=1)
def default_model() -> Model:
    return train(labelled_table())


def _suspects(arr: pa.Array, reach: int | None) -> list[int]:
    """Rows with a token that is not quiet; the others have no base span (all have a digit or ``@``), nor one of the model's (``quiet_reach``)."""
    if reach is None:
        return list(range(len(arr)))
    return np.flatnonzero(pc.match_substring_regex(arr.fill_null(""), _HOT.pattern, ignore_case=True).to_numpy(zero_copy_only=False)).tolist()


def annotate(documents: DataFrame, model: Model | None = None, keep: list[str] | None = None, redact: bool = False) -> DataFrame:
    """``keep`` columns plus n_email .. n_phone, n_spans (all kinds), base (string), spans (string); with ``redact`` also
    ``redacted``, the text with each merged span replaced by its kind in square brackets."""
    keep = keep or ["doc_id"]
    model = model or default_model()
    shared = documents.sparkSession.sparkContext.broadcast((model, quiet_reach(model)))
    own = [f"`{documents.schema[c].name}` {documents.schema[c].dataType.simpleString()}" for c in keep]
    schema = ", ".join([*own, *(f"n_{k} long" for k in KINDS[:4]), "n_spans long", "base string", "spans string", *(["redacted string"] if redact else [])])

    def run(batches):
        m, reach = shared.value
        for b in batches:
            col = b.column("text")
            n = b.num_rows
            counts, total, base, spans = np.zeros((n, 4), np.int64), np.zeros(n, np.int64), [""] * n, [""] * n
            rows = _suspects(col, reach)
            clean: dict[int, str] = {}
            size = np.asarray(pc.binary_length(col).fill_null(0))
            cut = np.flatnonzero(np.diff(np.cumsum(size[rows]) >> 20, prepend=0)) if rows else []  # about 1 MB of texts at a time
            for part in np.split(np.array(rows, np.int64), cut):
                part = part.tolist()
                texts = [x if x is not None else "" for x in col.take(pa.array(part, pa.int64())).to_pylist()]
                for k, t, (bs, al) in zip(part, texts, find_spans(texts, m, reach), strict=True):
                    for kind, _, _ in bs:
                        counts[k, KINDS.index(kind)] += 1
                    total[k] = len(al)
                    base[k] = ",".join(f"{x}:{p}:{q}" for x, p, q in bs)
                    spans[k] = ",".join(f"{x}:{p}:{q}" for x, p, q in al)
                    if redact and al:
                        clean[k] = redacted(t, al)
            cols = [b.column(c) for c in keep] + [pa.array(counts[:, x]) for x in range(4)] + [pa.array(total), pa.array(base), pa.array(spans)]
            if redact:
                text = col.to_pylist() if clean else None
                cols.append(pa.array([clean.get(k, text[k]) for k in range(n)], pa.string()) if clean else col.cast(pa.string()))
            yield pa.RecordBatch.from_arrays(cols, [*keep, *(f"n_{k}" for k in KINDS[:4]), "n_spans", "base", "spans", *(["redacted"] if redact else [])])

    return documents.select(*dict.fromkeys([*keep, "text"])).mapInArrow(run, schema)


def redacted(t: str, spans: list[tuple[str, int, int]]) -> str:
    out, at = [], 0
    for kind, a, b in sorted(spans, key=lambda s: (s[1], -s[2])):
        if a >= at:
            out += [t[at:a], f"[{kind.upper()}]"]
        at = max(at, b)
    return "".join([*out, t[at:]])
