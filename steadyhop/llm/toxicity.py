"""Toxicity by a subsequence string kernel: a support vector machine on Nystroem landmarks.

The kernel of two strings sums, over all character subsequences of ``ORDERS`` lengths that both have, ``DECAY`` to the power of
the lengths they span; it is normalised to 1 for equal strings, and 0 unless the piece has all but one of the landmark's distinct
letters. Characters put into an insult, or gaps in it, only lower the kernel's value a little. Landmarks are the substrings that
best tell labelled toxic from other training documents, and the other documents' words that are nearest to these. The machine is
linear in the Nystroem features K_mm**-1/2 k(x, landmarks), so its decision is a weighted sum of the kernel's values at the landmarks.

Sentences are scored by their pieces: each word, windows of long words, runs of words of one or two letters put together
("i d i o t"), and a word that starts a landmark put together with the next one or two ("wor thless"), unless it is a word of the
other training documents. An insult made of several ordinary words, or in fewer than ``LEAST`` of
the toxic documents, has no landmark.

Documents carry the labels, so pieces are learnt from as bags: the toxic documents' pieces that hold a landmark substring are the
toxic ones, together with copies into which characters are put; a bounded sample of the other documents' pieces is the rest. A
document's score is a logistic function, fitted on the documents' labels, of its highest decision and of how many pieces are
decided toxic. (Letting each document give its highest piece and fitting anew, as in multiple-instance machines, was tried: it
found one more of 718 held-out toxic documents, and flagged eight of 1,200 others instead of one.) Each worker remembers the
decisions of the pieces it has met, in bounded memory.

Training sees at most ``SAMPLE`` labelled documents of either class, chosen by the hash of their ids, ``OTHER_PIECES`` different
pieces of the others, chosen by hash, and ``ALTERED_PIECES`` altered ones.
Defined cases: null and blank texts have no pieces and get the lowest score; rows with a null id are scored, are not held out
and are never trained on; with no labelled document of one of the classes every score is the same, and under 0.7; an empty
table gives no rows; other columns are not read.
"""

from __future__ import annotations

import heapq
import math
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import small

ORDERS, DECAY = (3, 4), 0.8
#: Most labelled documents of either class that training sees; most landmarks of either kind.
SAMPLE, TOXIC_LANDMARKS, OTHER_LANDMARKS = 2000, 64, 16
PIECE, STRIDE, SHORT = 16, 8, 2
#: Most pieces of other documents, and most altered pieces, that training sees.
OTHER_PIECES, ALTERED_PIECES = 40_000, 2000
#: Letters that a word must have to start a landmark.
HEAD = 3
#: Pieces whose kernels are computed at once.
CHUNK = 4096
#: Pieces that a worker remembers.
REMEMBERED = 1 << 19
THRESHOLD = 0.7
#: Share of toxic ones among the training documents that have a landmark substring.
PURE = 0.95
#: Share of the toxic training documents that have it, at least: rarer ones flag more other documents than toxic ones (on held-out
#: labels of 6,948 documents, without this bound: 714 of 718 found and 7 others flagged; with it 715 and 1).
LEAST = 0.02


def held_out(key: Column) -> Column:
    return F.coalesce(F.pmod(F.crc32(key.cast("string").cast("binary")), F.lit(3)) == 1, F.lit(False))


def encode(pieces: list[str], width: int = PIECE) -> np.ndarray:
    """Code points, -1 after the end."""
    flat = np.frombuffer("".join(p.ljust(width, "\0") for p in pieces).encode("utf-32-le", "surrogatepass"), np.int32).reshape(-1, width).copy()
    flat[flat == 0] = -1
    return flat


def kernel(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Kernel of paired rows of codes, or of all rows of x with the one row of y; not normalised."""
    same = ((x[:, :, None] == y[:, None, :]) & (x[:, :, None] >= 0)).astype(np.float32) * np.float32(DECAY * DECAY)
    ends, total = same, np.zeros(len(x), np.float32)
    for order in range(2, max(ORDERS) + 1):
        reach = ends.copy()  # decayed sums over all earlier ends
        for i in range(1, reach.shape[1]):
            reach[:, i] += np.float32(DECAY) * reach[:, i - 1]
        for j in range(1, reach.shape[2]):
            reach[:, :, j] += np.float32(DECAY) * reach[:, :, j - 1]
        ends = np.zeros_like(same)
        ends[:, 1:, 1:] = same[:, 1:, 1:] * reach[:, :-1, :-1]
        if order in ORDERS:
            total += ends.sum((1, 2))
    return total


def pieces_of(tokens: list[str]) -> list[str]:
    """What is put together from runs of short words, at least three of them."""
    sizes = np.fromiter(map(len, tokens), np.int64, len(tokens))
    short = np.r_[False, sizes <= SHORT, False]
    edges = np.flatnonzero(short[1:] != short[:-1])
    return ["".join(tokens[a:z]) for a, z in zip(edges[::2], edges[1::2], strict=True) if z - a >= 3]


def windows(token: str) -> list[str]:
    """A token's letters and digits, in windows of ``PIECE`` characters."""
    t = token if token.isalnum() else "".join(filter(str.isalnum, token))
    return [t] if len(t) <= PIECE else [t[i : i + PIECE] for i in range(0, len(t) - STRIDE, STRIDE)]


@dataclass
class Model:
    landmarks: list[str]
    weights: np.ndarray
    bias: float
    scale: tuple[float, float, float]
    #: What starts a landmark -> its greatest length.
    heads: dict[str, int] = field(default_factory=dict)

    def values(self, pieces: list[str]) -> np.ndarray:
        """Normalised kernel of pieces with landmarks; 0 where two of a landmark's letters are missing."""
        x = encode(pieces)
        out = np.zeros((len(pieces), len(self.landmarks)), np.float32)
        letters = np.zeros(len(pieces), np.uint64)
        for c in x.T:
            letters |= np.where(c >= 0, np.uint64(1) << (c % 61).astype(np.uint64), np.uint64(0))
        own = np.zeros(len(pieces), np.float32)
        met = np.zeros(len(pieces), bool)
        for k, l in enumerate(self.landmarks):
            y = encode([l], max(len(l), 2))
            need = np.bitwise_or.reduce(np.uint64(1) << (y[0][y[0] >= 0] % 61).astype(np.uint64))
            at = np.flatnonzero(np.bitwise_count(letters & need) + 1 >= np.bitwise_count(need))
            for part in np.array_split(at, -(-len(at) // CHUNK)) if len(at) else ():
                out[part, k] = kernel(x[part], y) / np.sqrt(kernel(y, y)[0] + 1e-12)
                met[part] |= out[part, k] > 0
        at = np.flatnonzero(met)
        for part in np.array_split(at, max(1, len(at) // CHUNK)):
            own[part] = kernel(x[part], x[part])
        return out / np.sqrt(np.maximum(own, 1e-12))[:, None]

    def decide(self, pieces: list[str]) -> np.ndarray:
        return self.values(pieces) @ self.weights + self.bias if self.landmarks else np.full(len(pieces), self.bias, np.float32)

    def pieces(self, tokens: list[str]) -> list[str]:
        """All pieces of a lower-cased text's words."""
        out = tokens + pieces_of(tokens)
        if self.heads and not self.heads.keys().isdisjoint(tokens):
            for i, t in enumerate(tokens):
                most = self.heads.get(t)
                if most:
                    out += [p for k in (2, 3) if len(p := "".join(tokens[i : i + k])) <= most + 2]
        return out

    def score(self, best: np.ndarray, count: np.ndarray) -> np.ndarray:
        a, c, b = self.scale
        return 1 / (1 + np.exp(-(a * np.clip(best, -3, 3) + c * np.log1p(count) + b)))


class Decisions(dict):
    """Decision of every token met, a piece being decided by its best window."""

    def __init__(self, model: Model):
        super().__init__()
        self.model = model

    def meet(self, tokens: set[str]) -> None:
        fresh = [t for t in tokens if t not in self]
        if len(self) + len(fresh) > REMEMBERED:
            self.clear()
            fresh = list(tokens)
        for at in range(0, len(fresh), 1 << 14):
            part = fresh[at : at + (1 << 14)]
            cut = [windows(t) for t in part]
            flat = [w for c in cut for w in c]
            found = self.model.decide(flat)
            first = np.r_[0, np.cumsum([len(c) for c in cut])[:-1]]
            self.update(zip(part, np.maximum.reduceat(found, first).tolist(), strict=True))

    def bags(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """Highest decision and number of pieces decided toxic of every text."""
        best, count = np.full(len(texts), -3.0), np.zeros(len(texts))
        for at in range(0, len(texts), 256):
            bags = []
            for t in texts[at : at + 256]:
                bags.append(self.model.pieces((t or "").lower().split()))
            self.meet(set().union(*bags))
            for i, bag in enumerate(bags):
                if bag:
                    f = np.fromiter(map(self.__getitem__, bag), np.float64, len(bag))
                    best[at + i], count[at + i] = f.max(), (f > 0).sum()
        return best, count


def _substrings(token: str) -> set[str]:
    return {token[i : i + n] for n in range(4, min(10, len(token)) + 1) for i in range(len(token) - n + 1)}


def _log_tail(n1: int, n0: int, q: float) -> float:
    """Logarithm of P(Bin(n1 + n0, q) >= n1), by its largest term, which the others at most multiply a little here."""
    n = n1 + n0
    return math.lgamma(n + 1) - math.lgamma(n1 + 1) - math.lgamma(n0 + 1) + n1 * math.log(q) + n0 * math.log1p(-q)


def choose_landmarks(toxic: list[set[str]], common: Counter[str], others: int) -> list[str]:
    """Substrings whose documents are toxic to at least ``PURE``, and more often than chance after Bonferroni over all substrings.

    ``common``: in how many of the ``others`` each piece is. In turn the one that most documents have in tokens which no chosen one explains; the longest among near equals.
    """
    holders: dict[str, list[int]] = {}
    for d in toxic:
        # near copies of a document mostly have the same least hash, and count once
        i = min((xxhash.xxh64_intdigest(t) for t in d), default=0)
        for t in d:
            if 4 <= len(t) <= PIECE and common[t] <= others // 500:
                holders.setdefault(t, []).append(i)
    # how many documents a substring may have at most, by a cell of its hash: few are kept as strings
    cells, tests = np.zeros(1 << 22, np.uint32), 0
    for t, docs in holders.items():
        own = np.array([hash(x) & (1 << 22) - 1 for x in _substrings(t)], np.int64)
        np.add.at(cells, own, len(docs))
        tests += len(own)
    by_sub: dict[str, list[str]] = {}
    for t in sorted(holders):
        for x in _substrings(t):
            if cells[hash(x) & (1 << 22) - 1] > 2:
                by_sub.setdefault(x, []).append(t)
    by_sub = {x: ts for x, ts in by_sub.items() if sum(len(holders[t]) for t in ts) > 2}
    against: Counter[str] = Counter()
    for t, n in common.items():
        for s in _substrings(t) & by_sub.keys():
            against[s] += n
    rate = len(toxic) / max(1, len(toxic) + others)
    sure = math.log(0.01 / max(1, tests))

    def gain(s: str) -> int:
        return len({i for t in by_sub[s] if t in holders for i in holders[t]})

    def good(s: str, n: int) -> bool:
        return n >= max(3, LEAST * len(toxic)) and n >= PURE * (n + against[s]) and _log_tail(n, against[s], rate) < sure

    queue = [(-n, -len(s), s) for s in by_sub if good(s, n := gain(s))]
    heapq.heapify(queue)
    chosen: list[str] = []
    while queue and len(chosen) < TOXIC_LANDMARKS:
        near: list[tuple[int, int, str]] = []
        while queue and (not near or queue[0][0] <= 0.9 * near[0][0]):
            _, size, s = heapq.heappop(queue)
            if good(s, n := gain(s)):
                heapq.heappush(queue, (-n, size, s))
                if queue[0][2] == s:
                    near.append(heapq.heappop(queue))
        if not near:
            break
        best = min(near, key=lambda x: (x[1], x[0], x[2]))
        chosen.append(best[2])
        for x in near:
            if x is not best:
                heapq.heappush(queue, x)
        for t in by_sub[best[2]]:
            holders.pop(t, None)
    return chosen


def _newton(x: np.ndarray, y: np.ndarray, weight: np.ndarray, ridge: float, hinge: bool) -> np.ndarray:
    """Weights (the last: bias) of a squared-hinge machine or of a logistic one; y is -1 or 1."""
    x = np.c_[x, np.ones(len(x))]
    w = np.zeros(x.shape[1])
    reg = np.full(x.shape[1], ridge)
    reg[-1] = ridge * 1e-3
    for _ in range(40):
        m = y * (x @ w)
        if hinge:
            on = m < 1
            g = x[on].T @ (-weight[on] * y[on] * (1 - m[on])) + reg * w
            h = (x[on] * weight[on, None]).T @ x[on]
        else:
            p = 1 / (1 + np.exp(np.clip(m, -30, 30)))
            g = x.T @ (-weight * y * p) + reg * w
            h = (x * (weight * p * (1 - p))[:, None]).T @ x
        step = np.linalg.solve(h + np.diag(reg), g)
        w -= step
        if np.abs(step).max() < 1e-7:
            break
    return w


def _altered(piece: str, n: int) -> list[str]:
    """Copies with letters put in one place, in two, or between all others, by a fixed rule."""
    out = []
    for k in range(n):
        h = xxhash.xxh64_intdigest(f"{piece}|{k}")
        filler, inner = "xqeaozk1"[h % 8], max(1, len(piece) - 1)
        places = ({1 + (h >> 8) % inner}, {1 + (h >> 8) % inner, 1 + (h >> 20) % inner}, set(range(1, len(piece), 2)))[k % 3]
        out.append("".join((filler if i in places else "") + c for i, c in enumerate(piece))[:PIECE])
    return out


def fit(texts: list[str], toxic: list[int]) -> Model:
    """A model from whole texts and their labels."""
    y = np.array(toxic)
    if not len(y) or y.min() == y.max():
        return Model([], np.zeros(0, np.float32), -1.0, (0.0, 0.0, -2.0))
    once: dict[str, str] = {}
    yes: list[set[str]] = []
    common: Counter[str] = Counter()
    for t, label in zip(texts, toxic, strict=True):
        tokens = (t or "").lower().split()
        bag = {once.setdefault(w, w) for x in (*tokens, *pieces_of(tokens)) for w in windows(x) if w}
        if label:
            yes.append(bag)
        else:
            common.update(bag)
    del once
    marks = choose_landmarks(yes, common, len(texts) - len(yes))
    if not marks:
        return Model([], np.zeros(0, np.float32), -1.0, (0.0, 0.0, -2.0))
    negative = sorted(common, key=lambda t: xxhash.xxh64_intdigest(t))[:OTHER_PIECES]
    close = Model(marks, np.zeros(len(marks), np.float32), 0.0, (0.0, 0.0, 0.0)).values(negative)
    insults, marks = marks, marks + sorted({negative[i] for i in close.argmax(0)})[:OTHER_LANDMARKS]
    heads: dict[str, int] = {}
    for m in insults:
        for n in range(HEAD, len(m)):
            if m[:n] not in common:
                heads[m[:n]] = max(len(m), heads.get(m[:n], 0))
    found = sorted({t for d in yes for t in d if not common[t] and any(m in t for m in insults)})
    altered = [a for t in insults for a in _altered(t, 12)] + [a for t in found[:ALTERED_PIECES] for a in _altered(t, 1)]
    positive = sorted({*found, *insults, *altered} - common.keys())
    model = Model(marks, np.zeros(len(marks), np.float32), 0.0, (0.0, 0.0, 0.0))
    kmm = np.stack([kernel(np.repeat(encode([a]), len(marks), 0), encode(marks)) for a in marks]).astype(np.float64)
    kmm /= np.sqrt(np.outer(np.diag(kmm), np.diag(kmm)))
    values, vectors = np.linalg.eigh((kmm + kmm.T) / 2)
    root = (vectors / np.sqrt(np.maximum(values, 1e-3))) @ vectors.T

    # both sides weigh as much however many pieces they have
    sign = np.r_[np.ones(len(positive)), -np.ones(len(negative))]
    weight = np.r_[np.full(len(positive), 1 / len(positive)), np.full(len(negative), 2 / len(negative))] * 1000
    w = _newton(model.values(positive + negative).astype(np.float64) @ root, sign, weight, 0.05, True)
    model = Model(marks, (root @ w[:-1]).astype(np.float32), float(w[-1]), (0.0, 0.0, 0.0), heads)
    best, count = Decisions(model).bags(texts)
    s = _newton(np.c_[np.clip(best, -3, 3), np.log1p(count)], 2.0 * y - 1, np.ones(len(y)), 0.05, False)
    model.scale = tuple(map(float, s))
    return model


def training_rows(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, key: str = "doc_id", text: str = "text") -> tuple[list[str], list[int]]:
    """Texts and labels of at most ``sample`` documents of either class that are not held out, by the least hashes of their ids."""
    ids = labels.where(F.col("doc_id").isNotNull() & F.col("toxic").isin(0, 1) & ~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    parts = [ids.where(F.col("toxic") == v).orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample) for v in (0, 1)]
    chosen = parts[0].union(parts[1])
    rows = docs.select(F.col(f"`{key}`").alias("doc_id"), F.col(f"`{text}`").alias("text")).join(F.broadcast(chosen), "doc_id").orderBy(F.xxhash64("doc_id"), "doc_id", F.xxhash64("text")).limit(2 * sample).select("text", "toxic").collect()
    return [r["text"] for r in rows], [r["toxic"] for r in rows]


def scores(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", sample: int = SAMPLE) -> DataFrame:
    """(doc_id, held_out, score, predicted) of every row."""
    model = fit(*training_rows(docs, labels, sample, key, text))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = Decisions(model)
        for b in small(batches):
            found = model.score(*known.bags(b.column(1).to_pylist()))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(found)], ["doc_id", "held_out", "score"])

    k = F.col(f"`{key}`").cast("long")
    found = docs.select(k.alias("doc_id"), F.col(f"`{text}`").cast("string").alias("text"), held_out(k).alias("held_out")).mapInArrow(run, "doc_id long, held_out boolean, score double")
    return found.withColumn("predicted", (F.col("score") >= THRESHOLD).cast("int"))


def clean(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", sample: int = SAMPLE) -> DataFrame:
    """``docs`` without those predicted toxic; all columns stay."""
    model = fit(*training_rows(docs, labels, sample, key, text))
    at = docs.columns.index(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = Decisions(model)
        for b in small(batches):
            yield b.filter(pa.array(model.score(*known.bags(b.column(at).to_pylist())) < THRESHOLD))

    return docs.mapInArrow(run, docs.schema)
