"""N-best segmentation into the pieces of a SentencePiece vocabulary, and decoding.

The lattice of a text has an edge for every vocabulary piece that occurs in it, and byte pieces for characters that are no piece.
The forward pass finds for every position the best score of a path that reaches it. These scores are exact heuristics of the
backward search: a partial path from the end, plus the forward score of where it starts, is the score of its best completion, so
A-star takes whole paths off its queue in the order of their scores.

No vocabulary piece that is used crosses a space that follows another character, or a line end, so the lattice of a text falls
apart into words: their N-best lists are remembered by each worker, in bounded memory. The N best of a text differ from its best
path in the N - 1 words whose second-best paths cost least; the same search combines their lists.

The vocabulary's file is read by the driver and goes to the executors with the function (half a megabyte). A BPE vocabulary has
ranks instead of probabilities: a piece's score is -ln(rank + ``OFFSET``), as in Zipf's law, and a byte's below all of these.

Defined cases: null texts have no ids and decode to the empty text; every string with valid code points decodes to itself;
other columns are neither read nor returned by ``encode``; an empty table gives no rows.
"""

from __future__ import annotations

import heapq
import math
import re
from array import array
from collections.abc import Iterator
from dataclasses import dataclass, field
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
N_BEST, OFFSET = 4, 10
SPACE = "▁"
#: A word with the spaces before it; spaces alone; a line end; a literal mark for spaces.
WORDS = re.compile(f" *[^ \n{SPACE}]+| +|\n|{SPACE}")
#: Words that a worker remembers, and the longest of them.
REMEMBERED, LONGEST = 1 << 20, 48


@dataclass
class Vocabulary:
    ids: dict[str, int]
    scores: dict[int, float]
    bytes_: list[int]
    texts: list[bytes]
    prefixes: dict[str, int] = field(default_factory=dict)
    edge: dict[int, tuple[float, tuple[int, ...]]] = field(default_factory=dict)

    def __post_init__(self):
        for p in self.ids:
            for z in range(1, len(p)):
                self.prefixes.setdefault(p[:z], -1)
        self.prefixes |= self.ids
        self.edge = {i: (s, (i,)) for i, s in self.scores.items()}

    @classmethod
    def read(cls, path: str = MODEL) -> Vocabulary:
        from sentencepiece import SentencePieceProcessor

        sp = SentencePieceProcessor(model_file=path)
        ids, scores, bytes_, texts, rank = {}, {}, [0] * 256, [], 0
        for i in range(sp.get_piece_size()):
            p = sp.id_to_piece(i)
            if sp.is_byte(i):
                bytes_[int(p[3:5], 16)] = i
                texts.append(bytes([int(p[3:5], 16)]))
            elif sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i):
                texts.append(b"")
            else:
                texts.append(p.replace(SPACE, " ").encode())
                if "\n" not in p and SPACE not in p.lstrip(SPACE):
                    ids[p] = i
                    scores[i] = -math.log(rank + OFFSET)
                rank += 1
        least = -math.log(rank + OFFSET) - 2
        scores |= dict.fromkeys(bytes_, least)
        return cls(ids, scores, bytes_, texts)

    def lattice(self, word: str) -> tuple[list[list[tuple[int, float, tuple[int, ...]]]], list[float]]:
        """For every end the (start, score, ids) of the edges that end there, and the forward scores. ``word`` has marks for spaces."""
        n = len(word)
        out: list[list[tuple[int, float, tuple[int, ...]]]] = [[] for _ in range(n + 1)]
        forward = [0.0] + [-math.inf] * n
        get, edge = self.prefixes.get, self.edge
        for a in range(n):
            here = forward[a]
            for z in range(a + 1, n + 1):
                i = get(word[a:z])
                if i is None:
                    break
                if i >= 0:
                    s, own = edge[i]
                    out[z].append((a, s, own))
                    if here + s > forward[z]:
                        forward[z] = here + s
            if word[a] not in self.ids:
                own = tuple(self.bytes_[b] for b in (" " if word[a] == SPACE else word[a]).encode("utf-8", "surrogatepass"))
                s = sum(self.scores[i] for i in own)
                out[a + 1].append((a, s, own))
                if here + s > forward[a + 1]:
                    forward[a + 1] = here + s
        return out, forward

    def literal(self) -> tuple[int, ...]:
        return tuple(self.bytes_[b] for b in SPACE.encode())

    def first_and_gap(self, word: str) -> tuple[float, tuple[int, ...], float]:
        """The best segmentation, and how much worse the second is.

        The second path has an edge that the best path lacks, so it is the best of the best paths through such edges.
        """
        edges, forward = self.lattice(word)
        path = self._back(edges, forward)
        on = set(map(id, path))
        backward = [-math.inf] * len(word) + [0.0]
        second = -math.inf
        for z in range(len(word), 0, -1):
            after = backward[z]
            for e in edges[z]:
                whole = e[1] + after
                if whole > backward[e[0]]:
                    backward[e[0]] = whole
                whole += forward[e[0]]
                if whole > second and id(e) not in on:
                    second = whole
        return forward[-1], [i for e in path for i in e[2]], forward[-1] - second

    @staticmethod
    def _back(edges: list, forward: list[float]) -> list[tuple[int, float, tuple[int, ...]]]:
        """The edges of the best path; among equal ones the longest last."""
        path, at = [], len(forward) - 1
        while at:
            for e in edges[at]:
                if forward[e[0]] + e[1] == forward[at]:
                    path.append(e)
                    at = e[0]
                    break
        return path[::-1]

    def n_best(self, word: str, n: int) -> list[tuple[float, tuple[int, ...]]]:
        """The n best segmentations of a word with marks for spaces, best first; of equally good ones, that of ``first_and_gap``."""
        edges, forward = self.lattice(word)
        first = tuple(i for e in self._back(edges, forward) for i in e[2])
        return [(forward[-1], first), *(x for x in self._search(edges, forward, n + 1) if x[1] != first)][:n]

    @staticmethod
    def _search(edges: list, forward: list[float], n: int) -> list[tuple[float, tuple[int, ...]]]:
        found: list[tuple[float, tuple[int, ...]]] = []
        made = 0
        queue: list[tuple] = [(-forward[-1], made, len(forward) - 1, 0.0, ())]
        while queue and len(found) < n:
            f, _, at, back, tail = heapq.heappop(queue)
            if at == 0:
                ids: list[int] = []
                while tail:
                    ids += tail[0]
                    tail = tail[1]
                found.append((-f, tuple(ids)))
                continue
            for a, s, own in edges[at]:
                made += 1
                heapq.heappush(queue, (-(forward[a] + s + back), made, a, back + s, (own, tail)))
        return found

    def decode(self, ids) -> str:
        raw = b"".join(map(self.texts.__getitem__, ids))
        return raw[1:].decode("utf-8", "surrogatepass")


def split(text: str) -> list[str]:
    """The words of a text, which has a space put before it; their concatenation is that."""
    return WORDS.findall(" " + text) if text else []


def combine(gaps: list[list[float]], n: int) -> list[tuple[float, tuple[int, ...]]]:
    """The n least sums of one loss of each list (sorted, first 0): (sum, choice of each).

    Each list's first loss is 0, so the losses chosen so far are the exact cost of the best completion.
    """
    out, made = [], 0
    queue: list[tuple] = [(0.0, made, 0, ())]
    while queue and len(out) < n:
        cost, _, at, chosen = heapq.heappop(queue)
        if at == len(gaps):
            out.append((cost, chosen))
            continue
        for k, g in enumerate(gaps[at]):
            made += 1
            heapq.heappush(queue, (cost + g, made, at + 1, (*chosen, k)))
    return out


class Lattices:
    """First and second paths of many words at once: arrays over words of one length."""

    def __init__(self, v: Vocabulary):
        self.v = v
        # open addressing, at most half full
        self.bits = max(20, (2 * len(v.prefixes)).bit_length())
        self.keys, self.ids = np.zeros(1 << self.bits, np.uint64), np.full(1 << self.bits, -1, np.int32)
        by_size: dict[int, list[str]] = {}
        for p in v.prefixes:
            by_size.setdefault(len(p), []).append(p)
        for group in by_size.values():
            hashes = _hash(np.frombuffer("".join(group).encode("utf-32-le"), np.uint32).reshape(len(group), -1))
            for h, p in zip(hashes.tolist(), group, strict=True):
                at = h >> 64 - self.bits
                while self.keys[at]:
                    at = (at + 1) & ((1 << self.bits) - 1)
                self.keys[at], self.ids[at] = h, v.prefixes[p]
        self.score = np.full(len(v.texts), -np.inf)
        for i, s in v.scores.items():
            self.score[i] = s
        self.low = v.scores[v.bytes_[0]]

    def find(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Whether each hash is that of a prefix of a piece, and the piece it is, or -1."""
        at = (h >> np.uint64(64 - self.bits)).astype(np.int64)
        key = self.keys[at]
        hit = key == h
        ids = np.where(hit, self.ids[at], -1)
        open_ = np.flatnonzero(~hit & (key != 0))
        while len(open_):
            at[open_] = (at[open_] + 1) & ((1 << self.bits) - 1)
            key = self.keys[at[open_]]
            found = key == h[open_]
            hit[open_[found]] = True
            ids[open_[found]] = self.ids[at[open_[found]]]
            open_ = open_[~found & (key != 0)]
        return hit, ids

    def solve(self, words: list[str]) -> tuple[np.ndarray, np.ndarray, list[list[int]]]:
        """Scores, gaps and best ids of words of one length, marks for spaces in them."""
        codes = np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), np.uint32).reshape(len(words), -1)
        rows, n = codes.shape
        forward = np.full((rows, n + 1), -np.inf)
        forward[:, 0] = 0
        start, piece = np.zeros((rows, n + 1), np.int32), np.zeros((rows, n + 1), np.int64)
        edges: list[tuple[int, int, np.ndarray, np.ndarray]] = []
        for a in range(n):
            alive, h = np.arange(rows), np.zeros(rows, np.uint64)
            for z in range(a + 1, n + 1):
                h = h * _STEP + codes[alive, z - 1] + np.uint64(1)
                hit, ids = self.find(_mix(h))
                own = ids >= 0
                if z == a + 1 and not own.all():
                    lone = alive[~own]  # characters that are no piece: their bytes
                    c = codes[lone, a]
                    size = 1 + (c >= 0x80) + (c >= 0x800) + (c >= 0x10000)
                    size = np.where(c == ord(SPACE), 1, size)
                    edges.append((a, z, lone, size * self.low))
                    self._meet(forward, start, piece, a, z, lone, size * self.low, -1 - c.astype(np.int64))
                if own.any():
                    at = alive[own]
                    s = self.score[ids[own]]
                    edges.append((a, z, at, s))
                    self._meet(forward, start, piece, a, z, at, s, ids[own])
                alive, h = alive[hit], h[hit]
                if not len(alive):
                    break
        on = np.zeros((rows, n + 1), bool)
        at, every = np.full(rows, n), np.arange(rows)
        path: list[np.ndarray] = []
        while (at > 0).any():
            on[every, at] |= at > 0
            path.append(np.where(at > 0, piece[every, at], 1 << 40))
            at = np.where(at > 0, start[every, at], 0)
        backward, second = np.full((rows, n + 1), -np.inf), np.full(rows, -np.inf)
        backward[:, n] = 0
        for a, z, r, s in sorted(edges, key=lambda e: -e[1]):
            whole = s + backward[r, z]
            backward[r, a] = np.maximum(backward[r, a], whole)
            off = ~(on[r, z] & (start[r, z] == a))
            second[r[off]] = np.maximum(second[r[off]], (whole + forward[r, a])[off])
        best = []
        for row in np.stack(path[::-1], 1).tolist():
            ids = [i for i in row if i < 1 << 40]
            if min(ids) < 0:
                ids = [x for i in ids for x in ((i,) if i >= 0 else (self.v.bytes_[b] for b in (" " if -1 - i == ord(SPACE) else chr(-1 - i)).encode("utf-8", "surrogatepass")))]
            best.append(ids)
        return forward[:, n], forward[:, n] - second, best

    @staticmethod
    def _meet(forward, start, piece, a, z, at, s, ids) -> None:
        reached = forward[at, a] + s
        better = reached > forward[at, z]
        up = at[better]
        forward[up, z], start[up, z], piece[up, z] = reached[better], a, ids[better]


_STEP = np.uint64(0x9E3779B97F4A7C15)


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    return (h ^ (h >> np.uint64(32))) | np.uint64(1)


def _hash(codes: np.ndarray) -> np.ndarray:
    h = np.zeros(len(codes), np.uint64)
    for c in codes.T:
        h = h * _STEP + c + np.uint64(1)
    return _mix(h)


def gather(pool: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The runs pool[start : start + size], one after the other."""
    ends = np.cumsum(size)
    if not len(ends):
        return pool[:0]
    return pool[np.arange(ends[-1]) + np.repeat(start - (ends - size), size)]


class _Numbers(dict):
    """Words by number; a word not met before gets the next one."""

    def __init__(self):
        super().__init__()
        self.fresh: list[str] = []

    def __missing__(self, word: str) -> int:
        self[word] = n = len(self)
        self.fresh.append(word)
        return n


class Encoder:
    """Encodes texts, remembering words: each has a number, under which arrays hold its score, gap and best ids."""

    def __init__(self, vocabulary: Vocabulary, n: int = N_BEST):
        self.v, self.n = vocabulary, n
        self.lattices = Lattices(vocabulary)
        self.byte_size = np.array([len(t) for t in vocabulary.texts])
        self.byte_start = np.cumsum(self.byte_size) - self.byte_size
        self.byte_pool = np.frombuffer(b"".join(vocabulary.texts), np.uint8)
        self._forget()

    def _forget(self) -> None:
        self.lists: dict[str, list[tuple[float, tuple[int, ...]]]] = {}
        self.number = _Numbers()
        self.score, self.gap, self.start, self.size = (np.zeros(1 << 12, t) for t in (np.float64, np.float64, np.int64, np.int32))
        self.pool, self.used = np.zeros(1 << 14, np.int32), 0

    def meet(self, words: list[str]) -> np.ndarray:
        """Numbers of the words; what is new is learnt by ``learn``."""
        return np.fromiter(map(self.number.__getitem__, words), np.int64, len(words))

    def learn(self) -> None:
        fresh, self.number.fresh = self.number.fresh, []
        by_size: dict[int, list[str]] = {}
        for w in fresh:
            by_size.setdefault(len(w), []).append(w)
        for size, group in by_size.items():
            for at in range(0, len(group), 1 << 13):
                self._learn(group[at : at + (1 << 13)], size)

    def _learn(self, words: list[str], size: int) -> None:
        if size > LONGEST:
            found = [self.v.first_and_gap(w.replace(" ", SPACE)) for w in words]
            score, ids, gap = np.array([f[0] for f in found]), [f[1] for f in found], np.array([f[2] for f in found])
        else:
            score, gap, ids = self.lattices.solve([w.replace(" ", SPACE) for w in words])
            if SPACE in words:  # a literal mark, not a space
                k, own = words.index(SPACE), self.v.literal()
                score[k], gap[k], ids[k] = sum(self.v.scores[i] for i in own), math.inf, list(own)
        at = self.meet(words)
        sizes = np.fromiter(map(len, ids), np.int32, len(words))
        flat = np.fromiter(chain.from_iterable(ids), np.int32, int(sizes.sum()))
        while len(self.number) > len(self.score):
            self.score, self.gap, self.start, self.size = (np.r_[x, np.zeros_like(x)] for x in (self.score, self.gap, self.start, self.size))
        while self.used + len(flat) > len(self.pool):
            self.pool = np.r_[self.pool, np.zeros_like(self.pool)]
        self.score[at], self.gap[at], self.size[at] = score, gap, sizes
        self.start[at] = self.used + np.cumsum(sizes) - sizes
        self.pool[self.used : self.used + len(flat)] = flat
        self.used += len(flat)

    def _list(self, word: str) -> list[tuple[float, tuple[int, ...]]]:
        """The n best of one of the few words that can make up the n best of a text."""
        if word not in self.lists:
            k = self.number[word]
            own = (float(self.score[k]), tuple(self.pool[self.start[k] : self.start[k] + self.size[k]].tolist()))
            rest = self.v.n_best(word.replace(" ", SPACE), self.n + 1) if self.gap[k] < math.inf else []
            self.lists[word] = [own, *(x for x in rest if x[1] != own[1])][: self.n]
        return self.lists[word]

    def encode_all(self, texts: list[str | None]) -> list[tuple[np.ndarray, list[tuple[float, list[tuple[int, tuple[int, ...]]]]]]]:
        """For each text the best ids, and per segmentation its score and the words (position, ids) in which it differs from the best."""
        cut = [split(t or "") for t in texts]
        if len(self.number) > REMEMBERED:
            self._forget()
        numbers = [self.meet(words) for words in cut]
        self.learn()
        out = []
        for words, k in zip(cut, numbers, strict=True):
            ids = gather(self.pool, self.start[k], self.size[k])
            total, gaps, plans, lists = math.fsum(self.score[k]), self.gap[k], [], []
            near = _least(gaps, self.n - 1) if self.n > 1 else np.zeros(0, np.int64)
            if words:
                lists = [self._list(words[i]) for i in near]
                plans = combine([[x[0][0] - s for s, _ in x] for x in lists], self.n)
            out.append((ids, [(total - cost, [(int(near[q]), lists[q][c][1]) for q, c in enumerate(chosen) if c]) for cost, chosen in plans]))
        return out

    def encode(self, text: str | None):
        return self.encode_all([text])[0]

    def decode(self, ids: np.ndarray) -> str:
        return gather(self.byte_pool, self.byte_start[ids], self.byte_size[ids])[1:].tobytes().decode("utf-8", "surrogatepass")


def _least(values: np.ndarray, n: int) -> np.ndarray:
    """Positions of the n least values, earlier ones first among equals."""
    if len(values) <= n:
        return np.argsort(values, kind="stable")
    bound = np.partition(values, n - 1)[n - 1]
    at = np.flatnonzero(values <= bound)
    return at[np.argsort(values[at], kind="stable")][:n]


RESULT = "doc_id long, ids array<int>, scores array<double>, changes array<array<struct<word:int,ids:array<int>>>>, decoded boolean"


CHANGE = pa.list_(pa.list_(pa.struct([("word", pa.int32()), ("ids", pa.list_(pa.int32()))])))


def _encoded(encoder: Encoder, texts: list[str | None]) -> list[pa.Array]:
    """Best ids, n best scores, changes, and whether the ids decode to the text."""
    found = encoder.encode_all(texts)
    ok = [encoder.decode(ids) == (t or "") for (ids, _), t in zip(found, texts, strict=True)]
    sizes = np.r_[0, np.cumsum([len(ids) for ids, _ in found])].astype(np.int32)
    return [
        pa.ListArray.from_arrays(pa.array(sizes), pa.array(np.concatenate([ids for ids, _ in found]))),
        pa.array([[s for s, _ in f] for _, f in found], pa.list_(pa.float64())),
        pa.array([[[{"word": w, "ids": list(i)} for w, i in c] for _, c in f] for _, f in found], CHANGE), pa.array(ok),
    ]


def encode(docs: DataFrame, key: str = "doc_id", text: str = "text", n: int = N_BEST, model: str = MODEL) -> DataFrame:
    """(doc_id, ids, scores, changes, decoded) of every row: the best ids, the n best scores, what each of the n changes, and whether decoding the ids gives the text."""
    vocabulary = Vocabulary.read(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder(vocabulary, n)
        for batch in batches:
            for at in range(0, batch.num_rows, 1024):
                b = batch.slice(at, 1024)
                yield pa.RecordBatch.from_arrays([b.column(0), *_encoded(encoder, b.column(1).to_pylist())], ["doc_id", "ids", "scores", "changes", "decoded"])

    return docs.select(F.col(f"`{key}`").cast("long").alias("doc_id"), F.col(f"`{text}`").cast("string").alias("text")).mapInArrow(run, RESULT)


def with_ids(docs: DataFrame, text: str = "text", n: int = N_BEST, model: str = MODEL) -> DataFrame:
    """``docs`` with what ``encode`` gives: ``piece_ids`` and ``piece_score`` (the best segmentation), ``piece_scores`` and ``piece_changes``
    (the n best), ``piece_decoded`` (whether the ids decode to the text); a column of one of these names is replaced."""
    vocabulary = Vocabulary.read(model)
    names = ["piece_ids", "piece_score", "piece_scores", "piece_changes", "piece_decoded"]
    kept = docs.drop(*names)
    at = kept.columns.index(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder(vocabulary, n)
        for batch in batches:
            for start in range(0, batch.num_rows, 1024):
                b = batch.slice(start, 1024)
                ids, scores, changes, ok = _encoded(encoder, b.column(at).to_pylist())
                best = pa.array([s[0] if s else 0.0 for s in scores.to_pylist()], pa.float64())
                yield pa.RecordBatch.from_arrays([*b.columns, ids, best, scores, changes, ok], [*b.schema.names, *names])

    from pyspark.sql.types import ArrayType, BooleanType, DoubleType, IntegerType, StructField, StructType

    change = StructType([StructField("word", IntegerType()), StructField("ids", ArrayType(IntegerType()))])
    types = [ArrayType(IntegerType()), DoubleType(), ArrayType(DoubleType()), ArrayType(ArrayType(change)), BooleanType()]
    return kept.mapInArrow(run, StructType([*kept.schema.fields, *(StructField(c, t) for c, t in zip(names, types, strict=True))]))


def decode(encoded: DataFrame, ids: str = "ids", model: str = MODEL) -> DataFrame:
    """``encoded`` with ``decoded_text``; null ids decode to the empty text."""
    vocabulary = Vocabulary.read(model)
    at = encoded.columns.index(ids)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array([vocabulary.decode(i or []) for i in b.column(at).to_pylist()], pa.string())], [*b.schema.names, "decoded_text"])

    from pyspark.sql.types import StringType, StructField, StructType

    return encoded.mapInArrow(run, StructType([*encoded.schema.fields, StructField("decoded_text", StringType())]))
