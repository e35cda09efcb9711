"""Repeated passages by sparse suffix arrays.

Of a text's word suffixes only those are kept that start at a minimiser: the position of the least hash of ``GRAM`` words among
``reach`` neighbouring ones. Equal content selects equal positions, so the first ``reach`` positions of any passage of
``length`` words that occurs twice hold a kept suffix, the same at either place, and at least ``length - reach + 1`` words of the
passage follow it.

Sort and compare: the kept suffixes are range-sorted by a hash of their next ``length - reach + 1`` words, which stands for the order
of the words, and those whose neighbour agrees go on. Extend: each of these is extended left word by word, up to ``reach - 1``
words, and right until ``length`` words are reached; the extended matches are range-sorted again, by 128 bits of two hashes of
all their words, and neighbours that agree are repeats. Words themselves are not compared again: among 10^13 different passages,
10^-13 pairs are expected to agree in both hashes. Since every such passage is reached from the kept suffix in its first
``reach`` positions, the repeated words found are exactly those of all passages of ``length`` words or more that occur twice, in
two texts or in one.

Ranges are cut by hash and place, so a passage that a third of all documents share is spread over tasks. A task streams its
sorted rows; what it can't decide alone (its first and last rows) is settled by a table of two rows per task.

The first place of a passage in the order of (document id, text hash, position) stays, the others are repeats. Equal texts are
worked on once; copies other than the first are repeats as a whole if they have ``length`` words.

Defined cases: null texts have no words; a null id comes before all others; rows with the same id and text are one document;
texts under ``length`` words repeat nothing; an empty table gives no rows; ``spans`` returns its own columns only, ``without_repeats``
keeps all columns of its input. Texts are told apart by 64-bit hashes.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import let, small, stored, word_count

LENGTH, REACH, GRAM = 50, 40, 3
_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)
#: Hashes of so many words are remembered by a worker.
REMEMBERED = 1 << 18


class _Codes(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) >= REMEMBERED:
            self.clear()
        self[word] = code = xxhash.xxh64_intdigest(word)
        return code


class Windows:
    """Hashes of all windows of a text's words, from prefix sums modulo 2**64."""

    def __init__(self, codes: _Codes):
        self.codes, self.up, self.down = codes, np.ones(1, np.uint64), np.ones(1, np.uint64)

    def read(self, raw: bytes) -> int:
        parts = raw.split()
        self.n = n = len(parts)
        if len(self.up) <= n:
            self.up, self.down = (np.multiply.accumulate(np.r_[np.uint64(1), np.full(2 * n, b, np.uint64)]) for b in (_BASE, _INVERSE))
        self.own = own = np.fromiter(map(self.codes.__getitem__, parts), np.uint64, n)
        self.sums = np.r_[np.uint64(0), np.add.accumulate(own * self.down[:n])]
        return n

    def hashes(self, length: int, at: np.ndarray | None = None) -> np.ndarray:
        if at is None:
            at = np.arange(self.n - length + 1)
        x = (self.sums[at + length] - self.sums[at]) * self.up[at]
        x ^= x >> np.uint64(30)
        x *= np.uint64(0xBF58476D1CE4E5B9)
        x ^= x >> np.uint64(27)
        x *= np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))

    def second(self, length: int, at: np.ndarray) -> np.ndarray:
        """Another hash of the windows at the places: sums of the words' codes, each turned by its place in the window, of other bits of them."""
        codes = self.own * np.uint64(0xD6E8FEB86659FD93)
        codes ^= codes >> np.uint64(32)
        codes *= np.uint64(0xC2B2AE3D27D4EB4F)
        codes ^= codes >> np.uint64(29)
        sums = np.r_[np.uint64(0), np.add.accumulate(codes * self.up[: self.n])]
        x = (sums[at + length] - sums[at]) * self.down[at]
        x ^= x >> np.uint64(33)
        x *= np.uint64(0xFF51AFD7ED558CCD)
        return x ^ (x >> np.uint64(33))

    def minimisers(self, length: int, reach: int) -> np.ndarray:
        """Sorted kept positions of a text of at least ``length`` words."""
        grams = self.hashes(GRAM)[: self.n - length + reach]
        least = np.lib.stride_tricks.sliding_window_view(grams, reach).argmin(1)
        return np.unique(least + np.arange(len(least)))


def _kept(length: int, reach: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        win = Windows(_Codes())
        for b in small(batches):
            h, node, pos = [], [], []
            for t, k in zip(b.column(1), b.column(0).to_pylist(), strict=True):
                if win.read((t.as_py() or "").encode()) >= length:
                    at = win.minimisers(length, reach)
                    h.append(win.hashes(length - reach + 1, at))
                    node.append(np.full(len(at), k))
                    pos.append(at.astype(np.int32))
            if h:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(h).view(np.int64)), pa.array(np.concatenate(node)), pa.array(np.concatenate(pos))], ["h", "node", "pos"])

    return run


def _agreeing(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sorted (h, node, pos) -> (node, pos) of rows whose neighbour has the same h, and of the first and last key, which may go on elsewhere."""
    held: list[pa.RecordBatch] = []
    first = True

    def out(rows: list[pa.RecordBatch], last: bool) -> pa.RecordBatch:
        nonlocal first
        h, node, pos = (np.concatenate([r.column(i).to_numpy(zero_copy_only=False) for r in rows]) for i in range(3))
        fresh = np.r_[True, (h[1:] != h[:-1]) | (node[1:] != node[:-1]) | (pos[1:] != pos[:-1])]
        h, node, pos = h[fresh], node[fresh], pos[fresh]
        same = h[1:] == h[:-1]
        stay = np.r_[False, same] | np.r_[same, False]
        if first:
            stay |= h == h[0]
            first = False
        if last:
            stay |= h == h[-1]
        return pa.RecordBatch.from_arrays([pa.array(node[stay]), pa.array(pos[stay])], ["node", "pos"])

    for b in batches:  # a batch is held until the next shows whether its last key goes on
        if not b.num_rows:
            continue
        if held:
            key = held[-1].column(0)[-1]
            cut = int(np.argmax(b.column(0).to_numpy(zero_copy_only=False) != key.as_py())) if b.column(0)[-1] != key else b.num_rows
            held.append(b.slice(0, cut))
            if cut == b.num_rows and sum(x.num_rows for x in held) < 200_000:
                continue
            if cut == b.num_rows:  # one key fills everything: all its rows stay
                yield out(held, True)
                held, first = [held[-1].slice(held[-1].num_rows - 1)], True
                continue
            yield out(held, False)
            b = b.slice(cut)
        held = [b]
    if held:
        yield out(held, True)


def _extended(length: int, reach: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        win = Windows(_Codes())
        for b in small(batches):
            h, g, ords, pos = [], [], [], []
            for k, t, places in zip(*(b.column(c) for c in ("ord", "text", "places")), strict=True):
                n = win.read(t.as_py().encode())
                p = places.values.to_numpy(zero_copy_only=False)
                edge = np.zeros(n + 2, np.int32)
                np.add.at(edge, np.maximum(p - reach + 1, 0), 1)
                np.add.at(edge, np.minimum(p, n - length) + 1, -1)
                at = np.flatnonzero(np.add.accumulate(edge) > 0)
                at = at[at <= n - length]
                h.append(win.hashes(length, at))
                g.append(win.second(length, at))
                ords.append(np.full(len(at), k.as_py()))
                pos.append(at.astype(np.int32))
                if sum(map(len, h)) > 200_000 or sum(map(len, h)) and len(h) >= 1000:
                    yield _batch(h, g, ords, pos)
                    h, g, ords, pos = [], [], [], []
            if h:
                yield _batch(h, g, ords, pos)

    def _batch(h, g, ords, pos):
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate(h).view(np.int64)), pa.array(np.concatenate(g).view(np.int64)), pa.array(np.concatenate(ords)), pa.array(np.concatenate(pos))], WINDOW)

    return run


WINDOW = ["h", "g", "ord", "pos"]
#: What a task says of a row: a repeat; the first of several; the first or last row of the task, followed by its like or not; a mark
#: that the task ended with such a key, its row being known otherwise.
REPEAT, LEADS, EDGE_LEADS, EDGE, MARK = 0, 1, 2, 3, 4


def _ranked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sorted (h, g, ord, pos) -> rows that repeat or lead, and the task's first and last rows, with ``kind``."""
    before, last = None, None  # key of the row before; the last row so far, which waits for the next

    def made(rows: pa.RecordBatch, kind: np.ndarray, where: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([*rows.take(pa.array(np.flatnonzero(where))).columns, pa.array(kind[where].astype(np.int32))], [*WINDOW, "kind"])

    for b in batches:
        if not b.num_rows:
            continue
        rows = b if last is None else pa.Table.from_batches([last, b]).combine_chunks().to_batches()[0]
        h, g, ords, pos = (c.to_numpy(zero_copy_only=False) for c in rows.columns)
        like = (h[1:] == h[:-1]) & (g[1:] == g[:-1])
        fresh = np.r_[True, ~like | (ords[1:] != ords[:-1]) | (pos[1:] != pos[:-1])]
        rows, h, g = rows.take(pa.array(np.flatnonzero(fresh))), h[fresh], g[fresh]
        if len(h) < 2:
            last = rows
            continue
        like = (h[1:] == h[:-1]) & (g[1:] == g[:-1])
        follows = np.r_[before == (h[0], g[0]) if before is not None else False, like]
        led = np.r_[like, False]
        kind = np.where(follows, REPEAT, LEADS)
        where = follows | led
        if before is None:
            kind[0], where[0] = (EDGE_LEADS if led[0] else EDGE), True
        where[-1] = False
        yield made(rows, kind, where)
        before, last = (int(h[-2]), int(g[-2])), rows.slice(len(h) - 1)
    if last is not None:
        again = before is not None and before == (last.column(0)[0].as_py(), last.column(1)[0].as_py())
        yield made(last, np.array([REPEAT if again else EDGE]), np.array([True]))
        if again:  # tells the tasks after it that the key was here
            yield made(last, np.array([MARK]), np.array([True]))


def _spans(length: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kind = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))

        def joined(places) -> list[dict]:
            p = np.unique(places.values.to_numpy(zero_copy_only=False)) if len(places) else np.zeros(0, np.int32)
            if not len(p):
                return []
            cut = np.flatnonzero(np.diff(p) > length)
            return [{"start": int(a), "end": int(z) + length} for a, z in zip(p[np.r_[0, cut + 1]], p[np.r_[cut, len(p) - 1]], strict=True)]

        for b in small(batches):
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array([joined(x) for x in b.column(c)], kind) for c in ("again", "leads"))], ["node", "again", "leads"])

    return run


def _texts(docs: DataFrame, key: str, text: str) -> DataFrame:
    body = F.coalesce(F.col(f"`{text}`").cast("string"), F.lit(""))
    return docs.select(F.col(f"`{key}`").cast("long").alias("id"), body.alias("text"), F.xxhash64(body).alias("node"))


def passages(docs: DataFrame, key: str = "doc_id", text: str = "text", length: int = LENGTH, reach: int = REACH) -> DataFrame:
    """(node, again, leads): by text hash, the spans of words that repeat an earlier place and those that later places repeat."""
    texts = _texts(docs, key, text)
    kept = stored(texts.select("node", "text").mapInArrow(_kept(length, reach), "h long, node long, pos int"), "suffixes")
    alike = kept.repartitionByRange("h", "node", "pos").sortWithinPartitions("h", "node", "pos").mapInArrow(_agreeing, "node long, pos int")
    least = texts.groupBy(F.col("node").alias("n")).agg(F.min(F.struct("id")).alias("least"))
    places = stored(alike.groupBy(F.col("node").alias("n")).agg(F.collect_set("pos").alias("places")).join(least, "n"), "places")
    # a number of each text in the order of (id, text hash)
    by_id = [F.col("id").asc_nulls_first(), "n"]
    order = stored(places.select(F.col("least.id").alias("id"), "n").repartitionByRange(*by_id).sortWithinPartitions(*by_id).select("n", F.monotonically_increasing_id().alias("ord")), "order")
    numbered = places.join(order, "n")
    owners = texts.join(numbered, (F.col("node") == F.col("n")) & F.struct("id").eqNullSafe(F.col("least"))).select("ord", "text", "places")
    extended = stored(owners.mapInArrow(_extended(length, reach), "h long, g long, ord long, pos int"), "extended")
    ranked = stored(extended.repartitionByRange(*WINDOW).sortWithinPartitions(*WINDOW).mapInArrow(_ranked, "h long, g long, ord long, pos int, kind int"), "ranked")
    edges = ranked.where(F.col("kind") >= EDGE_LEADS).withColumn("place", F.struct("ord", "pos"))
    first = edges.groupBy(F.col("h").alias("k"), F.col("g").alias("k2")).agg(F.min("place").alias("first"), F.countDistinct("place").alias("edges"))
    settled = edges.where(F.col("kind") != MARK).join(first, (F.col("h") == F.col("k")) & (F.col("g") == F.col("k2"))).withColumn(
        "kind", F.when(F.col("place") > F.col("first"), F.lit(REPEAT)).when((F.col("kind") == EDGE_LEADS) | (F.col("edges") > 1), F.lit(LEADS)).otherwise(F.lit(EDGE)))
    decided = ranked.where(F.col("kind") < EDGE_LEADS).select("ord", "pos", "kind").union(settled.where(F.col("kind") < EDGE_LEADS).select("ord", "pos", "kind"))
    by_text = decided.groupBy("ord").agg(*(F.collect_list(F.when(F.col("kind") == k, F.col("pos"))).alias(n) for k, n in ((REPEAT, "again"), (LEADS, "leads"))))
    named = by_text.join(order, "ord").select(F.col("n").alias("node"), "again", "leads")
    span = "array<struct<start:int,end:int>>"
    return named.mapInArrow(_spans(length), f"node long, again {span}, leads {span}")


def _with_spans(docs: DataFrame, key: str, text: str, length: int, reach: int) -> DataFrame:
    """``docs`` with ``__again`` and ``__leads``; a copy of an earlier text of ``length`` words repeats as a whole."""
    found = stored(passages(docs, key, text, length, reach), "passages").withColumnRenamed("node", "__node")
    texts = _texts(docs, key, text)
    copies = texts.groupBy(F.col("node").alias("__copied")).agg(F.min(F.struct("id")).alias("__least"), F.count("*").alias("__n")).where("__n > 1").drop("__n")
    body = F.coalesce(F.col(f"`{text}`").cast("string"), F.lit(""))
    facts = copies.join(
        found.select("__node", F.col("again").alias("__again"), F.col("leads").alias("__leads")), F.col("__copied") == F.col("__node"), "full"
    ).select(F.coalesce("__node", "__copied").alias("__node"), "__least", "__again", "__leads")
    marked = docs.withColumn("__at", F.xxhash64(body)).join(facts, F.col("__at") == F.col("__node"), "left")
    size = let(body, word_count)
    copy = F.col("__least").isNotNull() & ~F.col("__least.id").eqNullSafe(F.col(f"`{key}`").cast("long"))
    whole = F.array(F.struct(F.lit(0).alias("start"), size.cast("int").alias("end")))
    none = F.array().cast("array<struct<start:int,end:int>>")
    again = F.when(copy, F.when(size >= length, whole).otherwise(none)).otherwise(F.coalesce("__again", none))
    # of the first of several copies all that does not itself repeat an earlier text stays for the others
    leads = F.when(copy, none).when(F.col("__least").isNotNull() & (size >= length), _between(F.coalesce("__again", none), size)).otherwise(F.coalesce("__leads", none))
    return marked.withColumn("__a", again).withColumn("__l", leads).drop("__at", "__node", "__least", "__again", "__leads")


def _between(spans: Column, size: Column) -> Column:
    """The spans of 0..size that the sorted spans leave out."""
    edge = lambda i: F.struct(
        F.when(i == 0, F.lit(0)).otherwise(F.get(spans, i - 1)["end"]).alias("start"), F.coalesce(F.get(spans, i)["start"], size.cast("int")).alias("end"))
    return F.filter(F.transform(F.sequence(F.lit(0), F.size(spans)), edge), lambda s: s["start"] < s["end"])


def spans(docs: DataFrame, key: str = "doc_id", text: str = "text", length: int = LENGTH, reach: int = REACH) -> DataFrame:
    """A row per document and span of repeated words: doc_id, start_word, end_word, first (true: the place that stays)."""
    marked = _with_spans(docs.select(F.col(f"`{key}`").alias("doc_id"), F.col(f"`{text}`").alias("text")), "doc_id", "text", length, reach)
    both = F.concat(*(F.transform(F.col(c), _flag(f)) for c, f in (("__a", False), ("__l", True))))
    return marked.select("doc_id", F.explode(both).alias("s")).select("doc_id", F.col("s.start").alias("start_word"), F.col("s.end").alias("end_word"), "s.first")


def _flag(first: bool):
    return lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), F.lit(first).alias("first"))


def cut(raw: bytes, gone: list[tuple[int, int]]) -> bytes:
    """``raw`` without the words of the given spans, each with the space that follows it."""
    blank = np.zeros(256, bool)
    blank[[32, *range(9, 14)]] = True
    word = ~blank[np.frombuffer(raw, np.uint8)]
    starts = np.flatnonzero(word & ~np.r_[False, word[:-1]])
    ends = np.r_[starts[1:], len(raw)]
    stay = np.ones(len(raw), bool)
    for a, z in gone:
        stay[starts[a] : ends[z - 1]] = False
    return np.frombuffer(raw, np.uint8)[stay].tobytes()


def without_repeats(docs: DataFrame, key: str = "doc_id", text: str = "text", length: int = LENGTH, reach: int = REACH, chars: str | None = "n_chars") -> DataFrame:
    """``docs`` with repeated words cut out of the text, and ``chars`` counted anew; documents of which no word is left go."""
    marked = _with_spans(docs, key, text, length, reach).drop("__l")
    names = docs.columns
    at, count = names.index(text), names.index(chars) if chars in names else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in small(batches):
            gone = b.column(len(names)).to_pylist()
            texts = b.column(at).to_pylist()
            new = [cut(t.encode(), [(s["start"], s["end"]) for s in g]).decode() if g else t for t, g in zip(texts, gone, strict=True)]
            stay = pa.array([not g or bool(t.encode().split()) for t, g in zip(new, gone, strict=True)])
            columns = list(b.columns[: len(names)])
            columns[at] = pa.array(new, columns[at].type)
            if count is not None:
                own = columns[count].to_pylist()
                columns[count] = pa.array([len(t) if g else n for t, g, n in zip(new, gone, own, strict=True)], columns[count].type)
            yield pa.RecordBatch.from_arrays(columns, names).filter(stay)

    return marked.select(*(F.col(f"`{c}`") for c in names), "__a").mapInArrow(run, docs.schema)
