"""The pair relation as bit words: a row per first node, a bit per second node, rounds on arrays instead of joins of pairs.

First nodes that start with the same pairs and lead to the same nodes have the same pairs in every round, and so have second nodes that
start alike and are led to alike: each such class is one row or one column. Columns that no edge of IP connects do not meet, so they are
spread over tasks, each with the rows that edges or starts connect with them. Columns that belong together and are too many for a task
are cut into blocks of rows and columns: a hop over DP takes stripes of columns, one over IP stripes of rows, with a shuffle of the blocks
between them. Every round still brings all pairs that the method's join brings, and their number is counted.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from steadyhop.durable import new_path, stored

from .counting import reach
from .packed import PACKED_EDGES, TooLarge, gather, numbers
from .sets import NODE, Metrics, Through, among, edge_tables, kept as written

#: Bytes of one task's pairs; a task holds some four times as much.
WORD_BYTES = 128 << 20
REFINEMENTS = 64
#: Columns of a part at least, and parts at most, where there are enough columns.
PART_BITS, PARTS = 512, 64
#: Bits of a stripe of blocks.
STRIPE_BITS = 1 << 28
#: Edges that one process numbers and sends to the tasks.
PAIR_EDGES = 4 * PACKED_EDGES
Pairs = tuple[np.ndarray, np.ndarray]


def _sets(group: np.ndarray, value: np.ndarray, n: int) -> list[bytes]:
    """For each of n groups the set of its values, as bytes."""
    width = int(value.max(initial=0)) + 1
    both = np.unique(group.astype(np.int64) * width + value)
    ends = np.searchsorted(both // width, np.arange(n + 1)) * 8
    buf = (both % width).tobytes()
    return [buf[a:z] for a, z in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True)]


def _ids(keys) -> tuple[np.ndarray, int]:
    known: dict = {}
    return np.array([known.setdefault(k, len(known)) for k in keys], np.int64), len(known)


@dataclass
class Edges:
    """Numbered edges: plain ones, and those through a middle that all its sources share with all its targets."""

    plain: Pairs
    into: Pairs
    out: Pairs
    middles: int

    def turned(self) -> Edges:
        return Edges(self.plain[::-1], self.out[::-1], self.into[::-1], self.middles)

    def kept(self, keep: np.ndarray, to: np.ndarray) -> Edges:
        """Edges among the nodes kept, these numbered anew, once each."""
        def cut(a, b, a_node, b_node):
            ok = (keep[a] if a_node else True) & (keep[b] if b_node else True) & np.ones(len(a), bool)
            x, y = (to[a[ok]] if a_node else a[ok]), (to[b[ok]] if b_node else b[ok])
            width = int(y.max(initial=0)) + 1
            both = np.unique(x.astype(np.int64) * width + y)
            return both // width, both % width

        return Edges(cut(*self.plain, True, True), cut(*self.into, True, False), cut(*self.out, False, True), self.middles)

    def reach(self, front: np.ndarray) -> np.ndarray:
        seen, met = front.copy(), np.zeros(self.middles, bool)
        while front.any():
            new = np.zeros_like(seen)
            new[self.plain[1][front[self.plain[0]]]] = True
            mid = np.zeros_like(met)
            mid[self.into[1][front[self.into[0]]]] = True
            mid &= ~met
            met |= mid
            new[self.out[1][mid[self.out[0]]]] = True
            front = new & ~seen
            seen |= front
        return seen

    def classes(self, start: list[bytes]) -> tuple[np.ndarray, int]:
        """Class of each node: nodes of one have equal starts, and lead to the same classes."""
        n = len(start)
        own, count = np.zeros(n, np.int64), 0
        for _ in range(REFINEMENTS):
            mids = _ids(_sets(self.out[0], own[self.out[1]], self.middles))[0]
            new, found = _ids(zip(start, _sets(self.plain[0], own[self.plain[1]], n), _sets(self.into[0], mids[self.into[1]], n), strict=True))
            if found in (count, n):
                return new, found
            own, count = new, found
        return np.arange(n), n

    def gather(self, m: np.ndarray, n: int | None = None) -> np.ndarray:
        """Each of n nodes' rows becomes the OR of the rows it leads to."""
        n = len(m) if n is None else n
        out = _or_rows(m, *self.plain, n)
        if self.middles:
            out |= _or_rows(_or_rows(m, *self.out, self.middles), *self.into, n)
        return out

    def onto(self, live: np.ndarray, to: np.ndarray) -> tuple[np.ndarray, Edges]:
        """The nodes that lead to live ones, and their edges, live nodes numbered by ``to`` and these in order."""
        ok, out = live[self.plain[1]], live[self.out[1]]
        mid = np.zeros(self.middles, bool)
        mid[self.out[0][out]] = True
        into = mid[self.into[1]]
        nodes, at = np.unique(np.concatenate([self.plain[0][ok], self.into[0][into]]), return_inverse=True)
        first = int(ok.sum())
        return nodes, Edges((at[:first], to[self.plain[1][ok]]), (at[first:], self.into[1][into]), (self.out[0][out], to[self.out[1][out]]), self.middles)


def _or_rows(m: np.ndarray, group: np.ndarray, member: np.ndarray, n: int, chunk: int = 1 << 25) -> np.ndarray:
    """(n, bytes): OR of the members' rows of each group; ``group`` ascends, rows are whole words of 64 bits."""
    out = np.zeros((n, m.shape[1]), m.dtype)
    words, into = m.view(np.uint64), out.view(np.uint64)
    live = words.any(1)[member]
    if not live.all():
        group, member = group[live], member[live]
    at, step, narrow = 0, max(1, chunk // max(1, m.shape[1])), m.shape[1] <= 128
    while at < len(group):
        z = min(len(group), at + step)
        first = np.concatenate([[0], np.flatnonzero(group[at + 1 : z] != group[at : z - 1]) + 1])
        named, of = group[at:z][first], member[at:z]
        if narrow:  # word by word, which is faster where rows have few
            for k in range(words.shape[1]):
                into[named, k] |= np.bitwise_or.reduceat(words[of, k], first)
        else:
            into[named] |= np.bitwise_or.reduceat(words[of], first, axis=0)
        at = z
    return out


def _bytes(bits: int) -> int:
    return -(-bits // 64) * 8


def _turned(m: np.ndarray, cols: int, chunk: int = 1 << 22) -> np.ndarray:
    """The bit matrix with rows and columns exchanged, eight by eight bits at a time."""
    rows, width = m.shape
    out = np.zeros((width * 8, _bytes(rows)), np.uint8)
    step = max(8, chunk // max(1, width) // 8 * 8)
    for a in range(0, rows, step):
        part = m[a : a + step]
        if len(part) % 8:
            part = np.concatenate([part, np.zeros((-len(part) % 8, width), np.uint8)])
        x = np.ascontiguousarray(part.reshape(-1, 8, width).transpose(2, 0, 1)).view(">u8")[:, :, 0].astype(np.uint64)
        for shift, mask in ((7, 0x00AA00AA00AA00AA), (14, 0x0000CCCC0000CCCC), (28, 0x00000000F0F0F0F0)):
            t = (x ^ (x >> np.uint64(shift))) & np.uint64(mask)
            x ^= t ^ (t << np.uint64(shift))
        eight = x.astype(">u8").view(np.uint8).reshape(width, -1, 8)
        out.reshape(width, 8, -1)[:, :, a // 8 : a // 8 + eight.shape[1]] = eight.transpose(0, 2, 1)
    return out[:cols]


def _weights(size: np.ndarray) -> list[tuple[int, np.ndarray]]:
    """Sizes as binary numbers: for each digit its value and the bits of those that have it, in words of 64."""
    out = []
    for b in range(int(size.max(initial=0)).bit_length()):
        has = np.zeros(_bytes(len(size)), np.uint8)
        bits = np.packbits(size >> b & 1 > 0)
        has[: len(bits)] = bits
        out.append((1 << b, has.view(np.uint64)))
    return out


def _count(m: np.ndarray, of_row: np.ndarray, weights: list[tuple[int, np.ndarray]], chunk: int = 1 << 20) -> int:
    """How many pairs of nodes the bits of the matrix stand for."""
    total, step = 0, max(1, chunk // max(1, m.shape[1]))
    words = m.view(np.uint64)
    for a in range(0, len(m), step):
        for w, has in weights:
            total += w * int(np.bitwise_count(words[a : a + step] & has).sum(1, dtype=np.int64) @ of_row[a : a + step])
    return total


def _linked(n: int, links: list[Pairs]) -> np.ndarray:
    """For each of n things the least of those that links connect with it."""
    label = np.arange(n)
    while True:
        before = label.copy()
        for a, b in links:
            low = np.minimum(label[a], label[b])
            np.minimum.at(label, a, low)
            np.minimum.at(label, b, low)
        label = label[label]
        if np.array_equal(before, label):
            return label


def _links(edges: Edges, at: int, mid: int) -> list[Pairs]:
    """Edges as links, nodes counted from ``at`` and middles from ``mid``."""
    return [(edges.plain[0] + at, edges.plain[1] + at), (edges.into[0] + at, edges.into[1] + mid), (edges.out[0] + mid, edges.out[1] + at)]


class PairWords:
    """Pairs over classes of rows and of columns, and the rounds that bring them."""

    def __init__(self, dp: Edges, ip: Edges, start: Pairs, nodes: int):
        x, y = start
        self.row, self.rows, self.dp = _side(dp, x, y, nodes)
        self.col, self.cols, self.ip = _side(ip.turned(), y, x, nodes)  # ip: led-to -> leading
        self.start = np.unique(self.row[x] * np.int64(max(self.cols, 1)) + self.col[y]) if len(x) else np.zeros(0, np.int64)
        self.row_size = np.bincount(self.row[self.row >= 0], minlength=self.rows)
        self.col_size = np.bincount(self.col[self.col >= 0], minlength=self.cols)
        r, c = self.starts()
        whole = self.rows + self.cols
        label = _linked(whole + self.dp.middles + self.ip.middles, [(r, c + self.rows)] + _links(self.dp, 0, whole) + _links(self.ip, self.rows, whole + self.dp.middles))
        self.row_block, self.col_block = label[: self.rows], label[self.rows : whole]

    def starts(self) -> Pairs:
        return self.start // max(self.cols, 1), self.start % max(self.cols, 1)

    def parts(self, bits: int) -> list[np.ndarray]:
        """Columns in groups that IP does not connect, of some ``bits`` pairs each where they can be had."""
        label = _linked(self.cols + self.ip.middles, _links(self.ip, 0, self.cols))[: self.cols]
        order = np.lexsort((label, self.col_block))
        ends = np.flatnonzero(np.append(np.diff(label[order]) != 0, True)) + 1
        height = np.bincount(self.row_block, minlength=self.rows + self.cols)
        most, out, begin, at, rows, block = max(PART_BITS, self.cols // PARTS), [], 0, 0, 0, -1
        for end, own in zip(ends.tolist(), self.col_block[order[ends - 1]].tolist(), strict=True):
            more = 0 if own == block else int(height[own])
            if at > begin and (end - begin > most or (rows + more) * (end - begin) > bits):
                out.append(np.sort(order[begin:at]))
                begin, rows, more = at, 0, int(height[own])
            rows, at, block = rows + more, end, own
        return [*out, np.sort(order[begin:at])] if at > begin else out

    def rows_of(self, cols: np.ndarray) -> np.ndarray:
        """Which rows can come to hold pairs of these columns."""
        own = np.zeros(self.rows + self.cols, bool)
        own[self.col_block[cols]] = True
        return own[self.row_block]

    def bits(self, cols: np.ndarray) -> int:
        return len(cols) * int(self.rows_of(cols).sum())

    def among(self, cols: np.ndarray) -> tuple[np.ndarray, Edges, Edges, Pairs]:
        """Rows of these columns, and the edges and starts of both, numbered among them."""
        near, keep = self.rows_of(cols), np.zeros(self.cols, bool)
        keep[cols] = True
        to_row, to = np.cumsum(near) - 1, np.cumsum(keep) - 1
        r, c = self.starts()
        dp = self.dp if near.all() else self.dp.kept(near, to_row)
        return np.flatnonzero(near), dp, self.ip.kept(keep, to), (to_row[r[keep[c]]], to[c[keep[c]]])

    def run(self, cols: np.ndarray, naive: bool = False) -> tuple[np.ndarray, np.ndarray, list[int]]:
        """The rows of these columns, their pairs, a bit word a column, and how many each round brings, the last none."""
        rows, dp, ip, (r, c) = self.among(cols)
        weights, n = _weights(self.row_size[rows]), len(rows)
        pairs = np.zeros((len(cols), _bytes(n)), np.uint8)
        np.bitwise_or.at(pairs, (c, r // 8), (128 >> r % 8).astype(np.uint8))
        at = np.flatnonzero(pairs.any(1))
        delta, brought = pairs[at], [_count(pairs, self.col_size[cols], weights)]
        while brought[-1]:
            live = np.zeros(len(cols), bool)
            live[at] = True
            led, edges = ip.onto(live, np.cumsum(live) - 1)
            if not len(led):
                brought.append(0)
                break
            moved = _turned(edges.gather(pairs[at] if naive else delta, len(led)), n)
            new = _turned(dp.gather(moved), len(led)) & ~pairs[led]
            pairs[led] |= new
            brought.append(_count(new, self.col_size[cols[led]], weights))
            some = new.any(1)
            at, delta = (np.flatnonzero(pairs.any(1)), new) if naive else (led[some], new[some])
        return rows, pairs, brought


def _side(edges: Edges, at: np.ndarray, partner: np.ndarray, nodes: int) -> tuple[np.ndarray, int, Edges]:
    """Class of each node that can come to hold a pair (-1 of others), their number, and the edges between classes."""
    start = np.zeros(nodes, bool)
    start[at] = True
    keep = edges.turned().reach(start)
    to = np.cumsum(keep) - 1
    own, count = edges.kept(keep, to).classes([k for k, ok in zip(_sets(at, partner, nodes), keep.tolist(), strict=True) if ok])
    number = np.full(nodes, -1, np.int64)
    number[keep] = own
    return number, count, edges.kept(keep, number)


def _edges(found: dict[str, Pairs], middles: int) -> Edges:
    none = (np.zeros(0, np.int64), np.zeros(0, np.int64))
    return Edges(found["plain"], found.get("into", none), found.get("out", none), middles)


def closure(start: DataFrame, dp: DataFrame | Through, ip: DataFrame | Through, keep: DataFrame, metrics: Metrics, naive: bool = False, limit: int = PAIR_EDGES) -> DataFrame:
    """(x, y) of the pairs that follow from ``start`` (x, y), of those x that ``keep`` (x) holds; ``TooLarge`` where edges or stripes do not fit."""
    spark = start.sparkSession
    if _edge_count(dp) + _edge_count(ip) > min(limit, PACKED_EDGES):
        # edges of IP that nothing leads to from a start bring no pair: the others are all that is gathered
        ip = written(among(ip, reach(start.select(F.col("y").alias(NODE)).distinct(), ip)), "pair-ip")
    names, found, middles = numbers(gather({"start": start.toDF("src", "dst"), "dp": dp, "ip": ip}, limit))
    words = PairWords(_edges(found["dp"], middles["dp"]), _edges(found["ip"], middles["ip"]), found["start"]["plain"], len(names))
    del found
    parts, wide = [], []
    for p in words.parts(WORD_BYTES * 4):
        (wide if words.bits(p) > WORD_BYTES * 8 else parts).append(p)
    wanted = np.array([n for n in numbers_of(names, [r[0] for r in keep.distinct().collect()]) if n is not None and words.row[n] >= 0], np.int64)
    sent = spark.sparkContext.broadcast((words, parts, names, wanted))
    kind = pa.schema([pa.field("x", _arrow_type(names)), pa.field("y", _arrow_type(names)), pa.field("round", pa.int32()), pa.field("n", pa.int64())])

    def solve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w, own, name, wanted = sent.value
        for b in batches:
            for p in b.column(0).to_pylist():
                rows, pairs, brought = w.run(own[p], naive)
                yield pa.RecordBatch.from_arrays([pa.nulls(len(brought), kind.field(0).type), pa.nulls(len(brought), kind.field(1).type), pa.array(range(len(brought)), pa.int32()), pa.array(brought, pa.int64())], schema=kind)
                nodes = np.flatnonzero(np.isin(w.col, own[p]))
                place, members = np.searchsorted(own[p], w.col[nodes]), {}
                for n in wanted[np.isin(w.row[wanted], rows)].tolist():
                    k = int(np.searchsorted(rows, w.row[n]))
                    if k not in members:
                        members[k] = pa.array(name[nodes[(pairs[:, k // 8] >> (7 - k % 8) & 1)[place].astype(bool)]], kind.field(1).type)
                    yield from _batches(name[n], members[k], kind)

    of = start.schema[0].dataType.simpleString()
    tasks = spark.range(0, len(parts), 1, max(1, len(parts)))
    out, _ = stored(tasks.mapInArrow(solve, f"x {of}, y {of}, round int, n long"), "pair-words")
    told = {r["round"]: r["n"] for r in out.where("round is not null").groupBy("round").agg(F.sum("n").alias("n")).collect()}
    out = out.where("round is null").select("x", "y")
    for cols in wide:
        more, brought = Blocks(spark, words, cols).pairs(naive, names, wanted, of)
        out = out.union(more)
        told = {k: told.get(k, 0) + brought.get(k, 0) for k in {*told, *brought}}
    for k in range(1, max(told, default=0) + 1):
        metrics.add("rounds")
        metrics.step("pairs", k, told[k])
    metrics.put("pairs", sum(told.values()))
    return out


def _edge_count(edges: DataFrame | Through) -> int:
    return sum(t.count() for t in edge_tables(edges).values())


def _batches(x, ys: pa.Array, kind: pa.Schema) -> Iterator[pa.RecordBatch]:
    for a in range(0, len(ys), 100_000):
        part = ys.slice(a, 100_000)
        nulls = [pa.nulls(len(part), f.type) for f in list(kind)[2:]]
        yield pa.RecordBatch.from_arrays([pa.array([x] * len(part), kind.field(0).type), part, *nulls], schema=kind)


class Blocks:
    """Pairs of columns that IP connects and one task cannot take, in blocks (i, j) of rows and columns; blocks without a pair are not kept."""

    KIND = "i int, j int, bits binary, n long"

    def __init__(self, spark, words: PairWords, cols: np.ndarray):
        self.spark, self.cols = spark, cols
        self.rows, dp, ip, self.start = words.among(cols)
        r, c = len(self.rows), len(cols)
        self.high, self.wide = (max(64, STRIPE_BITS // n // 64 * 64) for n in (c, r))
        if 64 * max(r, c) > STRIPE_BITS:
            raise TooLarge(f"{r} rows of {c} bits; a stripe takes {STRIPE_BITS} pairs")
        self.high, self.wide = min(self.high, -(-r // 64) * 64), min(self.wide, -(-c // 64) * 64)
        self.of_row, self.of_col, self.col, self.row = words.row_size[self.rows], words.col_size[cols], words.col, words.row
        self.sent = spark.sparkContext.broadcast((dp, ip, r, c, self.of_row, self.of_col))

    def _first(self) -> DataFrame:
        r, c = self.start
        i, j = r // self.high, c // self.wide
        rows = []
        for k in np.unique(i * (len(self.cols) + 1) + j).tolist():
            a, z = divmod(k, len(self.cols) + 1)
            ok = (i == a) & (j == z)
            rows.append((a, z, (r[ok] % self.high).astype("<i4").tobytes(), (c[ok] % self.wide).astype("<i4").tobytes()))
        return self.spark.createDataFrame(rows, "i int, j int, r binary, c binary")

    def _round(self, from_: DataFrame, known: DataFrame) -> DataFrame:
        """What follows in one round and is not known: over DP by stripes of columns, then over IP by stripes of rows."""
        high, wide, sent = self.high, self.wide, self.sent

        def down(t: pa.Table) -> pa.Table:
            dp, _, r, _, _, _ = sent.value
            m = np.zeros((r, wide // 8), np.uint8)
            for i, bits in zip(t["i"].to_pylist(), t["bits"], strict=True):
                m[i * high : (i + 1) * high] |= _bits(bits.as_buffer()).reshape(-1, wide // 8)
            m, j = dp.gather(m), t["j"][0].as_py()
            found = [(i, m[i * high : (i + 1) * high]) for i in range(-(-r // high))]
            return _table([(i, j, b, None) for i, b in found if b.any()])

        def up(key: tuple, t: pa.Table, old: pa.Table) -> pa.Table:
            _, ip, r, c, of_row, of_col = sent.value
            i = key[0].as_py()
            n, width = min(high, r - i * high), -(-c // wide) * wide // 8
            if not len(t):
                return _table([])
            both = []
            for own in (t, old):
                m = np.zeros((n, width), np.uint8)
                for j, bits in zip(own["j"].to_pylist(), own["bits"], strict=True):
                    m[:, j * wide // 8 : (j + 1) * wide // 8] |= _bits(bits.as_buffer()).reshape(n, -1)
                both.append(m)
            new, seen = both
            new = _turned(ip.gather(_turned(new, c)), n)
            new &= ~seen[:, : new.shape[1]]
            seen[:] = 0
            seen[:, : new.shape[1]] = new
            parts = []
            for j in range(-(-c // wide)):
                b = np.ascontiguousarray(seen[:, j * wide // 8 : (j + 1) * wide // 8])
                if b.any():
                    size = np.zeros(wide, np.int64)
                    size[: len(of_col[j * wide : (j + 1) * wide])] = of_col[j * wide : (j + 1) * wide]
                    parts.append((i, j, b, _count(b, of_row[i * high : i * high + n], _weights(size))))
            return _table(parts)

        rows, cols = -(-len(self.rows) // high), -(-len(self.cols) // wide)
        moved = from_.repartition(cols, "j").groupBy("j").applyInArrow(down, self.KIND).repartition(rows, "i")
        return moved.groupBy("i").cogroup(known.repartition(rows, "i").groupBy("i")).applyInArrow(up, self.KIND)

    def pairs(self, naive: bool, names: np.ndarray, wanted: np.ndarray, of: str) -> tuple[DataFrame, dict[int, int]]:
        """(x, y) of the nodes wanted, and how many pairs each round brings, the last none."""
        high, wide, sent, spark = self.high, self.wide, self.sent, self.spark
        base = new_path(spark, "pair-blocks")

        def begin(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            _, _, r, _, of_row, of_col = sent.value
            for b in batches:
                for i, j, x, y in zip(*(c.to_pylist() for c in b.columns), strict=True):
                    x, y = np.frombuffer(x, "<i4"), np.frombuffer(y, "<i4")
                    m = np.zeros((min(high, r - i * high), wide // 8), np.uint8)
                    np.bitwise_or.at(m, (x, y // 8), (128 >> y % 8).astype(np.uint8))
                    yield from _table([(i, j, m, int(of_row[x + i * high] @ of_col[y + j * wide]))]).to_batches()

        delta, facts = stored(self._first().mapInArrow(begin, self.KIND), "pair-blocks", f"{base}/round=0", pairs=F.sum("n"))
        brought, k = {0: facts["pairs"] or 0}, 0
        while brought[k]:
            known = spark.read.schema(self.KIND).parquet(*(f"{base}/round={x}" for x in range(k + 1)))
            k += 1
            delta, facts = stored(self._round(known if naive else delta, known), "pair-blocks", f"{base}/round={k}", pairs=F.sum("n"))
            brought[k] = facts["pairs"] or 0
            spark._jvm.System.gc()  # the shuffle files of a round go when the driver's JVM finds that nothing names them
        place = np.full(len(self.row), -1)
        place[wanted] = np.searchsorted(self.rows, self.row[wanted])
        ok = wanted[np.isin(self.row[wanted], self.rows)]
        stripes = np.unique(place[ok] // high).tolist()
        at = np.searchsorted(self.cols, self.col)
        at[(self.col < 0) | (at == len(self.cols))] = -1
        at[at >= 0] = np.where(self.cols[at[at >= 0]] == self.col[at >= 0], at[at >= 0], -1)
        order = np.argsort(at, kind="stable")
        told = spark.sparkContext.broadcast((names, ok, place[ok], order, np.searchsorted(at[order], np.arange(len(self.cols) + 1))))
        kind = pa.schema([pa.field("x", _arrow_type(names)), pa.field("y", _arrow_type(names))])

        def tell(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            name, nodes, row, order, first = told.value
            for b in batches:
                for i, j, bits in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), strict=True):
                    m = _bits(bits.as_buffer()).reshape(-1, wide // 8)
                    own = np.flatnonzero(row // high == i)
                    for n, k in zip(nodes[own].tolist(), (row[own] % high).tolist(), strict=True):
                        cols = np.flatnonzero(np.unpackbits(m[k])) + j * wide
                        ys = np.concatenate([order[first[c] : first[c + 1]] for c in cols.tolist()] or [np.zeros(0, np.int64)])
                        yield from _batches(name[n], pa.array(name[ys], kind.field(1).type), kind)

        known = spark.read.schema(self.KIND).parquet(*(f"{base}/round={x}" for x in range(k + 1)))
        known = known.where(F.col("i").isin(stripes)) if len(stripes) < 1000 else known
        out, _ = stored(known.mapInArrow(tell, f"x {of}, y {of}"), "pair-words")
        return out, brought


def _bits(block) -> np.ndarray:
    return np.frombuffer(zlib.decompress(block), np.uint8)


def _table(blocks: list[tuple]) -> pa.Table:
    i, j, bits, n = zip(*blocks, strict=True) if blocks else ((), (), (), ())
    kind = pa.schema([pa.field("i", pa.int32()), pa.field("j", pa.int32()), pa.field("bits", pa.binary()), pa.field("n", pa.int64())])
    return pa.table([pa.array(i, pa.int32()), pa.array(j, pa.int32()), pa.array([zlib.compress(np.ascontiguousarray(b), 1) for b in bits], pa.binary()), pa.array(n, pa.int64())], schema=kind)


def numbers_of(names: np.ndarray, wanted: list) -> list[int | None]:
    """The number of each name, None where there is none."""
    out = []
    for v in wanted:
        k = int(np.searchsorted(names, v)) if len(names) and v is not None else len(names)
        out.append(k if k < len(names) and names[k] == v else None)
    return out


def _arrow_type(names: np.ndarray) -> pa.DataType:
    return pa.string() if names.dtype == object else pa.int64() if names.dtype == np.int64 else pa.from_numpy_dtype(names.dtype)

