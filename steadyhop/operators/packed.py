"""The packed tier: when the edges are few enough to go to every task, one task solves its queries on arrays, without a shuffle per round.

Sources are spread over tasks, the edges are sent once. ``PACKED_EDGES`` bounds them, and it is checked before anything is gathered.
Levels are kept as bit words or as node numbers, whichever is shorter, and ``LEVEL_BYTES`` bounds what a source's levels take.
"""

from __future__ import annotations

import hashlib
import heapq
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .sets import NODE, BudgetExceeded, Metrics, Result, Through, Triple, edge_tables

PACKED_EDGES = 4_000_000
ROUNDS = 20_000
LEVEL_BYTES = 1 << 30


class TooLarge(ValueError):
    """The relations are over the bound of the packed tier."""


class Sets:
    """Sets of nodes, each as bit words or as numbers, whichever takes less; ``words`` counts the words of 64 bits compared."""

    def __init__(self, n: int):
        self.n, self.kept, self.sizes, self.bytes, self.words, self.by_digest = n, [], [], 0, 0, {}

    def add(self, front: np.ndarray) -> None:
        at = np.flatnonzero(front).astype(np.int32)
        bits = at.nbytes > self.n // 8
        own = np.packbits(front) if bits else at
        self.kept.append((bits, own))
        self.sizes.append(len(at))
        self.bytes += own.nbytes + 64
        if self.bytes > LEVEL_BYTES:
            raise BudgetExceeded(f"{len(self.kept)} levels take over {LEVEL_BYTES} bytes")

    def __len__(self) -> int:
        return len(self.kept)

    def __getitem__(self, k: int) -> np.ndarray:
        bits, own = self.kept[k]
        if bits:
            return np.unpackbits(own, count=self.n).astype(bool)
        out = np.zeros(self.n, bool)
        out[own] = True
        return out

    def find(self, front: np.ndarray) -> int | None:
        """The place of an equal set, confirmed word by word; if there is none, the set's own is remembered as the next."""
        words = np.packbits(front)
        self.words += -(-self.n // 64)
        for k in self.by_digest.setdefault(hashlib.blake2b(words.tobytes(), digest_size=16).digest(), []):
            self.words += -(-self.n // 64)
            if np.array_equal(np.packbits(self[k]), words):
                return k
        self.by_digest[hashlib.blake2b(words.tobytes(), digest_size=16).digest()].append(len(self))
        return None


class Adjacency:
    """Edges sorted by source; a hop marks the targets of all marked sources. Edges through a middle are kept as two halves."""

    def __init__(self, src: np.ndarray, dst: np.ndarray, n: int, into: Adjacency | None = None, out: Adjacency | None = None):
        order = np.argsort(src, kind="stable")
        self.src, self.dst, self.n = src[order], dst[order], n
        self.first = np.searchsorted(self.src, np.arange(n + 1))
        self.halves = (into, out) if into is not None and out is not None and len(into.src) and len(out.src) else None
        self.units: Units | None = None  # once they are asked for

    def hop(self, front: np.ndarray, size: int | None = None) -> np.ndarray:
        out = np.zeros(size or self.n, bool)
        at = np.flatnonzero(front)
        if len(at) * 8 < len(front):  # few nodes: their own edges only
            out[self.dst[self.places(at)]] = True
        else:
            out[self.dst[front[self.src]]] = True
        if self.halves:
            into, leave = self.halves
            out |= leave.hop(into.hop(front, leave.n), self.n)
        return out

    def places(self, at: np.ndarray) -> np.ndarray:
        """Where the edges of these nodes stand."""
        count = self.first[at + 1] - self.first[at]
        return np.repeat(self.first[at] - np.cumsum(count) + count, count) + np.arange(count.sum())

    def out(self, v: int) -> np.ndarray:
        return self.dst[self.first[v] : self.first[v + 1]]

    def reach(self, front: np.ndarray) -> np.ndarray:
        seen = front.copy()
        while front.any():
            front = self.hop(front) & ~seen
            seen |= front
        return seen

    def components(self) -> np.ndarray:
        """Strong component of each node that lies on a cycle, -1 of others; depth-first with an explicit stack."""
        if self.halves:
            return self.split().components()[: self.n]
        return self.strong(self.n)[0]

    def strong(self, real: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Component of each node or -1; its unit, a component or a node on no cycle, numbered against the edges between units, -1 of nodes
        without edges; and its depth in the search, where edges that start at ``real`` or beyond, at a middle, count nothing."""
        index, low, on, comp = np.full(self.n, -1), np.zeros(self.n, np.int64), np.zeros(self.n, bool), np.full(self.n, -1)
        unit, depth, units = np.full(self.n, -1), np.zeros(self.n, np.int64), 0
        loops = set(self.src[self.src == self.dst].tolist())
        stack, count, named = [], 0, 0
        for root in np.unique(self.src).tolist():
            if index[root] >= 0:
                continue
            work = [(root, 0)]
            while work:
                v, k = work.pop()
                if k == 0:
                    index[v] = low[v] = count
                    count += 1
                    stack.append(v)
                    on[v] = True
                targets = self.out(v)
                while k < len(targets):
                    w = int(targets[k])
                    k += 1
                    if index[w] < 0:
                        depth[w] = depth[v] + (v < real)
                        work += [(v, k), (w, 0)]
                        break
                    if on[w]:
                        low[v] = min(low[v], index[w])
                else:
                    if low[v] == index[v]:
                        own = []
                        while True:
                            w = stack.pop()
                            on[w] = False
                            own.append(w)
                            if w == v:
                                break
                        unit[own] = units
                        units += 1
                        if len(own) > 1 or v in loops:
                            comp[own] = named
                            named += 1
                    if work:
                        u = work[-1][0]
                        low[u] = min(low[u], low[v])
        return comp, unit, depth

    def split(self) -> Adjacency:
        """The same with every middle as a node of its own, after the others: components stay as they are, lengths do not."""
        into, out = self.halves
        return Adjacency(np.concatenate([self.src, into.src, out.src + self.n]), np.concatenate([self.dst, into.dst + self.n, out.dst]), self.n + out.n)

    def _pairs(self) -> tuple[np.ndarray, np.ndarray]:
        """Edges from which all others' differences of levels follow by adding and subtracting: through a middle, each source with
        one target and each target with one source of the component."""
        if not self.halves:
            return self.src, self.dst
        comp = self.split().components()
        into, out = self.halves
        a_ok, z_ok = comp[into.src] == comp[into.dst + self.n], comp[out.dst] == comp[out.src + self.n]
        a, am, z, zm = into.src[a_ok], into.dst[a_ok], out.dst[z_ok], out.src[z_ok]
        one_a, one_z = np.full(out.n, -1), np.full(out.n, -1)
        one_a[am], one_z[zm] = a, z
        both_a, both_z = one_z[am] >= 0, one_a[zm] >= 0
        return np.concatenate([self.src, a[both_a], one_a[zm][both_z]]), np.concatenate([self.dst, one_z[am][both_a], z[both_z]])

    def periods(self, comp: np.ndarray) -> dict[int, int]:
        """Component -> gcd of its circuits' lengths, by differences of breadth-first levels."""
        out: dict[int, int] = {}
        src, dst = self._pairs()
        inner = (comp[src] >= 0) & (comp[src] == comp[dst])
        level = np.full(self.n, -1)
        for c in np.unique(comp[comp >= 0]).tolist():
            front = np.zeros(self.n, bool)
            front[np.flatnonzero(comp == c)[0]] = True
            k = 0
            while front.any():
                level[front] = k
                k += 1
                front = self.hop(front) & (comp == c) & (level < 0)
        d = np.abs(level[src[inner]] + 1 - level[dst[inner]])
        for c, x in zip(comp[src[inner]].tolist(), d.tolist(), strict=True):
            out[c] = math.gcd(out.get(c, 0), x)
        return out


class Units:
    """A relation's strong components and nodes on no cycle, in the order of the edges between them.

    Long walks inside a component of period d take every length that is right modulo d. So of tags modulo m its nodes have whole classes
    modulo gcd(d, m), the same in each node but for the node's place, and no walk goes round: an edge between units is passed once.
    """

    def __init__(self, edges: Adjacency):
        graph, self.n = edges.split() if edges.halves else edges, edges.n
        _, self.unit, depth = graph.strong(edges.n)
        src, dst, length = graph.src, graph.dst, (graph.src < edges.n).astype(np.int64)
        inner = self.unit[src] == self.unit[dst]
        self.period = np.zeros(self.unit.max(initial=-1) + 1, np.int64)  # 0 of a node on no cycle
        np.gcd.at(self.period, self.unit[src[inner]], np.abs(depth[src] + length - depth[dst])[inner])
        self.place = np.where(self.unit >= 0, depth % np.maximum(1, np.append(self.period, 0)[self.unit]), 0)
        between = np.unique(np.stack([self.unit[src], self.unit[dst], self.place[src] + length - self.place[dst]], 1)[~inner], axis=0)
        self.out: dict[int, list[tuple[int, int]]] = {}
        for u, w, shift in between.tolist():
            self.out.setdefault(u, []).append((w, shift))
        self.by_unit = np.argsort(self.unit[: self.n], kind="stable")
        self.first = np.searchsorted(self.unit[self.by_unit], np.arange(len(self.period) + 1))
        self.leading: dict[int, np.ndarray] = {}

    def modulus(self, u: int, m: int) -> int:
        return math.gcd(int(self.period[u]), m)  # m itself where the period is 0

    def ahead(self, g: int) -> np.ndarray:
        """Units from which a component of period g is reached, these included."""
        if g not in self.leading:
            found = self.period == g
            for u in sorted(self.out):
                found[u] |= any(found[w] for w, _ in self.out[u])
            self.leading[g] = found
        return self.leading[g]

    def past(self, start: dict[int, np.ndarray], m: int, g: int, step: int) -> dict[int, np.ndarray]:
        """Unit -> classes of its nodes' tags modulo m, less ``step`` times their places, of the walks that have passed a component of period g."""
        ahead, near, done = self.ahead(g), dict(start), {}
        todo = [-u for u in near if ahead[u]]
        heapq.heapify(todo)
        queued = set(todo)
        while todo:
            u = -heapq.heappop(todo)
            if self.period[u] == g and u in near:
                done[u] = done[u] | near.pop(u) if u in done else near.pop(u)
            for w, shift in self.out.get(u, ()):
                for layer in (near, done):
                    if u not in layer or layer is near and not ahead[w]:
                        continue
                    came = moved(layer[u], step * shift, self.modulus(w, m))
                    layer[w] = layer[w] | came if w in layer else came
                    if -w not in queued:
                        queued.add(-w)
                        heapq.heappush(todo, -w)
        return done

    def at_zero(self, classes: dict[int, np.ndarray], step: int) -> np.ndarray:
        """Nodes that have the tag 0."""
        out = np.zeros(self.n, bool)
        for u, own in classes.items():
            nodes = self.by_unit[self.first[u] : self.first[u + 1]]
            out[nodes[own[(-step * self.place[nodes]) % len(own)]]] = True
        return out


def moved(classes: np.ndarray, by: int, size: int) -> np.ndarray:
    """Classes shifted, then known modulo ``size``: of each class only what its modulus shares with the new one is told."""
    h = math.gcd(len(classes), size)
    return np.tile(np.roll(classes.reshape(-1, h).any(0), by % h), size // h)


def numbers(tables: dict[str, dict[str, pa.Table]]) -> tuple[np.ndarray, dict[str, dict[str, tuple[np.ndarray, np.ndarray]]], dict[str, int]]:
    """Nodes in order, the edges by the nodes' places in it, and how many middles each relation has. Relations given as one stay one."""
    columns = {"plain": ("src", "dst"), "into": ("src", "via"), "out": ("via", "dst")}
    cols = [t.column(c) for parts in {id(p): p for p in tables.values()}.values() for part, t in parts.items() for c in columns[part] if c != "via"]
    if not sum(map(len, cols)):
        names, order = np.zeros(0, object), pa.array([], cols[0].type)
    else:
        kinds = {c.type for c in cols if len(c)}
        kind = kinds.pop() if len(kinds) == 1 else pa.int64()
        found = pc.unique(pa.chunked_array([x for c in cols if len(c) for x in c.cast(kind).chunks]))
        order = found.take(pc.sort_indices(found))
        names = order.to_numpy(zero_copy_only=False)
    code = lambda c, of: pc.index_in(c.cast(of.type), value_set=of).to_numpy().astype(np.int64) if len(c) else np.zeros(0, np.int64)
    done: dict[int, tuple[dict, int]] = {}
    for parts in tables.values():
        if id(parts) not in done:
            mids = pc.unique(parts["out"].column("via")) if "out" in parts else pa.array([], pa.int64())
            if "into" in parts:  # a middle that nothing leaves leads nowhere
                parts_into = parts["into"].filter(pc.is_in(parts["into"].column("via"), value_set=mids))
            own = {k: tuple(code(t.column(c), mids if c == "via" else order) for c in columns[k]) for k, t in ({**parts, "into": parts_into} if "into" in parts else parts).items()}
            done[id(parts)] = own, len(mids)
    return names, {k: done[id(p)][0] for k, p in tables.items()}, {k: done[id(p)][1] for k, p in tables.items()}


def gather(relations: dict[str, DataFrame | Through], limit: int, edges: int | None = None) -> dict[str, dict[str, pa.Table]]:
    """The relations' rows after their sizes are checked; one that comes twice is gathered once. ``edges``: their number, if it is known."""
    frames = {id(e): edge_tables(e) for e in relations.values()}
    edges = sum(t.count() for parts in frames.values() for t in parts.values()) if edges is None else edges
    if edges > limit:
        raise TooLarge(f"{edges} edges; the packed tier takes {limit}")
    tables = {k: {p: t.toArrow() for p, t in parts.items()} for k, parts in frames.items()}
    return {k: tables[id(e)] for k, e in relations.items()}


class Packed:
    """The three relations over dense numbers of their nodes."""

    def __init__(self, tables: dict[str, pa.Table | dict[str, pa.Table]]):
        self.names, found, middles = numbers({k: t if isinstance(t, dict) else {"plain": t} for k, t in tables.items()})
        n, made = len(self.names), {}
        for k, parts in found.items():
            if id(parts) not in made:
                half = lambda part, size: Adjacency(*parts[part], size) if part in parts else None  # noqa: B023, E731
                made[id(parts)] = Adjacency(*parts["plain"], n, half("into", n), half("out", middles[k]))
            setattr(self, k, made[id(parts)])

    def number(self, name) -> int | None:
        k = int(np.searchsorted(self.names, name)) if len(self.names) else 0
        return k if k < len(self.names) and self.names[k] == name else None

    def levels(self, s: int, rounds: int) -> tuple[Sets, int, int, bool]:
        """Counting sets, i, j, cyclic; sets are compared as bit words."""
        front = np.zeros(self.dp.n, bool)
        front[s] = True
        sets = Sets(self.dp.n)
        while True:
            if not front.any():
                return sets, len(sets), len(sets), False
            again = sets.find(front)
            if again is not None:
                return sets, len(sets), again, True
            if len(sets) > rounds:
                raise BudgetExceeded(f"no repeat within {rounds} levels")
            sets.add(front)
            front = self.dp.hop(front)

    def aligned(self, s: int, rounds: int = ROUNDS) -> tuple[np.ndarray, int, int, bool, int]:
        """Answers, i, j, cyclic and hops over IP."""
        sets, i, j, cyclic = self.levels(s, rounds)
        front = np.zeros((2, self.dp.n), bool)
        hops = 0
        for k in range(i - 1, -1, -1):
            if k < i - 1:
                front = np.stack([self.ip.hop(f) for f in front])
                hops += 1
            front[int(cyclic and k >= j)] |= self.ep.hop(sets[k])
        transient, base = front
        if not cyclic:
            return transient, i, j, cyclic, hops
        p = i - j
        states = np.zeros((p, self.dp.n), bool)
        states[0] = base
        delta, tag = base, 0
        pending = {0: base}
        while pending:
            tag, delta = pending.popitem()
            nxt = (tag + 1) % p
            new = self.ip.hop(delta) & ~states[nxt]
            hops += 1
            if new.any():
                states[nxt] |= new
                pending[nxt] = pending.get(nxt, np.zeros_like(new)) | new
        return transient | states[0], i, j, cyclic, hops

    def classic(self, s: int, most: int) -> np.ndarray | None:
        """Answers by levels that end, which are kept as node numbers; None where there are more than ``most``."""
        step = lambda e, at: np.flatnonzero(e.hop(np.isin(np.arange(e.n), at))) if e.halves else np.unique(e.dst[e.places(at)])
        levels, at, size = [], np.array([s]), 0
        while len(at):
            if len(levels) >= most:
                return None
            levels.append(at.astype(np.int32))
            size += at.nbytes // 2 + 96
            if size > LEVEL_BYTES:
                raise BudgetExceeded(f"{len(levels)} levels take over {LEVEL_BYTES} bytes")
            at = step(self.dp, at)
        exits = [step(self.ep, at) for at in levels]
        seen, at = np.zeros(self.ip.n, bool), np.unique(np.concatenate(exits))
        while len(at):
            seen[at] = True
            at = step(self.ip, at)
            at = at[~seen[at]]
        if self.ip.halves:
            near, to, ip = np.arange(self.ip.n), np.arange(self.ip.n), self.ip
        else:  # what no exit reaches is not looked at level by level
            near, to, ok = np.flatnonzero(seen), np.cumsum(seen) - 1, seen[self.ip.src]
            ip = Adjacency(to[self.ip.src[ok]], to[self.ip.dst[ok]], len(near))
        front = np.zeros(ip.n, bool)
        for own in reversed(exits):
            front = ip.hop(front)
            front[to[own]] = True
        out = np.zeros(self.dp.n, bool)
        out[near[front]] = True
        return out

    def auto(self, s: int, rounds: int = ROUNDS) -> np.ndarray:
        """Answers by levels, or by residues once the rounds are used up."""
        try:
            return self.aligned(s, rounds)[0]
        except BudgetExceeded:
            return self.residue(s)

    def residue(self, s: int, part: str = "all") -> np.ndarray:
        """Answers without counting to a repeat.

        Walks of which one side avoids all cycles are no longer than the longest way past them, and are counted. Where both sides
        pass cycles, lengths need only agree modulo the gcd of two components' periods: classes of residues go from unit to unit.
        """
        n = self.dp.n
        off_d, off_i = self._periods(self.dp) == 0, self._periods(self.ip) == 0
        start = np.zeros(n, bool)
        start[s] = True
        answers = np.zeros(n, bool)
        if part == "all":
            answers |= self._short(start & off_d, off_d, np.ones(n, bool))
            first = self.ep.hop(self.dp.reach(start)) & off_i
            answers |= self._short(start, np.ones(n, bool), off_i, self._depth(self.ip, first, off_i))
        down, up = self._units(self.dp), self._units(self.ip)
        if down.unit[s] < 0:
            return answers
        ep = (down.unit[self.ep.src] >= 0) & (up.unit[self.ep.dst] >= 0)
        a, z = self.ep.src[ep], self.ep.dst[ep]
        exits = np.unique(np.stack([down.unit[a], up.unit[z], down.place[a] + up.place[z]], 1), axis=0).tolist()
        for g1 in self._distinct(self.dp):
            u = int(down.unit[s])
            zero = np.arange(g1) == 0
            left = down.past({u: moved(zero, -int(down.place[s]), down.modulus(u, g1))}, g1, g1, 1)
            own = [x for x in exits if x[0] in left]
            for g2 in self._distinct(self.ip) if own else []:
                g, ahead, begin = math.gcd(g1, g2), up.ahead(g2), {}
                for u, w, shift in own:
                    if ahead[w]:
                        # an answer's residue equals that of its exit: the tag, the exit's less the steps since, is 0
                        came = moved(moved(left[u], 0, math.gcd(len(left[u]), g)), shift, up.modulus(w, g))
                        begin[w] = begin[w] | came if w in begin else came
                answers |= up.at_zero(up.past(begin, g, g2, -1), -1)
        return answers

    def _units(self, edges: Adjacency) -> Units:
        if edges.units is None:
            edges.units = Units(edges)
        return edges.units

    def _periods(self, edges: Adjacency) -> np.ndarray:
        """Period of each node's strong component, 0 of nodes on no cycle."""
        units = self._units(edges)
        return np.append(units.period, 0)[units.unit[: edges.n]]

    def _distinct(self, edges: Adjacency) -> list[int]:
        return [int(g) for g in np.unique(self._periods(edges)) if g]

    def _depth(self, edges: Adjacency, front: np.ndarray, inside: np.ndarray) -> int:
        """Levels until none is left of a walk inside nodes on no cycle."""
        k = 0
        while front.any():
            k += 1
            front = edges.hop(front) & inside
        return k

    def _short(self, front: np.ndarray, inside_d: np.ndarray, inside_i: np.ndarray, most: int | None = None) -> np.ndarray:
        """Answers of walks that stay inside the given nodes, of ``most`` levels or until none is left."""
        sets = Sets(self.dp.n)
        while front.any() and (most is None or len(sets) < most):
            sets.add(front)
            front = self.dp.hop(front) & inside_d
        out = np.zeros(self.dp.n, bool)
        for k in range(len(sets) - 1, -1, -1):
            out = (self.ip.hop(out) & inside_i) | (self.ep.hop(sets[k]) & inside_i)
        return out


def pack(g: Triple, limit: int = PACKED_EDGES, edges: int | None = None) -> Packed:
    """Gather the relations after their sizes are checked; ``edges``: their number, if it is known."""
    g = g.walks()
    return Packed(gather({"dp": g.dp, "ep": g.ep, "ip": g.ip}, limit, edges))


def solve_packed(g: Triple, sources: DataFrame, method: str = "aligned", rounds: int = ROUNDS, limit: int = PACKED_EDGES, part: str = "all", packed: Packed | None = None) -> Result:
    """(qid, node) -> (qid, node), the sources spread over tasks. ``method``: aligned, residue, or auto (residue once the rounds are used up)."""
    packed = packed or pack(g, limit)
    kind = sources.schema[NODE].dataType.simpleString()
    sent = sources.sparkSession.sparkContext.broadcast(packed)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p = sent.value
        for b in batches:
            qids, nodes = [], []
            for q, name in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                s = p.number(name)
                if s is None:
                    continue
                found = p.residue(s, part) if method == "residue" else p.auto(s, rounds) if method == "auto" else p.aligned(s, rounds)[0]
                names = p.names[found].tolist()
                qids += [q] * len(names)
                nodes += names
            yield pa.RecordBatch.from_arrays([pa.array(qids, b.schema.field(0).type), pa.array(nodes, b.schema.field(1).type)], ["qid", NODE])

    m = Metrics(f"packed_{method}")
    spread = sources.select("qid", F.col(NODE)).dropna()
    return Result(spread.mapInArrow(run, f"qid {sources.schema['qid'].dataType.simpleString()}, {NODE} {kind}"), m, {"packed": packed})


def trace(packed: Packed, source, rounds: int = ROUNDS) -> dict:
    """Round counts and set sizes of one source, for reports on special graphs."""
    s = packed.number(source)
    sets, i, j, cyclic = packed.levels(s, rounds)
    return {"i": i, "j": j, "cyclic": cyclic, "sizes": list(sets.sizes), "words": sets.words, "hops_ip": packed.aligned(s, rounds)[4]}
