"""SimHash near-duplicates through deletion-variant signatures.

A text's fingerprint is the bitwise majority of the XXH64 of its word shingles. To find the fingerprints that differ in at most
``bits`` places, the 64 bits are cut into so few segments (bits // 2 + 1) that one of them differs in at most one bit. Each
fingerprint is indexed under every segment with each one of its bits struck out; pairs that differ in at most one bit there share
a variant, so an equality join on variants meets every pair, and each is verified on all bits.

Distinct fingerprints alone are indexed, so copies cost nothing, and a bucket yields the links of a spanning forest of its
links, never all pairs. Within a bucket each member is compared with those that no earlier member has reached. A fingerprint has
as many rows in the index however many fingerprints there are (64); a bucket whose comparisons exceed ``WORK`` a member hands
the members that are still open to a second index, by the bits outside its segment, cut the same way.

Defined cases: null and blank texts have fingerprint zero, which links like any other; rows with a null id are fingerprinted
and linked, and the component's id is its least id that is not null; repeated rows are copies; an empty table gives no rows;
other columns are neither read nor returned by ``near_duplicates``.
"""

from __future__ import annotations

from collections import deque
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import let, small, stored, words
from .components import components

SEED, BITS = 42, 4
LOWER = bytes.maketrans(bytes(range(65, 91)), bytes(range(97, 123)))


def fingerprint(text: str | None, width: int) -> int:
    """64-bit SimHash of one text, unsigned."""
    return int(_fingerprint((text or "").encode(), width))


def _fingerprint(raw: bytes, width: int) -> np.uint64:
    parts = raw.translate(LOWER).split()
    if not parts:
        return np.uint64(0)
    flat = b" ".join(parts)
    if len(parts) <= width:
        return np.uint64(xxhash.xxh64_intdigest(flat, SEED))
    gaps = np.flatnonzero(np.frombuffer(flat, np.uint8) == 32)
    starts = [0, *(gaps[: len(parts) - width] + 1).tolist()]
    ends = [*gaps[width - 1 :].tolist(), len(flat)]
    digest = xxhash.xxh64_intdigest
    view = memoryview(flat)
    return majority(np.fromiter((digest(view[a:b], SEED) for a, b in zip(starts, ends, strict=True)), np.uint64, len(starts)))


def majority(hashes: np.ndarray) -> np.uint64:
    """A bit is 1 if it is set in over half the hashes."""
    ones = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 65536):
        ones += np.unpackbits(hashes[at : at + 65536].astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return np.packbits(ones * 2 > len(hashes), bitorder="little").view("<u8")[0]


def fingerprints(docs: DataFrame, key: str = "doc_id", text: str = "text", width: int = 4) -> DataFrame:
    """(doc_id, fp long) of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in small(batches):
            found = [_fingerprint((t.as_py() or "").encode(), width) for t in b.column(1)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(np.array(found, np.uint64).view(np.int64))], ["doc_id", "fp"])

    return docs.select(F.col(f"`{key}`").cast("long").alias("doc_id"), F.col(f"`{text}`").cast("string").alias("text")).mapInArrow(run, "doc_id long, fp long")


def segments(bits: int, places: tuple[int, ...] = tuple(range(64))) -> list[tuple[int, ...]]:
    """The places cut so that at most ``bits`` differences leave a segment with one at most."""
    m = bits // 2 + 1
    edges = [round(i * len(places) / m) for i in range(m + 1)]
    return [places[a:z] for a, z in zip(edges, edges[1:], strict=False)]


_ODD = np.uint64(0xD6E8FEB86659FD93)


def _masks(cut: list[tuple[int, ...]]) -> list[tuple[np.uint64, np.uint64]]:
    """What a variant keeps of a fingerprint, and a mark of the variant, for each segment and struck bit."""
    out = []
    for u, places in enumerate(cut):
        whole = sum(1 << b for b in places)
        out += [(np.uint64(whole & ~(1 << b)), np.uint64((u * 64 + b + 1) * 0x9E3779B97F4A7C15 & (1 << 64) - 1)) for b in places]
    return out


def _keys(fps: np.ndarray, masks) -> np.ndarray:
    # multiplying by an odd number and adding keeps the struck values of one mask apart
    return np.concatenate([(fps & m) * _ODD ^ s for m, s in masks])


def variants(bits: int):
    """Batches of (fp) -> (key, fp): one row per segment and struck bit."""
    masks = _masks(segments(bits))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fps = b.column(0).to_numpy(zero_copy_only=False).view(np.uint64)
            for part in np.array_split(fps, max(1, len(fps) // 4096)):
                yield pa.RecordBatch.from_arrays([pa.array(_keys(part, masks).view(np.int64)), pa.array(np.tile(part, len(masks)).view(np.int64))], ["key", "fp"])

    return run


#: Comparisons a member that a bucket makes before its open members are indexed by other bits.
WORK = 4096


def _forest(fps: np.ndarray, bits: int, work: float) -> tuple[list[np.ndarray], list[np.ndarray], np.ndarray]:
    """Links of a spanning forest of the pairs that differ in at most ``bits`` places: each found member is compared with those not yet reached.

    After ``work`` comparisons a member it ends; what may still have links among itself is the third part.
    """
    left, right, rest, done, most = [], [], fps, 0, work * len(fps)
    while len(rest):
        queue, rest = deque([rest[0]]), rest[1:]
        while queue and len(rest):
            if done > most:
                return left, right, np.concatenate([np.array(queue, np.uint64), rest])
            at = queue.popleft()
            done += len(rest)
            near = np.bitwise_count(rest ^ at) <= bits
            if near.any():
                met = rest[near]
                left.append(np.full(len(met), at))
                right.append(met)
                queue.extend(met)
                rest = rest[~near]
    return left, right, rest


def _with_links(fps: np.ndarray, first: np.ndarray, size: int, bits: int) -> np.ndarray:
    """Those of the buckets of one size in which some pair is near: all pairs of many buckets at once."""
    found = []
    for at in np.array_split(first, max(1, len(first) * size >> 18)):
        x, some = fps[at[:, None] + np.arange(size)], np.zeros(len(at), bool)
        for i in range(size - 1):
            some |= (np.bitwise_count(x[:, i + 1 :] ^ x[:, i : i + 1]) <= bits).any(1)
        found.append(at[some])
    return np.concatenate(found)


#: Buckets of up to so many members are looked through together.
TOGETHER = 64


def _links(bits: int, last: bool):
    """Whole buckets (key, fp), sorted -> (key, a, b): links without a key; open members of buckets with too much work under the keys of
    the second index, as a. ``last``: buckets are worked to the end."""
    outer = segments(bits)
    marks = _masks(outer)
    owner = [u for u, places in enumerate(outer) for _ in places]
    inner = [_masks(segments(bits, tuple(b for b in range(64) if b not in places))) for places in outer]

    def deeper(key: np.uint64, fps: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        masks = inner[owner[int(np.argmax(_keys(fps[:1], marks) == key))]]
        return _mixed(_keys(fps, masks) + key), np.tile(fps, len(masks))

    def made(keys: np.ndarray, fps: np.ndarray) -> Iterator[pa.RecordBatch]:
        """Links in whole buckets: buckets of one size at once, only those with a link and the larger ones each by itself."""
        first = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
        sizes = np.diff(np.r_[first, len(keys)])
        two = first[sizes == 2]
        a, b = fps[two], fps[two + 1]
        near = np.bitwise_count(a ^ b) <= bits
        left, right = [a[near]], [b[near]]
        for n in np.unique(sizes[sizes > 2]).tolist():
            at = first[sizes == n]
            for k in _with_links(fps, at, n, bits) if n <= TOGETHER else at:
                x, y, rest = _forest(fps[k : k + n], bits, np.inf if last else WORK)
                left += x
                right += y
                if len(rest):
                    more, own = deeper(keys[k : k + 1].view(np.uint64)[0], rest)
                    yield pa.RecordBatch.from_arrays([pa.array(more.view(np.int64)), pa.array(own.view(np.int64)), pa.nulls(len(own), pa.int64())], ["key", "a", "b"])
        left, right = np.concatenate(left), np.concatenate(right)
        yield pa.RecordBatch.from_arrays([pa.nulls(len(left), pa.int64()), pa.array(left.view(np.int64)), pa.array(right.view(np.int64))], ["key", "a", "b"])

    return _by_bucket(lambda keys, fps: made(keys, fps.view(np.uint64)))


def links(prints: DataFrame, bits: int = BITS) -> DataFrame:
    """Distinct (fp) -> (a, b): links that connect all fingerprints of any chain of differences of at most ``bits``."""

    def met(indexed: DataFrame, last: bool) -> DataFrame:
        # sorted by fingerprint too, so that different buckets of one group choose the same links
        dealt = indexed.repartition("key").sortWithinPartitions("key", "fp")
        return dealt.mapInArrow(_links(bits, last), "key long, a long, b long").distinct()

    found = stored(met(prints.select("fp").mapInArrow(variants(bits), "key long, fp long"), False), "simhash-links")
    open_ = found.where("key is not null").select("key", F.col("a").alias("fp"))
    return found.where("key is null").union(met(open_, True)).select("a", "b")


def _mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def _by_bucket(make):
    """Calls ``make`` with the columns of one or more whole buckets; rows come sorted by the first column."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept: list[list[np.ndarray]] = []
        for batch in batches:
            if not batch.num_rows:
                continue
            now = [c.to_numpy(zero_copy_only=False) for c in batch.columns]
            k = now[0]
            cut = len(k) - int(np.argmax(k[::-1] != k[-1])) if k[0] != k[-1] else 0
            if cut or kept and kept[-1][0][-1] != k[0]:
                whole = [*kept, [c[:cut] for c in now]]
                yield from make(*(np.concatenate(c) for c in zip(*whole, strict=True)))
                kept = []
            kept.append([c[cut:] for c in now])
        if kept:
            yield from make(*(np.concatenate(c) for c in zip(*kept, strict=True)))

    return run


def near_duplicates(docs: DataFrame, key: str = "doc_id", text: str = "text", width: int = 4, bits: int = BITS) -> DataFrame:
    """(doc_id, fp, component_id) of every row."""
    prints = stored(fingerprints(docs, key, text, width), "simhash")
    groups = stored(prints.groupBy("fp").agg(F.min("doc_id").alias("least")), "simhash-groups")
    roots = components(links(groups, bits))
    rooted = groups.join(roots, F.col("fp") == F.col("node"), "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    ids = rooted.groupBy("root").agg(F.min("least").alias("component_id"))
    classes = rooted.join(ids, "root").select("fp", "component_id")
    return prints.join(classes, "fp").select("doc_id", "fp", "component_id")


#: Near-duplicate texts: share of common five-word shingles.
WIDTH, SIMILARITY = 5, 0.8
#: Buckets of up to so many texts give all their candidate pairs.
SMALL = 8


def shingles(text: Column, width: int = WIDTH) -> Column:
    """Distinct hashes of the lower-cased word shingles; a shorter text is one shingle."""
    return let(words(F.lower(text)), lambda w: F.array_distinct(F.when(F.size(w) < width, F.array(F.xxhash64(w))).otherwise(
        F.transform(F.sequence(F.lit(0), F.size(w) - width), lambda i: F.xxhash64(F.slice(w, i + 1, width))))))


def candidates(signed: DataFrame) -> DataFrame:
    """(node, fp) -> (a, b), a < b: texts whose SimHashes differ in at most ``BITS`` bits, directly or by links."""
    first = signed.groupBy("fp").agg(F.min("node").alias("least"))
    same = signed.select("node", "fp").join(first, "fp").where("node <> least").select(F.col("least").alias("a"), F.col("node").alias("b"))
    left, right = first.select(F.col("fp").alias("a"), F.col("least").alias("x")), first.select(F.col("fp").alias("b"), F.col("least").alias("y"))
    near = links(first.select("fp")).join(left, "a").join(right, "b").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"))
    return same.union(near)


#: Signatures of the shingles: bands of so many least hashes each. A pair of similarity 0.8 shares none of the bands with probability
#: (1 - 0.8 ** ROWS) ** BANDS = 5e-8. One bit of each least hash makes up a sketch; similar pairs differ in 12.8 of its bits on average,
#: and in more than ``LOOSE`` with probability below 2e-8 (Chernoff).
BANDS, ROWS, TIGHT, LOOSE = 32, 4, 12, 36
_A = np.random.default_rng(5).integers(0, 1 << 63, (2, BANDS * ROWS), np.uint64) * np.uint64(2) + np.uint64(1)
_POWERS = [np.uint64(pow(0x9E3779B97F4A7C15, i, 1 << 64)) for i in range(WIDTH)]


def _shingle_hashes(raw: bytes) -> np.ndarray:
    """Hashes of a lower-cased text's shingles, repeats included."""
    parts = raw.split()
    h = np.fromiter((xxhash.xxh64_intdigest(w, SEED) for w in parts), np.uint64, len(parts))
    n = len(h) - WIDTH + 1
    if n > 0:
        return _mixed(sum((h[i : i + n] * p for i, p in enumerate(_POWERS)), np.zeros(n, np.uint64)))
    return np.array([xxhash.xxh64_intdigest(b" ".join(parts), SEED)], np.uint64)  # one shingle


def _least_hashes(h: np.ndarray) -> np.ndarray:
    """Least hash of the shingles under each of the functions."""
    least = np.full(BANDS * ROWS, np.iinfo(np.uint64).max)
    for at in range(0, len(h), 512):
        least = np.minimum(least, (h[at : at + 512, None] * _A[0] + _A[1]).min(0))
    return _mixed(least)


def _signatures(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(node, text) -> (node, fp, keys, s0, s1): SimHash of the shingles, keys of the bands and the sketch."""
    for b in small(batches):
        hashes = [_shingle_hashes(t.as_py().encode("utf-8", "surrogatepass")) for t in b.column(1)]
        prints = np.array([majority(h) for h in hashes], np.uint64)
        least = np.stack([_least_hashes(h) for h in hashes])
        bands = least.reshape(-1, BANDS, ROWS) * _A[1][:ROWS]
        keys = _mixed(bands.sum(2, dtype=np.uint64) + np.arange(1, BANDS + 1, dtype=np.uint64) * _POWERS[1])
        sketch = np.packbits((least >> np.uint64(40) & np.uint64(1)).astype(np.uint8), axis=1).view(np.int64)
        ends = np.arange(0, keys.size + 1, BANDS, dtype=np.int32)
        yield pa.RecordBatch.from_arrays(
            [b.column(0), pa.array(prints.view(np.int64)), pa.ListArray.from_arrays(pa.array(ends), pa.array(keys.reshape(-1).view(np.int64))), *(pa.array(np.ascontiguousarray(c)) for c in sketch.T)],
            ["node", "fp", "keys", "s0", "s1"],
        )


def _far(s: np.ndarray, at, rest) -> np.ndarray:
    return np.bitwise_count(s[rest] ^ s[at]).sum(-1, dtype=np.int64)


def _trees(s: np.ndarray, limit: int, roots: np.ndarray) -> tuple[list[tuple[np.ndarray, np.ndarray]], np.ndarray]:
    """Links of a spanning forest of the pairs whose sketches differ in at most ``limit`` bits, and each member's tree; equal roots are linked already."""
    found, tree, rest, trees = [], np.zeros(len(s), np.int64), np.arange(len(s)), 0
    while len(rest):
        queue, tree[rest[0]], rest = deque([rest[0]]), trees, rest[1:]
        while queue and len(rest):
            at = queue.popleft()
            same = roots[rest] == roots[at]
            near = same | (_far(s, at, rest) <= limit)
            if near.any():
                met = rest[near]
                tree[met] = trees
                queue.extend(met)
                met = rest[near & ~same]
                found.append((np.full(len(met), at), met))
                rest = rest[~near]
        trees += 1
    return found, tree


def _first_links(keys: np.ndarray, nodes: np.ndarray, s0: np.ndarray, s1: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Whole buckets -> (group, a, b): all links of small sets of chained sketches, without a group. Of a larger set: close links, its
    members (group, a), and a mark (group) if close links leave it in several trees."""
    s = np.stack([s0, s1], 1).view(np.uint64)
    first = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
    sizes = np.diff(np.r_[first, len(keys)])
    two = first[sizes == 2]
    two = two[_far(s, two, two + 1) <= LOOSE]
    left, right, of, members, groups, marks = [nodes[two]], [nodes[two + 1]], [np.zeros(len(two), np.int64)], [], [], []
    for at, n in zip(first[sizes > 2], sizes[sizes > 2], strict=True):
        x, own = s[at : at + n], nodes[at : at + n]
        _, tree = _trees(x, LOOSE, np.arange(n)) if n > SMALL else (None, np.zeros(n, np.int64))
        order = np.argsort(tree, kind="stable")
        for part in np.split(order, np.flatnonzero(np.diff(tree[order])) + 1):
            if len(part) <= SMALL:
                i, j = (part[t] for t in np.triu_indices(len(part), 1))
                near = _far(x, i, j) <= LOOSE
                i, j = i[near], j[near]
                left.append(own[i])
                right.append(own[j])
                of.append(np.zeros(len(i), np.int64))
            else:
                group = int(_mixed(own[part].view(np.uint64)).sum(dtype=np.uint64).astype(np.int64)) or 1
                links, trees = _trees(x[part], TIGHT, np.arange(len(part)))
                for i, j in links:
                    left.append(own[part[i]])
                    right.append(own[part[j]])
                    of.append(np.full(len(i), group))
                members.append(own[part])
                groups.append(np.full(len(part), group))
                if trees.any():
                    marks.append(group)
    a, b, g = np.concatenate(left), np.concatenate(right), np.concatenate(of)
    yield pa.RecordBatch.from_arrays([pa.array(g, mask=g == 0), pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b))], ["group", "a", "b"])
    if members:
        m = np.concatenate(members)
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(groups)), pa.array(m), pa.nulls(len(m), pa.int64())], ["group", "a", "b"])
        yield pa.RecordBatch.from_arrays([pa.array(np.array(marks, np.int64)), pa.nulls(len(marks), pa.int64()), pa.nulls(len(marks), pa.int64())], ["group", "a", "b"])


def _near_in_order(similarity: float):
    """Whole buckets (x, node, root, n, p) of texts with shingle x at place p of n in the common order -> (a, b): pairs of different roots
    that may be similar if x is the first shingle they share."""

    def make(keys, nodes, roots, sizes, places) -> Iterator[pa.RecordBatch]:
        first = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
        left, right = [], []
        for at, end in zip(first, np.r_[first[1:], len(keys)], strict=True):
            node, root, n, rest = nodes[at:end], roots[at:end], sizes[at:end], (sizes - places)[at:end]
            for i in range(end - at - 1):
                m, more = n[i + 1 :], np.minimum(rest[i + 1 :], rest[i])
                near = (root[i + 1 :] != root[i]) & (np.minimum(m, n[i]) + 1e-9 >= similarity * np.maximum(m, n[i])) & (more + 1e-9 >= similarity / (1 + similarity) * (m + n[i]))
                if near.any():
                    met = node[i + 1 :][near]
                    left.append(np.minimum(met, node[i]))
                    right.append(np.maximum(met, node[i]))
        if left:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(left)), pa.array(np.concatenate(right))], ["a", "b"])

    return _by_bucket(make)


def first_shared(members: DataFrame, sets: DataFrame, similarity: float) -> DataFrame:
    """(node, root) and shingles (node, s) -> (a, b): every pair of different roots whose similarity is at least the one given, and some others.

    Shingles have one order, the rarest among the members first. Of two similar texts the first shared shingle stands so early that
    enough others can follow it in both; an equality join on the early shingles meets each such pair.
    """
    own = members.join(sets, "node").select("node", "root", F.size("s").alias("n"), F.explode("s").alias("x"))
    counts = own.groupBy("x").agg(F.count("*").alias("df"))
    ordered = own.join(counts, "x").groupBy("node", "root", "n").agg(F.sort_array(F.collect_list(F.struct("df", "x"))).alias("o"))
    early = (F.col("n") - F.ceil(F.lit(similarity) * F.col("n") - 1e-9) + 1).cast("int")
    placed = ordered.select("node", "root", "n", F.posexplode(F.slice("o", F.lit(1), early)).alias("p", "e")).where("e.df > 1")
    dealt = placed.select(F.col("e.x").alias("x"), "node", "root", F.col("n").cast("long").alias("n"), F.col("p").cast("long").alias("p")).repartition("x").sortWithinPartitions("x", "node")
    return dealt.mapInArrow(_near_in_order(similarity), "a long, b long").distinct()


def signatures(texts: DataFrame) -> DataFrame:
    """(node, text), repeats allowed -> (node, fp, keys, s0, s1) of every different text."""
    once = texts.select("node", F.lower("text").alias("text")).mapInArrow(_signatures, "node long, fp long, keys array<long>, s0 long, s1 long")
    return stored(once.dropDuplicates(["node"]), "signatures")


def shingle_candidates(signed: DataFrame) -> DataFrame:
    """Signatures -> (group, a, b) as ``_first_links`` has them: texts that share a band, and the sets of which ``similar_roots`` compares the rest."""
    dealt = signed.select(F.explode("keys").alias("key"), "node", "s0", "s1").repartition("key").sortWithinPartitions("key", "node")
    return stored(dealt.mapInArrow(_by_bucket(_first_links), "group long, a long, b long").distinct(), "bands")


def similar_roots(found: DataFrame, pairs: DataFrame, sets: DataFrame, similarity: float) -> DataFrame:
    """(node, root) of the components of similar texts.

    ``pairs`` are tested first. A group whose close links make up one tree and all hold is settled. The members of the other groups
    that still hold several components are compared by an exact join, so no similar pair of different components stays untested.
    """

    def tested(pairs: DataFrame) -> DataFrame:
        both = pairs.join(sets.select(F.col("node").alias("a"), F.col("s").alias("sa")), "a").join(sets.select(F.col("node").alias("b"), F.col("s").alias("sb")), "b")
        common = let(F.size(F.array_intersect("sa", "sb")), lambda c: c / (F.size("sa") + F.size("sb") - c))
        return stored(both.select("a", "b", (common >= similarity).alias("near")), "tested")

    done = tested(pairs)
    roots = components(done.where("near").select("a", "b"))
    failed = found.where("group is not null and b is not null").join(done.where("not near"), ["a", "b"], "left_semi").select("group")
    unsettled = failed.union(found.where("group is not null and a is null").select("group")).distinct()
    members = found.where("group is not null and a is not null and b is null").join(unsettled, "group", "left_semi").select("group", F.col("a").alias("node"))
    rooted = stored(members.join(roots, "node", "left").select("group", "node", F.coalesce("root", "node").alias("root")), "groups")
    spread = rooted.groupBy("group").agg(F.min("root").alias("low"), F.max("root").alias("high")).where("low <> high").select("group")
    open_ = stored(rooted.join(spread, "group", "left_semi").select("node", "root").distinct(), "open")
    if open_.isEmpty():
        return roots
    more = first_shared(open_, sets, similarity).join(done.select("a", "b"), ["a", "b"], "left_anti")
    return components(done.union(tested(more)).where("near").select("a", "b"))


def one_of_each(docs: DataFrame, key: str = "doc_id", text: str = "text", similarity: float = SIMILARITY) -> DataFrame:
    """``docs`` with one row of each group of equal or similar texts: the one with the least key, nulls last. All columns stay.

    Candidates come from the SimHashes of the five-word shingles, through the index of deletion variants, and from bands of their least
    hashes; they are kept if the exact Jaccard similarity of the shingles is at least ``similarity``. Null and empty texts are alike. Of rows with the same key and text one stays. Texts are dealt out twice: those that have a candidate, by text and
    key, and all of them for the last join.
    """
    k, body = F.col(f"`{key}`"), F.coalesce(F.col(f"`{text}`"), F.lit(""))
    node = F.xxhash64(body)
    rank = F.struct(k.isNull().alias("n"), k.cast("long").alias("k"), node.alias("h"))
    rows = stored(docs.groupBy(node.alias("node"), rank.alias("rank")).agg(F.count("*").alias("rows")), "rows")
    copies = stored(rows.groupBy("node").agg(F.min("rank").alias("least"), F.sum("rows").alias("rows")), "texts")
    texts = docs.select(node.alias("node"), body.alias("text"))
    signed = signatures(texts)
    found = shingle_candidates(signed)
    pairs = stored(candidates(signed).union(found.where("b is not null").select("a", "b")).distinct(), "pairs")
    ends = pairs.select(F.explode(F.array("a", "b")).alias("node")).union(found.where("group is not null and a is not null").select(F.col("a").alias("node"))).distinct().join(copies, "node").select(F.col("node").alias("n2"), F.coalesce("least.k", F.lit(0)).alias("k2"), "least")
    one = docs.select(node.alias("node"), F.coalesce(k.cast("long"), F.lit(0)).alias("k"), rank.alias("rank"), body.alias("text"))
    sets = one.join(ends, (F.col("node") == F.col("n2")) & (F.col("k") == F.col("k2"))).where(F.col("rank").eqNullSafe(F.col("least"))).select("node", shingles(F.col("text")).alias("s"))
    sets = stored(sets.dropDuplicates(["node"]), "shingles")
    roots = similar_roots(found, pairs, sets, similarity)
    rooted = copies.join(roots, "node", "left").where("root is not null or rows > 1").withColumn("root", F.coalesce("root", "node"))
    winners = rooted.groupBy("root").agg(F.min("least").alias("winner"))
    dealt = rooted.join(winners, "root").select(F.col("node").alias("__node"), F.col("winner").alias("__winner"))
    marked = docs.withColumn("__at", node).withColumn("__rank", rank).join(dealt, F.col("__at") == F.col("__node"), "left")
    stay = marked.where(F.col("__winner").isNull() | F.col("__winner").eqNullSafe(F.col("__rank")))
    extra = ("__at", "__rank", "__node", "__winner")
    if rows.where("rows > 1").isEmpty():
        return stay.drop(*extra)
    # some rows are alike in key and text; only rows of groups can be, so the others need not be dealt out again
    return stay.where("__winner is null").drop(*extra).unionByName(stay.where("__winner is not null").dropDuplicates(["__at", "__rank"]).drop(*extra))


def report(docs: DataFrame) -> DataFrame:
    found = near_duplicates(docs)
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
