"""Pairs on bit words: rows and columns that belong together, and blocks where one task cannot take them."""

import numpy as np
import pytest

from steadyhop.operators import pairwords
from steadyhop.operators.sets import Metrics, Through


def edges(rng, n, m):
    return sorted({(int(a), int(b)) for a, b in rng.integers(0, n, (m, 2))})


def brute(start, dp, ip):
    pairs, rounds = set(start), [len(set(start))]
    delta = pairs
    while delta:
        delta = {(a, d) for x, y in delta for a, b in dp if b == x for c, d in ip if c == y} - pairs
        pairs = pairs | delta
        rounds.append(len(delta))
    return pairs, rounds


def frame(spark, rows, names="src long, dst long"):
    return spark.createDataFrame(rows, names)


@pytest.mark.parametrize("naive", [False, True])
@pytest.mark.parametrize("task_bytes", [1 << 27, 1])
def test_pairs_equal_brute_force(spark, monkeypatch, naive, task_bytes):
    monkeypatch.setattr(pairwords, "WORD_BYTES", task_bytes)
    monkeypatch.setattr(pairwords, "STRIPE_BITS", 1 << 30 if task_bytes > 1 else 64 * 200)
    rng = np.random.default_rng(3)
    for n, m in ((150, 260), (90, 80)):
        dp, ip, start = edges(rng, n, m), edges(rng, n, m), edges(rng, n, 20)
        want, rounds = brute(start, dp, ip)
        metrics = Metrics("pairs")
        keep = sorted({x for x, _ in want})[::2]
        got = pairwords.closure(frame(spark, start, "x long, y long"), frame(spark, dp), frame(spark, ip), frame(spark, [(x,) for x in keep], "x long"), metrics, naive)
        assert sorted(map(tuple, got.collect())) == sorted((x, y) for x, y in want if x in keep)
        assert metrics.values["pairs"] == len(want) and [s for _, _, s, _ in metrics.trace] == rounds[1:]


def test_blocks_over_halves(spark, monkeypatch):
    """Edges through middles, in blocks: the same pairs as over the whole edges."""
    monkeypatch.setattr(pairwords, "WORD_BYTES", 1)
    monkeypatch.setattr(pairwords, "STRIPE_BITS", 64 * 300)
    rng = np.random.default_rng(5)
    plain, into, out = edges(rng, 120, 60), [(int(a), int(a) % 5) for a in range(0, 120, 3)], [(int(z) % 5, int(z)) for z in range(1, 120, 4)]
    whole = sorted(set(plain) | {(a, z) for a, v in into for w, z in out if v == w})
    start = [(k, k) for k in range(0, 120, 10)]
    want, _ = brute(start, whole, whole)
    halves = Through(frame(spark, plain), frame(spark, into, "src long, via long"), frame(spark, out, "via long, dst long"))
    got = pairwords.closure(frame(spark, start, "x long, y long"), halves, halves, frame(spark, [(x,) for x, _ in want], "x long"), Metrics("pairs"))
    assert sorted(map(tuple, got.collect())) == sorted(want)


def test_parts_take_their_own_rows_only():
    """Copies of a shape that nothing connects: a part's rows are those of its own copies."""
    copies = 3000
    n = np.arange(copies) * 4
    none = (np.zeros(0, np.int64), np.zeros(0, np.int64))
    dp, ip = (pairwords.Edges(p, none, none, 0) for p in ((n, n + 1), (n + 2, n + 3)))
    words = pairwords.PairWords(dp, ip, (n + 1, n + 2), copies * 4)
    parts = words.parts(1 << 30)
    assert len(parts) > 4 and sorted(np.concatenate(parts)) == list(range(words.cols))
    assert all(words.bits(p) <= len(p) * (len(p) + 2) for p in parts)
    assert [sum(b) for b in zip(*(words.run(p)[2] for p in parts), strict=True)] == [copies, copies, 0]


def test_edges_that_no_start_reaches_are_not_gathered(spark, monkeypatch):
    """IP is far over the bound, but only a little of it follows from the starts."""
    monkeypatch.setattr(pairwords, "PACKED_EDGES", 50)
    ip = [(k, k + 1) for k in range(1, 500)]
    got = pairwords.closure(frame(spark, [(1, 497)], "x long, y long"), frame(spark, [(k + 1, k) for k in range(1, 20)]), frame(spark, ip), frame(spark, [(x,) for x in range(1, 30)], "x long"), Metrics("pairs"), limit=60)
    assert sorted(map(tuple, got.collect())) == [(1, 497), (2, 498), (3, 499), (4, 500)]
