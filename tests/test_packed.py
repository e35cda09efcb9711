"""The packed tier on random graphs against brute force, and the round counts on special graphs."""

import math
import random
import time

import numpy as np
import pyarrow as pa
import pytest

from steadyhop.operators.packed import Adjacency, Packed, TooLarge, pack, solve_packed, trace
from steadyhop.operators.sets import BudgetExceeded, Triple
from steadyhop.workloads import FIXTURES, complete, pairs, ring

from . import brute


def packed(dp, ep, ip):
    kind = pa.string() if any(isinstance(x, str) for e in (dp, ep, ip) for p in e for x in p) else pa.int64()
    return Packed({k: pa.table({"src": pa.array([a for a, _ in e], kind), "dst": pa.array([b for _, b in e], kind)}) for k, e in (("dp", dp), ("ep", ep), ("ip", ip))})


def names(p, found):
    return set(p.names[found].tolist())


def test_aligned_and_residue_on_random_graphs():
    for dp, ep, ip in brute.cases(1, 1200):
        p = packed(dp, ep, ip)
        s = p.number(0)
        want = brute.answers(dp, ep, ip, 0)
        if s is None:
            assert not want
            continue
        assert names(p, p.aligned(s)[0]) == want
        assert names(p, p.residue(s)) == want
        assert names(p, p.auto(s, 2)) == want


def test_cyclic_pairs_are_a_part_of_the_answers():
    for dp, ep, ip in brute.cases(2, 300):
        p = packed(dp, ep, ip)
        s = p.number(0)
        if s is not None:
            assert names(p, p.residue(s, "cyclic_pairs")) <= brute.answers(dp, ep, ip, 0)


@pytest.mark.parametrize(("name", "want", "ij"), [
    ("example_printed", "bhijlmnop", (4, 2)), ("example_repaired", "hijlmnop", (4, 2)), ("counterexample_printed", "kln", (5, 2)), ("counterexample_repaired", "iklmn", (5, 2)),
])
def test_worked_examples(name, want, ij):
    p = packed(*map(pairs, FIXTURES[name]))
    found, i, j, cyclic, _ = p.aligned(p.number("a"))
    assert names(p, found) == set(want) and (i, j, cyclic) == (*ij, True)


@pytest.mark.parametrize("n", [5, 10, 25, 50])
def test_rounds(n):
    one = [(0, 0)]
    assert trace(packed(complete(n), one, complete(n)), 0)["i"] == 3
    assert trace(packed(complete(n, True), one, complete(n)), 0)["i"] == 2
    sparse = trace(packed(ring(n), one, ring(n)), 0)
    assert sparse["i"] == n * n - 2 * n + 3
    # sizes grow by one every n - 1 rounds
    sizes = sparse["sizes"]
    assert [sizes[1 + k * (n - 1)] for k in range(1, n - 1)] == list(range(2, n))


def test_sets_of_the_sparse_ring():
    p = packed(ring(5), [(0, 0)], ring(5))
    sets = p.levels(0, 100)[0]
    assert names(p, sets[5]) == {0, 1} and names(p, sets[13]) == {0, 1, 3, 4}


def test_repeats_can_come_later_than_the_square_of_the_nodes():
    cycles, at, start = [], 1, []
    for n in (3, 5, 7, 8):
        cycles += [(at + k, at + (k + 1) % n) for k in range(n)]
        start.append((0, at))
        at += n
    p = packed(cycles + start, [(1, 1), (9, 9)], cycles + start)
    found, i, j, _, _ = p.aligned(0)
    assert (i, j) == (841, 1) and i > at * at
    with pytest.raises(BudgetExceeded):
        p.aligned(0, rounds=576)
    assert names(p, found) == names(p, p.residue(0)) == names(p, p.auto(0, 576)) == {2, 10}


def test_components_and_periods():
    r = random.Random(4)
    for _ in range(200):
        n = r.randint(2, 8)
        order = r.sample(range(n), n)
        edges = {(order[k], order[(k + 1) % n]) for k in range(n)} | {(r.randrange(n), r.randrange(n)) for _ in range(r.randint(0, 3))}
        a = Adjacency(np.array([x for x, _ in edges]), np.array([y for _, y in edges]), n)
        comp = a.components()
        assert set(comp.tolist()) == {0}
        closed = [k for k in range(1, 3 * n * n) if 0 in brute.levels(sorted(edges), 0, k)[k]]
        g = a.periods(comp)[0]
        assert g == math.gcd(*closed)
        # from some point below the square of the nodes on, every multiple is the length of a closed walk
        assert all(k in closed for k in range(n * n // g * g, 3 * n * n, g) if k)


def test_components_are_those_of_reachability():
    r = random.Random(5)
    for _ in range(200):
        n = r.randint(2, 9)
        edges = brute.graph(r, n, r.randint(1, 16), True)
        a = Adjacency(np.array([x for x, _ in edges]), np.array([y for _, y in edges]), n)
        comp = a.components()
        reach = [set().union(*brute.levels(edges, v, n)[1:]) for v in range(n)]
        for v in range(n):
            assert (comp[v] >= 0) == (v in reach[v])
            for w in range(n):
                if comp[v] >= 0 and comp[w] >= 0:
                    assert (comp[v] == comp[w]) == (w in reach[v] and v in reach[w])


def test_levels_are_kept_short_and_bounded(monkeypatch):
    from steadyhop.operators import packed as module

    p = packed(ring(200), [(0, 0)], ring(200))
    sets, i, j, _ = p.levels(0, 400_000)
    assert i == 200 * 200 - 2 * 200 + 3 and sets.bytes <= i * (64 + 25) and sets.words >= i * 4
    assert {bits for bits, _ in sets.kept} == {False, True} and sets[3].sum() == sets.sizes[3] == 1
    monkeypatch.setattr(module, "LEVEL_BYTES", 10_000)
    with pytest.raises(BudgetExceeded):
        p.levels(0, 400_000)
    assert names(p, p.auto(0, 400_000)) == set(range(200))


def test_edge_cases():
    for dp, ep, ip, want in (
        ([(0, 1)], [], [(1, 2)], set()), ([(0, 1)], [(0, 5)], [], {5}), ([], [(0, 5), (1, 6)], [(5, 7)], {5}), ([(0, 0)], [(0, 1)], [(1, 2), (2, 3)], {1, 2, 3}),
    ):
        p = packed(dp, ep, ip)
        assert names(p, p.aligned(p.number(0))[0]) == want == names(p, p.residue(p.number(0)))
    assert packed([], [], []).number(0) is None


def test_sources_are_spread(spark):
    frame = lambda e: spark.createDataFrame(e, "src long, dst long")
    dp = [(k, (k * 3 + 1) % 20) for k in range(20)]
    ep = [(k, k) for k in range(0, 20, 4)]
    g = Triple(frame(dp), frame(ep), frame(dp))
    sources = spark.createDataFrame([(k, k) for k in range(25)] + [(99, None)], "qid long, node long")
    got = {tuple(r) for r in solve_packed(g, sources.repartition(3)).answers.collect()}
    assert got == {(k, v) for k in range(20) for v in brute.answers(dp, ep, dp, k)}
    with pytest.raises(TooLarge):
        pack(g, 10)


def test_pairs_on_words_equal_pairs_on_rows(spark):
    """Same pairs and rounds on bit words, on rows, and over edges kept as two halves."""
    from steadyhop.operators import baselines
    from steadyhop.operators.sets import NODE, Through

    from . import brute

    f = lambda e, *c: spark.createDataFrame(e, f"{c[0]} long, {c[1]} long")
    plain, into, out = [(0, 1), (1, 2), (2, 3), (3, 0), (5, 0)], [(2, 100), (3, 100), (7, 100), (8, 101)], [(100, 4), (100, 0), (100, 3)]
    whole = plain + [(a, z) for a, v in into for w, z in out if v == w]
    ep = [(0, 0), (4, 2), (3, 7)]
    halves = Through(f(plain, "src", "dst"), f(into, "src", "via"), f(out, "via", "dst"))
    for g in (Triple(f(whole, "src", "dst"), f(ep, "src", "dst"), f(whole, "src", "dst")), Triple(halves, f(ep, "src", "dst"), halves)):
        for solve in (baselines.solve_naive, baselines.solve_seminaive, baselines.solve_magic, lambda *a, **k: baselines.solve_hybrid(*a, "single", **k)):
            words, rows = solve(g, 2), solve(g, 2, limit=0)
            assert {r[NODE] for r in words.answers.collect()} == {r[NODE] for r in rows.answers.collect()} == brute.answers(whole, ep, whole, 2)
            assert {k: words.metrics.values[k] for k in ("pairs", "rounds")} == {k: rows.metrics.values[k] for k in ("pairs", "rounds")}
    assert set(map(tuple, halves.whole().collect())) == set(whole)


def test_words_turned():
    from steadyhop.operators import pairwords

    rng = np.random.default_rng(0)
    for r, c in ((1, 1), (13, 70), (130, 9)):
        bits = rng.integers(0, 2, (r, pairwords._bytes(c) * 8)).astype(bool)
        bits[:, c:] = False
        assert np.array_equal(np.unpackbits(pairwords._turned(np.packbits(bits, axis=1), c, 64), axis=1, count=r).astype(bool), bits.T[:c])


def test_residues_of_long_rings_do_not_go_round():
    """Rings of coprime lengths of about a thousand: going round with tags of another ring takes a million rounds."""
    edges, ends, at = [], [], 1
    for n in (997, 1009, 1013, 1019):
        edges += [(at + k, at + (k + 1) % n) for k in range(n)] + [(0, at)]
        ends += [(at + k, at + k) for k in range(0, n, 25)]
        at += n
    p = packed(edges, ends, edges)
    began = time.time()
    found = names(p, p.residue(p.number(0)))
    assert time.time() - began < 30
    want, at = set(), 1
    for n in (997, 1009, 1013, 1019):  # an exit at place k has lengths of k + 1 modulo n, and an answer lies as many steps on
        want |= {at + (2 * k + 1) % n for k in range(0, n, 25)}
        at += n
    assert found == want
