"""Distributed solvers on the worked examples and on random graphs against brute force."""

import pytest

from steadyhop.operators import aligned, appearance, baselines, bitmaps, counting, periods, residue
from steadyhop.operators.sets import NODE, CyclicInput, Metrics, Through, Triple, same_set, subset
from steadyhop.plans.choose import solve
from steadyhop.workloads import fixture

from . import brute

COUNTER = set("iklmn")


def triple(spark, dp, ep, ip):
    return Triple(*(spark.createDataFrame(e, "src long, dst long") for e in (dp, ep, ip))).clean()


def nodes(result):
    return {r[NODE] for r in result.answers.collect()}


@pytest.fixture(scope="module")
def counter(spark):
    return fixture(spark, "counterexample_repaired")


@pytest.mark.parametrize("phase2", ["tagged", "stride", "memo"])
def test_closures(counter, phase2):
    r = aligned.solve_aligned(counter, "a", phase2=phase2)
    assert nodes(r) == COUNTER and (r.metrics.values["levels"], r.metrics.values["transient"], r.metrics.values["period"]) == (5, 2, 3)


@pytest.mark.parametrize("compare", ["gcd", "nodes", "lcm", "subset"])
def test_windows(counter, compare):
    r = aligned.solve_aligned(counter, "a", compare=compare, delay=compare == "nodes")
    assert nodes(r) == COUNTER and r.metrics.values["levels"] == 5


@pytest.mark.parametrize("run", [
    appearance.solve_by_factors, appearance.answers_by_appearance, appearance.answers_by_selection, aligned.solve_discovery, baselines.solve_naive,
    baselines.solve_seminaive, baselines.solve_magic, residue.solve_residue, solve, lambda g, s: aligned.solve_horizon(g, s, 4 * 7), lambda g, s: baselines.solve_cte(g, s, 29),
])
def test_other_methods(counter, run):
    assert nodes(run(counter, "a")) == COUNTER


@pytest.mark.parametrize("split", baselines.SPLITS)
@pytest.mark.parametrize("coupling", baselines.COUPLINGS)
def test_hybrids(counter, split, coupling):
    assert nodes(baselines.solve_hybrid(counter, "a", split, coupling)) == COUNTER


def test_unsafe_methods_miss_answers(counter):
    assert nodes(aligned.solve_early_stop(counter, "a")) == COUNTER - {"m"}
    assert nodes(aligned.solve_per_level(counter, "a", 5)) < COUNTER
    with pytest.raises(CyclicInput):
        aligned.solve_classic(counter, "a", max_levels=8)


@pytest.mark.parametrize("seed", range(3))
def test_random_graphs(spark, seed):
    for dp, ep, ip in brute.cases(10 + seed, 4):
        if not (dp and ep and ip):
            continue
        g, want = triple(spark, dp, ep, ip), brute.answers(dp, ep, ip, 0)
        r = aligned.solve_aligned(g, 0)
        assert nodes(r) == want
        assert nodes(appearance.solve_by_factors(g, 0, "tagged")) == want
        v = r.metrics.values
        if not v["cyclic"]:
            c = aligned.solve_classic(g, 0)
            assert nodes(c) == want and c.metrics.values["semi_joins_ip"] == v["semi_joins_ip"] if "semi_joins_ip" in v else True


def test_many_sources(spark):
    dp, ep, ip = [(0, 1), (1, 2), (2, 0), (2, 3), (4, 5), (5, 6), (7, 7)], [(0, 0), (3, 1), (6, 2), (7, 0)], [(0, 1), (1, 2), (2, 0), (0, 3), (3, 3)]
    g = triple(spark, dp, ep, ip)
    sources = spark.createDataFrame([(k, k) for k in range(10)] + [(50, None)], "qid long, node long")
    got = {tuple(r) for r in aligned.solve_aligned_many(g, sources).answers.select("qid", NODE).collect()}
    assert got == {(k, v) for k in range(10) for v in brute.answers(dp, ep, ip, k)}


def test_edge_cases(spark):
    cases = [
        ([(0, 1)], [], [(1, 2)]), ([(0, 1)], [(0, 5)], []), ([], [(0, 5), (1, 6)], [(5, 7)]), ([(0, 0)], [(0, 1)], [(1, 2), (2, 3)]), ([(3, 4)], [(3, 3)], [(3, 4)]),
        ([(0, 1), (0, 1), (1, 0)], [(0, 0), (0, 0)], [(0, 1), (1, 0), (1, 0)]), ([(0, 1), (1, 2)], [(2, 9)], [(9, 8), (8, 9)]),
    ]
    for dp, ep, ip in cases:
        assert nodes(aligned.solve_aligned(triple(spark, dp, ep, ip), 0)) == brute.answers(dp, ep, ip, 0)


def test_nulls_are_dropped_and_types_must_agree(spark):
    f = lambda e, t="long": spark.createDataFrame(e, f"src {t}, dst {t}")
    g = Triple(f([(0, 1), (None, 1), (1, None)]), f([(1, 2), (None, None)]), f([(2, 3)])).clean()
    assert (g.dp.count(), g.ep.count()) == (1, 1) and nodes(aligned.solve_aligned(g, 0)) == {3}
    with pytest.raises(TypeError):
        Triple(f([(0, 1)]), f([("a", "b")], "string"), f([(0, 1)])).clean()


def test_connect(spark):
    g, sets = counting.connect(fixture(spark, "example_repaired"), "a")
    assert {tuple(r) for r in g.dp.collect()} == {("a", "b"), ("b", "c"), ("b", "d"), ("c", "b"), ("c", "e")}
    assert {r[NODE] for r in sets["drivers"].collect()} == {"i", "j"}
    assert {r[NODE] for r in sets["ip"].collect()} == set("hijlmnop")


def test_pair_index(spark):
    g = fixture(spark, "example_repaired")
    index = baselines.PairIndex.build(g)
    assert {r[NODE] for r in index.lookup("a").collect()} == set("hijlmnop")
    assert "PartitionFilters" in index.lookup("a")._jdf.queryExecution().executedPlan().toString()


def test_appearance_functions(spark):
    g = fixture(spark, "example_repaired")
    lv = counting.counting_levels(g.dp, "a", Metrics("t"))
    own = {r[NODE]: (r["alpha"], r["beta"]) for r in appearance.appearance_functions(lv, canonical=True).collect()}
    from .test_lasso import value

    sets = brute.levels([tuple(r) for r in g.dp.collect()], "a", 40)
    for v, f in own.items():
        assert all(value(*f, n) == int(v in sets[n]) for n in range(40))
    assert {r[NODE] for r in appearance.is_periodic(lv).where("periodic").collect()} == {"b", "c", "d", "e"}
    assert {(r["driver"], r["level"], r["shift"]) for r in appearance.displacements(lv, g.ep).collect()} == {("h", 0, 4), ("i", 2, 2), ("j", 3, 1)}


def test_components_and_periods(spark):
    edges = [(0, 1), (1, 2), (2, 0), (2, 3), (3, 4), (4, 5), (5, 6), (6, 3), (6, 7), (7, 7), (8, 0)]
    e = spark.createDataFrame(edges, "src long, dst long")
    comp = {r[NODE]: r["component"] for r in periods.strong_components(e).collect()}
    assert comp == {0: 2, 1: 2, 2: 2, 3: 6, 4: 6, 5: 6, 6: 6, 7: 7}
    assert {r["component"]: r["period"] for r in periods.periods_of(e, periods.strong_components(e)).collect()} == {2: 3, 6: 4, 7: 1}
    assert periods.component_periods(e) == [1, 3, 4] and periods.component_periods(e, 3) == [1, 4] and periods.circuit_gcd(e) == 1


def test_bit_words(spark):
    rows = [(0, 1), (0, 2), (1, 2), (1, 1), (2, 3), (3, 1), (3, 2), (3, 3)] + [(4, k) for k in range(0, 200_000, 7)]
    lv = spark.createDataFrame(rows, "level int, node long")
    ids = bitmaps.dense_ids(lv.select(NODE))
    got = sorted((r["id"], r[NODE]) for r in ids.collect())
    assert [k for k, _ in got] == list(range(1, len(got) + 1)) and [v for _, v in got] == sorted(v for _, v in got)
    words = bitmaps.bitmap_levels(lv, ids).cache()
    assert {(r["a"], r["b"]) for r in bitmaps.equal_levels(words).collect()} == {(0, 1)}
    assert bitmaps.subset_of(words, 0, 3) and not bitmaps.subset_of(words, 3, 0)
    assert {r["level"]: r["size"] for r in bitmaps.sizes(words).collect()}[4] == len(range(0, 200_000, 7))
    assert {tuple(r) for r in bitmaps.decode(words, ids).where("level < 4").collect()} == {r for r in rows if r[0] < 4}


def test_set_comparison(spark):
    f = lambda x: spark.createDataFrame([(v,) for v in x], "node long")
    assert same_set(f([1, 2]), f([2, 1, 1])) and not same_set(f([1]), f([1, 2])) and subset(f([1]), f([1, 2])) and not subset(f([3]), f([1, 2]))


def test_metrics_tables(spark, counter):
    r = aligned.solve_aligned(counter, "a")
    assert {x["metric"]: x["value"] for x in r.metrics.to_df(spark).collect()}["cyclic"] == 1
    assert {x["phase"] for x in r.metrics.trace_df(spark).collect()} == {"down", "up", "close"}


def test_tuples_and_bounds(spark, counter):
    from steadyhop.operators import measures

    r = aligned.solve_aligned(counter, "a", phase2="stride")
    assert r.metrics.values["tuples"] > 0 and all(measures.within_bounds(r.metrics, 5, 8).values())
    dp = [tuple(x) for x in counter.dp.collect()]
    down = [t for p, _, _, t in r.metrics.trace if p == "down"][1:]
    sets = brute.levels(dp, "a", 5)
    assert down == [sum(a in s for a, _ in dp) for s in sets[:5]]


def test_period_of_a_node_against_its_components(spark):
    """A walk through one component only: the node's period divides the component's; several walks may shorten it."""
    from steadyhop.functions.lasso import canonical_pair

    for edges, node, period in (([(0, 1), (1, 2), (2, 3), (3, 1)], 2, 3), ([(0, 1), (1, 2), (2, 1), (0, 3), (3, 1)], 2, 1), ([(0, 1), (1, 2), (2, 1), (2, 3), (3, 4), (4, 5), (5, 3)], 3, 1)):
        g = spark.createDataFrame(edges, "src long, dst long")
        lv = counting.counting_levels(g, 0, Metrics("t"))
        own = {r[NODE]: (r["alpha"], r["beta"]) for r in appearance.appearance_functions(lv).collect()}
        assert len(canonical_pair(*own[node])[1]) == period
        periodic = {r[NODE] for r in appearance.is_periodic(lv).where("periodic").collect()}
        assert periodic == {v for v in own if "1" in canonical_pair(*own[v])[1]}


def test_stored_edges_are_pruned(spark, counter):
    from steadyhop.operators.sets import StoredEdges, met

    g = counter.stored(7)
    for phase2 in ("tagged", "memo", "stride"):
        assert nodes(aligned.solve_aligned(g, "a", phase2=phase2)) == COUNTER
    assert {r[NODE] for r in counting.reach(counter.dp.limit(0).select("src").withColumnRenamed("src", NODE), g.dp).collect()} == set()
    some = met(g.dp, {"buckets": 0b101})
    plan = some._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [bucket" in plan and " IN (0,2)" in plan
    assert isinstance(g.dp, StoredEdges) and g.dp.met_by(None).count() == counter.dp.count()


def test_every_solver_takes_stored_edges(spark, counter):
    """Relations in prunable form are read as plain ones by methods that do not prune."""
    g = counter.stored(5)
    assert nodes(aligned.solve_discovery(g, "a")) == COUNTER
    assert nodes(baselines.solve_magic(g, "a")) == COUNTER
    assert nodes(residue.solve_residue(g, "a")) == COUNTER
    assert nodes(bitmaps.solve_bits(g, "a")) == COUNTER
    assert nodes(appearance.solve_by_factors(g, "a")) == COUNTER
    assert nodes(aligned.solve_per_level(g, "a", 5)) <= COUNTER and nodes(aligned.solve_early_stop(g, "a")) < COUNTER
    many = aligned.solve_aligned_many(g, spark.createDataFrame([(1, "a"), (2, "b")], "qid long, node string")).answers.collect()
    assert {r[NODE] for r in many if r["qid"] == 1} == COUNTER
    assert counting.connect(g, "a")[1]["drivers"].count() == 2


def test_bit_words_count_words(spark, counter):
    r = bitmaps.solve_bits(counter, "a")
    assert nodes(r) == COUNTER and r.metrics.values["levels"] == 5
    # one bucket of 512 words a level: five levels' signatures, the sixth's, and the comparison that ends the loop
    assert r.metrics.values["word_operations"] == 7 * 512 and r.metrics.values["set_comparisons"] == 1
    acyclic = Triple(*(spark.createDataFrame(e, "src long, dst long") for e in ([(0, 1), (1, 70_000)], [(70_000, 5)], [(5, 6), (6, 7)])))
    assert nodes(bitmaps.solve_bits(acyclic, 0)) == {7} and nodes(bitmaps.solve_bits(acyclic, 9)) == set()


def test_tiers_of_the_planner(spark, counter):
    from steadyhop.operators.sets import BudgetExceeded
    from steadyhop.plans.choose import solve

    for options, tier in (({}, 0), ({"packed_edges": 0}, 1), ({"packed_edges": 0, "rounds": 3}, 2)):
        r = solve(counter, "a", **options)
        assert nodes(r) == COUNTER and r.metrics.values["tier"] == tier
    with pytest.raises(BudgetExceeded):
        solve(counter, "a", packed_edges=0, rounds=3, residue_rounds=1)


def test_residues_on_random_graphs(spark):
    for dp, ep, ip in brute.cases(21, 4):
        frame = lambda e: spark.createDataFrame(e, "src long, dst long")
        g = Triple(*map(frame, (dp, ep, ip)))
        assert nodes(residue.solve_residue(g, 0)) == brute.answers(dp, ep, ip, 0)
        assert nodes(residue.solve_residue(g, 0, "cyclic_pairs")) <= brute.answers(dp, ep, ip, 0)


def test_delay_keeps_each_node_once(spark):
    e = spark.createDataFrame([(k, (k + 1) % 4) for k in range(4)] + [(3, 1)], "src long, dst long")
    a, b = (counting.counting_levels(e, 0, Metrics("t"), delay=d) for d in (False, True))
    assert (a.i, a.j, a.sizes) == (b.i, b.j, b.sizes) == (11, 10, a.sizes)


def test_triangle_as_halves(spark, sf_dir):
    """The view kept as halves holds the view's edges, and its components and periods are those of the whole."""
    from steadyhop.operators.sets import Through
    from steadyhop.sources.edges import edges, run_sql
    from steadyhop.workloads import WORKLOADS

    w = WORKLOADS["w17"]
    g = w.triple(spark, sf_dir)
    whole = edges(spark, sf_dir, "trade_triangle").distinct()
    assert isinstance(g.dp, Through) and g.dp is g.ip
    assert {tuple(r) for r in g.dp.whole().collect()} == {tuple(r) for r in whole.collect()}
    assert w.constant(spark, sf_dir) == run_sql(spark, sf_dir, w.source).first()[0]


def test_components_and_periods_of_halves(spark):
    f = lambda e, *c: spark.createDataFrame(e, f"{c[0]} long, {c[1]} long")
    g = Through(f([(0, 1), (1, 2), (4, 2), (7, 7), (2, 9)], "src", "dst"), f([(2, 100), (3, 100), (8, 101)], "src", "via"), f([(100, 0), (100, 4), (101, 5)], "via", "dst"))
    parts = periods.strong_components(g)
    assert {tuple(r) for r in parts.collect()} == {tuple(r) for r in periods.strong_components(g.whole()).collect()}
    assert {tuple(r) for r in periods.periods_of(g, parts).collect()} == {tuple(r) for r in periods.periods_of(g.whole(), parts).collect()}
    assert nodes(residue.solve_residue(Triple(g, f([(2, 3), (0, 0)], "src", "dst"), g), 0)) == nodes(residue.solve_residue(Triple(g.whole(), f([(2, 3), (0, 0)], "src", "dst"), g.whole()), 0))


def test_classic_is_bounded_by_the_nodes(spark):
    """As many levels as nodes are no cycle; one more is. A fixed bound would call long chains cyclic."""
    chain = [(k, k + 1) for k in range(6)]
    assert nodes(aligned.solve_classic(triple(spark, chain, [(6, 6)], [(6, 6)]), 0)) == {6}
    with pytest.raises(CyclicInput, match="after 3$"):
        aligned.solve_classic(triple(spark, [(0, 1), (1, 2), (2, 0)], [(1, 1)], [(1, 1)]), 0)


def test_long_chains_go_to_the_packed_tier(spark):
    """A chain has a level per node, and a level is a job; short relations, and those over the bound, stay with levels."""
    chain = lambda n: spark.createDataFrame([(k, k + 1) for k in range(n)], "src long, dst long")
    same = lambda n: spark.createDataFrame([(k, k) for k in range(n)], "src long, dst long")
    tracker, n = spark.sparkContext.statusTracker(), 20_500
    spark.sparkContext.setJobGroup("chain", "")
    one = chain(n)
    found = aligned.solve_aligned(Triple(one, same(n), one), 0, late=8)
    assert {r[0] for r in found.answers.collect()} == set(range(0, n + 1, 2)) and found.metrics.values["packed"] == 3 * n
    assert len(tracker.getJobIdsForGroup("chain")) < 60
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    for size, bound in ((5, 4_000_000), (12, 3)):
        one = chain(size)
        found = aligned.solve_aligned(Triple(one, same(size), one), 0, late=8, packed_edges=bound)
        assert {r[0] for r in found.answers.collect()} == set(range(0, size + 1, 2)) and found.metrics.values["levels"] == size + 1


@pytest.mark.parametrize("run", [appearance.answers_by_appearance, appearance.answers_by_selection])
def test_walks_of_many_drivers_are_not_rows(spark, run):
    """Walks on arrays find what rows find and what brute force finds; a driver may have several functions, or no edge."""
    for dp, ep, ip in [*brute.cases(11, 4), ({(0, 1), (1, 2), (2, 0)}, {(0, 9), (1, 0), (2, 1), (0, 1)}, {(0, 1), (1, 0), (1, 3)})]:
        if not (dp and ep and ip):
            continue
        g = triple(spark, *map(list, (dp, ep, ip)))
        fast, slow = run(g, 0), run(g, 0, packed_edges=0)
        assert nodes(fast) == nodes(slow) == brute.answers(dp, ep, ip, 0)
        assert fast.metrics.values["packed"] == len(set(ip)) and "packed" not in slow.metrics.values


def test_late_classic_levels_are_counted_on_arrays(spark):
    """Beyond ``late`` levels one task counts on: the same answers, cycles refused, relations over the bound a job a level."""
    import numpy as np

    rng = np.random.default_rng(8)
    down = [(k, k + 1) for k in range(40)] + sorted({(int(a), int(a) + 3) for a in rng.integers(0, 37, 9)})
    up = [(100 + k, 101 + k) for k in range(60)] + sorted({(100 + int(a), 100 + int(b)) for a, b in rng.integers(0, 60, (12, 2))})
    g = triple(spark, down, [(k, 100 + k % 7) for k in range(0, 41, 3)], up)
    want = brute.answers(down, [(k, 100 + k % 7) for k in range(0, 41, 3)], up, 0)
    found = aligned.solve_classic(g, 0, late=4)
    assert nodes(found) == want and found.metrics.values["packed"] == 1
    assert nodes(aligned.solve_classic(g, 0, late=4, packed_edges=10)) == want
    with pytest.raises(CyclicInput):
        aligned.solve_classic(triple(spark, [(k, (k + 1) % 9) for k in range(9)], [(1, 1)], [(1, 1)]), 0, late=4)
