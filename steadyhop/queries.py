"""All queries of the core, by name, with the DuckDB SQL that checks them where SQL can."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from steadyhop.functions import lasso
from steadyhop.operators import aligned, appearance, baselines, bitmaps, counting, measures, packed, relational, residue
from steadyhop.operators.periods import circuit_gcd, threshold
from steadyhop.operators.sets import NODE, Metrics, Result, Triple, ends
from steadyhop.plans.choose import solve
from steadyhop.plans.rules import linear_recursive
from steadyhop.sources.edges import PAGE_LINK_DUCK, VIEWS, duck, edges
from steadyhop.streaming import edges as streams
from steadyhop.workloads import FIXTURES, WORKLOADS, Workload, densities, fixture, fixture_workload, shaped_workload

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = dict(relational.QUERIES)
ORACLES: dict[str, str] = dict(relational.ORACLES)


def _add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        ORACLES[name] = sql


def _oracle(w: Workload) -> str:
    return w.oracle().replace("AS (page_link)", f"AS ({PAGE_LINK_DUCK})")


def _solver(w: Workload, run: Callable[[Triple, object], Result]) -> Query:
    return lambda spark, sf_dir: run(w.triple(spark, sf_dir), w.constant(spark, sf_dir)).answers


def _one(g: Triple, s) -> DataFrame:
    return g.dp.sparkSession.range(1).select(F.col("id").alias("qid"), F.lit(s).cast(g.dp.schema["src"].dataType).alias(NODE))


def _packed(method: str) -> Callable[[Triple, object], Result]:
    def run(g: Triple, s) -> Result:
        r = packed.solve_packed(g, _one(g, s), method)
        r.answers = r.answers.select(NODE)
        return r

    return run


def _of_tier(tier: int, r: Result) -> Result:
    if r.metrics.values["tier"] != tier:
        raise AssertionError(f"tier {r.metrics.values['tier']} instead of {tier}")
    return r


def _late(g: Triple, s) -> Result:
    """Documents of a source are one chain: as many levels as documents."""
    return aligned.solve_aligned(g, s, late=8)


def _late_classic(g: Triple, s) -> Result:
    return aligned.solve_classic(g, s, late=8)


# W2's exits, W4's, W10's, W16's and W17's relations hold keys that 50, 10, 20, 5 or 7 divide: these are the workloads' definitions, not samples.
# the cycle-safe method on every workload; those that repeat late go through the packed tier
for _n in ("w1", "w2", "w3", "w4", "w5", "w6", "w7", "w8", "w8_types", "w10", "w16", "w17", "pages", "docs"):
    _add(f"aligned_{_n}", _solver(WORKLOADS[_n], _late if _n == "docs" else aligned.solve_aligned), _oracle(WORKLOADS[_n]))
for _n, _w in WORKLOADS.items():
    _add(f"packed_{_n}", _solver(_w, _packed("auto" if _n == "labels" else "aligned")), _oracle(_w))
for _n in ("w5", "w9", "w16", "w17", "labels"):
    _add(f"residue_{_n}", _solver(WORKLOADS[_n], _packed("residue")), _oracle(WORKLOADS[_n]))
for _n in ("w5", "w9", "w16", "w17"):
    _add(f"residue_frames_{_n}", _solver(WORKLOADS[_n], residue.solve_residue), _oracle(WORKLOADS[_n]))
for _n in ("w2", "w5", "w9", "w17"):
    _add(f"auto_{_n}", _solver(WORKLOADS[_n], solve), _oracle(WORKLOADS[_n]))
# the planner's other tiers: levels where relations are too large to be packed, residues where levels do not repeat in time
for _n in ("w2", "w4", "w17"):
    _add(f"auto_levels_{_n}", _solver(WORKLOADS[_n], lambda g, s: _of_tier(1, solve(g, s, packed_edges=0))), _oracle(WORKLOADS[_n]))
for _n in ("w9", "w16", "w17"):
    _add(f"auto_residues_{_n}", _solver(WORKLOADS[_n], lambda g, s: _of_tier(2, solve(g, s, packed_edges=0, rounds=3))), _oracle(WORKLOADS[_n]))
for _n in FIXTURES:
    _w = fixture_workload(_n)
    _add(_n, lambda spark, sf_dir, n=_n: aligned.solve_aligned(fixture(spark, n), "a").answers, _w.oracle())
for _n, _w in densities().items():
    _add(f"packed_{_n}", _solver(_w, _packed("aligned")), _w.oracle())

# the walked relations in partitions that hops prune
for _n in ("w2", "w4"):
    _add(f"aligned_stored_{_n}", _solver(WORKLOADS[_n], lambda g, s: aligned.solve_aligned(g.stored(), s)), _oracle(WORKLOADS[_n]))

# variants of the method, the methods it is compared with, on workloads and on both fixtures
def _horizon(g: Triple, s) -> Result:
    """Bounded by the nodes of DP times those of IP, which is complete; for small graphs."""
    count = lambda e: e.select(F.explode(F.array("src", "dst"))).distinct().count()
    return aligned.solve_horizon(g, s, max(1, count(g.dp) * count(g.ip)))


VARIANTS: dict[str, Callable[[Triple, object], Result]] = {
    **{f"aligned_{v}": (lambda g, s, o=o: aligned.solve_aligned(g, s, **o)) for v, o in {
        "gcd": {"compare": "gcd"}, "nodes": {"compare": "nodes"}, "lcm": {"compare": "lcm"}, "subset": {"compare": "subset"}, "delay": {"delay": True},
        "stride": {"phase2": "stride"}, "memo": {"phase2": "memo"}, "tagged": {"phase2": "tagged"},
    }.items()},
    "aligned_bits": bitmaps.solve_bits, "factors": appearance.solve_by_factors, "discovery": aligned.solve_discovery,
    "by_appearance": appearance.answers_by_appearance, "by_selection": appearance.answers_by_selection,
    "magic": baselines.solve_magic, "seminaive": baselines.solve_seminaive, "naive": baselines.solve_naive, "horizon": _horizon,
    "residue_frames": residue.solve_residue,
    **{f"hybrid_{a}_{b}": (lambda g, s, a=a, b=b: baselines.solve_hybrid(g, s, a, b)) for a in baselines.SPLITS for b in baselines.COUPLINGS},
}
_HYBRIDS = tuple(f"hybrid_{a}_{b}" for a in baselines.SPLITS for b in baselines.COUPLINGS)
RUNS: dict[str, tuple[str, ...]] = {
    "w1": ("magic", "seminaive", "naive"),
    "w2": ("factors", "magic", "discovery", "by_selection", "hybrid_nonrecurring_integrated", "hybrid_nonrecurring_independent", "hybrid_single_integrated"),
    "w4": ("aligned_gcd", "aligned_nodes", "aligned_lcm", "aligned_subset", "aligned_delay", "aligned_stride", "aligned_memo", "aligned_tagged", "aligned_bits", "discovery", "by_appearance", "by_selection", "magic"),
    "w5": (*(f"aligned_{v}" for v in ("gcd", "nodes", "lcm", "subset", "delay", "stride", "memo", "tagged", "bits")), "factors", "discovery", "by_appearance", "by_selection", "magic", "seminaive", "naive", "horizon", *_HYBRIDS),
    "w16": ("aligned_gcd", "aligned_lcm", "aligned_delay", "aligned_bits", "factors", "discovery", "by_selection", "magic", "seminaive", "naive", "hybrid_nonrecurring_integrated"),
    "w17": ("aligned_gcd", "aligned_lcm", "aligned_bits", "factors", "discovery", "by_selection", "magic", "seminaive", "hybrid_nonrecurring_integrated", "hybrid_level_cut_integrated"),
}
for _n, _runs in RUNS.items():
    for _v in _runs:
        _add(f"{_v}_{_n}", _solver(WORKLOADS[_n], VARIANTS[_v]), _oracle(WORKLOADS[_n]))
for _n in ("example_repaired", "counterexample_repaired"):
    for _v, _f in VARIANTS.items():
        if _n.startswith("counter") or _v in ("magic", "discovery", "by_appearance", "by_selection", "factors", "horizon", "aligned_bits", "residue_frames", "hybrid_single_integrated"):
            _add(f"{_v}_{_n.removesuffix('_repaired')}", lambda spark, sf_dir, n=_n, f=_f: f(fixture(spark, n), "a").answers, fixture_workload(_n).oracle())
# shapes of the fixtures over the customers
_add("counterexample_printed", _solver(shaped_workload("counterexample_printed"), aligned.solve_aligned), _oracle(shaped_workload("counterexample_printed")))
for _v, _n in (("aligned_memo", "counterexample"), ("aligned_stride", "counterexample"), ("factors", "counterexample"), ("naive", "counterexample"), ("factors", "example")):
    _w = shaped_workload(f"{_n}_repaired")
    _add(f"{_v}_{_n}", _solver(_w, VARIANTS[_v]), _oracle(_w))
for _n in ("w1", "w3", "docs"):
    _add(f"classic_{_n}", _solver(WORKLOADS[_n], _late_classic if _n == "docs" else aligned.solve_classic), _oracle(WORKLOADS[_n]))
    _add(f"per_level_{_n}", _solver(WORKLOADS[_n], aligned.solve_per_level), _oracle(WORKLOADS[_n]))
_add("cte_w5", _solver(WORKLOADS["w5"], lambda g, s: baselines.solve_cte(g, s, 9)), _oracle(WORKLOADS["w5"]))
_add("cte_w1", _solver(WORKLOADS["w1"], lambda g, s: baselines.solve_cte(g, s, 8)), _oracle(WORKLOADS["w1"]))


def special_cases(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(case, node): an exit part that is empty or missed, an empty induced part, a source outside, a self loop, cycles in the induced part alone."""
    cases = {
        "no_exit": ("ab bc", "", "xy"), "missed_exit": ("ab bc", "qx", "xy"), "no_induced": ("ab bc", "ax bx cz", ""), "source_outside": ("bc cb", "ax", "xy"),
        "self_loop": ("aa", "ax", "xy yz"), "cyclic_induced": ("ab bc", "cx", "xy yx"),
    }
    pairs = lambda x: spark.createDataFrame([(p[0], p[1]) for p in x.split()], "src string, dst string")
    out = None
    for name, parts in cases.items():
        one = aligned.solve_aligned(Triple(*map(pairs, parts)), "a").answers.select(F.lit(name).alias("case"), NODE)
        out = one if out is None else out.union(one)
    return out


_add("special_cases", special_cases, """SELECT * FROM (VALUES ('no_induced', 'x'), ('source_outside', 'x'), ('self_loop', 'x'), ('self_loop', 'y'), ('self_loop', 'z'), ('cyclic_induced', 'x')) AS t("case", node)""")


def pair_index_w16(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = WORKLOADS["w16"]
    return baselines.PairIndex.build(w.triple(spark, sf_dir)).lookup(w.constant(spark, sf_dir))


_add("pair_index_w16", pair_index_w16, _oracle(WORKLOADS["w16"]))

def _sources(spark: SparkSession, sf_dir: str, table: str, key: str) -> DataFrame:
    """The stated set of constants: every row whose id 20 divides."""
    return spark.read.parquet(f"{sf_dir}/{table}.parquet").where(f"{key} % 20 = 0").selectExpr(f"{key} AS qid", f"{key} AS node")


def _batch_sql(w: Workload, table: str, key: str) -> str:
    select = "SELECT DISTINCT CAST(x AS BIGINT) AS qid, y AS node FROM pairs WHERE x % 20 = 0"
    return w.oracle(select).replace("magic(n) AS (SELECT c FROM s", f"magic(n) AS (SELECT {key} FROM {table} WHERE {key} % 20 = 0")


def batch_sources_w10(spark: SparkSession, sf_dir: str) -> DataFrame:
    return aligned.solve_aligned_many(WORKLOADS["w10"].triple(spark, sf_dir), _sources(spark, sf_dir, "supplier", "s_suppkey")).answers


def packed_sources_w2(spark: SparkSession, sf_dir: str) -> DataFrame:
    sources = _sources(spark, sf_dir, "customer", "c_custkey")
    return packed.solve_packed(WORKLOADS["w2"].triple(spark, sf_dir), sources.repartition(spark.sparkContext.defaultParallelism, "qid")).answers


_add("batch_sources_w10", batch_sources_w10, _batch_sql(WORKLOADS["w10"], "supplier", "s_suppkey"))
_add("packed_sources_w2", packed_sources_w2, _batch_sql(WORKLOADS["w2"], "customer", "c_custkey"))


def _levels(w: Workload, spark: SparkSession, sf_dir: str, stop_at: int | None = None) -> tuple[Triple, counting.Levels]:
    g = w.triple(spark, sf_dir)
    return g, counting.counting_levels(g.dp, w.constant(spark, sf_dir), Metrics("levels"), stop_at=stop_at)


_WALK = """WITH RECURSIVE {ctes}, walk(node, level) AS (SELECT c, 0 FROM s UNION SELECT dst, level + 1 FROM walk JOIN dp ON src = node WHERE level < {h}) """


def _walk(w: Workload, h: int, select: str) -> str:
    return _WALK.format(ctes=w.ctes(), h=h) + select


def levels_w6(spark, sf_dir):
    return _levels(WORKLOADS["w6"], spark, sf_dir)[1].table.select("level", NODE)


_add("levels_w6", levels_w6, _walk(WORKLOADS["w6"], 17, "SELECT level, node FROM walk"))


def appearance_w6(spark, sf_dir):
    """The functions' first 60 values, from their finite form."""
    own = appearance.appearance_functions(_levels(WORKLOADS["w6"], spark, sf_dir)[1], canonical=True)
    return own.withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(59)))).where(lasso.at(F.col("alpha"), F.col("beta"), F.col("level")) == 1).select(NODE, "level")


_add("appearance_w6", appearance_w6, _walk(WORKLOADS["w6"], 59, "SELECT node, level FROM walk"))


def appearance_w5(spark, sf_dir):
    return appearance.appearance_functions(_levels(WORKLOADS["w5"], spark, sf_dir)[1], canonical=True)


_add("appearance_w5", appearance_w5, "SELECT * FROM (VALUES ('assistant', '', '01'), ('user', '', '10')) AS t(node, alpha, beta)")


def selection_w4(spark, sf_dir):
    g, lv = _levels(WORKLOADS["w4"], spark, sf_dir)
    own = appearance.selection_functions(lv, g.ep)
    return own.withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(9)))).where(lasso.at(F.col("alpha"), F.col("beta"), F.col("level")) == 1).select("driver", "level")


_add("selection_w4", selection_w4, _walk(WORKLOADS["w4"], 9, "SELECT DISTINCT dst AS driver, level FROM walk JOIN ep ON ep.src = node"))


def factors_w6(spark, sf_dir):
    """A factor per level at which the driver is reached: its distance, displacement and whether it repeats."""
    g, lv = _levels(WORKLOADS["w6"], spark, sf_dir)
    return lasso.factors(appearance.selection_functions(lv, g.ep), "driver").select("driver", "dist", "shift", "periodic")


_add("factors_w6_table", factors_w6, _walk(WORKLOADS["w6"], 17, "SELECT DISTINCT dst AS driver, level AS dist, 18 - level AS shift, level >= 17 AS periodic FROM walk JOIN ep ON ep.src = node"))


def displacement_w6(spark, sf_dir):
    g, lv = _levels(WORKLOADS["w6"], spark, sf_dir)
    return appearance.displacements(lv, g.ep)


_add("displacement_w6", displacement_w6, _walk(WORKLOADS["w6"], 17, "SELECT DISTINCT dst AS driver, level, 18 - level AS shift FROM walk JOIN ep ON ep.src = node"))


def appearance_prefix_w4(spark, sf_dir):
    """Each node's appearance function up to 9, as one string."""
    own = appearance.appearance_prefix(_levels(WORKLOADS["w4"], spark, sf_dir, 10)[1], 9)
    return own.select(NODE, F.array_join(F.transform("bits", lambda b: b.cast("string")), "").alias("bits"))


_add("appearance_prefix_w4", appearance_prefix_w4, _walk(WORKLOADS["w4"], 9, """SELECT node, string_agg(CASE WHEN l IN (SELECT level FROM walk w WHERE w.node = n.node) THEN '1' ELSE '0' END, '' ORDER BY l) AS bits
 FROM (SELECT DISTINCT node FROM walk) n, range(0, 10) t(l) GROUP BY node"""))


def component_period_w16(spark, sf_dir):
    """(gcd, m): gcd of circuit lengths, and from which multiple of it on all are lengths of closed walks at a node of the ring with a chord."""
    from steadyhop.workloads import ring

    g = edges(spark, sf_dir, "supp_part")
    ends = spark.createDataFrame(ring(5), "src long, dst long")
    return spark.createDataFrame([("supp_part", circuit_gcd(g), None), ("ring", circuit_gcd(ends), threshold(ends, 0, circuit_gcd(ends), 25))], "part string, gcd long, m long")


_add("component_period_w16", component_period_w16, "SELECT * FROM (VALUES ('supp_part', 2::BIGINT, NULL::BIGINT), ('ring', 1, 17)) AS t(part, gcd, m)")


def periods_against_component(spark, sf_dir):
    """(node, period, divides): a node's appearance function has a period that divides its component's, and may be longer in coming."""
    g, lv = _levels(WORKLOADS["w17"], spark, sf_dir)
    own = appearance.appearance_functions(lv, canonical=True)
    gcd = circuit_gcd(g.dp, WORKLOADS["w17"].constant(spark, sf_dir))
    return own.where(F.length("beta") > 0).select(NODE, F.length("beta").alias("period"), (F.lit(gcd) % F.length("beta") == 0).alias("divides"))


_add("periods_against_component", periods_against_component, _walk(WORKLOADS["w17"], 60, "SELECT DISTINCT node, 3 AS period, true AS divides FROM walk WHERE level > 40"))


def is_periodic_w9(spark, sf_dir):
    """Nodes that some walk through a cycle reaches; levels come from the packed tier, as they repeat late."""
    w = WORKLOADS["w9"]
    p = packed.pack(w.triple(spark, sf_dir))
    sets, i, j, cyclic = p.levels(p.number(w.constant(spark, sf_dir)), packed.ROUNDS)
    rows = [(k, x) for k in range(i) for x in p.names[sets[k]].tolist()]
    levels = counting.Levels(spark.createDataFrame(rows, "level int, node long"), i, j, cyclic, sets.sizes)
    return appearance.is_periodic(levels)


_add("is_periodic_w9", is_periodic_w9, "SELECT n_nationkey::BIGINT AS node, n_nationkey > 0 AS periodic FROM nation WHERE n_nationkey <= 23")


def lemma_checks_w17(spark, sf_dir):
    """(check, n, ok): aligned factors moved back give the selection function again, and have 1s only at its length and every period after."""
    g, lv = _levels(WORKLOADS["w17"], spark, sf_dir)
    chosen = appearance.selection_functions(lv, g.ep).select("alpha", "beta").distinct()
    both = [(lasso.check_shift(chosen, 20), "shift"), (lasso.check_alignment(chosen, 40), "alignment")]
    return both[0][0].groupBy("n").agg(F.min("ok").alias("ok")).select(F.lit("shift").alias("check"), "n", "ok").union(
        both[1][0].groupBy("n").agg(F.min("ok").alias("ok")).select(F.lit("alignment").alias("check"), "n", "ok"))


_add("lemma_checks_w17", lemma_checks_w17, """SELECT 'shift' AS "check", n::INT AS n, true AS ok FROM range(0, 21) t(n) UNION ALL SELECT 'alignment', n::INT, true FROM range(0, 41) t(n)""")


def aligned_factors_w6(spark, sf_dir):
    """(dist, shift, n): the first place at which each aligned factor has its 1: the functions' length, for all of them."""
    g, lv = _levels(WORKLOADS["w6"], spark, sf_dir)
    f = lasso.factors(appearance.selection_functions(lv, g.ep), "driver")
    moved = f.withColumn("al", lasso.aligned_factor(F.col("dist"), F.col("shift"), F.col("periodic"), F.col("alpha"), F.col("beta")))
    ones = moved.withColumn("n", F.explode(F.sequence(F.lit(0), F.lit(60)))).where(lasso.at(F.col("al.alpha"), F.col("al.beta"), F.col("n")) == 1)
    return ones.groupBy("dist", "shift").agg(F.min("n").alias("n"))


_add("aligned_factors_w6", aligned_factors_w6, _walk(WORKLOADS["w6"], 17, "SELECT DISTINCT level AS dist, 18 - level AS shift, 18 AS n FROM walk JOIN ep ON ep.src = node"))


def connect_w2(spark, sf_dir):
    """Edges of the part of each relation that the query reaches, and exit drivers."""
    w = WORKLOADS["w2"]
    g, sets = counting.connect(w.triple(spark, sf_dir), w.constant(spark, sf_dir))
    parts = [(k, e) for k, e in (("dp", g.dp), ("ep", g.ep), ("ip", g.ip), ("drivers", sets["drivers"]))]
    out = None
    for k, e in parts:
        one = e.agg(F.count("*").alias("n")).select(F.lit(k).alias("part"), "n")
        out = one if out is None else out.union(one)
    return out


_add("connect_w2", connect_w2, f"""WITH RECURSIVE {WORKLOADS['w2'].ctes()}, down(n) AS (SELECT c FROM s UNION SELECT dst FROM dp JOIN down ON src = n),
 up(n) AS (SELECT dst FROM ep WHERE src IN (SELECT n FROM down) UNION SELECT ip.dst FROM ip JOIN up ON ip.src = n)
 SELECT 'dp' AS part, count(*) AS n FROM dp WHERE src IN (SELECT n FROM down) UNION ALL SELECT 'ep', count(*) FROM ep WHERE src IN (SELECT n FROM down)
 UNION ALL SELECT 'ip', count(*) FROM ip WHERE src IN (SELECT n FROM up)
 UNION ALL SELECT 'drivers', count(DISTINCT dst) FROM ep WHERE src IN (SELECT n FROM down) AND dst IN (SELECT src FROM ip)""")


def op_bitmap_levels(spark, sf_dir):
    return bitmaps.sizes(bitmaps.bitmap_levels(_levels(WORKLOADS["w4"], spark, sf_dir, 4)[1].table))


_add("op_bitmap_levels", op_bitmap_levels, _walk(WORKLOADS["w4"], 3, "SELECT level, count(DISTINCT node) AS size FROM walk GROUP BY level"))


def op_running_set_size(spark, sf_dir):
    from pyspark.sql import Window

    sizes = _levels(WORKLOADS["w2"], spark, sf_dir, 4)[1].table.groupBy("level").agg(F.count("*").alias("size"))
    return sizes.select("level", "size", F.sum("size").over(Window.orderBy("level").rowsBetween(Window.unboundedPreceding, 0)).alias("total"))


_add("op_running_set_size", op_running_set_size, _walk(WORKLOADS["w2"], 3, "SELECT level, count(DISTINCT node) AS size, CAST(sum(count(DISTINCT node)) OVER (ORDER BY level) AS BIGINT) AS total FROM walk GROUP BY level"))


def component_periods_w9(spark, sf_dir):
    from steadyhop.operators.periods import periods_of, strong_components

    e = edges(spark, sf_dir, "nation_cycles")
    return periods_of(e, strong_components(e)).select("component", "period")


_add("component_periods_w9", component_periods_w9, "SELECT * FROM (VALUES (3::BIGINT, 3::BIGINT), (8, 5), (15, 7), (23, 8)) AS t(component, period)")


# cost measures: deterministic counters of the methods on one workload
def _costs(w: Workload, runs: dict[str, Callable[[Triple, object], Result]]) -> Query:
    def query(spark, sf_dir):
        g, s = w.triple(spark, sf_dir), w.constant(spark, sf_dir)
        out = None
        for name, run in runs.items():
            m = run(g, s).metrics
            m.method = name
            one = m.to_df(spark).where("metric <> 'unobserved'")
            out = one if out is None else out.union(one)
        return out

    return query


# counters that do not depend on the scale: W5 has three edges everywhere, W1 walks the same three levels of the tree of keys
COSTS_W5 = {
    "aligned": "cyclic 1, exit_elements 2, levels 2, lookups 6, period 2, semi_joins_dp 2, semi_joins_ep 2, semi_joins_ip 3, set_comparisons 3, stored_elements 2, transient 0, tuples 4",
    "bits": "cyclic 1, exit_elements 2, levels 2, lookups 4, semi_joins_dp 2, semi_joins_ep 2, semi_joins_ip 3, set_comparisons 1, tuples 2, word_operations 2048",
    "by_factors": "cyclic 1, factors 2, levels 2, lookups 2, period 2, semi_joins_dp 2, semi_joins_ip 3, set_comparisons 3, stored_elements 2, transient 0, tuples 2",
    "magic": "pairs 2, rounds 1",
    "naive": "pairs 4, rounds 2",
    "seminaive": "pairs 4, rounds 2",
}
COSTS_W1 = {
    "aligned": "cyclic 0, exit_elements 1, levels 3, lookups 103, period 0, semi_joins_dp 3, semi_joins_ep 3, semi_joins_ip 2, set_comparisons 3, stored_elements 3, transient 3, tuples 112",
    "classic": "cyclic 0, exit_elements 1, levels 3, lookups 103, period 0, semi_joins_dp 3, semi_joins_ep 3, semi_joins_ip 2, stored_elements 3, transient 3, tuples 112",
    "magic": "pairs 111, rounds 3",
    "per_level": "cyclic 0, exit_elements 1, levels 3, lookups 3, period 0, semi_joins_dp 3, semi_joins_ep 3, semi_joins_ip 3, stored_elements 3, transient 3, tuples 2",
}


def _counters(known: dict[str, str]) -> str:
    rows = [f"('{m}', '{c.split()[0]}', {c.split()[1]}::BIGINT)" for m, cs in known.items() for c in cs.split(", ")]
    return f"SELECT * FROM (VALUES {', '.join(rows)}) AS t(method, metric, value)"


_add("cost_w5", _costs(WORKLOADS["w5"], {"aligned": aligned.solve_aligned, "by_factors": appearance.solve_by_factors, "bits": bitmaps.solve_bits, "magic": baselines.solve_magic, "seminaive": baselines.solve_seminaive, "naive": baselines.solve_naive}), _counters(COSTS_W5))
_add("cost_w1", _costs(WORKLOADS["w1"], {"aligned": aligned.solve_aligned, "classic": aligned.solve_classic, "magic": baselines.solve_magic, "per_level": aligned.solve_per_level}), _counters(COSTS_W1))


def bounds(spark, sf_dir):
    """(workload, levels_hold, hops_hold): levels within the square of DP's nodes, hops over IP within that plus DP's times IP's nodes."""
    rows = []
    for name in ("w4", "w5", "w6", "w16", "w17"):
        w = WORKLOADS[name]
        g = w.triple(spark, sf_dir)
        m = aligned.solve_aligned(g, w.constant(spark, sf_dir), phase2="stride").metrics
        held = measures.within_bounds(m, ends(g.dp).count(), ends(g.ip).count())
        rows.append((name, held["levels"], held["hops_ip"]))
    p = packed.trace(packed.pack(WORKLOADS["w9"].triple(spark, sf_dir)), 0)
    rows.append(("w9", p["i"] <= 24**2, p["hops_ip"] <= 24**2 + 24 * 24))
    return spark.createDataFrame(rows, "workload string, levels_hold boolean, hops_hold boolean")


# several components may repeat later than the square of the nodes: there the bound for one component does not hold
_add("bounds", bounds, "SELECT * FROM (VALUES ('w4', true, true), ('w5', true, true), ('w6', true, true), ('w16', true, true), ('w17', true, true), ('w9', false, false)) AS t(workload, levels_hold, hops_hold)")


def budget_hit(spark, sf_dir):
    """(method, ended): which methods end on the relation whose levels repeat late, within a budget of rounds."""
    from steadyhop.operators.sets import BudgetExceeded, CyclicInput

    w = WORKLOADS["w9"]
    g, s = w.triple(spark, sf_dir), w.constant(spark, sf_dir)
    p = packed.pack(g)
    runs = {
        "levels_packed_100": lambda: p.aligned(p.number(s), 100), "levels_packed_1000": lambda: p.aligned(p.number(s), 1000), "residue_packed": lambda: p.residue(p.number(s)),
        "levels_5": lambda: aligned.solve_aligned(g, s, max_levels=5), "classic_5": lambda: aligned.solve_classic(g, s, 5),
    }
    rows = []
    for name, run in runs.items():
        try:
            run()
            rows.append((name, True))
        except (BudgetExceeded, CyclicInput):
            rows.append((name, False))
    return spark.createDataFrame(rows, "method string, ended boolean")


_add("budget_hit", budget_hit, "SELECT * FROM (VALUES ('levels_packed_100', false), ('levels_packed_1000', true), ('residue_packed', true), ('levels_5', false), ('classic_5', false)) AS t(method, ended)")


def run_costs_w2(spark, sf_dir):
    """(method, seconds, jobs, tasks, shuffle_bytes) of whole runs; the figures are those of the machine, so SQL has none."""
    w = WORKLOADS["w2"]
    g, s = w.triple(spark, sf_dir), w.constant(spark, sf_dir)
    runs = {"aligned": aligned.solve_aligned, "packed": _packed("aligned"), "by_factors": appearance.solve_by_factors, "magic": baselines.solve_magic}
    return spark.createDataFrame([(k, *measures.run_costs(spark, lambda f=f: f(g, s).answers)) for k, f in runs.items()], "method string, seconds double, jobs long, tasks long, shuffle_bytes long")


_add("run_costs_w2", run_costs_w2)


def accuracy_counterexample(spark, sf_dir):
    """(method, false_answers, missed) on the counterexample: the method is exact, the early stop and the bounded walk are not."""
    g = fixture(spark, "counterexample_repaired")
    truth = baselines.solve_seminaive(g, "a").answers
    runs = {"aligned": aligned.solve_aligned(g, "a"), "early_stop": aligned.solve_early_stop(g, "a"), "per_level": aligned.solve_per_level(g, "a", 5)}
    return spark.createDataFrame([(k, *measures.accuracy(r.answers, truth)) for k, r in runs.items()], "method string, false_answers long, missed long")


_add("accuracy_counterexample", accuracy_counterexample, "SELECT * FROM (VALUES ('aligned', 0::BIGINT, 0::BIGINT), ('early_stop', 0, 1), ('per_level', 0, 1)) AS t(method, false_answers, missed)")


def search_space_w2(spark, sf_dir):
    w = WORKLOADS["w2"]
    return measures.search_space(w.triple(spark, sf_dir), w.constant(spark, sf_dir))


_add("search_space_w2", search_space_w2, f"""WITH RECURSIVE {WORKLOADS['w2'].ctes()}, down(n) AS (SELECT c FROM s UNION SELECT dst FROM dp JOIN down ON src = n),
 up(n) AS (SELECT dst FROM ep WHERE src IN (SELECT n FROM down) UNION SELECT ip.dst FROM ip JOIN up ON ip.src = n)
 SELECT 'dp' AS part, count(*) AS whole, count(*) FILTER (src IN (SELECT n FROM down)) AS reached FROM dp UNION ALL SELECT 'ep', count(*), count(*) FILTER (src IN (SELECT n FROM down)) FROM ep
 UNION ALL SELECT 'ip', count(*), count(*) FILTER (src IN (SELECT n FROM up)) FROM ip""")


def rounds_by_density(spark, sf_dir):
    """(threshold, edges, levels, transient, cyclic) of the density sweep: more edges, fewer rounds."""
    rows = []
    for name, w in densities().items():
        p = packed.pack(w.triple(spark, sf_dir))
        t = packed.trace(p, w.constant(spark, sf_dir)) if p.number(w.constant(spark, sf_dir)) is not None else {"i": 1, "j": 1, "cyclic": False}
        rows.append((int(name.split("_")[1]), len(p.dp.src), t["i"], t["j"], t["cyclic"]))
    return spark.createDataFrame(rows, "threshold int, edges long, levels int, transient int, cyclic boolean")


def _rounds_sql(name: str, w: Workload) -> str:
    """A walk over whole sets, each as a sorted list, until one comes again or none is left."""
    return f"""SELECT {name.split('_')[1]} AS threshold, (SELECT count(*) FROM dp) AS edges, coalesce(min(l), (SELECT count(*) FROM sets WHERE len(nodes) > 0)) AS levels,
 coalesce(arg_min(k, l), (SELECT count(*) FROM sets WHERE len(nodes) > 0)) AS transient, count(*) > 0 AS cyclic FROM (
 SELECT a.level AS l, max(b.level) AS k FROM sets a JOIN sets b ON a.nodes = b.nodes AND b.level < a.level AND len(a.nodes) > 0 GROUP BY a.level) r"""


_add("rounds_by_density", rounds_by_density, " UNION ALL ".join(f"""SELECT threshold::INT AS threshold, edges::BIGINT AS edges, levels::INT AS levels, transient::INT AS transient, cyclic FROM (WITH RECURSIVE {w.ctes()},
 sets(level, nodes) AS (SELECT 0, [c] FROM s UNION ALL SELECT level + 1, (SELECT list(DISTINCT dst ORDER BY dst) FROM dp WHERE list_contains(nodes, src)) FROM sets WHERE level < 30 AND len(nodes) > 0)
 {_rounds_sql(n, w)}) x""" for n, w in densities().items()))


def rounds_on_special_graphs(spark, sf_dir):
    """(shape, n, levels, transient): complete graphs end after 3 and 2 rounds, a ring with one chord after about n squared."""
    from steadyhop.workloads import complete, ring

    rows = []
    for n in (5, 10, 25, 50):
        for shape, e in (("complete", complete(n)), ("complete_loops", complete(n, True)), ("ring", ring(n))):
            t = packed.trace(packed.Packed({k: _arrow(x) for k, x in (("dp", e), ("ep", [(0, 0)]), ("ip", e))}), 0)
            rows.append((shape, n, t["i"], t["j"]))
    return spark.createDataFrame(rows, "shape string, n int, levels int, transient int")


def _arrow(pairs):
    import pyarrow as pa

    return pa.table({"src": [a for a, _ in pairs], "dst": [b for _, b in pairs]})


_add("rounds_on_special_graphs", rounds_on_special_graphs, """SELECT shape, n::INT AS n, (CASE shape WHEN 'complete' THEN 3 WHEN 'complete_loops' THEN 2 ELSE n * n - 2 * n + 3 END)::INT AS levels,
 (CASE shape WHEN 'complete' THEN 2 WHEN 'complete_loops' THEN 1 ELSE n * n - 2 * n + 2 END)::INT AS transient
 FROM (VALUES ('complete'), ('complete_loops'), ('ring')) AS a(shape), (VALUES (5), (10), (25), (50)) AS b(n)""")

# rules as text
_SAME = "sg(X,Y) :- up(X,Z), sg(Z,W), down(W,Y).\nsg(X,Y) :- flat(X,Y).\n"


def rules_w1_first(spark, sf_dir):
    w = WORKLOADS["w1"]
    g = w.triple(spark, sf_dir)
    return linear_recursive(_SAME + "sg(157, ?)?", {"up": g.dp, "flat": g.ep, "down": g.ip})


def rules_w1_second(spark, sf_dir):
    g = WORKLOADS["w1"].triple(spark, sf_dir)
    return linear_recursive(_SAME + "sg(?, 157)?", {"up": g.dp, "flat": g.ep, "down": g.ip})


def rules_closure_parts(spark, sf_dir):
    """Right-linear closure: the chain after the recursive atom is empty."""
    e = edges(spark, sf_dir, "part_parent")
    return linear_recursive("tc(X,Y) :- up(X,Z), tc(Z,Y).\ntc(X,Y) :- up(X,Y).\ntc(157, ?)?", {"up": e})


_add("rules_w1_first", rules_w1_first, _oracle(WORKLOADS["w1"]))
_add("rules_w1_second", rules_w1_second, _oracle(WORKLOADS["w1"]))
_add("rules_closure_parts", rules_closure_parts, f"WITH RECURSIVE e AS ({duck(VIEWS['part_parent'])}), t(node) AS (SELECT dst FROM e WHERE src = 157 UNION SELECT dst FROM e JOIN t ON src = node) SELECT node FROM t")


def sql_linear_recursive(spark, sf_dir):
    """The solver from SQL: a registered table function over the packed edges."""
    from pyspark.sql.functions import udtf

    w = WORKLOADS["w5"]
    p = packed.pack(w.triple(spark, sf_dir))

    @udtf(returnType="node string")
    class Answers:
        def eval(self, source: str):
            k = p.number(source)
            for v in p.names[p.aligned(k)[0]].tolist() if k is not None else ():
                yield (v,)

    spark.udtf.register("steadyhop_answers", Answers)
    return spark.sql("SELECT node FROM steadyhop_answers('user')")


_add("sql_linear_recursive", sql_linear_recursive, _oracle(WORKLOADS["w5"]))

# streams
_add("stream_tumbling", streams.tumbling, "SELECT date_trunc('day', ts)::TIMESTAMP AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
_add("stream_sliding", streams.sliding, "SELECT (date_trunc('day', ts) - to_days(d::INT))::TIMESTAMP AS start, event_type, count(*) AS n FROM events, (VALUES (0), (1)) AS t(d) GROUP BY ALL")
_add("stream_session", streams.session, """SELECT user_id, min(ts) AS start, count(*) AS n FROM (
 SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS k FROM (
 SELECT *, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS fresh FROM events) a) b
 GROUP BY user_id, k HAVING max(ts) + INTERVAL 6 HOUR <= (SELECT max(ts) FROM events) - INTERVAL 1 HOUR""")
_add("stream_dedup_late", streams.dedup_late, "SELECT event_type, count(DISTINCT event_id) AS n FROM events GROUP BY event_type")
_add("stream_late_rows", streams.late_rows, """WITH e AS (SELECT event_id, ts, epoch_us(ts) AS us FROM events),
 p AS (SELECT *, CASE WHEN event_id % 50 = 0 THEN 3 ELSE (us - (SELECT min(us) FROM e)) * 4 // ((SELECT max(us) - min(us) + 1 FROM e)) END AS part FROM e),
 m AS (SELECT max(us) AS seen FROM p WHERE part < 2)
 SELECT count(*) FILTER (NOT late) AS kept, count(*) FILTER (late) AS late FROM (SELECT part = 3 AND us // 1000 <= seen // 1000 - 3600000 AS late FROM p, m) x""")
_add("stream_stateful_edges", streams.stateful_edges, duck(VIEWS["user_next"]))
_add("stream_answers", streams.answers, _oracle(WORKLOADS["w4"]))
