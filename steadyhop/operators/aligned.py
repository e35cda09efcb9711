"""Solvers that count levels: the cycle-safe one and its variants, the acyclic one it extends, and relatives."""

from __future__ import annotations

import math
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from steadyhop.durable import new_path, stored

from .counting import Levels, counting_levels, counting_levels_many, exit_sets
from .packed import PACKED_EDGES, ROUNDS, TooLarge, pack, solve_packed
from .sets import NODE, BudgetExceeded, CyclicInput, Metrics, Result, Triple, buckets_met, edge_tables, ends, hop, hop_pairs, met, same_set, signature, union_all, walked

PERIODIC, TRANSIENT = 1, 0
#: Hops that one job chains where no decision lies between them.
CHAIN = 4


def fold(exits: DataFrame, ip: DataFrame, i: int, j: int, metrics: Metrics, chain: int = CHAIN) -> DataFrame:
    """(class, node) after folding levels i-1..0: each hop also takes in the exits of the next lower level.

    The exits of levels from j on are periodic, those below transient; both classes share every scan of IP.
    """
    classed = exits.withColumn("class", F.when(F.col("level") >= j, F.lit(PERIODIC)).otherwise(F.lit(TRANSIENT)))
    level = lambda k: classed.where(F.col("level") == k).select("class", NODE)
    front = level(i - 1) if i else classed.limit(0).select("class", NODE)
    for n, k in enumerate(range(i - 2, -1, -1), 1):
        front = metrics.watch(hop_pairs(front, walked(ip), ("class",))).distinct().union(level(k))
        metrics.add("semi_joins_ip")
        if n % chain == 0 or k == 0:
            front, facts = stored(front, "fold")
            metrics.settle()
            metrics.add("lookups", facts["n"])
            metrics.step("up", i - 1 - k, facts["n"])
    return front.distinct()


def close_stride(base: DataFrame, ip: DataFrame, period: int, metrics: Metrics) -> DataFrame:
    """Least set that holds base and is closed under ``period`` hops: whole strides, only new nodes go on."""
    steady, facts = stored(base, "steady")
    delta, parts = steady, [steady]
    while facts["n"]:
        moved = delta
        for _ in range(period):
            moved = metrics.watch(hop_pairs(moved, walked(ip))).distinct()
            metrics.add("semi_joins_ip")
        delta, facts = stored(moved.join(union_all(parts), NODE, "left_anti"), "steady")
        metrics.settle()
        metrics.step("close", len(parts), facts["n"])
        parts.append(delta)
    return union_all(parts)


def close_tagged(base: DataFrame, ip: DataFrame, period: int, metrics: Metrics) -> DataFrame:
    """The same set by states (node, hops modulo period): every state is expanded once, so no edge is read more than ``period`` times."""
    spark, path = base.sparkSession, new_path(base.sparkSession, "states")
    delta, facts = stored(base.select(NODE, F.lit(0).alias("tag")), "states", f"{path}/round=0", **buckets_met(ip))
    schema, k = delta.schema, 0
    while facts["n"]:
        k += 1
        seen = spark.read.schema(schema).parquet(*(f"{path}/round={x}" for x in range(k)))
        moved = metrics.watch(hop_pairs(delta, met(ip, facts), ("tag",))).select(NODE, ((F.col("tag") + 1) % period).alias("tag")).distinct()
        metrics.add("semi_joins_ip")
        metrics.add("lookups", facts["n"])
        delta, facts = stored(moved.join(seen, [NODE, "tag"], "left_anti"), "states", f"{path}/round={k}", **buckets_met(ip))
        metrics.settle()
        metrics.step("close", k, facts["n"])
    return spark.read.schema(schema).parquet(*(f"{path}/round={x}" for x in range(k + 1))).where("tag = 0").select(NODE)


def close_memo(base: DataFrame, ip: DataFrame, period: int, metrics: Metrics) -> DataFrame:
    """The same set read off stored steps: step a comes again as step b, so step t < b counts if some t + m(b - a) is a multiple of the period."""
    spark, path = base.sparkSession, new_path(base.sparkSession, "steps")
    front, facts = stored(base, "steps", f"{path}/step=0", **signature(), **buckets_met(ip))
    seen, t = {(facts["n"], facts["h1"], facts["h2"]): 0}, 0
    while True:
        t += 1
        front, facts = stored(metrics.watch(hop_pairs(front, met(ip, facts))).distinct(), "steps", f"{path}/step={t}", **signature(), **buckets_met(ip))
        metrics.settle()
        metrics.add("semi_joins_ip")
        metrics.add("stored_elements", facts["n"])
        metrics.step("close", t, facts["n"])
        key = (facts["n"], facts["h1"], facts["h2"])
        if key in seen and same_set(front, spark.read.schema(base.schema).parquet(f"{path}/step={seen[key]}")):
            break
        seen[key] = t
    a, b = seen[key], t
    cycle = math.gcd(period, b - a)
    good = [s for s in range(b) if s % period == 0 or s >= a and s % cycle == 0]
    return spark.read.schema(base.schema).parquet(*(f"{path}/step={s}" for s in good)).distinct()


CLOSURES = {"stride": close_stride, "tagged": close_tagged, "memo": close_memo}


def answers_of(levels: Levels, g: Triple, metrics: Metrics, phase2: str = "tagged") -> DataFrame:
    """Phase II from given levels."""
    exits = exit_sets(levels, g.ep, metrics)
    folded, _ = stored(fold(exits, g.ip, levels.i, levels.j, metrics), "folded")
    transient = folded.where(F.col("class") == TRANSIENT).select(NODE)
    if not levels.cyclic:
        return transient
    base = folded.where(F.col("class") == PERIODIC).select(NODE).distinct()
    # transient and steady answers meet only here: a transient answer says nothing of what is steady
    return transient.union(CLOSURES[phase2](base, g.ip, levels.period, metrics)).distinct()


def solve_aligned(g: Triple, source, compare: str = "all", phase2: str = "tagged", delay: bool = False, max_levels: int | None = None, late: int | None = None, packed_edges: int = PACKED_EDGES) -> Result:
    """Cycle-safe counting. Levels are counted until one repeats, all exits are folded in one pass aligned to the end of the levels,
    and what the repeating block brings is closed under whole periods. On acyclic data it is ``solve_classic``.

    A level is a job, too much for chains of many thousands: with ``late``, relations that have more levels than that and fit
    the packed tier go there, where the same method runs on arrays. Levels may then be as many as there are edges."""
    m = Metrics(f"aligned_{compare}_{phase2}")
    if late is not None:
        plain = g.walks()
        edges = sum(t.count() for e in (plain.dp, plain.ep, plain.ip) for t in edge_tables(e).values())
        if edges <= packed_edges:
            try:
                levels = counting_levels(g.dp, source, m, compare, delay, late)
            except BudgetExceeded:
                one = plain.dp.sparkSession.range(1).select(F.col("id").alias("qid"), F.lit(source).cast(plain.dp.schema["src"].dataType).alias(NODE))
                found = solve_packed(plain, one, "aligned", max(ROUNDS, edges + 1), packed=pack(plain, packed_edges, edges))
                m.put("packed", edges)
                return Result(found.answers.select(NODE), m, found.extra)
            return Result(answers_of(levels, g, m, phase2), m, {"levels": levels})
    levels = counting_levels(g.dp, source, m, compare, delay, max_levels)
    return Result(answers_of(levels, g, m, phase2), m, {"levels": levels})


def _longest(dp) -> int:
    """Levels that walks past no cycle can have: as many as there are nodes."""
    return max(1, ends(dp).count())


def solve_classic(g: Triple, source, max_levels: int | None = None, late: int | None = None, packed_edges: int = PACKED_EDGES) -> Result:
    """Counting for acyclic determined parts; raises ``CyclicInput`` where levels do not end within as many as there are nodes.

    With ``late``, relations that have more levels than that and fit the packed tier go there, as for ``solve_aligned``."""
    m = Metrics("classic")
    max_levels = _longest(g.dp) if max_levels is None else max_levels
    if late is not None and late < max_levels:
        try:
            levels = counting_levels(g.dp, source, m, "none", max_levels=late)
            return Result(answers_of(levels, g, m), m, {"levels": levels})
        except BudgetExceeded:
            found = _classic_packed(g, source, max_levels, m, packed_edges)
        if found is not None:
            return found
    try:
        levels = counting_levels(g.dp, source, m, "none", max_levels=max_levels)
    except BudgetExceeded as e:
        raise CyclicInput(f"levels go on after {max_levels}") from e
    return Result(answers_of(levels, g, m), m, {"levels": levels})


def _classic_packed(g: Triple, source, max_levels: int, m: Metrics, packed_edges: int) -> Result | None:
    """The same in one task; None where relations or levels are too large for it."""
    try:
        packed = pack(g, packed_edges)
    except TooLarge:
        return None
    spark, kind = g.dp.sparkSession, g.dp.schema["src"].dataType.simpleString()
    sent = spark.sparkContext.broadcast(packed)
    node = pa.string() if kind == "string" else pa.from_numpy_dtype(packed.names.dtype)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p = sent.value
        for b in batches:
            if not b.num_rows:
                continue
            try:
                found = p.classic(p.number(source), max_levels)
                names, told = ([], "cyclic") if found is None else (p.names[found], None)
            except BudgetExceeded:
                names, told = [], "large"
            yield pa.RecordBatch.from_arrays([pa.array(names, node), pa.nulls(len(names), pa.string())], [NODE, "told"])
            yield pa.RecordBatch.from_arrays([pa.nulls(1, node), pa.array([told], pa.string())], [NODE, "told"])

    answers, facts = stored(spark.range(0, 1, 1, 1).mapInArrow(run, f"{NODE} {kind}, told string"), "classic", told=F.max("told"))
    if facts["told"] == "large":
        return None
    if facts["told"] == "cyclic":
        raise CyclicInput(f"levels go on after {max_levels}")
    m.put("packed", 1)
    return Result(answers.where(f"{NODE} is not null").select(NODE), m, {"packed": packed})


def solve_horizon(g: Triple, source, bound: int) -> Result:
    """Levels below a bound, one fold, no comparison. Complete once the bound is nodes of DP times nodes of IP: in a longer pair of
    walks some pair of nodes comes twice, and what lies between can be cut out of both."""
    m = Metrics("horizon")
    levels = counting_levels(g.dp, source, m, "none", stop_at=bound)
    flat = Levels(levels.table, levels.i, levels.i, False, levels.sizes)
    return Result(answers_of(flat, g, m), m, {"levels": flat})


def solve_early_stop(g: Triple, source) -> Result:
    """Unsafe, kept to show it: stops at the first period that adds nothing to the answers so far, transient ones included."""
    g, m = g.walks(), Metrics("early_stop")
    levels = counting_levels(g.dp, source, m)
    folded, _ = stored(fold(exit_sets(levels, g.ep, m), g.ip, levels.i, levels.j, m), "folded")
    answers = folded.select(NODE).distinct()
    block = folded.where(F.col("class") == PERIODIC).select(NODE)
    while levels.cyclic:
        for _ in range(levels.period):
            block = hop(block, g.ip)
        block, _ = stored(block, "block")
        if block.join(answers, NODE, "left_anti").isEmpty():
            break
        answers, _ = stored(answers.union(block).distinct(), "answers")
    return Result(answers, m)


def solve_per_level(g: Triple, source, max_levels: int | None = None) -> Result:
    """Walks IP for every level by itself, sharing nothing: level n's exits hop n times. Level-keyed, so a round serves all levels.

    With ``max_levels`` levels beyond it are not walked, which is sound and, on cycles, incomplete.
    """
    g, m = g.walks(), Metrics("per_level")
    if max_levels is None:
        levels = counting_levels(g.dp, source, m, "none", max_levels=_longest(g.dp))
    else:
        levels = counting_levels(g.dp, source, m, "none", stop_at=max_levels)
    exits = exit_sets(levels, g.ep, m)
    front, done = exits.withColumn("left", F.col("level")), []
    for _ in range(levels.i):
        done.append(front.where("left = 0").select(NODE))
        moving = front.where("left > 0")
        m.add("semi_joins_ip", levels.i - len(done))
        front, _ = stored(hop(moving.select("level", F.col("left"), NODE), g.ip, ("level", "left")).withColumn("left", F.col("left") - 1), "levels")
    return Result(union_all(done).distinct(), m)


def solve_discovery(g: Triple, source) -> Result:
    """Walks IP forward from each exit driver and takes its step t where the driver's selection function has a 1.

    Ends for a driver when its set and the position in the selection function's period come again: expensive set comparisons,
    which the aligned method avoids; here by signatures (the size and 128 bits), taken for equal sets without a further check.
    """
    g, m = g.walks(), Metrics("discovery")
    levels = counting_levels(g.dp, source, m)
    exits = exit_sets(levels, g.ep, m)
    chosen = exits.withColumnRenamed(NODE, "driver").select("driver", F.col("level").alias("at")).distinct()
    front, facts = stored(chosen.select("driver", F.col("driver").alias(NODE)).distinct(), "walk")
    marks: DataFrame | None = None
    taken, t = [], 0
    while facts["n"]:
        # position in the selection function: steps from j on repeat with the period
        at = t if t < levels.i or not levels.cyclic else levels.j + (t - levels.j) % levels.period
        if at < levels.i:
            taken.append(stored(front.join(chosen.where(F.col("at") == at), "driver", "left_semi").select(NODE).distinct(), "taken")[0])
        elif not levels.cyclic:
            break
        own = front.groupBy("driver").agg(F.count(F.lit(1)).alias("n"), *(c.alias(k) for k, c in signature().items())).withColumn("phase", F.lit(at))
        own, _ = stored(own, "marks")
        m.add("set_comparisons", t)
        if marks is not None and levels.cyclic and t >= levels.j:
            again = own.join(marks, ["driver", "n", "h1", "h2", "phase"], "left_semi").select("driver")
            front = front.join(again, "driver", "left_anti")
        if t >= levels.j:
            marks = own if marks is None else marks.union(own)
        front, facts = stored(hop(front, g.ip, ("driver",)), "walk")
        m.add("semi_joins_ip")
        t += 1
    answers = union_all(taken).distinct() if taken else front.select(NODE)
    return Result(answers, m, {"levels": levels})


def solve_aligned_many(g: Triple, sources: DataFrame, max_levels: int = 10_000) -> Result:
    """Aligned counting for many constants at once: (qid, node) -> (qid, node). All keys share every scan; a key whose level
    repeats, or is empty, leaves the frontier. Answers come from one fold over all keys and one closure tagged by each key's period."""
    spark, m, g = sources.sparkSession, Metrics("aligned_many"), g.walks()
    table, lengths = counting_levels_many(g.dp, sources, m, max_levels)
    i = m.values["levels"]
    table = table.join(lengths.select("qid", "j"), "qid")
    exits = table.join(g.ep, table[NODE] == g.ep["src"]).select("qid", "level", F.col("dst").alias(NODE), (F.col("level") >= F.col("j")).alias("periodic")).distinct()
    exits, _ = stored(exits, "exits")
    # a hop count for every row: transient and acyclic rows fold to level 0; periodic ones too, and go on with their key's period
    level = lambda k: exits.where(F.col("level") == k).select("qid", "periodic", NODE)
    front = level(i - 1) if i else exits.limit(0).select("qid", "periodic", NODE)
    for n, k in enumerate(range(i - 2, -1, -1), 1):
        front = hop(front, g.ip, ("qid", "periodic")).union(level(k))
        m.add("semi_joins_ip")
        if n % CHAIN == 0 or k == 0:
            front, _ = stored(front, "fold")
    folded, _ = stored(front.distinct(), "folded")
    transient = folded.where("not periodic").select("qid", NODE)
    periods = lengths.select("qid", (F.col("i") - F.col("j")).alias("p"))
    path = new_path(spark, "states")
    delta, facts = stored(folded.where("periodic").select("qid", NODE, F.lit(0).alias("tag")).join(periods, "qid"), "states", f"{path}/round=0")
    schema, k = delta.schema, 0
    while facts["n"]:
        k += 1
        seen = spark.read.schema(schema).parquet(*(f"{path}/round={x}" for x in range(k)))
        moved = hop_pairs(delta, g.ip, ("qid", "tag", "p")).select("qid", NODE, ((F.col("tag") + 1) % F.col("p")).alias("tag"), "p").distinct()
        m.add("semi_joins_ip")
        delta, facts = stored(moved.join(seen.drop("p"), ["qid", NODE, "tag"], "left_anti").select("qid", NODE, "tag", "p"), "states", f"{path}/round={k}")
    steady = spark.read.schema(schema).parquet(*(f"{path}/round={x}" for x in range(k + 1))).where("tag = 0").select("qid", NODE)
    return Result(transient.union(steady).distinct(), m, {"lengths": lengths})
