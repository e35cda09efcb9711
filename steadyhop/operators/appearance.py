"""Solvers by appearance and selection functions, and the tables of these."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from steadyhop.durable import stored
from steadyhop.functions import lasso

from .aligned import CHAIN, CLOSURES, PERIODIC, TRANSIENT
from .counting import Levels, counting_levels, counting_levels_many, exit_sets
from .packed import PACKED_EDGES, ROUNDS, Packed, gather
from .sets import NODE, Metrics, Result, Triple, edge_tables, hop


def appearance_functions(levels: Levels, canonical: bool = False) -> DataFrame:
    """(node, alpha, beta): at which walk lengths from the source each node appears."""
    own = levels.table.groupBy(NODE).agg(F.collect_set("level").alias("at")).select(NODE, lasso.from_levels(F.col("at"), levels.i, levels.j, levels.cyclic).alias("f"))
    if canonical:
        own = own.select(NODE, lasso.canonical(F.col("f.alpha"), F.col("f.beta")).alias("f"))
    return own.select(NODE, "f.alpha", "f.beta")


def appearance_prefix(levels: Levels, h: int) -> DataFrame:
    return levels.table.where(F.col("level") <= h).groupBy(NODE).agg(F.collect_set("level").alias("at")).select(NODE, lasso.prefix(F.col("at"), h).alias("bits"))


def selection_functions(levels: Levels, ep: DataFrame) -> DataFrame:
    """(driver, alpha, beta): OR of the appearance functions of all nodes with an edge to the exit driver. All share one length, so OR is the union of levels."""
    crossed = levels.table.join(ep, levels.table[NODE] == ep["src"]).groupBy(F.col("dst").alias("driver")).agg(F.collect_set("level").alias("at"))
    return crossed.select("driver", lasso.from_levels(F.col("at"), levels.i, levels.j, levels.cyclic).alias("f")).select("driver", "f.alpha", "f.beta")


def displacements(levels: Levels, ep: DataFrame) -> DataFrame:
    """(driver, level, shift): an exit at a level is a factor whose displacement is the length less the level."""
    crossed = levels.table.join(ep, levels.table[NODE] == ep["src"]).select(F.col("dst").alias("driver"), "level").distinct()
    return crossed.withColumn("shift", F.lit(levels.i) - F.col("level"))


def is_periodic(levels: Levels) -> DataFrame:
    """(node, periodic): whether some walk to the node passes a cycle, read off its appearance function."""
    return levels.table.groupBy(NODE).agg((F.max("level") >= levels.j if levels.cyclic else F.lit(False)).alias("periodic"))


def induced_functions(ip: DataFrame, drivers: DataFrame) -> DataFrame:
    """(driver, node, alpha, beta): appearance functions in the induced part from every exit driver."""
    numbered, _ = stored(drivers.select(F.col("driver").alias(NODE)).distinct().withColumn("qid", F.monotonically_increasing_id()), "drivers")
    table, lengths = counting_levels_many(ip, numbered, Metrics("induced"))
    own = table.groupBy("qid", NODE).agg(F.collect_set("level").alias("at")).join(lengths, "qid")
    bits = lambda a, z: F.array_join(F.transform(F.when(F.col(z) > a, F.sequence(a, F.col(z) - 1)).otherwise(F.array().cast("array<int>")), lambda n: F.array_contains("at", n).cast("int").cast("string")), "")
    own = own.select("qid", NODE, bits(F.lit(0), "j").alias("alpha"), bits(F.col("j"), "i").alias("beta"))
    return own.join(numbered.withColumnRenamed(NODE, "driver"), "qid").select("driver", NODE, "alpha", "beta")


def _meet(pairs: DataFrame) -> DataFrame:
    """Nodes whose function has a 1 where the other (alpha2, beta2) has one: looked for over the longer transient and one lcm of the periods."""
    a1, b1, a2, b2 = (F.col(c) for c in ("alpha", "beta", "alpha2", "beta2"))
    last = F.greatest(F.length(a1), F.length(a2)).cast("long") + lasso.lcm(F.length(b1).cast("long"), F.length(b2).cast("long"))
    hit = F.exists(F.sequence(F.lit(0).cast("long"), last), lambda n: (lasso.at(a1, b1, n) == 1) & (lasso.at(a2, b2, n) == 1))
    return pairs.where(hit).select(NODE).distinct()


def met_by_walks(packed: Packed, driver: int, given: list[tuple[str, str]], rounds: int) -> np.ndarray:
    """Nodes whose appearance function from the driver has a 1 where one of the given (alpha, beta) has one.

    ``_meet`` on arrays: the walk's levels are the appearance functions of all nodes at once. Of each level it is asked whether a
    function has a 1 at any of the lengths at which the level comes: past both transients those are all that agree modulo the
    gcd of the periods.
    """
    sets, i, j, cyclic = packed.levels(driver, rounds)
    wanted = np.zeros(i, bool)
    for alpha, beta in given:
        a, b = (np.frombuffer(x.encode(), np.uint8) == ord("1") for x in (alpha, beta))
        ones = np.zeros(max(j, len(a)) if cyclic else i, bool)
        ones[: len(a)] = a[: len(ones)]
        if len(b) and len(ones) > len(a):
            ones[len(a) :] = b[np.arange(len(ones) - len(a)) % len(b)]
        at = np.flatnonzero(ones)
        wanted[np.where(at < i, at, j + (at - j) % max(1, i - j))] = True
        if cyclic and len(b):
            g = math.gcd(i - j, len(b))
            agree = np.zeros(g, bool)
            agree[(np.flatnonzero(b) + len(a)) % g] = True
            wanted[j:] |= agree[np.arange(j, i) % g]
    out = np.zeros(packed.dp.n, bool)
    for k in np.flatnonzero(wanted).tolist():
        out |= sets[k]
    return out


def _answers(g: Triple, chosen: DataFrame, m: Metrics, packed_edges: int) -> DataFrame:
    """Nodes that meet the functions (driver, alpha2, beta2) of a driver.

    Walks of every driver are rows of drivers times nodes times levels. Where the induced part fits the packed tier, drivers are spread over
    tasks instead, each walks on arrays, and a task gives every node it found once, whatever the number of its drivers.
    """
    edges = sum(t.count() for t in edge_tables(g.ip).values())
    if edges > packed_edges:
        return _meet(induced_functions(g.ip, chosen).join(chosen, "driver"))
    m.put("packed", edges)
    spark, kind = chosen.sparkSession, chosen.schema["driver"].dataType.simpleString()
    packed = Packed({**(tables := gather({"dp": g.ip}, packed_edges, edges)), "ep": tables["dp"], "ip": tables["dp"]})
    sent = spark.sparkContext.broadcast(packed)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p, found, alone = sent.value, None, []
        for b in batches:
            for name, given in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                pairs, s = [(x["alpha2"], x["beta2"]) for x in given], p.number(name)
                if s is None:  # no edge of the induced part touches the driver: its only walk has no edge
                    alone += [name] * any((x + y)[:1] == "1" for x, y in pairs)
                    continue
                own = met_by_walks(p, s, pairs, ROUNDS)
                found = own if found is None else found | own
        names = alone + (p.names[found].tolist() if found is not None else [])
        for k in range(0, len(names), 100_000):
            yield pa.RecordBatch.from_arrays([pa.array(names[k : k + 100_000], pa.string() if kind == "string" else pa.int64())], [NODE])

    own = chosen.groupBy("driver").agg(F.collect_set(F.struct("alpha2", "beta2")).alias("given"))
    # few rows, much work each: an even number of them to every core
    return own.repartition(spark.sparkContext.defaultParallelism).mapInArrow(run, f"{NODE} {kind}").distinct()


def answers_by_appearance(g: Triple, source, packed_edges: int = PACKED_EDGES) -> Result:
    """v is an answer if for an edge (d, e) of EP some k has a walk of k edges from the source to d and one of k edges from e to v."""
    g, m = g.walks(), Metrics("by_appearance")
    levels = counting_levels(g.dp, source, m)
    down = appearance_functions(levels).select(F.col(NODE).alias("src"), F.col("alpha").alias("alpha2"), F.col("beta").alias("beta2"))
    pairs = g.ep.join(down, "src").select(F.col("dst").alias("driver"), "alpha2", "beta2").distinct()
    return Result(_answers(g, pairs, m, packed_edges), m, {"levels": levels})


def answers_by_selection(g: Triple, source, packed_edges: int = PACKED_EDGES) -> Result:
    """The same from properties of the induced part alone: selection function of e and appearance of v from e."""
    g, m = g.walks(), Metrics("by_selection")
    levels = counting_levels(g.dp, source, m)
    chosen = selection_functions(levels, g.ep).withColumnsRenamed({"alpha": "alpha2", "beta": "beta2"})
    return Result(_answers(g, chosen, m, packed_edges), m, {"levels": levels})


def solve_by_factors(g: Triple, source, phase2: str = "stride") -> Result:
    """Every 1 of a selection function puts its driver into the walk at its displacement, so that all answers show at the length of
    the functions, and those of periodic factors again every period after."""
    g, m = g.walks(), Metrics("by_factors")
    levels = counting_levels(g.dp, source, m)
    parts = lasso.factors(selection_functions(levels, g.ep), "driver").select(F.col("driver").alias(NODE), "shift", F.when(F.col("periodic"), PERIODIC).otherwise(TRANSIENT).alias("class"))
    schedule, facts = stored(parts, "schedule")
    m.put("factors", facts["n"])
    front = schedule.limit(0).select("class", NODE)
    for t in range(1, levels.i + 1):
        if t > 1:
            front = hop(front, g.ip, ("class",))
            m.add("semi_joins_ip")
        front = front.union(schedule.where(F.col("shift") == t).select("class", NODE)).distinct()
        if t % CHAIN == 0 or t == levels.i:
            front, _ = stored(front, "walk")
    # a driver put in at round t has walked i - t steps when round i ends; its distance is i - t
    transient = front.where(F.col("class") == TRANSIENT).select(NODE)
    base = front.where(F.col("class") == PERIODIC).select(NODE).distinct()
    steady = CLOSURES[phase2](base, g.ip, levels.period, m) if levels.cyclic else base
    return Result(transient.union(steady).distinct(), m, {"levels": levels})


__all__ = ["answers_by_appearance", "answers_by_selection", "appearance_functions", "appearance_prefix", "displacements", "exit_sets", "induced_functions", "is_periodic", "selection_functions", "solve_by_factors"]
