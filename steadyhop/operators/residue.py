"""The residue method on DataFrames: no level is ever compared, and no least common multiple appears.

Walks of which one side avoids all cycles are counted level by level; there are no more levels than the longest way past the
cycles. Where both sides pass cycles, lengths need only agree modulo the gcd of the periods of two components, so what is walked
is a set of states (node, residue), each once.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from steadyhop.durable import new_path, stored

from .aligned import fold
from .counting import Levels, counting_levels, exit_sets
from .periods import periods_of, strong_components
from .sets import NODE, BudgetExceeded, Metrics, Result, Through, Triple, hop, hop_pairs, kept

STATE = ["g", "m", "t", "past"]


def _node_periods(edges: DataFrame) -> tuple[DataFrame, list[int]]:
    """(n, p) of the nodes on cycles, and the different periods, of which there are at most about the root of twice the nodes."""
    parts = strong_components(edges)
    own, _ = stored(parts.join(periods_of(edges, parts), "component").select(F.col(NODE).alias("n"), F.col("period").alias("p")), "periods")
    return own, sorted(r["p"] for r in own.select("p").distinct().collect())


def _off(edges: DataFrame | Through, own: DataFrame) -> DataFrame | Through:
    """Edges between nodes on no cycle."""
    if isinstance(edges, Through):
        off = lambda e, c: e.join(own, F.col(c) == F.col("n"), "left_anti")
        return kept(Through(off(off(edges.plain, "src"), "dst"), off(edges.into, "src"), off(edges.out, "dst")), "off-cycle")
    return stored(edges.join(own, F.col("src") == F.col("n"), "left_anti").join(own, F.col("dst") == F.col("n"), "left_anti"), "off-cycle")[0]


def _past(edges: DataFrame, start: DataFrame, own: DataFrame, step: int, metrics: Metrics, max_rounds: int | None) -> DataFrame:
    """(node, g, m, t): tags modulo m, moved by ``step`` with every edge, of the walks that pass a component of period g; from the same columns."""
    spark, base = edges.sparkSession, new_path(edges.sparkSession, "residues")

    def told(rows: DataFrame) -> DataFrame:
        known = rows.join(own, F.col(NODE) == F.col("n"), "left")
        return known.select(NODE, "g", "m", "t", (F.col("past") | F.coalesce(F.col("p") == F.col("g"), F.lit(False))).alias("past")).distinct()

    delta, facts = stored(told(start.withColumn("past", F.lit(False))), "residues", f"{base}/round=0")
    schema, k = delta.schema, 0
    while facts["n"]:
        if max_rounds is not None and k >= max_rounds:
            raise BudgetExceeded(f"residues still grow after {k} rounds")
        k += 1
        seen = spark.read.schema(schema).parquet(*(f"{base}/round={x}" for x in range(k)))
        moved = hop_pairs(delta, edges, tuple(STATE)).select(NODE, "g", "m", F.pmod(F.col("t") + step, F.col("m")).alias("t"), "past")
        delta, facts = stored(told(moved).join(seen, [NODE, *STATE], "left_anti"), "residues", f"{base}/round={k}")
        metrics.add("semi_joins_ip" if step < 0 else "semi_joins_dp")
        metrics.step("residues", k, facts["n"])
    return spark.read.schema(schema).parquet(*(f"{base}/round={x}" for x in range(k + 1))).where("past").select(NODE, "g", "m", "t")


def _depth(edges: DataFrame, front: DataFrame, metrics: Metrics, most: int | None) -> int:
    """Levels of a walk over edges without cycles until none is left."""
    front, facts = stored(front, "depth")
    k = 0
    while facts["n"]:
        if most is not None and k >= most:
            raise BudgetExceeded(f"ways past the cycles are longer than {most}")
        k += 1
        front, facts = stored(hop(front, edges), "depth")
        metrics.add("semi_joins_ip")
    return k


def solve_residue(g: Triple, source, part: str = "all", max_rounds: int | None = None) -> Result:
    """``part``: all, or cyclic_pairs for the answers of which both walks pass cycles. ``max_rounds`` bounds every loop; ``BudgetExceeded`` beyond it."""
    g, m = g.walks(), Metrics(f"residue_{part}")
    spark, kind = g.dp.sparkSession, g.dp.schema["src"].dataType
    own_d, periods_d = _node_periods(g.dp)
    own_i, periods_i = (own_d, periods_d) if g.ip is g.dp else _node_periods(g.ip)
    found: list[DataFrame] = []

    def counted(dp: DataFrame, ip: DataFrame, levels: int | None) -> DataFrame:
        lv = counting_levels(dp, source, m, "none", stop_at=levels, max_levels=max_rounds)
        flat = Levels(lv.table, lv.i, lv.i, False, lv.sizes)
        return stored(fold(exit_sets(flat, g.ep, m), ip, flat.i, flat.i, m).select(NODE), "short")[0]

    if part == "all":
        found.append(counted(_off(g.dp, own_d), g.ip, None))
        off_i = _off(g.ip, own_i)
        depth = _depth(off_i, g.ep.select(F.col("dst").alias(NODE)).distinct(), m, max_rounds)
        found.append(counted(g.dp, off_i, max(depth, 1)))
    if periods_d and periods_i:
        start = spark.createDataFrame([(p, p, 0) for p in periods_d], "g long, m long, t long").select(F.lit(source).cast(kind).alias(NODE), "g", "m", "t")
        down = _past(g.dp, start, own_d, 1, m, max_rounds)
        exits = down.join(g.ep, down[NODE] == g.ep["src"]).select(F.col("dst").alias(NODE), F.col("g").alias("g1"), F.col("t").alias("r")).distinct()
        pairs = spark.createDataFrame([(a, b, math.gcd(a, b)) for a in periods_d for b in periods_i], "g1 long, g long, m long")
        tags = exits.join(F.broadcast(pairs), "g1").select(NODE, "g", "m", (F.col("r") % F.col("m")).alias("t")).distinct()
        found.append(_past(g.ip, tags, own_i, -1, m, max_rounds).where("t = 0").select(NODE))
    answers = found[0] if found else g.ip.select(F.col("src").alias(NODE)).limit(0)
    for x in found[1:]:
        answers = answers.union(x)
    return Result(answers.distinct(), m)
