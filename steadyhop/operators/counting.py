"""Phase I: the counting sets of the determined part, level by level, until none is left or one comes again."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from steadyhop.durable import new_path, stored

from .periods import component_periods
from .sets import NODE, BudgetExceeded, Metrics, Triple, buckets_met, ends, hop, hop_pairs, met, same_set, seed, signature, walked

#: Windows of earlier levels that a level may be compared with.
COMPARE = ("all", "gcd", "nodes", "lcm", "subset", "none")


@dataclass
class Levels:
    """``table`` holds (level, node) of levels 0..i-1; levels j..i-1 repeat with period i - j if ``cyclic``."""

    table: DataFrame
    i: int
    j: int
    cyclic: bool
    sizes: list[int]

    @property
    def period(self) -> int:
        return self.i - self.j


def counting_levels(dp: DataFrame, source, metrics: Metrics, compare: str = "all", delay: bool = False, max_levels: int | None = None, stop_at: int | None = None) -> Levels:
    """Levels until the first empty one or the first that equals an earlier one inside the window of ``compare``.

    Each level is one job, which hops, writes the level to its own partition of a table in the shared folder and observes its
    signature; the driver keeps signatures only. A signature met before is confirmed by two anti-joins. ``delay`` compares only
    levels that bring no new node. ``stop_at`` takes so many levels without comparing.
    """
    if compare not in COMPARE:
        raise ValueError(f"compare must be one of {COMPARE}")
    spark, base = dp.sparkSession, new_path(dp.sparkSession, "levels")
    schema = f"{NODE} {dp.schema['src'].dataType.simpleString()}"
    window = _window(walked(dp), source, compare, metrics)
    front, facts = stored(seed(dp, source), "level", f"{base}/level=0", **signature(), **buckets_met(dp))
    seen: dict[tuple, list[int]] = {(facts["n"], facts["h1"], facts["h2"]): [0]}
    sizes, i, cyclic, j, lag = [1], 0, False, 0, None
    news = [f"{new_path(spark, 'known')}/level=0"]
    if delay:
        stored(front, "known", news[0])
    metrics.step("down", 0, 1)
    while stop_at is None or i + 1 < stop_at:
        if max_levels is not None and i >= max_levels:
            raise BudgetExceeded(f"no repeat within {max_levels} levels")
        i += 1
        front, facts = stored(metrics.watch(hop_pairs(front, met(dp, facts))).distinct(), "level", f"{base}/level={i}", **signature(), **buckets_met(dp))
        n, tuples = facts["n"], metrics.settle()
        metrics.add("semi_joins_dp")
        metrics.add("lookups", sizes[-1])
        metrics.step("down", i, n, tuples)
        if not n:
            break
        if compare != "none" and stop_at is None:
            fresh = False
            if delay:
                # every node is kept once, at the level that brought it
                news.append(news[0].replace("level=0", f"level={i}"))
                _, brought = stored(front.join(spark.read.schema(schema).parquet(*news[:-1]), NODE, "left_anti"), "known", news[-1])
                fresh = brought["n"] > 0
                if not fresh:
                    news.pop()
            key = (n, facts["h1"], facts["h2"])
            if not fresh:
                metrics.add("set_comparisons", min(i, window or i))
                if compare == "subset":
                    lag = lag or _lag(spark, base, schema, front, sizes + [n], i)
                    earlier = [k for k in seen.get(key, []) if lag and k == i - lag]
                else:
                    earlier = [k for k in seen.get(key, []) if window is None or i - k <= window]
                for k in reversed(earlier):
                    if same_set(front, spark.read.schema(schema).parquet(f"{base}/level={k}")):
                        cyclic, j = True, k
                        break
            if cyclic:
                break
            seen.setdefault(key, []).append(i)
        sizes.append(n)
    else:
        i += 1
    table = spark.read.schema(f"{schema}, level int").parquet(base).where(F.col("level") < i)
    metrics.put("levels", i)
    metrics.put("transient", j if cyclic else i)
    metrics.put("period", i - j if cyclic else 0)
    metrics.put("cyclic", cyclic)
    metrics.put("stored_elements", sum(sizes))
    return Levels(table, i, j if cyclic else i, cyclic, sizes)


def counting_levels_many(dp: DataFrame, sources: DataFrame, metrics: Metrics, max_levels: int = 10_000) -> tuple[DataFrame, DataFrame]:
    """(qid, node) sources -> levels (qid, level, node) and lengths (qid, i, j) of every key; j = i where the levels end.

    All keys share every hop; a key whose level comes again, or is empty, leaves the frontier. Signatures stay distributed; equal ones
    (the size and 128 bits) are taken for equal sets without a further check.
    """
    spark, base, marked = sources.sparkSession, new_path(sources.sparkSession, "batch"), new_path(sources.sparkSession, "marks")
    dp = walked(dp)
    front, facts = stored(sources.select("qid", NODE).dropna().distinct(), "batch", f"{base}/level=0")
    kind = front.schema["qid"].dataType.simpleString()
    schema = f"qid {kind}, {NODE} {front.schema[NODE].dataType.simpleString()}, level int"
    marks = spark.createDataFrame([], f"qid {kind}, n long, h1 long, h2 long, level int, first int")
    i, hits = 0, 0
    while facts["n"]:
        # a row per key: the signature of its level, and the newest earlier level with the same one
        own = front.groupBy("qid").agg(F.count(F.lit(1)).alias("n"), *(c.alias(k) for k, c in signature().items()))
        earlier = marks.groupBy("qid", "n", "h1", "h2").agg(F.max("level").alias("first"))
        own = own.join(earlier, ["qid", "n", "h1", "h2"], "left").select("qid", "n", "h1", "h2", "first")
        own, seen = stored(own, "marks", f"{marked}/level={i}", hits=F.count("first"))
        if seen["hits"]:
            hits += seen["hits"]
            front = front.join(own.where("first is not null"), "qid", "left_anti")
        marks = spark.read.schema(f"qid {kind}, n long, h1 long, h2 long, first int, level int").parquet(marked)
        if i >= max_levels:
            raise BudgetExceeded(f"no repeat within {max_levels} levels")
        i += 1
        front, facts = stored(hop(front, dp, ("qid",)), "batch", f"{base}/level={i}")
        metrics.add("semi_joins_dp")
    metrics.put("levels", i)
    table = spark.read.schema(schema).parquet(base)
    repeated = marks.where("first is not null").select("qid", F.col("level").alias("i"), F.col("first").alias("j"))
    metrics.put("repeated", hits)
    whole = table.groupBy("qid").agg((F.max("level") + 1).alias("end"))
    lengths = whole.join(repeated, "qid", "left").select("qid", F.coalesce("i", "end").alias("i"), F.coalesce("j", "end").alias("j"))
    lengths, _ = stored(lengths, "lengths")
    return table.join(lengths.select("qid", "i"), "qid").where("level < i").drop("i"), lengths


def _window(dp: DataFrame, source, compare: str, metrics: Metrics) -> int | None:
    """How many levels back a repeat is looked for; None: all. One component's circuits bound the period, several ones' lcm does."""
    if compare in ("all", "none", "subset"):
        return None
    if compare == "nodes":
        return ends(dp).count()
    periods = component_periods(dp, source)
    if compare == "gcd":
        return math.gcd(*periods) or 1
    return math.lcm(*periods) if periods else 1


def _lag(spark, base: str, schema: str, front: DataFrame, sizes: list[int], i: int) -> int | None:
    """Distance to the newest earlier level that holds this one or is held by it."""
    earlier = spark.read.schema(f"{schema}, level int").parquet(base).where(F.col("level") < i)
    common = {r["level"]: r["count"] for r in earlier.join(front, NODE, "left_semi").groupBy("level").count().collect()}
    found = [k for k, c in common.items() if c in (sizes[i], sizes[k])]
    return i - max(found) if found else None


def exit_sets(levels: Levels, ep: DataFrame, metrics: Metrics) -> DataFrame:
    """(level, node): every level crosses the exit part, all in one join."""
    crossed, facts = stored(levels.table.join(ep, levels.table[NODE] == ep["src"]).select("level", F.col("dst").alias(NODE)).distinct(), "exits")
    metrics.add("semi_joins_ep", levels.i)
    metrics.put("exit_elements", facts["n"])
    return crossed


def connect(g: Triple, source) -> tuple[Triple, dict[str, DataFrame]]:
    """The part of the relations that the query can reach, its node sets and the exit drivers (targets of EP that have IP edges)."""
    g = g.frames()
    down = reach(seed(g.dp, source), g.dp)
    ep = g.ep.join(down, g.ep["src"] == down[NODE], "left_semi")
    targets = ep.select(F.col("dst").alias(NODE)).distinct()
    up = reach(targets, g.ip)
    dp = g.dp.join(down, g.dp["src"] == down[NODE], "left_semi")
    ip = g.ip.join(up, g.ip["src"] == up[NODE], "left_semi")
    drivers = targets.join(ip, targets[NODE] == ip["src"], "left_semi")
    return Triple(dp, ep, ip), {"dp": down, "ep": ep.select(F.explode(F.array("src", "dst")).alias(NODE)).distinct(), "ip": up, "drivers": drivers}


def reach(start: DataFrame, edges: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """All nodes that can be reached, start included: each round hops from what the last one brought."""
    spark, base = edges.sparkSession, new_path(edges.sparkSession, "reach")
    schema = start.select(*keys, NODE).schema
    delta, facts = stored(start.select(*keys, NODE).distinct(), "reach", f"{base}/round=0", **buckets_met(edges))
    k = 0
    while facts["n"]:
        k += 1
        seen = spark.read.schema(schema).parquet(*(f"{base}/round={x}" for x in range(k)))
        new = hop_pairs(delta, met(edges, facts), keys).distinct().join(seen, [*keys, NODE], "left_anti")
        delta, facts = stored(new, "reach", f"{base}/round={k}", **buckets_met(edges))
    return spark.read.schema(schema).parquet(*(f"{base}/round={x}" for x in range(k + 1)))
