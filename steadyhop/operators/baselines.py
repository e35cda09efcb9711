"""The methods it is compared with: pair relations computed bottom-up, restricted to what is reachable or not, and hybrids."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from steadyhop.durable import new_path, stored

from . import pairwords
from .aligned import fold
from .counting import Levels, counting_levels, exit_sets, reach
from .packed import TooLarge
from .pairwords import PAIR_EDGES
from .sets import NODE, Metrics, Result, Through, Triple, among, hop, kept, seed, union_all

PAIR = ["x", "y"]


def _start(ep: DataFrame) -> DataFrame:
    return ep.select(F.col("src").alias("x"), F.col("dst").alias("y"))


def _step(pairs: DataFrame, dp: DataFrame, ip: DataFrame) -> DataFrame:
    """(x, y) -> (x', y') over an edge x' -> x of DP and an edge y -> y' of IP."""
    d, i = dp.select(F.col("src").alias("x2"), F.col("dst").alias("d")), ip.select(F.col("src").alias("i"), F.col("dst").alias("y2"))
    return pairs.join(d, F.col("x") == F.col("d")).join(i, F.col("y") == F.col("i")).select(F.col("x2").alias("x"), F.col("y2").alias("y"))


def _over(pairs: DataFrame, dp: DataFrame | Through, ip: DataFrame | Through) -> DataFrame:
    """The same, once each, over edges that may be kept as halves."""
    if not isinstance(dp, Through) and not isinstance(ip, Through):
        return _step(pairs, dp, ip).distinct()
    back = dp.turned() if isinstance(dp, Through) else dp.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    moved = hop(pairs.select("x", F.col("y").alias(NODE)), ip, ("x",)).select(F.col(NODE).alias("y"), F.col("x").alias(NODE))
    return hop(moved, back, ("y",)).select(F.col(NODE).alias("x"), "y")


def _all_pairs(g: Triple, metrics: Metrics) -> DataFrame:
    """All pairs anew every round from the whole relations, until their number stands still."""
    pairs, facts = stored(_start(g.ep).distinct(), "pairs")
    n = -1
    while facts["n"] != n:
        n = facts["n"]
        pairs, facts = stored(_start(g.ep).union(_over(pairs, g.dp, g.ip)).distinct(), "pairs")
        metrics.add("rounds")
    metrics.put("pairs", n)
    return pairs


def _of_source(pairs: DataFrame, g: Triple, source) -> DataFrame:
    return pairs.where(F.col("x") == F.lit(source).cast(g.dp.schema["src"].dataType)).select(F.col("y").alias(NODE)).distinct()


def solve_naive(g: Triple, source, limit: int = PAIR_EDGES) -> Result:
    """All pairs anew every round: on bit words where the relations fit the packed tier, else on rows."""
    g, m = g.walks(), Metrics("naive")
    try:
        pairs = pairwords.closure(_start(g.ep), g.dp, g.ip, seed(g.dp, source).toDF("x"), m, naive=True, limit=limit)
    except TooLarge:
        pairs = _all_pairs(g, m)
    return Result(_of_source(pairs, g, source), m, {"pairs": pairs})


def delta_pairs(start: DataFrame, dp: DataFrame | Through, ip: DataFrame | Through, metrics: Metrics) -> DataFrame:
    """All pairs that follow from ``start``; only new pairs are joined."""
    spark, base = start.sparkSession, new_path(start.sparkSession, "pairs")
    delta, facts = stored(start.distinct(), "pairs", f"{base}/round=0")
    k, total = 0, facts["n"]
    while facts["n"]:
        k += 1
        seen = spark.read.schema(delta.schema).parquet(*(f"{base}/round={x}" for x in range(k)))
        delta, facts = stored(_over(delta, dp, ip).join(seen, PAIR, "left_anti"), "pairs", f"{base}/round={k}")
        metrics.add("rounds")
        metrics.step("pairs", k, facts["n"])
        total += facts["n"]
    metrics.put("pairs", total)
    return spark.read.schema(delta.schema).parquet(*(f"{base}/round={x}" for x in range(k + 1)))


def pairs_of(start: DataFrame, dp: DataFrame | Through, ip: DataFrame | Through, keep: DataFrame, metrics: Metrics, limit: int = PAIR_EDGES) -> DataFrame:
    """The pairs that follow from ``start`` and whose first node is in ``keep`` (x), all others computed too: on bit words where the
    relations fit the packed tier, else on rows, of which none is left out."""
    try:
        return pairwords.closure(start, dp, ip, keep, metrics, limit=limit)
    except TooLarge:
        return delta_pairs(start, dp, ip, metrics)


def solve_seminaive(g: Triple, source, limit: int = PAIR_EDGES) -> Result:
    g, m = g.walks(), Metrics("seminaive")
    pairs = pairs_of(_start(g.ep), g.dp, g.ip, seed(g.dp, source).toDF("x"), m, limit)
    return Result(_of_source(pairs, g, source), m, {"pairs": pairs})


def solve_magic(g: Triple, source, limit: int = PAIR_EDGES) -> Result:
    """Semi-naive among the nodes that the constant reaches in the determined part."""
    g, m = g.walks(), Metrics("magic")
    magic = reach(seed(g.dp, source), g.dp)
    start = _start(g.ep).join(magic, F.col("x") == magic[NODE], "left_semi")
    pairs = pairs_of(start, kept(among(g.dp, magic), "magic-dp"), g.ip, seed(g.dp, source).toDF("x"), m, limit)
    return Result(_of_source(pairs, g, source), m, {"pairs": pairs})


class PairIndex:
    """All pairs computed ahead and stored by their first node, so a query is a look-up; every update needs it built anew."""

    def __init__(self, table: DataFrame, buckets: int):
        self.table, self.buckets = table, buckets

    @classmethod
    def build(cls, g: Triple, buckets: int = 8) -> PairIndex:
        g = g.frames()
        spark = g.dp.sparkSession
        pairs = delta_pairs(_start(g.ep), g.dp, g.ip, Metrics("index")).withColumn("bucket", F.pmod(F.xxhash64("x"), F.lit(buckets)).cast("int"))
        path = new_path(spark, "pair-index")
        pairs.repartition("bucket").sortWithinPartitions("x").write.partitionBy("bucket").parquet(path)
        return cls(spark.read.schema(pairs.schema).parquet(path), buckets)

    def lookup(self, source) -> DataFrame:
        x = F.lit(source).cast(self.table.schema["x"].dataType)
        return self.table.where((F.col("bucket") == F.pmod(F.xxhash64(x), F.lit(self.buckets)).cast("int")) & (F.col("x") == x)).select(F.col("y").alias(NODE)).distinct()


SPLITS = ("all_or_nothing", "level_cut", "single", "nonrecurring")
COUPLINGS = ("independent", "integrated")


def solve_hybrid(g: Triple, source, split: str = "nonrecurring", coupling: str = "integrated", limit: int = PAIR_EDGES) -> Result:
    """Part of the reachable nodes is counted by level, the rest handled by pairs.

    Recurring nodes have a level from the repeat on, multiple ones several below it, single ones one. Splits: count all nodes if
    all are single, else none; the single ones below the lowest level of any other; the single ones; all that do not recur.
    Couplings: pairs are carried up to the constant, or only to the counted nodes, whose levels then take over.
    """
    if split not in SPLITS or coupling not in COUPLINGS:
        raise ValueError(f"split is one of {SPLITS}, coupling one of {COUPLINGS}")
    g, m = g.walks(), Metrics(f"hybrid_{split}_{coupling}")
    levels = counting_levels(g.dp, source, m)
    per = levels.table.groupBy(NODE).agg(F.count(F.lit(1)).alias("times"), F.min("level").alias("low"), F.max("level").alias("high"))
    recurring = (F.col("high") >= levels.j) if levels.cyclic else F.lit(False)
    kinds, _ = stored(per.select(NODE, "low", F.when(recurring, "recurring").when(F.col("times") > 1, "multiple").otherwise("single").alias("kind")), "kinds")
    others = kinds.where("kind <> 'single'").agg(F.min("low").alias("m")).first()["m"]
    counted = {
        "all_or_nothing": F.lit(others is None), "level_cut": (F.col("kind") == "single") & (F.col("low") < F.lit(others if others is not None else 1 << 30)),
        "single": F.col("kind") == "single", "nonrecurring": F.col("kind") != "recurring",
    }[split]
    rc, _ = stored(kinds.where(counted).select(NODE), "counted")
    rm, _ = stored(kinds.where(~counted).select(NODE), "rest")
    start = _start(g.ep).join(rm, F.col("x") == rm[NODE], "left_semi")
    counted_levels = levels.table.join(rc, NODE, "left_semi")
    handed = counted_levels.select("level", NODE).limit(0)
    own_x = seed(g.dp, source).toDF("x")
    if coupling == "independent":
        pairs = pairs_of(start, kept(among(g.dp, kinds.select(NODE)), "hybrid-dp"), g.ip, own_x, m, limit)
    else:
        inner, border = kept(among(g.dp, rm), "hybrid-dp"), kept(among(g.dp, rc), "hybrid-border")
        pairs = pairs_of(start, inner, g.ip, own_x.union(hop(rc, border).toDF("x")), m, limit)
        over = _over(pairs, border, g.ip)
        handed = over.join(counted_levels, over["x"] == counted_levels[NODE]).select("level", F.col("y").alias(NODE))
    direct = _of_source(pairs, g, source)
    own = exit_sets(Levels(counted_levels, levels.i, levels.i, False, levels.sizes), g.ep, m)
    exits, _ = stored(own.unionByName(handed).distinct(), "exits")
    folded = fold(exits, g.ip, levels.i, levels.i, m).select(NODE)
    return Result(union_all([folded, direct]).distinct(), m, {"kinds": kinds})


def solve_cte(g: Triple, source, bound: int) -> Result:
    """One recursive SQL statement. Spark's recursion keeps repeats, so the walk carries its level and a bound."""
    g, m = g.frames(), Metrics("cte")
    spark = g.dp.sparkSession
    kind = g.dp.schema["src"].dataType.simpleString()
    down = spark.sql(
        f"""WITH RECURSIVE walk(node, level) AS (
              SELECT CAST(:s AS {kind}), 0 UNION ALL
              SELECT dst, level + 1 FROM walk JOIN {{dp}} ON src = node WHERE level + 1 < {int(bound)})
            SELECT DISTINCT node, level FROM walk""", args={"s": source}, dp=g.dp)
    down, _ = stored(down, "cte")
    exits, _ = stored(down.join(g.ep, F.col("node") == g.ep["src"]).select(F.col("dst").alias("node"), "level").distinct(), "cte")
    up = spark.sql(
        """WITH RECURSIVE walk(node, togo) AS (
              SELECT node, level FROM {exits} UNION ALL
              SELECT dst, togo - 1 FROM walk JOIN {ip} ON src = node WHERE togo > 0)
            SELECT DISTINCT node FROM walk WHERE togo = 0""", exits=exits, ip=g.ip)
    return Result(up, m)
