"""Strong components and the periods of their circuits."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from steadyhop.durable import new_path, stored

from .sets import NODE, Through, among, hop_pairs, kept, seed


def strong_components(edges: DataFrame) -> DataFrame:
    """(node, component) of the nodes on cycles; a component is named by its greatest node.

    Rounds: nodes without edges in or out go; every node takes the greatest name that reaches it; what reaches that name's own
    node inside its colour is that node's component. Each round settles a component of every colour.
    """
    if isinstance(edges, Through):
        # middles are nodes of their own, lower than all others, so that no component is named by one
        name = lambda c: F.struct(F.lit(1).alias("own"), F.col(c).alias("name"), F.lit(None).cast(edges.out.schema["via"].dataType).alias("via"))
        mid = F.struct(F.lit(0).alias("own"), F.lit(None).cast(edges.schema["src"].dataType).alias("name"), F.col("via").alias("via"))
        split = edges.plain.select(name("src").alias("src"), name("dst").alias("dst")).union(edges.into.select(name("src"), mid)).union(edges.out.select(mid, name("dst")))
        parts = strong_components(split.select(*(F.to_json(c, {"ignoreNullFields": "true"}).alias(c) for c in ("src", "dst"))))
        back = lambda c: F.from_json(c, split.schema["src"].dataType)["name"]
        return parts.where(F.col(NODE).startswith('{"own":1')).select(back(NODE).alias(NODE), back("component").alias("component"))
    edges, facts = stored(edges.select("src", "dst").distinct(), "scc-edges")
    done: list[DataFrame] = []
    while True:
        n = -1
        while facts["n"] and facts["n"] != n:  # trim what is on no cycle
            n = facts["n"]
            heads, tails = edges.select(F.col("dst").alias("x")).distinct(), edges.select(F.col("src").alias("x")).distinct()
            edges, facts = stored(edges.join(heads, F.col("src") == F.col("x"), "left_semi").join(tails, F.col("dst") == F.col("x"), "left_semi"), "scc-edges")
        if not facts["n"]:
            break
        colour, _ = stored(edges.select(F.explode(F.array("src", "dst")).alias(NODE)).distinct().withColumn("colour", F.col(NODE)), "colour")
        while True:
            came = colour.join(edges, F.col(NODE) == F.col("src")).groupBy(F.col("dst").alias("to")).agg(F.max("colour").alias("came"))
            higher = F.col("came").isNotNull() & (F.col("came") > F.col("colour"))
            new, seen = stored(
                colour.join(came, F.col(NODE) == F.col("to"), "left").select(NODE, F.when(higher, F.col("came")).otherwise(F.col("colour")).alias("colour"), higher.alias("up")), "colour", up=F.sum(F.col("up").cast("int")))
            colour = new.select(NODE, "colour")
            if not seen["up"]:
                break
        a, b = colour.select(F.col(NODE).alias("a"), F.col("colour").alias("ca")), colour.select(F.col(NODE).alias("b"), F.col("colour").alias("cb"))
        inner = edges.join(a, F.col("src") == F.col("a")).join(b, F.col("dst") == F.col("b")).where("ca = cb").select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.col("ca").alias("colour"))
        inner, _ = stored(inner, "scc-back")
        part, got = stored(colour.where(F.col(NODE) == F.col("colour")), "scc-part")
        whole = part
        while got["n"]:
            step = part.join(inner.withColumnRenamed("colour", "c2"), (F.col(NODE) == F.col("src")) & (F.col("colour") == F.col("c2"))).select(F.col("dst").alias(NODE), "colour").distinct()
            part, got = stored(step.join(whole, [NODE, "colour"], "left_anti"), "scc-part")
            whole = whole.union(part)
        done.append(whole)
        gone = whole.select(F.col(NODE).alias("x"))
        edges, facts = stored(edges.join(gone, F.col("src") == F.col("x"), "left_anti").join(gone, F.col("dst") == F.col("x"), "left_anti"), "scc-edges")
    if not done:
        return edges.select(F.col("src").alias(NODE), F.col("src").alias("component")).limit(0)
    out = done[0]
    for d in done[1:]:
        out = out.union(d)
    labelled = stored(out.select(NODE, F.col("colour").alias("component")), "scc")[0]
    return labelled


def periods_of(edges: DataFrame, components: DataFrame) -> DataFrame:
    """(component, period): the gcd, over inner edges u -> v, of level(u) + 1 - level(v), levels from the component's own node."""
    c = components
    if isinstance(edges, Through):
        return _periods_through(edges, c)
    inner = edges.join(c.select(F.col(NODE).alias("a"), F.col("component").alias("ca")), F.col("src") == F.col("a")).join(
        c.select(F.col(NODE).alias("b"), F.col("component").alias("cb")), F.col("dst") == F.col("b")).where("ca = cb").select("src", "dst", F.col("ca").alias("component"))
    inner, _ = stored(inner.distinct(), "inner")
    lv = _depths(c, inner.select("src", "dst"))
    diffs = inner.join(lv.withColumnRenamed("level", "lu"), F.col("src") == F.col("n")).drop("n").join(lv.withColumnRenamed("level", "lw"), F.col("dst") == F.col("n")).select(
        "component", F.abs(F.col("lu") + 1 - F.col("lw")).cast("long").alias("d")).distinct()
    return diffs.groupBy("component").agg(gcd_of(F.collect_set("d")).alias("period"))


def _depths(c: DataFrame, inner: DataFrame | Through) -> DataFrame:
    """(n, level): breadth-first levels from each component's own node over inner edges."""
    part, got = stored(c.where(F.col(NODE) == F.col("component")).select(NODE, F.lit(0).alias("level")), "bfs")
    whole, k = part, 0
    while got["n"]:
        k += 1
        step = hop_pairs(part.select(NODE), inner).distinct().join(whole.select(NODE), NODE, "left_anti").withColumn("level", F.lit(k))
        part, got = stored(step, "bfs")
        whole = whole.union(part)
    return whole.select(F.col(NODE).alias("n"), "level")


def _periods_through(edges: Through, c: DataFrame) -> DataFrame:
    """The same over edges kept as halves: a middle gives the differences of the levels before it and after it, each level once."""
    at = lambda n: c.select(F.col(NODE).alias(n), F.col("component").alias(f"c{n}"))
    plain = edges.plain.join(at("a"), F.col("src") == F.col("a")).join(at("b"), F.col("dst") == F.col("b")).where("ca = cb").select("src", "dst", F.col("ca").alias("component"))
    into = edges.into.join(at("a"), F.col("src") == F.col("a")).select("src", F.struct("via", "ca").alias("via"), F.col("ca").alias("component"))
    out = edges.out.join(at("b"), F.col("dst") == F.col("b")).select(F.struct("via", F.col("cb").alias("ca")).alias("via"), "dst")
    plain, into, out = (stored(e.distinct(), "inner")[0] for e in (plain, into, out))
    lv = _depths(c, Through(plain, into, out))
    u, w = lv.select(F.col("n").alias("u"), F.col("level").alias("lu")), lv.select(F.col("n").alias("w"), F.col("level").alias("lw"))
    far = into.join(u, F.col("src") == F.col("u")).select("component", "via", "lu").distinct().join(out.join(w, F.col("dst") == F.col("w")).select("via", "lw").distinct(), "via").select("component", "lu", "lw")
    near = plain.join(u, F.col("src") == F.col("u")).join(w, F.col("dst") == F.col("w")).select("component", "lu", "lw")
    diffs = near.union(far).select("component", F.abs(F.col("lu") + 1 - F.col("lw")).cast("long").alias("d")).distinct()
    return diffs.groupBy("component").agg(gcd_of(F.collect_set("d")).alias("period"))


def gcd(a, b):
    """Greatest common divisor of two long columns by Euclid's steps; enough steps for any two 63-bit numbers."""
    start = F.struct(F.greatest(a, b).alias("x"), F.least(a, b).alias("y"))
    return F.aggregate(F.sequence(F.lit(1), F.lit(92)), start, lambda s, _: F.when(s["y"] == 0, s).otherwise(F.struct(s["y"].alias("x"), (s["x"] % F.nullif(s["y"], F.lit(0).cast("long"))).alias("y"))))["x"]


def gcd_of(values):
    return F.aggregate(values, F.lit(0).cast("long"), lambda a, b: gcd(a, b))


def component_periods(edges: DataFrame, source=None) -> list[int]:
    """The different periods of the components that ``source`` reaches (all without one): a component of period p has p nodes at least,
    so there are no more than about the root of twice the nodes."""
    if source is not None:
        from .counting import reach

        there = reach(seed(edges, source), edges)
        edges = kept(among(edges, there), "reached")
    return sorted(r["period"] for r in periods_of(edges, strong_components(edges)).select("period").distinct().collect())


def circuit_gcd(edges: DataFrame, source=None) -> int:
    """gcd of all circuit lengths; one component's period if there is one, 0 if there is none."""
    return math.gcd(*component_periods(edges, source))


def closed_walks(edges: DataFrame, node, most: int) -> DataFrame:
    """(length): lengths up to ``most`` of closed walks at the node, a hop a job."""
    spark, base = edges.sparkSession, new_path(edges.sparkSession, "closed")
    front, facts = stored(seed(edges, node), "closed", f"{base}/length=0")
    schema, k = front.schema, 0
    while facts["n"] and k < most:
        k += 1
        front, facts = stored(hop_pairs(front, edges).distinct(), "closed", f"{base}/length={k}")
    return spark.read.schema(f"{NODE} {schema[NODE].dataType.simpleString()}, length int").parquet(base).where(F.col(NODE) == F.lit(node)).select("length")


def threshold(edges: DataFrame, node, period: int, bound: int) -> int:
    """Least m, a multiple of the period, from which on every multiple is the length of a closed walk at ``node``; below the bound and proven up to twice the bound."""
    found = closed_walks(edges, node, 2 * bound)
    multiples = edges.sparkSession.range(0, 2 * bound + 1, period).select(F.col("id").cast("int").alias("length"))
    last = multiples.join(found, "length", "left_anti").agg(F.max("length").alias("m")).first()["m"]
    return 0 if last is None else last + period
