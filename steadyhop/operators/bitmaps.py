"""Counting sets as bit words: rows of (level, bucket, bits) over dense node numbers, compared without touching the nodes.

A bucket is 32,768 bits, 512 words of 64, so a set over any number of nodes is many short rows. ``solve_bits`` is the cycle-safe
method with such sets: hops go over numbered edges, a level is compared word by word, and what is counted is words.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from steadyhop.durable import new_path, stored

from .aligned import answers_of
from .counting import Levels
from .sets import NODE, BudgetExceeded, Metrics, Result, Triple, seed

BUCKET_BITS, BUCKET_WORDS = 32_768, 512


def dense_ids(nodes: DataFrame) -> DataFrame:
    """(node, id) with ids 1..n in the order of nodes: numbered within ranges, the sizes of earlier ranges added; no task sees all nodes."""
    ranged = nodes.select(NODE).distinct().repartitionByRange(NODE).sortWithinPartitions(NODE).withColumn("m", F.monotonically_increasing_id())
    table, _ = stored(ranged, "dense")
    parts = table.groupBy(F.shiftright("m", 33).alias("part")).agg(F.count(F.lit(1)).alias("c"), F.min("m").alias("first"))
    starts = parts.withColumn("before", F.coalesce(F.sum("c").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    return table.join(starts, F.shiftright("m", 33) == F.col("part")).select(NODE, (F.col("m") - F.col("first") + F.col("before") + 1).alias("id"))


def bitmap_levels(levels: DataFrame, ids: DataFrame | None = None) -> DataFrame:
    """(level, node) -> (level, bucket, bits)."""
    ids = ids if ids is not None else dense_ids(levels.select(NODE))
    return levels.join(ids, NODE).groupBy("level", F.bitmap_bucket_number("id").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("id")).alias("bits"))


def sizes(bitmaps: DataFrame) -> DataFrame:
    return bitmaps.groupBy("level").agg(F.sum(F.bitmap_count("bits")).alias("size"))


def equal_levels(bitmaps: DataFrame) -> DataFrame:
    """(a, b), a < b: levels with equal words everywhere."""
    words = bitmaps.groupBy("level").agg(F.sort_array(F.collect_list(F.struct("bucket", F.xxhash64("bits").alias("h")))).alias("w"))
    a, b = words.select(F.col("level").alias("a"), "w"), words.select(F.col("level").alias("b"), "w")
    return a.join(b, "w").where("a < b").select("a", "b")


def subset_of(bitmaps: DataFrame, a: int, b: int) -> bool:
    """Whether level a is held by level b: the OR of their words counts no more bits than b's."""
    both = bitmaps.where(F.col("level").isin(a, b)).groupBy("bucket").agg(F.bitmap_or_agg("bits").alias("bits")).agg(F.sum(F.bitmap_count("bits"))).first()[0]
    own = bitmaps.where(F.col("level") == b).agg(F.sum(F.bitmap_count("bits"))).first()[0]
    return (both or 0) == (own or 0)


def numbers(bitmaps: DataFrame, *keys: str) -> DataFrame:
    """(keys, id): the numbers whose bits are set."""
    digit = F.conv("x", 16, 10).cast("int")
    lanes = bitmaps.select(*keys, "bucket", F.posexplode(F.split(F.hex("bits"), "")).alias("at", "x")).where("x <> '' and x <> '0'")
    base = (F.col("bucket") - 1) * BUCKET_BITS + F.floor(F.col("at") / 2) * 8 + F.when(F.col("at") % 2 == 1, F.lit(0)).otherwise(F.lit(4)) + 1
    places = F.filter(F.transform(F.sequence(F.lit(0), F.lit(3)), lambda k: F.when(digit.bitwiseAND(F.call_function("shiftleft", F.lit(1), k)) > 0, (base + k).cast("long"))), lambda v: v.isNotNull())
    return lanes.select(*keys, F.explode(places).alias("id"))


def words_of(ids: DataFrame, *keys: str) -> DataFrame:
    """(keys, id) -> (keys, bucket, bits)."""
    return ids.groupBy(*keys, F.bitmap_bucket_number("id").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("id")).alias("bits"))


def decode(bitmaps: DataFrame, ids: DataFrame) -> DataFrame:
    """Back to (level, node)."""
    return numbers(bitmaps, "level").join(ids, "id").select("level", NODE)


def solve_bits(g: Triple, source, phase2: str = "tagged", max_levels: int | None = None) -> Result:
    """Cycle-safe counting with sets as bit words; ``word_operations`` counts the words that comparisons read."""
    g, m = g.frames(), Metrics("aligned_bits")
    spark, base = g.dp.sparkSession, new_path(g.dp.sparkSession, "bit-levels")
    start = seed(g.dp, source)
    ids, _ = stored(dense_ids(g.dp.select(F.explode(F.array("src", "dst")).alias(NODE)).union(start)), "numbers")
    src, dst = ids.select(F.col(NODE).alias("src"), F.col("id").alias("a")), ids.select(F.col(NODE).alias("dst"), F.col("id").alias("b"))
    edges, _ = stored(g.dp.join(src, "src").join(dst, "dst").select("a", "b"), "numbered-edges")
    marks = {"size": F.sum(F.bitmap_count("bits")), "h1": F.bit_xor(F.xxhash64("bucket", "bits")), "h2": F.bit_xor(F.xxhash64("bucket", "bits", F.lit(1)))}
    front, facts = stored(words_of(start.join(ids, NODE).select("id")), "bits", f"{base}/level=0", **marks)
    schema, seen, sizes, i, j, cyclic = front.schema, {}, [], 0, 0, False
    while facts["n"]:
        words = facts["n"] * BUCKET_WORDS
        m.add("word_operations", words)
        for k in reversed(seen.setdefault((facts["size"], facts["h1"], facts["h2"]), [])):
            earlier = spark.read.schema(schema).parquet(f"{base}/level={k}")
            m.add("set_comparisons")
            m.add("word_operations", words)
            if front.join(earlier, ["bucket", "bits"], "left_anti").isEmpty() and earlier.join(front, ["bucket", "bits"], "left_anti").isEmpty():
                cyclic, j = True, k
                break
        if cyclic:
            break
        seen[facts["size"], facts["h1"], facts["h2"]].append(i)
        sizes.append(facts["size"])
        m.step("down", i, facts["size"])
        if max_levels is not None and i >= max_levels:
            raise BudgetExceeded(f"no repeat within {max_levels} levels")
        i += 1
        moved = edges.join(numbers(front).withColumnRenamed("id", "a"), "a").select(F.col("b").alias("id"))
        front, facts = stored(words_of(moved), "bits", f"{base}/level={i}", **marks)
        m.add("semi_joins_dp")
    table, _ = stored(decode(spark.read.schema(schema.simpleString()[7:-1].replace(":", " ") + ", level int").parquet(base).where(F.col("level") < i), ids), "levels")
    m.put("levels", i)
    m.put("cyclic", cyclic)
    levels = Levels(table, i, j if cyclic else i, cyclic, sizes)
    return Result(answers_of(levels, g, m, phase2), m, {"levels": levels})
