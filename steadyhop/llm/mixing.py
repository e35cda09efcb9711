"""Mixing sources to target weights: random order within each source, prefix sums of words, a cut at the exact budget.

Every row gets a hash-random key. Within a source the rows are ordered by that key; the running sum of sizes is made in two
steps (within a range of keys, then over the ranges), so a source that holds most rows is spread over many tasks. A budget of
1.4 times a source is one whole epoch and the first rows of another that make up the 0.4; the row at the cut gives only the
words that are still wanted. Rows with the same key and text share a hash; where the cut falls among them, ``mixed`` numbers them.

Defined cases: null texts have size 0; the null source is a source and comes last; sources without words get target 0; rows
that are alike are ordered arbitrarily among themselves, which changes no result; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import partitions, stored, word_count

#: Weights of the sources in their order, repeating.
WEIGHTS = (3, 1, 2)
#: Words of the mix per hundred words of input, and the most that a source may be repeated.
SHARE_PERCENT, MOST_EPOCHS = 150, 2


def targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, percent: int = SHARE_PERCENT, most: int = MOST_EPOCHS) -> DataFrame:
    """(source, source_size) -> with target: shares by weight, held at ``most`` times the source, the excess shared again.

    Sources fill up in the order of most * size / weight. With the first m of them full, what is left over the weight that is
    left is the level of the others; m is the smallest number whose level fits under the next source's limit. The table has a
    row per source.
    """
    n = len(weights)
    ordered = sizes.withColumn("k", F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1)
    weighed = ordered.withColumn("w", F.element_at(F.array(*map(F.lit, weights)), (F.col("k") % n + 1).cast("int")).cast("double"))
    limited = weighed.withColumn("limit", (most * F.col("source_size")).cast("double"))
    everything = Window.partitionBy()
    fill = Window.orderBy(F.col("limit") / F.col("w"), "k")
    before = fill.rowsBetween(Window.unboundedPreceding, -1)
    left = (F.sum("source_size").over(everything) * F.lit(percent) / 100 - F.coalesce(F.sum("limit").over(before), F.lit(0.0))) / (
        F.sum("w").over(everything) - F.coalesce(F.sum("w").over(before), F.lit(0.0))
    )
    level = limited.withColumn("level", left).withColumn("open", F.col("level") * F.col("w") < F.col("limit"))
    r = F.col("limit") / F.col("w")
    at = level.withColumn("final", F.min(F.when(F.col("open"), F.struct(r.alias("r"), "k", "level"))).over(everything))
    held = F.col("final").isNull() | (r < F.col("final.r")) | ((r == F.col("final.r")) & (F.col("k") < F.col("final.k")))
    return at.select("source", "source_size", F.when(held, F.col("limit")).otherwise(F.col("final.level") * F.col("w")).alias("target"))


def _draw(key: Column, body: Column, seed: str) -> Column:
    return F.md5(F.concat_ws("|", F.lit(seed), key.cast("string"), F.md5(F.coalesce(body, F.lit("")).cast("binary"))))


def mix(docs: DataFrame, key: str = "doc_id", text: str = "text", source: str = "source", seed: str = "mix", percent: int = SHARE_PERCENT) -> DataFrame:
    """Per row: doc_id, source, size, source_size, target, taken, and the epochs and cut behind it.

    ``taken`` = whole epochs x size + what the last, partial epoch takes of the row.
    """
    spark = docs.sparkSession
    k, body = F.col(f"`{key}`"), F.col(f"`{text}`").cast("string")
    narrow = stored(
        docs.select(
            k.alias("doc_id"), F.col(f"`{source}`").alias("source"), word_count(body).alias("size"),
            _draw(k, body, seed).alias("draw"),
        ),
        "mix",
    )
    ranges = max(8, 4 * partitions(spark))
    # the key is a uniform hash, so equal ranges of it hold like numbers of a source's rows
    narrow = narrow.withColumn("range", F.floor(F.conv(F.substring("draw", 1, 8), 16, 10).cast("long") * ranges / F.lit(1 << 32)).cast("int"))
    sums = narrow.groupBy("source", "range").agg(F.sum("size").alias("words"))
    goals = targets(sums.groupBy("source").agg(F.sum("words").alias("source_size")), percent=percent)
    earlier = Window.partitionBy("source").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    starts = sums.select(F.col("source").alias("s"), F.col("range").alias("r"), F.coalesce(F.sum("words").over(earlier), F.lit(0)).alias("start"))
    starts = starts.join(goals, F.col("s").eqNullSafe(F.col("source"))).drop("source")
    ahead = Window.partitionBy("source", "range").orderBy("draw", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    placed = narrow.withColumn("ahead", F.coalesce(F.sum("size").over(ahead), F.lit(0)))
    placed = placed.join(starts, F.col("source").eqNullSafe(F.col("s")) & (F.col("range") == F.col("r")))
    budget = F.floor(F.col("target"))
    epochs = F.when(F.col("source_size") > 0, F.floor(budget / F.col("source_size"))).otherwise(0)
    rest = budget - F.col("epochs") * F.col("source_size")
    part = F.least(F.greatest(F.col("rest") - F.col("start") - F.col("ahead"), F.lit(0)), F.col("size"))
    return (
        placed.withColumn("epochs", epochs.cast("long")).withColumn("rest", rest).withColumn("part", part.cast("long"))
        .select("doc_id", "source", "size", "source_size", "target", (F.col("epochs") * F.col("size") + F.col("part")).cast("long").alias("taken"), "epochs", "part", "draw")
    )


def mixed(docs: DataFrame, key: str = "doc_id", text: str = "text", source: str = "source", seed: str = "mix", percent: int = SHARE_PERCENT) -> DataFrame:
    """The rows of the mix: each row of ``docs`` as often as the mix takes it, all columns unchanged.

    A row that the cut divides is taken whole. What the cut comes to is one key per source: rows up to it are in the last,
    partial epoch. So the texts themselves are not dealt out; only where rows with equal keys and texts stand at a cut, and not
    all are wanted, these are written and numbered.
    """
    plan = mix(docs, key, text, source, seed, percent)
    last, next_ = F.max(F.when(F.col("part") > 0, F.col("draw"))), F.min(F.when((F.col("part") == 0) & (F.col("size") > 0), F.col("draw")))
    cuts = stored(plan.groupBy(F.col("source").alias("__source")).agg(F.max("epochs").alias("__epochs"), last.alias("__cut"), next_.alias("__next")), "cuts")
    marked = docs.withColumn("__draw", _draw(F.col(f"`{key}`"), F.col(f"`{text}`").cast("string"), seed)).join(cuts, F.col(f"`{source}`").eqNullSafe(F.col("__source")))

    def repeated(rows: DataFrame, in_last: Column) -> DataFrame:
        times = F.col("__epochs") + F.coalesce(in_last, F.lit(False)).cast("long")
        return rows.withColumn("__time", F.explode(F.sequence(F.lit(0).cast("long"), times))).where("__time > 0").select(*(F.col(f"`{c}`") for c in docs.columns))

    in_last = (F.col("__draw") <= F.col("__cut")) & (word_count(F.col(f"`{text}`").cast("string")) > 0)
    if cuts.where("__cut = __next").isEmpty():
        return repeated(marked, in_last)
    wanted = plan.join(cuts.where("__cut = __next"), F.col("source").eqNullSafe(F.col("__source")) & (F.col("draw") == F.col("__cut")))
    wanted = stored(wanted.groupBy(F.col("source").alias("__s")).agg(F.sum((F.col("part") > 0).cast("long")).alias("__wanted")), "cut-ties")
    tied = F.coalesce((F.col("__cut") == F.col("__next")) & (F.col("__draw") == F.col("__cut")), F.lit(False))
    first = numbered(marked.where(tied).join(wanted, F.col("__source").eqNullSafe(F.col("__s"))), "__s")
    return repeated(marked.where(~tied), in_last).unionByName(repeated(first, F.col("__n") <= F.col("__wanted")))


def numbered(rows: DataFrame, group: str) -> DataFrame:
    """``rows`` with ``__n``: 1, 2, ... within each group, whatever the order; numbered by task, the sizes of earlier tasks added."""
    there = stored(rows.withColumn("__m", F.monotonically_increasing_id()), "numbered")
    task = F.shiftright("__m", 33)
    sizes = there.groupBy(F.col(group).alias("__g"), task.alias("__task")).agg(F.count("*").alias("__c"))
    before = Window.partitionBy("__g").orderBy("__task").rowsBetween(Window.unboundedPreceding, -1)
    starts = sizes.select("__g", "__task", F.coalesce(F.sum("__c").over(before), F.lit(0)).alias("__start"))
    within = Window.partitionBy(group, task).orderBy("__m")
    ranked = there.withColumn("__k", F.row_number().over(within))
    return ranked.join(starts, F.col(group).eqNullSafe(F.col("__g")) & (task == F.col("__task"))).withColumn("__n", F.col("__k") + F.col("__start")).drop("__m", "__k", "__g", "__task", "__start")


SQL = r"""
WITH d AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size,
         md5('mix|' || doc_id::VARCHAR || '|' || md5(coalesce(text, ''))) AS draw
  FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
w AS (SELECT *, row_number() OVER (ORDER BY source ASC NULLS LAST) - 1 AS k FROM s),
v AS (SELECT *, ([3, 1, 2])[(k % 3 + 1)::INT]::DOUBLE AS w, 2.0::DOUBLE * source_size AS lim FROM w),
f AS (
  SELECT *, lim / w AS r,
    ((sum(source_size) OVER ()) * 150 / 100.0::DOUBLE - coalesce(sum(lim) OVER (ORDER BY lim / w, k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
    / (sum(w) OVER () - coalesce(sum(w) OVER (ORDER BY lim / w, k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) AS level
  FROM v),
o AS (SELECT r, k, level FROM f WHERE level * w < lim ORDER BY r, k LIMIT 1),
t AS (
  SELECT f.source, f.source_size,
    CASE WHEN o.r IS NULL OR f.r < o.r OR (f.r = o.r AND f.k < o.k) THEN f.lim ELSE o.level * f.w END AS target
  FROM f LEFT JOIN o ON true),
p AS (
  SELECT d.*, coalesce(sum(size) OVER (PARTITION BY source ORDER BY draw, doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before
  FROM d)
SELECT p.doc_id, p.size, t.source_size, t.target,
  (CASE WHEN t.source_size > 0 THEN floor(floor(t.target) / t.source_size) * p.size
     + least(greatest(floor(t.target) - floor(floor(t.target) / t.source_size) * t.source_size - before, 0), p.size) ELSE 0 END)::BIGINT AS taken
FROM p JOIN t ON p.source IS NOT DISTINCT FROM t.source
"""
