"""Successor edges: each row's value to that of the next row of its group."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from steadyhop.durable import stored


def successors(df: DataFrame, group: list[str], order: list[str], value: str, where: str = "true") -> DataFrame:
    """Distinct (src, dst) of values of neighbouring rows, for few or very large groups.

    Rows are range-sorted by group and order, so a group is spread over tasks; the last row a task has of a group is joined to the
    first row of that group in a later task, from a table of one row per task and group. ``order`` must tell rows apart.
    ``where`` says which rows give an edge to their successor.
    """
    cols = list(dict.fromkeys([*group, *order, value]))
    ranged = df.select(*cols, F.expr(where).alias("gives")).repartitionByRange(*group, *order).withColumn("pid", F.spark_partition_id())
    table, _ = stored(ranged, "succession")
    within = Window.partitionBy("pid", *group).orderBy(*order)
    led = table.select(*group, "pid", "gives", F.col(value).alias("src"), F.lead(value).over(within).alias("dst"), F.lead(F.lit(1)).over(within).alias("has"))
    firsts = table.groupBy(*group, "pid").agg(F.min_by(F.col(value), F.struct(*order)).alias("first"))
    after = firsts.select(*group, "pid", F.lead("first").over(Window.partitionBy(*group).orderBy("pid")).alias("after"))
    inner = led.where("has = 1 and gives").select("src", "dst")
    border = led.where("has is null and gives").join(after, [*group, "pid"]).where("after is not null").select("src", F.col("after").alias("dst"))
    return inner.union(border).where("src is not null and dst is not null").distinct()
