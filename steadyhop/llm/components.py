"""Connected components of an edge table, by least labels and pointer jumping; every round is a table in the shared folder."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored


def components(edges: DataFrame) -> DataFrame:
    """(a, b) long -> (node, root): the least node that is reachable; only nodes that have an edge.

    A round takes the least label among a node's own and its neighbours', then the label of that label. Labels only fall, so the
    loop ends with the round that changes none; jumping makes the number of rounds grow with the logarithm of a path's length.
    The driver sees one count per round.
    """
    both = stored(edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "links")
    labels = stored(both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("l")).select("node", F.least("node", "l").alias("root")), "labels")
    while True:
        near = both.join(labels, F.col("b") == F.col("node")).groupBy("a").agg(F.min("root").alias("least"))
        lower = labels.join(near, F.col("node") == F.col("a")).select("node", F.col("root").alias("old"), F.least("root", "least").alias("root"))
        up = labels.select(F.col("node").alias("n2"), F.col("root").alias("r2"))
        new = stored(lower.join(up, F.col("root") == F.col("n2")).select("node", "old", F.least("root", "r2").alias("root")), "labels")
        labels = new.select("node", "root")
        if new.where("root < old").isEmpty():
            return labels
