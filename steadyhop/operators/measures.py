"""Measures that need more than one run: answers against a reference, the search space, round budgets."""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .counting import connect
from .sets import NODE, Metrics, Triple, union_all


def accuracy(answers: DataFrame, reference: DataFrame) -> tuple[int, int]:
    """False answers and missed ones."""
    return answers.select(NODE).distinct().join(reference, NODE, "left_anti").count(), reference.select(NODE).distinct().join(answers, NODE, "left_anti").count()


def search_space(g: Triple, source) -> DataFrame:
    """(part, whole, reached): edges of each relation and of what the query can reach of it."""
    pruned, _ = connect(g, source)
    sizes = [
        e.agg(F.count("*").alias("n")).select(F.lit(part).alias("part"), (F.col("n") if whole else F.lit(0)).cast("long").alias("whole"), (F.lit(0) if whole else F.col("n")).cast("long").alias("reached"))
        for part in ("dp", "ep", "ip") for whole, e in ((True, getattr(g, part)), (False, getattr(pruned, part)))
    ]
    return union_all(sizes).groupBy("part").agg(F.sum("whole").alias("whole"), F.sum("reached").alias("reached"))


def within_bounds(metrics: Metrics, n_d: int, n_i: int) -> dict[str, bool]:
    """Counters against the worst case for one strong component: levels within the square of DP's nodes, hops over IP within that plus DP times IP."""
    v = metrics.values
    return {"levels": v["levels"] <= max(1, n_d) ** 2 + 1, "hops_ip": v.get("semi_joins_ip", 0) <= n_d**2 + n_d * max(1, n_i) + n_i + 1}


def run_costs(spark: SparkSession, run: Callable[[], DataFrame]) -> tuple[float, int, int, int]:
    """Seconds, jobs, tasks and bytes written to shuffles of a run and of the answers it returns."""
    sc, group = spark.sparkContext, f"costs-{uuid.uuid4().hex}"
    sc.setJobGroup(group, "costs")
    began = time.time()
    try:
        run().write.format("noop").mode("overwrite").save()
    finally:
        took = time.time() - began
        sc.setLocalProperty("spark.jobGroup.id", None)
    tracker, store = sc.statusTracker(), sc._jsc.sc().statusStore()
    sc._jsc.sc().listenerBus().waitUntilEmpty()
    jobs = list(tracker.getJobIdsForGroup(group))
    stages = {s for j in jobs if (info := tracker.getJobInfo(j)) is not None for s in info.stageIds}
    tasks = shuffled = 0
    for s in stages:
        if (info := tracker.getStageInfo(s)) is not None:
            tasks += info.numCompletedTasks
            shuffled += store.lastStageAttempt(s).shuffleWriteBytes()
    return round(took, 3), len(jobs), tasks, shuffled
