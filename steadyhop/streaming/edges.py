"""Edge arrival as streams over the events table: windows of edge counts, a stateful edge maker, and answers kept up to date.

The table's single file is cut into several that arrive one after another, so every query runs over several micro-batches: state,
watermarks and late rows work as they do on a stream. Answers of the rules only grow when edges arrive, so appended edges never
take an answer back; deletions need a full run.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from steadyhop.durable import new_path

__all__ = ["answers", "dedup_late", "late_rows", "session", "sliding", "stateful_edges", "tumbling"]

#: Files that the events arrive in; a row whose id this divides comes with the last of them, where a query asks for late rows.
FILES, LATE = 4, 50


def arrivals(spark: SparkSession, sf_dir: str, late: bool = False, files: int = FILES) -> str:
    """The folder in which the events lie as files of equal spans of time, written one after another."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    lo, hi = e.agg(F.min(F.unix_micros("ts")), F.max(F.unix_micros("ts"))).first()
    part = F.expr(f"(unix_micros(ts) - {lo or 0}L) * {files} div {(hi or 0) - (lo or 0) + 1}L").cast("int")
    if late:
        part = F.when(F.col("event_id") % LATE == 0, F.lit(files - 1)).otherwise(part)
    base = new_path(spark, "arrivals")
    for k in range(files):
        e.where(part == k).coalesce(1).write.mode("append").parquet(base)
    return base


def events(spark: SparkSession, sf_dir: str, late: bool = False) -> DataFrame:
    """The events as a file stream, a file to a micro-batch."""
    base = arrivals(spark, sf_dir, late)
    return spark.readStream.schema(spark.read.parquet(base).schema).option("maxFilesPerTrigger", 1).parquet(base)


def drained(stream: DataFrame, name: str, progress: list | None = None) -> DataFrame:
    """All that an append stream gives once its input is used up, through a Parquet sink in the shared folder; ``progress`` gets a report of every batch."""
    spark = stream.sparkSession
    out, marks = new_path(spark, name), new_path(spark, f"{name}-marks")
    query = stream.writeStream.format("parquet").option("checkpointLocation", marks).option("path", out).outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()
    if progress is not None:
        progress += [p for p in query.recentProgress]
    return spark.read.schema(stream.schema).parquet(out)


def collected(stream: DataFrame, name: str, keys: list[str]) -> DataFrame:
    """The last state of an update stream: the newest row of every key, kept by batch number."""
    spark = stream.sparkSession
    base = new_path(spark, name)

    def keep(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch", F.lit(number).cast("long")).write.mode("overwrite").parquet(f"{base}/part={number}")

    query = stream.writeStream.foreachBatch(keep).outputMode("update").option("checkpointLocation", new_path(spark, f"{name}-marks")).trigger(availableNow=True).start()
    query.awaitTermination()
    schema = stream.schema.add("batch", "long")
    parts = spark.read.schema(schema).option("recursiveFileLookup", "true").parquet(base)
    values = [c for c in stream.columns if c not in keys]
    return parts.groupBy(*keys).agg(F.max_by(F.struct(*values), "batch").alias("v")).select(*keys, *(F.col(f"v.{c}").alias(c) for c in values))


def _counts(stream: DataFrame, window) -> DataFrame:
    return stream.withWatermark("ts", "1 hour").groupBy(window.alias("w"), "event_type").agg(F.count("*").alias("n"))


def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = collected(_counts(events(spark, sf_dir), F.window("ts", "1 day")), "tumbling", ["w", "event_type"])
    return found.select(F.col("w.start").alias("start"), "event_type", "n")


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = collected(_counts(events(spark, sf_dir), F.window("ts", "2 days", "1 day")), "sliding", ["w", "event_type"])
    return found.select(F.col("w.start").alias("start"), "event_type", "n")


def session(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions of a user: events less than six hours apart. They come by append once the watermark has passed them, so those that
    are open when the input ends are not given."""
    stream = events(spark, sf_dir)
    counts = stream.withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "6 hours").alias("w"), "user_id").agg(F.count("*").alias("n"))
    found = drained(counts, "session")
    return found.select("user_id", F.col("w.start").alias("start"), "n")


def dedup_late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events without repeats of an id within the watermark, counted by type."""
    unique = events(spark, sf_dir).withWatermark("ts", "3650 days").dropDuplicatesWithinWatermark(["event_id"])
    return drained(unique.select("event_id", "event_type"), "dedup").groupBy("event_type").agg(F.count("*").alias("n"))


def late_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(kept, late): every ``LATE``-th event comes with the last file; those older than the watermark that the batch before ran with, an
    hour behind the newest event of the batches before that one, are dropped, and counted."""
    progress: list = []
    unique = events(spark, sf_dir, late=True).withWatermark("ts", "1 hour").dropDuplicates(["event_id", "ts"])
    kept = drained(unique.select("event_id"), "late", progress).count()
    late = sum(op.numRowsDroppedByWatermark for p in progress for op in p.stateOperators)
    return spark.createDataFrame([(kept, late)], "kept long, late long")


def _pairs(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    """Edges from each row's user to the next one's, with the last row of earlier batches as state."""
    rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
    users, gives = rows["user_id"].to_numpy(np.int64), rows["value"].to_numpy() > 100
    if state.exists:
        last, gave = state.get
        users, gives = np.r_[np.int64(last), users], np.r_[bool(gave), gives]
    if len(users):
        state.update((int(users[-1]), bool(gives[-1])))
    yield pd.DataFrame({"src": users[:-1][gives[:-1]], "dst": users[1:][gives[:-1]]})


def edge_stream(stream: DataFrame) -> DataFrame:
    """(src, dst): a user to the next user with the same type of event; events must arrive in the order of their times."""
    return stream.groupBy("event_type").applyInPandasWithState(_pairs, "src long, dst long", "last long, gives boolean", "append", GroupStateTimeout.NoTimeout)


def stateful_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    return drained(edge_stream(events(spark, sf_dir)), "edges").distinct()


def answers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Answers of the cyclic workload after the last batch.

    Each batch adds its new edges. Answers are asked for again only where a new edge starts at a node that the walks can come to;
    all else leaves every counting set as it was. Edges and answers are tables by batch in the shared folder.
    """
    from steadyhop.operators.counting import reach
    from steadyhop.operators.sets import NODE, Triple, seed
    from steadyhop.plans.choose import solve
    from steadyhop.workloads import WORKLOADS

    base, out = new_path(spark, "stream-edges"), new_path(spark, "stream-answers")
    ep = WORKLOADS["w4"].triple(spark, sf_dir).ep
    schema = "src long, dst long"
    batches: list[int] = []

    def known(numbers: list[int]) -> DataFrame:
        return spark.read.schema(schema).parquet(*(f"{base}/batch={k}" for k in numbers)) if numbers else spark.createDataFrame([], schema)

    def take(batch: DataFrame, number: int) -> None:
        before = [k for k in batches if k < number]
        batch.distinct().join(known(before), ["src", "dst"], "left_anti").write.mode("overwrite").parquet(f"{base}/batch={number}")
        batches[:] = [*before, number]
        every = known(batches)
        met = reach(seed(every, 0), every)
        # the exits lie among the nodes walked to, so what is walked back starts there too
        up = reach(ep.join(met, ep["src"] == met[NODE], "left_semi").select(F.col("dst").alias(NODE)), every)
        new = known([number])
        if before and new.join(met.union(up), new["src"] == F.col(NODE), "left_semi").isEmpty():
            return
        solve(Triple(every, ep, every), 0).answers.write.mode("overwrite").parquet(f"{out}/batch={number}")

    query = edge_stream(events(spark, sf_dir)).writeStream.foreachBatch(take).option("checkpointLocation", new_path(spark, "answers-marks")).trigger(availableNow=True).start()
    query.awaitTermination()
    found = spark.read.schema("node long, batch int").parquet(out)
    return found.join(found.agg(F.max("batch").alias("batch")), "batch").select("node")
