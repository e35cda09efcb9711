"""Tables that outlive executors: intermediate results in the folder that driver and executors share.

A result may read these tables as long as it is used, so they stay until ``forget`` is called.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session. Only a local session (a test) that names none gets a temporary folder."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        there = spark.sparkContext._jsc.sc().getCheckpointDir()
        found = there.get() if there.isDefined() else None
    if not found:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        spark.sparkContext.setCheckpointDir(f"file://{tempfile.mkdtemp(prefix='steadyhop-')}")
        found = spark.sparkContext._jsc.sc().getCheckpointDir().get()
    return found.rstrip("/")


def _own(spark: SparkSession) -> str:
    return f"{shared_dir(spark)}/steadyhop/{spark.sparkContext.applicationId}"


def new_path(spark: SparkSession, name: str) -> str:
    return f"{_own(spark)}/{name}-{uuid.uuid4().hex}"


def forget(spark: SparkSession) -> None:
    """Delete all tables that this application has left in the shared folder; results that still read them are gone then."""
    path = spark._jvm.org.apache.hadoop.fs.Path(_own(spark))
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def stored(df: DataFrame, name: str, path: str | None = None, **observed) -> tuple[DataFrame, dict]:
    """``df`` written and read again, and what was observed of its rows while they were written (one job)."""
    spark = df.sparkSession
    path = path or new_path(spark, name)
    watch = Observation()
    out = df.observe(watch, *(c.alias(k) for k, c in ({"n": F.count(F.lit(1))} | observed).items()))
    out.write.mode("overwrite").parquet(path)
    return spark.read.schema(df.schema).parquet(path), watch.get
