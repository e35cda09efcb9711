"""Durable tables and their removal."""

from pyspark.sql import functions as F

from steadyhop import durable


def test_tables_are_written_observed_and_forgotten(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(durable, "shared_dir", lambda _: f"file://{tmp_path}")
    table, facts = durable.stored(spark.range(10), "t", top=F.max("id"))
    assert facts == {"n": 10, "top": 9} and table.count() == 10
    assert durable.stored(spark.range(0), "none")[1]["n"] == 0
    assert list(tmp_path.rglob("*.parquet"))
    durable.forget(spark)
    assert not list(tmp_path.rglob("*.parquet"))
