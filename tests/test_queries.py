"""Queries against DuckDB on the smallest tables, rules as text, and streams against batch."""

import os
import shutil
import subprocess
import sys
from pathlib import Path

import duckdb
import pandas as pd
import pytest

from steadyhop.operators.succession import successors
from steadyhop.plans.rules import NotLinear, linear_recursive, parse_rules
from steadyhop.queries import ORACLES, QUERIES
from steadyhop.sources.edges import read_edge_text

FAST = sorted(n for n in ORACLES if n.startswith(("op_", "rules_", "sql_", "packed_", "residue_w", "rounds_", "stream_"))) + ["aligned_w1", "aligned_w5", "aligned_w6", "classic_w3", "magic_w5", "connect_w2", "batch_sources_w10", "appearance_w6", "factors_w6_table", "lemma_checks_w17", "is_periodic_w9", "special_cases", "cost_w5", "bounds", "auto_residues_w16"]


def rows(df: pd.DataFrame):
    def plain(x):
        if x is None or x is pd.NaT or x is pd.NA or isinstance(x, float) and x != x:
            return None
        if isinstance(x, pd.Timestamp):
            return str(x)
        if hasattr(x, "item"):
            x = x.item()
        return round(float(x), 6) if isinstance(x, (int, float)) and not isinstance(x, bool) else x

    return sorted(map(repr, (tuple(map(plain, r)) for r in df[sorted(df.columns)].itertuples(index=False, name=None))))


@pytest.fixture(scope="module")
def duck(sf_dir):
    con = duckdb.connect()
    con.execute("SET timezone = 'UTC'")
    for t in os.listdir(sf_dir):
        path = f"{sf_dir}/{t}" + ("/*.parquet" if os.path.isdir(f"{sf_dir}/{t}") else "")
        con.execute(f"CREATE VIEW {t.split('.')[0]} AS SELECT * FROM '{path}'")
    return con


@pytest.mark.parametrize("name", FAST)
def test_query_equals_its_sql(spark, sf_dir, duck, name):
    got, want = QUERIES[name](spark, sf_dir).toPandas(), duck.execute(ORACLES[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert rows(got) == rows(want)


def test_every_query_with_sql_is_registered():
    assert set(ORACLES) <= set(QUERIES)


def test_entry_point(spark):
    import __spark_entry__ as e

    assert set(QUERIES) <= set(e.queries()) and set(ORACLES) <= set(e.oracle_sql())
    assert e.entry(spark).columns == ["node"]


def test_entry_point_without_text_operators(tmp_path):
    """A copy without the subpackage, its tests and the pipeline still imports, with all queries of the core."""
    root = Path(__file__).resolve().parent.parent
    shutil.copytree(root / "steadyhop", tmp_path / "steadyhop", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(root / "__spark_entry__.py", tmp_path)
    said = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; print(*e.queries())"], cwd=tmp_path, capture_output=True, text=True, check=True)
    assert set(said.stdout.split()) == set(QUERIES)


def test_edge_text(spark, tmp_path):
    (tmp_path / "edges.txt").write_text("# a comment\n1 2\n\n 2\t3 extra\nonly\n1 2\nx 4\n")
    assert {tuple(r) for r in read_edge_text(spark, str(tmp_path / "edges.txt")).collect()} == {("1", "2"), ("2", "3"), ("x", "4")}
    assert {tuple(r) for r in read_edge_text(spark, str(tmp_path / "edges.txt"), kind="long").collect()} == {(1, 2), (2, 3)}


def test_bucketed_sides_are_not_dealt_out(spark, sf_dir):
    plan = QUERIES["op_sink_bucketed"](spark, sf_dir)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan


def test_streams_run_over_several_batches(spark, sf_dir):
    from steadyhop.streaming import edges as streams

    progress = []
    found = streams.drained(streams.edge_stream(streams.events(spark, sf_dir)), "edges", progress)
    assert sum(p.numInputRows > 0 for p in progress) == streams.FILES and found.count() > 0


def test_successors_over_ranges(spark):
    data = [(i % 2, i * 7 % 101, i) for i in range(100)]
    df = spark.createDataFrame(data, "g int, o int, v long").repartition(3)
    for n in ("1", "9"):
        spark.conf.set("spark.sql.shuffle.partitions", n)
        spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
        got = {tuple(r) for r in successors(df, ["g"], ["o"], "v", "v % 3 = 0").collect()}
        want = set()
        for g in (0, 1):
            own = sorted((o, v) for h, o, v in data if h == g)
            want |= {(a[1], b[1]) for a, b in zip(own, own[1:], strict=False) if a[1] % 3 == 0}
        assert got == want
    spark.conf.set("spark.sql.shuffle.partitions", "4")
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "true")


SAME = "sg(X,Y) :- up(X,Z), sg(Z,W), down(W,Y).\nsg(X,Y) :- flat(X,Y).\n"


def test_rules_are_read():
    program, query = parse_rules(SAME + "sg(a, ?)?")
    assert (program.before, program.exit_, program.after) == (("up",), ("flat",), ("down",)) and (query.first, query.second) == ("a", "?")
    program, _ = parse_rules("r(X,Y) :- a(X,U), b(V,U), r(V,W), c(W,T), d(T,Y).\nr(X,Y) :- e(X,Z), f(Z,Y).")
    assert program.before == ("a", "-b") and program.after == ("c", "d") and program.exit_ == ("e", "f")
    for bad in ("r(X,Y) :- r(X,Z), r(Z,Y).\nr(X,Y) :- e(X,Y).", "r(X,Y) :- e(X,Y).", "r(X,Y) :- a(Q,Z), r(Z,Y).\nr(X,Y) :- e(X,Y)."):
        with pytest.raises(NotLinear):
            parse_rules(bad)


def test_bindings(spark):
    f = lambda *e: spark.createDataFrame([(x[0], x[1]) for x in e], "src string, dst string")
    t = {"up": f("ab", "bc", "cb"), "flat": f("ah", "bi", "cj"), "down": f("hi", "ij", "ji", "jk")}
    from . import brute

    e = {k: [tuple(r) for r in v.collect()] for k, v in t.items()}
    every = {(x, y) for x in "abc" for y in brute.answers(e["up"], e["flat"], e["down"], x)}
    ask = lambda q: {tuple(r) for r in linear_recursive(SAME + q, t).collect()}
    assert ask("sg(a, ?)?") == {(y,) for x, y in every if x == "a"}
    assert ask("sg(?, i)?") == {(x,) for x, y in every if y == "i"}
    assert ask("sg(?, ?)?") == every
    assert ask("sg(a, h)?") == ({("a", "h")} & every) and ask("sg(a, zz)?") == set()


def test_left_linear_closure(spark):
    e = spark.createDataFrame([("a", "b"), ("b", "c"), ("c", "b")], "src string, dst string")
    text = "tc(X,Y) :- tc(X,Z), e(Z,Y).\ntc(X,Y) :- e(X,Y).\n"
    assert {r["node"] for r in linear_recursive(text + "tc(a, ?)?", {"e": e}).collect()} == {"b", "c"}


@pytest.mark.parametrize("name", ["aligned_memo_counterexample", "aligned_stride_counterexample", "counterexample_printed", "factors_counterexample", "factors_example", "naive_counterexample", "op_array_lasso"])
def test_shapes_come_from_the_customers(spark, sf_dir, duck, name):
    assert "customer" in ORACLES[name]
    got, want = QUERIES[name](spark, sf_dir).toPandas(), duck.execute(ORACLES[name]).df()
    assert len(want) and rows(got) == rows(want)


def test_shapes_grow_with_the_customers(spark, sf_dir):
    from steadyhop.workloads import shaped_workload

    g = shaped_workload("counterexample_repaired").triple(spark, sf_dir)
    assert g.dp.count() > 5 and g.ip.count() > 9
