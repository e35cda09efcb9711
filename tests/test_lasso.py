"""Functions of the theory on worked examples and random lassos."""

import random

import pytest
from pyspark.sql import functions as F

from steadyhop.functions import lasso
from steadyhop.operators.periods import gcd, threshold


def value(alpha, beta, n):
    return int(alpha[n]) if n < len(alpha) else int(beta[(n - len(alpha)) % len(beta)]) if beta else 0


def lassos(seed, count):
    r = random.Random(seed)
    for _ in range(count):
        yield "".join(r.choice("01") for _ in range(r.randint(0, 6))), "".join(r.choice("01") for _ in range(r.randint(0, 6)))


def test_union_of_the_worked_example(spark):
    d = spark.createDataFrame([("01011", "", "01101", "10")], "a1 string, b1 string, a2 string, b2 string")
    assert tuple(d.select(lasso.union(*map(F.col, d.columns)).alias("u")).first()["u"]) == ("01111", "10")


def test_factors_of_the_worked_example(spark):
    f = lasso.factors(spark.createDataFrame([("0110", "101")], "alpha string, beta string")).orderBy("dist").collect()
    assert [(r["dist"], r["shift"], r["periodic"]) for r in f] == [(1, 6, False), (2, 5, False), (4, 3, True), (6, 1, True)]
    d = spark.createDataFrame([("0110", "101", k) for k in range(20)], "alpha string, beta string, n int")
    bits = [r["v"] for r in d.select(lasso.at(F.col("alpha"), F.col("beta"), F.col("n")).alias("v"), "n").orderBy("n").collect()]
    assert bits == [value("0110", "101", k) for k in range(20)] and bits[9] == 1
    # aligned, all factors have a 1 at 7, the periodic ones also at 10, 13, ...
    a = lasso.factors(spark.createDataFrame([("0110", "101")], "alpha string, beta string"))
    a = a.withColumn("al", lasso.aligned_factor(F.col("dist"), F.col("shift"), F.col("periodic"), F.col("alpha"), F.col("beta"))).withColumn("n", F.explode(F.sequence(F.lit(0), F.lit(20))))
    ones = a.where(lasso.at(F.col("al.alpha"), F.col("al.beta"), F.col("n")) == 1).groupBy("dist").agg(F.sort_array(F.collect_list("n")).alias("at")).collect()
    assert {r["dist"]: list(r["at"]) for r in ones} == {1: [7], 2: [7], 4: [7, 10, 13, 16, 19], 6: [7, 10, 13, 16, 19]}


def test_shift_and_alignment_hold_for_random_lassos(spark):
    d = spark.createDataFrame(sorted(set(lassos(1, 60))), "alpha string, beta string")
    assert lasso.check_shift(d, 30).where("not ok").count() == 0
    assert lasso.check_alignment(d, 30).where("not ok").count() == 0


def test_union_of_random_lassos(spark):
    rows = [(*a, *b) for a, b in zip(lassos(2, 40), lassos(3, 40), strict=True)]
    d = spark.createDataFrame(rows, "a1 string, b1 string, a2 string, b2 string")
    for r in d.select("*", lasso.union(*map(F.col, d.columns)).alias("u")).collect():
        assert all(value(*r["u"], n) == max(value(r["a1"], r["b1"], n), value(r["a2"], r["b2"], n)) for n in range(80))


def test_canonical_form(spark):
    for a, b in lassos(4, 300):
        x, y = lasso.canonical_pair(a, b)
        assert all(value(a, b, n) == value(x, y, n) for n in range(60)) and len(x) + len(y) <= len(a) + len(b)
    assert lasso.canonical_pair("01", "0101") == ("", "01")
    d = spark.createDataFrame([("01", "0101")], "a string, b string")
    assert tuple(d.select(lasso.canonical("a", "b").alias("c")).first()["c"]) == ("", "01")


def test_gcd_expression(spark):
    import math

    r = random.Random(5)
    rows = [(r.randrange(0, 10**6), r.randrange(0, 10**6)) for _ in range(50)] + [(0, 7), (7, 0), (0, 0), (2**62, 2**61), (1836311903, 1134903170)]
    d = spark.createDataFrame(rows, "a long, b long")
    for x in d.select("a", "b", gcd(F.col("a"), F.col("b")).alias("g"), lasso.gcd_udf("a", "b").alias("u"), lasso.lcm(F.col("a") % 1000, F.col("b") % 1000).alias("l")).collect():
        assert x["g"] == x["u"] == math.gcd(x["a"], x["b"])
        assert x["l"] == (math.lcm(x["a"] % 1000, x["b"] % 1000) or max(x["a"] % 1000, x["b"] % 1000))


def test_threshold_of_a_component(spark):
    ring = spark.createDataFrame([(0, 1), (1, 2), (2, 0), (2, 3), (3, 0)], "src long, dst long")
    assert threshold(ring, 0, 1, 7) == 6  # lengths 3 and 4: 5 is the last that can't be
    assert threshold(spark.createDataFrame([(0, 1), (1, 0)], "src long, dst long"), 0, 2, 3) == 0


@pytest.mark.parametrize("text", ["0110", "1"])
def test_table_function(spark, text):
    spark.udtf.register("steadyhop_factors", lasso.Factors)
    rows = spark.sql(f"SELECT * FROM steadyhop_factors('{text}', '101')").collect()
    own = lasso.factors(spark.createDataFrame([(text, "101")], "alpha string, beta string")).collect()
    assert {(r["dist"], r["shift"], r["periodic"]) for r in rows} == {(r["dist"], r["shift"], r["periodic"]) for r in own}
