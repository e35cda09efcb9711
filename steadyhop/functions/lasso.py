"""Appearance and selection functions as lassos: a transient string and a period string over 0 and 1; a finite one has no period.

``alpha`` is read once, ``beta`` again and again. All functions are column expressions unless named otherwise.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

from steadyhop.operators.periods import gcd


# types, not texts: these are read when the module is imported, before there is a session
PAIR = T.StructType([T.StructField("alpha", T.StringType()), T.StructField("beta", T.StringType())])
FACTOR = T.StructType([T.StructField("idx", T.IntegerType()), T.StructField("dist", T.IntegerType()), T.StructField("shift", T.IntegerType()), T.StructField("periodic", T.BooleanType())])


def at(alpha: Column, beta: Column, n: Column) -> Column:
    """The function's value at n, 0 or 1."""
    a, b = F.length(alpha), F.length(beta)
    steady = F.substring(beta, F.pmod(n - a, F.greatest(b, F.lit(1))).cast("int") + 1, F.lit(1))
    return F.when(n < a, F.substring(alpha, n.cast("int") + 1, F.lit(1))).when(b > 0, steady).otherwise(F.lit("0")).cast("int")


def lcm(a: Column, b: Column) -> Column:
    return F.when((a == 0) | (b == 0), F.greatest(a, b)).otherwise((a / gcd(a, b)).cast("long") * b)


def length(alpha: Column, beta: Column) -> Column:
    return (F.length(alpha) + F.length(beta)).cast("long")


def union(a1: Column, b1: Column, a2: Column, b2: Column) -> Column:
    """OR of two lassos: struct(alpha, beta) of the longer transient and of the lcm of the periods."""
    head = F.greatest(F.length(a1), F.length(a2)).cast("long")
    cycle = lcm(F.length(b1).cast("long"), F.length(b2).cast("long"))

    def bits(first: Column, count: Column) -> Column:
        places = F.when(count > 0, F.sequence(first, first + count - 1)).otherwise(F.array().cast("array<bigint>"))
        return F.array_join(F.transform(places, lambda n: F.greatest(at(a1, b1, n), at(a2, b2, n)).cast("string")), "")

    return F.struct(bits(F.lit(0).cast("long"), head).alias("alpha"), bits(head, cycle).alias("beta"))


def from_levels(levels: Column, i: int, j: int, cyclic: bool) -> Column:
    """struct(alpha, beta) from the array of levels at which a node appears, of levels 0..i-1 with the repeat at j."""

    def bits(a: int, z: int) -> Column:
        return F.array_join(F.transform(F.sequence(F.lit(a), F.lit(z - 1)), lambda n: F.array_contains(levels, n).cast("int").cast("string")), "") if z > a else F.lit("")

    return F.struct(bits(0, j if cyclic else i).alias("alpha"), (bits(j, i) if cyclic else F.lit("")).alias("beta"))


def prefix(levels: Column, h: int) -> Column:
    """array<int> of the function's first h + 1 values."""
    return F.transform(F.sequence(F.lit(0), F.lit(h)), lambda n: F.array_contains(levels, n).cast("int"))


def canonical_pair(alpha: str, beta: str) -> tuple[str, str]:
    """Shortest form: the least period, then the transient rolled back as far as it goes; plain Python."""
    if "1" not in beta:
        return alpha.rstrip("0"), ""
    p = next(d for d in range(1, len(beta) + 1) if len(beta) % d == 0 and beta == beta[:d] * (len(beta) // d))
    beta = beta[:p]
    while alpha and alpha[-1] == beta[-1]:
        alpha, beta = alpha[:-1], beta[-1] + beta[:-1]
    return alpha, beta


@pandas_udf(PAIR)
def canonical(alpha: pd.Series, beta: pd.Series) -> pd.DataFrame:
    return pd.DataFrame([canonical_pair(a, b) for a, b in zip(alpha, beta, strict=True)], columns=["alpha", "beta"])


@pandas_udf(T.LongType())
def gcd_udf(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([math.gcd(int(x), int(y)) for x, y in zip(a, b, strict=True)])


@udtf(returnType=FACTOR)
class Factors:
    """SQL table function: the factors of a lasso, one for each 1."""

    def eval(self, alpha: str, beta: str) -> Iterator[tuple]:
        whole = alpha + beta
        ones = [k for k, x in enumerate(whole) if x == "1"]
        for n, k in enumerate(ones):
            yield n + 1, k, len(whole) - k, k >= len(alpha)


def factors(df: DataFrame, *keys: str) -> DataFrame:
    """(keys, alpha, beta) -> (keys, dist, shift, periodic, alpha, beta): a row per 1. ``dist`` is its place, ``shift`` what moves it to the lasso's length."""
    bit = df.select(*keys, "alpha", "beta", F.posexplode(F.split(F.concat("alpha", "beta"), "")).alias("dist", "bit"))
    total = length(F.col("alpha"), F.col("beta")).cast("int")
    return bit.where("bit = '1'").select(*keys, "dist", (total - F.col("dist")).alias("shift"), (F.col("dist") >= F.length("alpha")).alias("periodic"), "alpha", "beta")


def occurs(dist: Column, periodic: Column, beta: Column, n: Column) -> Column:
    """Whether a factor has its 1 at n: at its distance, and every period after if periodic."""
    p = F.greatest(F.length(beta), F.lit(1))
    return (n == dist) | (periodic & (n > dist) & ((n - dist) % p == 0))


def aligned_factor(dist: Column, shift: Column, periodic: Column, alpha: Column, beta: Column) -> Column:
    """struct(alpha, beta) of a factor moved right by its displacement, zeros before it."""
    size, p = F.length(alpha), F.length(beta)
    own_head = F.when(periodic, F.repeat(F.lit("0"), size)).otherwise(F.concat(F.repeat(F.lit("0"), dist), F.lit("1"), F.repeat(F.lit("0"), F.greatest(size - dist - 1, F.lit(0)))))
    own_tail = F.when(periodic, F.concat(F.repeat(F.lit("0"), dist - size), F.lit("1"), F.repeat(F.lit("0"), size + p - dist - 1))).otherwise(F.lit(""))
    return F.struct(F.concat(F.repeat(F.lit("0"), shift), own_head).alias("alpha"), own_tail.alias("beta"))


def check_shift(df: DataFrame, h: int) -> DataFrame:
    """(alpha, beta) -> (n, ok): moving the aligned factors back and joining them gives the function again."""
    f = factors(df.select("alpha", "beta").distinct()).withColumn("al", aligned_factor(F.col("dist"), F.col("shift"), F.col("periodic"), F.col("alpha"), F.col("beta")))
    n = df.select("alpha", "beta").distinct().withColumn("n", F.explode(F.sequence(F.lit(0), F.lit(h))))
    back = n.join(f.select("alpha", "beta", "shift", "al"), ["alpha", "beta"], "left").groupBy("alpha", "beta", "n").agg(F.max(at(F.col("al.alpha"), F.col("al.beta"), F.col("n") + F.col("shift"))).alias("v"))
    return back.select("alpha", "beta", "n", (F.coalesce("v", F.lit(0)) == at(F.col("alpha"), F.col("beta"), F.col("n"))).alias("ok"))


def check_alignment(df: DataFrame, h: int) -> DataFrame:
    """(alpha, beta) -> (n, ok): the aligned factors have 1s only at the length and, if there is a period, every period after."""
    f = factors(df.select("alpha", "beta").distinct()).withColumn("al", aligned_factor(F.col("dist"), F.col("shift"), F.col("periodic"), F.col("alpha"), F.col("beta")))
    total, p = length(F.col("alpha"), F.col("beta")), F.greatest(F.length("beta"), F.lit(1))
    every = f.withColumn("n", F.explode(F.sequence(F.lit(0), F.lit(h)))).groupBy("alpha", "beta", "n").agg(F.max(at(F.col("al.alpha"), F.col("al.beta"), F.col("n"))).alias("v"), F.max(F.col("periodic").cast("int")).alias("some"))
    expected = (F.col("n") == total) | ((F.col("some") == 1) & (F.col("n") > total) & ((F.col("n") - total) % p == 0))
    return every.select("alpha", "beta", "n", ((F.col("v") == 1) == expected).alias("ok"))
