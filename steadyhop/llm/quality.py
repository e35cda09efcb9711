"""Risk-controlled quality thresholds: cutoffs that together reject few good documents, proven on labelled holdouts.

Each rule rejects a document whose statistic lies beyond a cutoff. The labelled good documents that pass the base rules are dealt
into two parts by a hash of their ids. On the first, for every stratum (language) and each of the ``SHARES``, every rule gets the
strictest cutoff of its grid that rejects at most that share of the part. On the second, each of these settings is tested as a
whole: with x of n good documents rejected by any rule, the exact binomial tail P(Bin(n, risk) <= x) tests "this setting rejects
more than ``risk`` of the stratum's good documents". A setting is certified when the tail is at most delta divided by the number
of tests (Bonferroni over strata and settings); the strictest certified one is used, and without one all rules are off in that
stratum. With probability 1 - delta no stratum has more than ``risk`` of its good documents rejected by the rules together.

Native: statistics, tails and cutoffs are DataFrame expressions.
Defined cases: a null or blank text has no words and fails the base rules; a null language is a stratum of its own; strata
without labelled documents have all rules off; documents with several labels are good only if all labels are; labelled documents
with a null id are not part of a holdout; an empty table gives no rows; other columns are neither read nor returned.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import SPACE_CHARS, let, stored, words

SYMBOLS = "#*$%&|<>"
#: Rule -> (statistic over the stored columns, cutoffs from strict to lax). A document is rejected above the cutoff.
RULES: dict[str, tuple[str, tuple[float, ...]]] = {
    "symbols_per_char": ("n_symbols / greatest(word_chars, 1)", (0.01, 0.02, 0.05, 0.1, 0.2, 0.4)),
    "duplicate_lines": ("n_dup_lines / greatest(n_lines, 1)", (0.05, 0.1, 0.2, 0.3, 0.5, 0.7)),
    "repeated_words": ("n_repeat_words / greatest(n_words, 1)", (0.02, 0.05, 0.1, 0.2, 0.3, 0.4)),
    "long_words": ("word_chars / greatest(n_words, 1)", (7.0, 8.0, 9.0, 10.0, 12.0, 15.0)),
    "short_words": ("n_words / greatest(word_chars, 1)", (0.25, 0.3, 0.35, 0.4, 0.5, 0.7)),
}
#: The share of a stratum's good documents that the rules together may reject, and the chance that some stratum's is exceeded.
RISK, DELTA = 0.03, 0.05
#: What one rule may reject of the first part, from strict to lax.
SHARES = (0.01, 0.005, 0.002, 0.001, 0.0)
#: Part of the labelled documents on which cutoffs are chosen: one in so many.
CHOOSING = 3


def _repeat_words(w: Column) -> Column:
    """Words that stand in 3-word windows found twice or more.

    A window's code is its hash, with its place in as many low bits as the text needs: one sort of longs brings windows of equal
    codes together. Only these are compared by all bits of the hash and word by word, in a second sort. Every step is linear or
    n log n in the text.
    """
    n = F.size(w)
    bits = F.ceil(F.log2(n + 1.0)).cast("int")

    def covered(b: Column) -> Column:
        left, right = (lambda x: F.call_function("shiftright", x, b)), (lambda x: F.call_function("shiftleft", x, b))
        mask = right(F.lit(1).cast("long")) - 1
        codes = F.transform(F.sequence(F.lit(0), n - 3), lambda i: F.xxhash64(F.get(w, i), F.get(w, i + 1), F.get(w, i + 2)).bitwiseAND(F.bitwise_not(mask)).bitwiseOR(i.cast("long")))
        some = let(
            F.sort_array(codes),
            lambda s: F.transform(
                F.filter(s, lambda x, i: (left(x) == F.coalesce(left(F.get(s, i - 1)), F.bitwise_not(left(x)))) | (left(x) == F.coalesce(left(F.get(s, i + 1)), F.bitwise_not(left(x))))),
                lambda x: x.bitwiseAND(mask),
            ),
        )

        def window(p: Column) -> Column:
            i = p.cast("int")
            three = [F.get(w, i + k) for k in range(3)]
            return F.struct(F.xxhash64(*three).alias("h"), F.struct(*(x.alias(f"w{k}") for k, x in enumerate(three))).alias("w"), p.alias("p"))

        same = lambda x, y: F.coalesce((x["h"] == y["h"]) & (x["w"] == y["w"]), F.lit(False))
        places = let(F.array_sort(F.transform(some, window)), lambda s: F.sort_array(F.transform(F.filter(s, lambda x, i: same(x, F.get(s, i - 1)) | same(x, F.get(s, i + 1))), lambda x: x["p"])))
        zero = F.struct(F.lit(0).cast("long").alias("sum"), F.lit(0).cast("long").alias("end"))
        return F.aggregate(places, zero, lambda a, p: F.struct((a["sum"] + p + 3 - F.greatest(p, a["end"])).alias("sum"), (p + 3).alias("end")))["sum"]

    return F.when(n < 3, F.lit(0).cast("long")).otherwise(let(bits, covered))


def statistics(text: Column) -> Column:
    """Struct of the base measures of a text."""

    def measure(t: Column) -> Column:
        bare = F.length(F.translate(t, SPACE_CHARS, ""))
        lines = F.filter(F.split(t, "\n"), lambda x: F.translate(x, SPACE_CHARS, "") != "")
        return let(words(t), lambda w: let(lines, lambda ls: F.struct(
            F.size(w).cast("long").alias("n_words"),
            bare.cast("long").alias("word_chars"),
            (F.length(t) - F.length(F.translate(t, SYMBOLS, ""))).cast("long").alias("n_symbols"),
            (F.size(ls) - F.size(F.array_distinct(ls))).cast("long").alias("n_dup_lines"),
            F.size(ls).cast("long").alias("n_lines"),
            _repeat_words(w).alias("n_repeat_words"),
        )))

    return let(F.coalesce(text, F.lit("")), measure)


def binomial_tail(x: Column, n: Column, risk: float) -> Column:
    """P(Bin(n, risk) <= x), summed in logarithms; 1 where x is at least the mean."""
    first = n * F.log1p(F.lit(-risk))
    start = F.struct(first.alias("term"), first.alias("sum"))

    def step(a: Column, k: Column) -> Column:
        term = a["term"] + F.ln((n - k + 1) / k * (risk / (1 - risk)))
        return F.struct(term.alias("term"), (F.greatest(a["sum"], term) + F.log1p(F.exp(-F.abs(a["sum"] - term)))).alias("sum"))

    steps = F.when(x > 0, F.sequence(F.lit(1).cast("long"), x)).otherwise(F.array().cast("array<bigint>"))
    return F.when(x >= n * risk, F.lit(1.0)).otherwise(F.exp(F.aggregate(steps, start, step)["sum"]))


def _beyond(rule: str, cut: Column) -> Column:
    """Whether the rule rejects a document; a null cutoff rejects none."""
    return F.coalesce(F.expr(RULES[rule][0]) > cut, F.lit(False))


def certified_cutoffs(measured: DataFrame, labels: DataFrame, risk: float = RISK, delta: float = DELTA) -> DataFrame:
    """(stratum, one cutoff column per rule): the strictest certified setting, all null where none is."""
    good = labels.groupBy("doc_id").agg(F.min("quality").alias("good")).where("good = 1").select("doc_id")
    first = F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(CHOOSING)) == 0
    held = measured.where(~F.col("base_failed")).join(good, "doc_id", "left_semi").withColumn("first", first)
    counts = [F.count_if(F.col("first") & _beyond(rule, F.lit(c))).alias(f"{rule}_{i}") for rule, (_, grid) in RULES.items() for i, c in enumerate(grid)]
    wide = held.groupBy("stratum").agg(F.count_if("first").alias("n"), *counts)
    chosen = [
        F.coalesce(*(F.when(F.col(f"{rule}_{i}") <= F.floor(F.lit(share) * F.col("n")), F.lit(c)) for i, c in enumerate(grid))).alias(f"cut_{rule}_{k}")
        for k, share in enumerate(SHARES) for rule, (_, grid) in RULES.items()
    ]
    settings = wide.select(F.col("stratum").alias("s"), F.count("*").over(Window.partitionBy()).alias("strata"), *chosen)
    rest = held.where(~F.col("first")).join(settings, F.col("stratum").eqNullSafe(F.col("s")))
    gone = []
    for k in range(len(SHARES)):
        beyond = F.lit(False)
        for rule in RULES:
            beyond = beyond | _beyond(rule, F.col(f"cut_{rule}_{k}"))
        gone.append(F.count_if(beyond).alias(f"x_{k}"))
    tested = rest.groupBy("stratum").agg(F.count("*").alias("m"), F.first("strata").alias("t"), *gone)
    sure = [binomial_tail(F.col(f"x_{k}"), F.col("m"), risk) <= F.lit(delta) / (len(SHARES) * F.col("t")) for k in range(len(SHARES))]
    level = tested.select(F.col("stratum").alias("z"), F.coalesce(*(F.when(ok, F.lit(k)) for k, ok in enumerate(sure))).alias("level"))
    cuts = settings.join(level, F.col("s").eqNullSafe(F.col("z")), "left")
    pick = lambda rule: F.coalesce(*(F.when(F.col("level") == k, F.col(f"cut_{rule}_{k}")) for k in range(len(SHARES))))
    return cuts.select(F.col("s").alias("stratum"), *(pick(rule).alias(f"cut_{rule}") for rule in RULES))


def judge(docs: DataFrame, labels: DataFrame, risk: float = RISK, delta: float = DELTA, key: str = "doc_id", text: str = "text", stratum: str = "lang") -> DataFrame:
    """Measures, base verdict, cutoffs of the stratum and the verdict of every document."""
    measured = docs.select(F.col(f"`{key}`").alias("doc_id"), F.col(f"`{stratum}`").alias("stratum"), statistics(F.col(f"`{text}`")).alias("m")).select("doc_id", "stratum", "m.*")
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    measured = stored(measured.withColumn("base_failed", failed), "quality")
    cutoffs = certified_cutoffs(measured, labels, risk, delta).withColumnRenamed("stratum", "of")
    over = F.lit(False)
    for rule in RULES:
        over = over | _beyond(rule, F.col(f"cut_{rule}"))
    return measured.join(cutoffs, F.col("stratum").eqNullSafe(F.col("of")), "left").drop("of").withColumn("kept", ~F.col("base_failed") & ~over)
