"""I-Match fingerprints: terms within a band of document frequencies, sorted, hashed over randomised lexicon subsets.

Document frequencies are counted over all documents, term by term (64-bit codes). The band is given in shares of the documents, so
its lexicon is bounded whatever their number: a document has d distinct terms on average, and at most d / ``LOWEST`` terms can be
in the share ``LOWEST`` of all documents. Terms in the band are split over random subsets on several tiers: tier t holds a term
with chance 4**-t, and within a tier each term falls into one of ``SUBSETS`` cells. A document's hash for a subset is the hash
of its sorted distinct terms there. Sparse tiers serve long texts and dense ones short texts: the likeness of two fingerprints is,
on the tier where it is greatest, the share of equal hashes among the subsets in which either has a term; equal fingerprints
have likeness 1. It depends on the two fingerprints alone.

Native: DataFrame expressions only; the lexicon is a stored table of one row, which a scalar subquery reads, so that it stands in no plan.
Defined cases: null texts count as empty; a text with no term in the band has the fingerprint of all zeros, and its likeness to
another such text is 1, to any other 0; documents with the same id follow one another by the hash of their texts, null ids first;
an only document is its own next; an empty table gives no rows.
"""

from __future__ import annotations

from io import StringIO
from itertools import groupby

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import let, partitions, stored, words

TIERS, SUBSETS, STEP_BITS, FIRST_BIT = 6, 6, 2, 22
#: The band, in shares of all documents; a term that one document alone has tells nothing about likeness.
LOWEST, HIGHEST, FEWEST = 1e-4, 0.02, 2
IN_CELL = 4


def codes(text: Column) -> Column:
    """Sorted codes of the distinct terms of a text."""
    return F.sort_array(F.array_distinct(F.transform(words(F.lower(F.coalesce(text, F.lit("")))), lambda w: F.xxhash64(w))))


def lexicon(docs: DataFrame, text: str = "text", lowest: float = LOWEST, highest: float = HIGHEST, fewest: int = FEWEST) -> tuple[DataFrame, int]:
    """All terms whose document frequency is in the band, a number bounded by the band: one row of an array of cells, and how many cells.

    Codes stand in cells by their low bits, about ``IN_CELL`` to a cell. No code passes through the plan or through Python.
    """
    seen = docs.select(F.explode(codes(F.col(f"`{text}`"))).alias("code")).groupBy("code").agg(F.count("*").alias("df"))
    n = docs.count()
    band = stored(seen.where((F.col("df") >= max(fewest, n * lowest)) & (F.col("df") <= max(fewest, n * highest))).select("code"), "lexicon")
    cells = 1 << max(1, (band.count() // IN_CELL).bit_length())
    filled = band.groupBy(_cell(F.col("code"), cells).cast("long").alias("id")).agg(F.collect_list("code").alias("codes"))
    every = docs.sparkSession.range(cells).join(filled, "id", "left").select("id", F.coalesce("codes", F.array().cast("array<bigint>")).alias("codes"))
    rows = every.agg(F.sort_array(F.collect_list(F.struct("id", "codes"))).alias("rows"))
    return stored(rows.select(F.transform("rows", lambda r: r["codes"]).alias("cells")), "cells"), cells


def _cell(code: Column, cells: int) -> Column:
    return code.bitwiseAND(F.lit(cells - 1).cast("long")).cast("int")


def inside(table: Column, cells: int):
    """A test of a code against a table of cells."""
    return lambda c: F.array_contains(F.get(table, _cell(c, cells)), c)


def member(known: list[int]):
    """A test of a code against some known ones, as a literal that Catalyst folds: for few, since plans are printed and kept by the driver."""
    cells = 1 << max(1, len(known).bit_length())
    text, at = StringIO(), 0  # written as it goes: lists of lists would take many times the text
    for cell, own in groupby(sorted(known, key=lambda c: c % cells), key=lambda c: c % cells):
        text.write("[]," * (cell - at) + f"[{','.join(map(str, own))}],")
        at = cell + 1
    text.write("[]," * (cells - at))
    return inside(F.from_json(F.lit(f"[{text.getvalue()[:-1]}]"), "array<array<bigint>>"), cells)


def fingerprint(text: Column, within) -> Column:
    """array<long> of TIERS x SUBSETS hashes of 32 bits; 0 where the text has no term of the subset."""

    def tiers(kept: Column, t: int) -> Column:
        """Hashes of tier t and all sparser ones; ``kept``: the terms of tier t."""
        def cell(c: Column) -> Column:
            return F.pmod(F.shiftright(c, 44), F.lit(SUBSETS))

        def subset(j: int) -> Column:
            seed = F.lit(t * SUBSETS + j)
            low = lambda a: F.greatest(F.xxhash64(seed, a).bitwiseAND(F.lit(0xFFFFFFFF).cast("long")), F.lit(1).cast("long"))
            return let(F.filter(kept, lambda c: cell(c) == j), lambda a: F.when(F.size(a) > 0, low(a)).otherwise(F.lit(0).cast("long")))

        own = F.array(*map(subset, range(SUBSETS)))
        if t + 1 == TIERS:
            return own
        mask = ((1 << STEP_BITS) - 1) << (FIRST_BIT + STEP_BITS * t)
        return let(F.filter(kept, lambda c: c.bitwiseAND(F.lit(mask).cast("long")) == 0), lambda k: F.concat(own, tiers(k, t + 1)))

    return let(F.filter(codes(text), within), lambda kept: tiers(kept, 0))


def as_text(hashes: Column) -> Column:
    return F.array_join(F.transform(hashes, lambda h: F.lower(F.lpad(F.hex(h), 8, "0"))), "")


def likeness(a: Column, b: Column) -> Column:
    """0 to 1; 1 for equal fingerprints."""
    pairs = F.zip_with(a, b, lambda x, y: F.when((x == 0) & (y == 0), F.lit(0)).when(x == y, F.lit(2)).otherwise(F.lit(1)))

    def best(p: Column) -> Column:
        def share(t: int) -> Column:
            part = F.slice(p, t * SUBSETS + 1, SUBSETS)
            some = F.size(F.filter(part, lambda x: x > 0))
            return F.when(some >= SUBSETS // 2 if t else some > 0, F.size(F.filter(part, lambda x: x == 2)) / some).otherwise(0.0)

        return F.greatest(*(share(t) for t in range(TIERS)))

    return F.when(a == b, F.lit(1.0)).otherwise(let(pairs, best))


def _longs(values: list[int]) -> Column:
    """A literal array<long> however long, as one expression that Catalyst folds."""
    return F.split(F.lit(",".join(map(str, values))), ",").cast("array<bigint>") if values else F.array().cast("array<bigint>")


def _cuts(k: list[int], nulls: int, total: int, n: int) -> list[tuple[bool, int, int]]:
    """Sorted cuts (id is there, id, tie) of some n ranges of like sizes, from quantiles of the ids; an id that fills several ranges is cut by its ties."""
    out: list[tuple[bool, int, int]] = []
    parts = [(False, 0, n * nulls // max(1, total))] + [(True, x, k.count(x)) for x in sorted(set(k))]
    for there, x, times in parts:
        first = 1 if not there else 0
        out += [(there, x, -(1 << 63) + (j << 64) // max(1, times)) for j in range(first, times)]
    return out


def _place(there: Column, k: Column, tie: Column, cuts: list[tuple[bool, int, int]]) -> Column:
    """How many of the sorted cuts are at most (there, k, tie), by halving."""
    if not cuts:
        return F.lit(0)
    steps = [1 << i for i in range(len(cuts).bit_length() - 1, -1, -1)]
    nulls = sum(not c[0] for c in cuts)
    ids, ties = _longs([c[1] for c in cuts]), _longs([c[2] for c in cuts])

    def reached(i: Column) -> Column:
        at_null = i < nulls
        return F.coalesce(F.when(there, at_null | (F.get(ids, i) < k) | ((F.get(ids, i) == k) & (F.get(ties, i) <= tie))).otherwise(at_null & (F.get(ties, i) <= tie)), F.lit(False))

    return F.aggregate(F.array(*map(F.lit, steps)), F.lit(0), lambda at, s: F.when((at + s <= len(cuts)) & reached(at + s - 1), at + s).otherwise(at))


def _target(r: Column, guard: int) -> Column:
    return F.struct(r.cast("int").alias("r"), F.lit(guard).alias("g"))


def with_next(docs: DataFrame, key: str, tie: str, columns: list[str]) -> DataFrame:
    """``docs`` with ``next_<c>`` of the document with the next (key, tie); the last is followed by the first.

    Rows go once to ranges of key and tie, so that an id, or null, which many rows have is spread too. The first row of every
    range is also sent, marked, to the range before it, so that each window finds its last successor there; what the driver
    gathers is two rows of longs per range.
    """
    n = partitions(docs.sparkSession) * 8  # several ranges to a task even tasks out
    k, t = F.col(f"`{key}`"), F.col(f"`{tie}`")
    found = docs.agg(F.percentile_approx(k, [i / n for i in range(1, n)], 10_000).alias("c"), F.count("*").alias("n"), F.count_if(k.isNull()).alias("nulls")).first()
    there = k.isNotNull()
    placed = docs.withColumn("__range", _place(there, k, t, _cuts(found["c"] or [], found["nulls"], found["n"], n)))
    heads = sorted((r["__range"], *r["head"]) for r in placed.groupBy("__range").agg(F.min(F.struct(there.alias("there"), F.coalesce(k, F.lit(0)).cast("long").alias("k"), t.alias("t"))).alias("head")).collect())
    if not heads:
        return docs.select("*", *(F.col(c).alias(f"next_{c}") for c in columns))
    last = max(h[0] for h in heads) + 1
    by_range = {h[0]: (h, heads[i - 1][0]) for i, h in enumerate(heads)}
    row = [by_range.get(r, ((r, False, 0, 0), 0)) for r in range(last)]
    own = lambda values: F.get(_longs(values), F.col("__range"))
    is_head = (F.coalesce(k, F.lit(0)).cast("long") == own([h[2] for h, _ in row])) & (t == own([h[3] for h, _ in row])) & (there.cast("int") == own([int(h[1]) for h, _ in row]))
    before = own([b for _, b in row])
    sent = F.when(is_head, F.array(_target(F.col("__range"), 0), _target(before, 1))).otherwise(F.array(_target(F.col("__range"), 0)))
    spread = placed.withColumn("__to", F.explode(sent))
    order = Window.partitionBy("__to.r").orderBy("__to.g", k.asc_nulls_first(), t)
    led = spread.select("*", *(F.lead(c).over(order).alias(f"next_{c}") for c in columns))
    return led.where("__to.g = 0").drop("__range", "__to")


def fingerprints(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Every document with its text, next text, edited text and the fingerprints of these."""
    known, cells = lexicon(docs, text)
    # a column that Catalyst moves into the one expression that uses it; subqueries may not be written there
    with_known = lambda df: df.withColumn("__known", known.scalar())
    within = inside(F.col("__known"), cells)
    body = F.coalesce(F.col(f"`{text}`"), F.lit(""))
    own = with_known(docs).select(F.col(f"`{key}`").alias("doc_id"), body.alias("text"), F.xxhash64(body).alias("tie"), fingerprint(body, within).alias("hashes"))
    both = with_next(own, "doc_id", "tie", ["text", "hashes"])
    n = F.length("text")
    cut = F.floor(n / 4).cast("int")
    edited = F.concat(F.substring(F.col("text"), F.lit(1), n - cut), F.substring(F.col("next_text"), F.lit(1), cut))
    # one expression makes both: were the edited text a column of its own, the lexicon's column could not be moved past it
    twice = let(edited, lambda e: F.struct(e.alias("edited"), fingerprint(e, within).alias("edited_hashes")))
    full = with_known(both).withColumn("__twice", twice).drop("__known")
    return full.withColumn("n_chars", n.cast("long")).select("*", "__twice.*").drop("__twice")


def report(docs: DataFrame) -> DataFrame:
    full = fingerprints(docs)
    return full.select(
        "doc_id", "n_chars", F.sha2(F.col("edited").cast("binary"), 256).alias("edited_sha256"), as_text(F.col("hashes")).alias("fingerprint"),
        as_text(F.col("edited_hashes")).alias("edited_fingerprint"), likeness(F.col("hashes"), F.col("edited_hashes")).alias("near_edited"),
        likeness(F.col("hashes"), F.col("next_hashes")).alias("near_next"),
    )
