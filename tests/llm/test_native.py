"""Sharding, mixing, fingerprints and quality rules against plain Python."""

import collections
import hashlib
import math
import random
import re
import struct
import zlib

import pytest
import xxhash
from pyspark.sql import functions as F

from steadyhop.llm import fingerprints, mixing, quality, sharding

from .conftest import prose

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def chained(key: int, *names: str) -> int:
    h = xxhash.xxh64_intdigest(struct.pack("<q", key), 42)
    for n in names:
        h = xxhash.xxh64_intdigest(n.encode(), h)
    return h


def descend(key: int, tree) -> int:
    def draw(level, children):
        return min((-math.log(((chained(key, level, n) >> 11) + 0.5) / 2**53) / w, n) for n, w in children.items())[1]

    regions, racks, shards = collections.Counter(), collections.defaultdict(collections.Counter), collections.defaultdict(dict)
    for x in tree:
        regions[x.region] += x.weight
        racks[x.region][x.rack] += x.weight
        shards[x.rack][str(x.shard)] = x.weight
    return int(draw("shard", shards[draw("rack", racks[draw("region", regions)])]))


def test_shards_follow_the_tree(docs, texts):
    rows = sharding.shard(docs, 40).collect()
    assert len(rows) == len(texts)
    tree, grown = sharding.built_tree(40), sharding.built_tree(41)
    slots = collections.defaultdict(list)
    for r in rows:
        raw = texts[r["doc_id"]].encode()
        assert (r["size"], r["text_crc32"], r["law"]) == (len(raw) + 16, zlib.crc32(raw), "key")
        assert r["shard"] == descend(r["doc_id"], tree) and r["grown_shard"] == descend(r["doc_id"], grown)
        assert r["grown_shard"] in (r["shard"], 40)
        slots[r["shard"]].append(r["slot"])
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())


def test_growth_over_many_keys_takes_only_into_itself(spark):
    keys = spark.range(20_000)
    moved = keys.select(sharding.shard_of(F.col("id"), sharding.built_tree(45)).alias("a"), sharding.shard_of(F.col("id"), sharding.built_tree(46)).alias("b")).where("a <> b")
    assert {r["b"] for r in moved.collect()} == {45}


def test_weights_move_rows_only_where_they_change(spark):
    tree = sharding.built_tree(20)
    heavier = [sharding.Leaf(x.region, x.rack, x.shard, 3.0 if x.shard == 2 else 1.0) for x in tree]
    moved = spark.range(20_000).select(sharding.shard_of(F.col("id"), tree).alias("a"), sharding.shard_of(F.col("id"), heavier).alias("b")).where("a <> b").collect()
    at = {x.shard: (x.region, x.rack) for x in tree}
    assert moved and all(at[r["b"]][0] == at[2][0] for r in moved)
    # inside the region rows only enter the rack that gained, inside the rack only the shard that did
    assert all(at[r["b"]][1] == at[2][1] for r in moved if at[r["a"]][0] == at[2][0])
    assert all(r["b"] == 2 for r in moved if at[r["a"]][1] == at[2][1])


def test_sharding_of_messy_and_empty_tables(messy, empty):
    rows = sharding.shard(messy, 40).collect()
    assert len(rows) == messy.count() and all(r["shard"] is not None and r["slot"] is not None for r in rows)
    assert sharding.shard(empty, 40).count() == 0
    with pytest.raises(ValueError):
        sharding.shard_of(F.lit(1), [])


def expected_targets(sizes: dict) -> dict:
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = {s: (3, 1, 2)[i % 3] for i, s in enumerate(order)}
    left, open_, out = sum(sizes.values()) * 1.5, set(order), {}
    while open_:
        level = left / sum(weight[s] for s in open_)
        full = {s for s in open_ if level * weight[s] >= 2 * sizes[s]}
        if not full:
            out |= {s: level * weight[s] for s in open_}
            break
        out |= {s: 2.0 * sizes[s] for s in full}
        left -= sum(2 * sizes[s] for s in full)
        open_ -= full
    return out


def test_mix_meets_its_targets(docs, messy):
    for frame in (docs, messy):
        rows = mixing.mix(frame).collect()
        assert len(rows) == frame.count()
        sizes = collections.Counter()
        for r in rows:
            sizes[r["source"]] += r["size"]
        goal = expected_targets(sizes)
        taken = collections.Counter()
        for r in rows:
            assert r["source_size"] == sizes[r["source"]] and abs(r["target"] - goal[r["source"]]) < 1e-6
            assert 0 <= r["taken"] <= 2 * r["size"]
            taken[r["source"]] += r["taken"]
        assert all(taken[s] == math.floor(goal[s] + 1e-9) for s in sizes)
    assert sorted(r["taken"] for r in mixing.mix(docs).collect()) == sorted(r["taken"] for r in mixing.mix(docs.repartition(3)).collect())


def test_rows_of_the_mix(docs, empty):
    plan = {r["doc_id"]: r for r in mixing.mix(docs).collect()}
    times = collections.Counter(r["doc_id"] for r in mixing.mixed(docs).collect())
    for k, r in plan.items():
        assert times[k] == r["epochs"] + (r["part"] > 0)
    assert mixing.mixed(empty).count() == 0 and mixing.mix(empty).count() == 0
    assert mixing.mixed(docs).columns == docs.columns


def test_rows_of_a_mix_that_cuts_among_repeated_rows(spark):
    """Rows alike in key and text are taken as often as the plan says, whatever their other columns."""
    rows = [(7, "a b", "s", i % 3) for i in range(50)] + [(8, "c d e", "s", 0), (9, "f", None, 0), (9, "f", None, 1)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, n_chars int").repartition(4)
    plan = mixing.mix(docs, percent=70).collect()
    got = mixing.mixed(docs, percent=70)
    assert got.columns == docs.columns
    assert collections.Counter((r["source"], r["text"]) for r in got.collect()) == collections.Counter(
        {k: n for k in {(r[2], r[1]) for r in rows} if (n := sum(p["epochs"] + (p["part"] > 0) for p in plan if p["source"] == k[0] and p["doc_id"] == {"a b": 7, "c d e": 8, "f": 9}[k[1]]))})
    null = docs.where("source = 's'").withColumn("source", F.lit(None).cast("string"))
    wanted = sum(p["epochs"] + (p["part"] > 0) for p in mixing.mix(null, percent=70).collect())
    assert mixing.mixed(null, percent=70).count() == wanted


def test_mix_with_a_source_that_holds_most(spark):
    rows = [(i, "w " * (1 + i % 5), "big" if i % 3 else None) for i in range(600)] + [(1000, "a b", "tiny"), (1001, "", "blank")]
    frame = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = mixing.mix(frame).collect()
    goal = expected_targets({s: sum(r["size"] for r in got if r["source"] == s) for s in {r["source"] for r in got}})
    for s, g in goal.items():
        assert sum(r["taken"] for r in got if r["source"] == s) == math.floor(g + 1e-9)


def brute_quality(t: str):
    w = WORD.findall(t)
    tri = [tuple(w[i : i + 3]) for i in range(len(w) - 2)]
    n = collections.Counter(tri)
    covered = {j for i, x in enumerate(tri) if n[x] > 1 for j in range(i, i + 3)}
    lines = [x for x in t.split("\n") if WORD.search(x)]
    return len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)), len(covered)


def test_quality_measures(docs, texts, labels, messy, empty):
    for frame in (docs, messy):
        rows = quality.judge(frame, labels).collect()
        assert len(rows) == frame.count()
    for r in quality.judge(docs, labels).collect():
        got = (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"])
        assert got == brute_quality(texts[r["doc_id"]])
        assert r["base_failed"] == (got[0] < 50 or 100 * got[4] > 50 * got[0])
        assert not (r["base_failed"] and r["kept"])
    assert quality.judge(empty, labels).count() == 0


def test_repeats_in_texts(spark):
    cases = ["a a a a", "a b c a b c", "x y", "", "a b c d a b c e a b c", " ".join("ab" for _ in range(300)), "1 2 3 4 5 1 2 3"]
    frame = spark.createDataFrame(list(enumerate(cases)), "doc_id long, text string")
    got = {r["doc_id"]: r["m"]["n_repeat_words"] for r in frame.select("doc_id", quality.statistics(F.col("text")).alias("m")).collect()}
    assert got == {i: brute_quality(t)[4] for i, t in enumerate(cases)}


def test_binomial_tail_is_exact(spark):
    cases = [(x, n) for n in (10, 100, 3000) for x in (0, 1, 5, 20)]
    frame = spark.createDataFrame(cases, "x long, n long")
    for r in frame.select("x", "n", quality.binomial_tail(F.col("x"), F.col("n"), 0.05).alias("p")).collect():
        want = sum(math.comb(r["n"], k) * 0.05**k * 0.95 ** (r["n"] - k) for k in range(min(r["x"], r["n"]) + 1)) if r["x"] < 0.05 * r["n"] else 1.0
        assert r["p"] == pytest.approx(want, rel=1e-9)


MEASURED = "doc_id long, stratum string, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_lines long, n_repeat_words long, base_failed boolean"


def brute_cutoffs(rows: list, good: set, risk: float, delta: float) -> dict:
    """stratum -> cutoffs by rule, None where all rules are off; rows as in MEASURED."""
    def statistic(rule, r):
        _, _, w, chars, sym, dup, lines, rep, _ = r
        return {"symbols_per_char": sym / max(chars, 1), "duplicate_lines": dup / max(lines, 1), "repeated_words": rep / max(w, 1), "long_words": chars / max(w, 1), "short_words": w / max(chars, 1)}[rule]

    held = [r for r in rows if r[0] in good and not r[8]]
    strata = {r[1] for r in held}
    out = {}
    for s in strata:
        own = [r for r in held if r[1] == s]
        first = [r for r in own if zlib.crc32(str(r[0]).encode()) % 3 == 0]
        rest = [r for r in own if zlib.crc32(str(r[0]).encode()) % 3]
        out[s] = None
        for share in quality.SHARES:
            cut = {}
            for rule, (_, grid) in quality.RULES.items():
                fit = [c for c in grid if sum(statistic(rule, r) > c for r in first) <= math.floor(share * len(first))]
                cut[rule] = fit[0] if fit else None
            x = sum(any(c is not None and statistic(rule, r) > c for rule, c in cut.items()) for r in rest)
            n = len(rest)
            tail = sum(math.comb(n, k) * risk**k * (1 - risk) ** (n - k) for k in range(x + 1)) if x < n * risk else 1.0
            if tail <= delta / (len(quality.SHARES) * len(strata)):
                out[s] = cut
                break
    return {s: (c, lambda r, c=c: any(v is not None and statistic(rule, r) > v for rule, v in (c or {}).items())) for s, c in out.items()}


def test_cutoffs_against_brute_force(spark):
    """Certified, half certified and uncertified strata, null and empty among them."""
    rng = random.Random(4)
    rows, good = [], set()
    for i in range(9000):
        stratum = ("en", None, "", "few")[i % 4 if i < 7900 else 0] if i % 100 else "few"
        if stratum == "few" and i > 500:
            stratum = "en"
        words = rng.randint(50, 300)
        rows.append((i, stratum, words, words * rng.randint(4, 9), rng.choice((0, 0, 0, 1, 5, 60, 300)) if i % 50 == 0 else 0, rng.choice((0, 0, 3)) if i % 30 == 0 else 0, 20, rng.randint(0, words // 2) if i % 40 == 0 else 0, i % 97 == 0))
        if i % 5:
            good.add(i)
    measured = spark.createDataFrame(rows, MEASURED)
    labels = spark.createDataFrame([(i, int(i in good)) for i in range(9000)] + [(4, 0), (None, 1)], "doc_id long, quality int")
    good.discard(4)
    for risk in (0.005, 0.02, 0.1):
        want = brute_cutoffs(rows, good, risk, 0.05)
        got = {r["stratum"]: r for r in quality.certified_cutoffs(measured, labels, risk).collect()}
        assert set(got) == set(want)
        for s, (cut, _) in want.items():
            assert {rule: got[s][f"cut_{rule}"] for rule in quality.RULES} == (cut or dict.fromkeys(quality.RULES)), (risk, s)
        assert want["few"][0] is None or risk == 0.1
    assert want["en"][0] and want[None][0]


def test_verdicts_against_brute_force(spark):
    """Whole texts: the certified cutoffs are applied, and together reject at most the risk of the good documents."""
    rng = random.Random(6)
    texts = {}
    for i in range(3000):
        w = prose(20_000 + i, 50 + i % 30).split()
        if i % 8 == 7:
            w = [x + "#$%" * 3 for x in w] if i % 16 == 7 else w + w[:15]
        texts[i] = " ".join(w)
    good = {i for i in texts if i % 8 != 7 or rng.random() < 0.01}
    docs = spark.createDataFrame([(i, t, "en" if i % 2 else None) for i, t in texts.items()], "doc_id long, text string, lang string").repartition(4)
    labels = spark.createDataFrame([(i, int(i in good)) for i in texts], "doc_id long, quality int")
    got = {r["doc_id"]: r for r in quality.judge(docs, labels).collect()}
    rows = {}
    for i, t in texts.items():
        w, chars, sym, dup, rep = brute_quality(t)
        rows[i] = (i, "en" if i % 2 else None, w, chars, sym, dup, 1, rep, w < 50 or 100 * rep > 50 * w)
    cuts = brute_cutoffs(list(rows.values()), good, quality.RISK, quality.DELTA)
    assert all(c for c, _ in cuts.values())
    assert {i: r["kept"] for i, r in got.items()} == {i: not r[8] and not cuts[r[1]][1](r) for i, r in rows.items()}
    assert sum(not r["kept"] for i, r in got.items() if i not in good) > 100
    assert sum(not got[i]["kept"] for i in good) <= 2 * quality.RISK * len(good)


def test_fingerprints_edit_and_follow(docs, texts):
    rows = {r["doc_id"]: r for r in fingerprints.report(docs).collect()}
    order = sorted(texts)
    by_text = collections.defaultdict(set)
    for i, k in enumerate(order):
        t, nxt = texts[k], texts[order[(i + 1) % len(order)]]
        cut = len(t) // 4
        assert rows[k]["n_chars"] == len(t)
        assert rows[k]["edited_sha256"] == hashlib.sha256((t[: len(t) - cut] + nxt[:cut]).encode()).hexdigest()
        assert 0 <= rows[k]["near_edited"] <= 1 and 0 <= rows[k]["near_next"] <= 1
        by_text[t].add(rows[k]["fingerprint"])
    assert all(len(f) == 1 for f in by_text.values())
    mean = lambda c: sum(r[c] for r in rows.values()) / len(rows)
    assert mean("near_edited") > mean("near_next") + 0.2


def signed(h: int) -> int:
    return h - (1 << 64) if h >> 63 else h


def terms_of(t: str) -> list[int]:
    return sorted({signed(xxhash.xxh64_intdigest(w.encode(), 42)) for w in WORD.findall(t.lower())})


def brute_band(texts: list) -> set:
    df = collections.Counter(c for t in texts for c in terms_of(t))
    n = len(texts)
    return {c for c, x in df.items() if x >= max(2, n * fingerprints.LOWEST) and x <= max(2, n * fingerprints.HIGHEST)}


def brute_fingerprint(t: str, band: set) -> list:
    kept, parts = [c for c in terms_of(t) if c in band], []
    for tier in range(6):
        for j in range(6):
            own = [c for c in kept if (c >> 44) % 6 == j]
            h = 0
            if own:
                h = xxhash.xxh64_intdigest(struct.pack("<i", tier * 6 + j), 42)
                for c in own:
                    h = xxhash.xxh64_intdigest(struct.pack("<q", c), h)
                h = max(1, h & 0xFFFFFFFF)
            parts.append(h)
        kept = [c for c in kept if not (c >> (22 + 2 * tier)) & 3]
    return parts


def brute_likeness(a: list, b: list) -> float:
    if a == b:
        return 1.0
    best = 0.0
    for t in range(6):
        pairs = [(x, y) for x, y in zip(a[6 * t : 6 * t + 6], b[6 * t : 6 * t + 6], strict=True) if x or y]
        if len(pairs) >= (3 if t else 1):
            best = max(best, sum(x == y for x, y in pairs) / len(pairs))
    return best


def check_fingerprints(rows: list, got: list):
    """rows: (id, text) in their order, ids that are alike by the hash of the text."""
    texts = [t or "" for _, t in rows]
    band = brute_band(texts)
    prints = [brute_fingerprint(t, band) for t in texts]
    want = collections.Counter()
    for i, (k, _) in enumerate(rows):
        t, j = texts[i], (i + 1) % len(rows)
        cut = len(t) // 4
        edited = t[: len(t) - cut] + texts[j][:cut]
        own = brute_fingerprint(edited, band)
        text = lambda p: "".join(f"{h:08x}" for h in p)
        want[k, len(t), hashlib.sha256(edited.encode()).hexdigest(), text(prints[i]), text(own), round(brute_likeness(prints[i], own), 9), round(brute_likeness(prints[i], prints[j]), 9)] += 1
    assert collections.Counter((r["doc_id"], r["n_chars"], r["edited_sha256"], r["fingerprint"], r["edited_fingerprint"], round(r["near_edited"], 9), round(r["near_next"], 9)) for r in got) == want


def by_id_and_hash(rows: list) -> list:
    return sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, signed(xxhash.xxh64_intdigest((r[1] or "").encode(), 42))))


def test_fingerprints_against_brute_force(docs, texts):
    got = fingerprints.report(docs).collect()
    check_fingerprints(sorted(texts.items()), got)
    assert all(r["near_edited"] == 1 for r in got if r["fingerprint"] == r["edited_fingerprint"])


def test_fingerprints_of_an_id_that_many_rows_have(spark):
    """Null ids and one id hold two thirds of the rows, with different texts: ranges are cut inside them."""
    rows = [(None if i % 3 == 0 else 7 if i % 3 == 1 else i, prose(i, 30 + i % 20)) for i in range(300)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    check_fingerprints(by_id_and_hash(rows), fingerprints.report(docs).collect())
    cuts = fingerprints._cuts([7] * 5 + [8, 9], 30, 90, 10)
    assert cuts == sorted(cuts) and sum(not c[0] for c in cuts) == 2 and sum(c[1] == 7 for c in cuts) == 5


def test_lexicon_is_looked_up_exactly(spark):
    known = [signed(xxhash.xxh64_intdigest(str(i).encode(), 42)) for i in range(500)]
    frame = spark.range(2000).select(F.col("id"), F.xxhash64(F.col("id").cast("string")).alias("c"))
    for some in (known, known[:1], []):
        inside = fingerprints.member(some)
        got = {r["id"] for r in frame.where(inside(F.col("c"))).collect()}
        assert got == set(range(len(some)))
    plan = frame.where(fingerprints.member(known)(F.col("c")))._jdf.queryExecution().optimizedPlan().toString()
    assert "from_json" not in plan


def test_lexicon_stands_in_no_plan(docs):
    """The driver prints and keeps plans, and each printed the lexicon; the column that holds it must not be made for every row either."""
    plan = fingerprints.report(docs)._jdf.queryExecution()
    assert len(plan.toString()) < 200_000
    assert "__known" not in plan.optimizedPlan().toString()


def test_fingerprints_of_messy_and_empty_tables(messy, empty, spark):
    check_fingerprints(by_id_and_hash([(r["doc_id"], r["text"]) for r in messy.collect()]), fingerprints.report(messy).collect())
    assert fingerprints.report(empty).count() == 0
    one = fingerprints.report(spark.createDataFrame([(1, "a b c d")], "doc_id long, text string")).first()
    assert one["n_chars"] == 7 and one["edited_sha256"] == hashlib.sha256(b"a b c a").hexdigest()
