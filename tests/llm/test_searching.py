"""SimHash, repeated passages and archives against brute force."""

import base64
import collections
import hashlib
import random

import numpy as np
import pytest
import xxhash

from steadyhop.llm import components, repeats, simhash, warc

from .conftest import prose


def slow_print(t, width=4):
    w = (t or "").encode().translate(simhash.LOWER).split()
    if not w:
        return 0
    s = [b" ".join(w[i : i + width]) for i in range(len(w) - width + 1)] or [b" ".join(w)]
    h = [xxhash.xxh64_intdigest(x, 42) for x in s]
    return sum((2 * sum(x >> i & 1 for x in h) > len(h)) << i for i in range(64))


class Union(dict):
    def find(self, x):
        self.setdefault(x, x)
        while self[x] != x:
            self[x] = self[self[x]]
            x = self[x]
        return x

    def join(self, a, b):
        a, b = self.find(a), self.find(b)
        if a != b:
            self[max(a, b)] = min(a, b)


def test_fingerprint_of_single_texts():
    for t in ("", None, "one", "a b c", "A b C d", prose(5, 300), "ü ä ö ß " * 50):
        assert simhash.fingerprint(t, 4) == slow_print(t)


def test_components_against_brute_force(docs, texts):
    got = simhash.report(docs).collect()
    fp = {r["doc_id"]: int(r["fingerprint"], 16) for r in got}
    assert fp == {k: slow_print(t) for k, t in texts.items()}
    u, ids = Union(), sorted(fp)
    for i, a in enumerate(ids):
        for b in ids[i:]:
            if (fp[a] ^ fp[b]).bit_count() <= 4:
                u.join(a, b)
    assert {r["doc_id"]: r["component_id"] for r in got} == {k: u.find(k) for k in ids}


def test_segments_meet_every_pair_within_the_bits():
    r = random.Random(1)
    for bits in range(1, 9):
        outer = simhash.segments(bits)
        assert sorted(b for u in outer for b in u) == list(range(64)) and len(simhash._masks(outer)) == 64
        for _ in range(200):
            d = sum(1 << i for i in r.sample(range(64), bits))
            at = min(outer, key=lambda u: sum(d >> b & 1 for b in u))
            assert sum(d >> b & 1 for b in at) <= 1
            rest = tuple(b for b in range(64) if b not in at)
            assert min(sum(d >> b & 1 for b in u) for u in simhash.segments(bits, rest)) <= 1


def connected(fps, pairs):
    u = Union()
    for a, b in pairs:
        u.join(a, b)
    return {x: u.find(x) for x in fps}


def brute_links(fps, bits=4):
    x = np.array(fps, np.int64).view(np.uint64)
    pairs = []
    for i in range(len(x)):
        pairs += [(fps[i], fps[i + 1 + int(j)]) for j in np.flatnonzero(np.bitwise_count(x[i + 1 :] ^ x[i]) <= bits)]
    return connected(fps, pairs)


def fingerprint_families(r, families, most, common=0):
    """Random fingerprints, with ``common`` low bits alike, and others a few bits from these or from one another."""
    base = [r.getrandbits(64) >> common << common for _ in range(families)]
    fps = set(base)
    for x in base:
        own = [x]
        for _ in range(r.randint(0, most)):
            y = r.choice(own) if r.random() < 0.3 else x
            for i in r.sample(range(64), r.randint(1, 4)):
                y ^= 1 << i
            own.append(y)
        fps.update(own)
    return [int(np.uint64(x).astype(np.int64)) for x in sorted(fps)]


@pytest.mark.parametrize("work", (0, 3, 4096))
def test_links_connect_what_brute_force_connects(spark, monkeypatch, work):
    """Buckets of every size, and with little work allowed, so that their members go to the second index."""
    monkeypatch.setattr(simhash, "WORK", work)
    for seed, families, most, common in ((3, 40, 60, 0), (4, 300, 2, 30), (5, 150, 1, 22)):
        fps = fingerprint_families(random.Random(seed), families, most, common)
        found = simhash.links(spark.createDataFrame([(x,) for x in fps], "fp long")).collect()
        assert connected(fps, [(x["a"], x["b"]) for x in found]) == brute_links(fps)


def test_open_members_of_a_bucket_are_indexed_by_other_bits(monkeypatch):
    """With all work allowed there is no second index; with none, its rows are 43 a member, more than one of them for each near pair."""
    import pyarrow as pa

    fps = np.array(fingerprint_families(random.Random(8), 200, 1, 22), np.int64).view(np.uint64)
    masks = simhash._masks(simhash.segments(4))
    key = simhash._keys(fps[:1], masks)[0]
    batch = pa.RecordBatch.from_arrays([pa.array(np.full(len(fps), key).view(np.int64)), pa.array(fps.view(np.int64))], ["key", "fp"])
    for work, some in ((4096, False), (0, True)):
        monkeypatch.setattr(simhash, "WORK", work)
        got = pa.Table.from_batches(list(simhash._links(4, False)(iter([batch]))))
        assert (got.column("key").null_count < got.num_rows) == some
        if some:
            assert got.num_rows - got.column("key").null_count == 43 * len(set(got.filter(pa.compute.is_valid(got.column("key"))).column("a").to_pylist()))


def test_many_fingerprints_have_as_many_rows_each(spark):
    """1.2 million fingerprints, over the size at which an index by the number of fingerprints would change its segments."""
    n = 1_200_000
    prints = spark.range(n).selectExpr("xxhash64(id) AS fp").repartition(8)
    near = spark.range(3000).selectExpr("xxhash64(id) ^ shiftleft(1L, cast(id % 63 as int)) ^ shiftleft(1L, cast((id * 7 + 1) % 61 as int)) AS fp")
    found = simhash.links(prints.union(near).distinct()).count()
    assert prints.limit(1000).mapInArrow(simhash.variants(4), "key long, fp long").count() == 64_000
    assert found == sum(i % 63 != (i * 7 + 1) % 61 for i in range(3000))


def test_near_duplicates_of_messy_and_empty_tables(messy, empty):
    rows = simhash.report(messy).collect()
    assert len(rows) == messy.count()
    blank = {r["component_id"] for r in rows if r["fingerprint"] == "0" * 16}
    assert blank == {3}
    assert {r["component_id"] for r in rows if r["doc_id"] == 2} == {1}
    assert simhash.report(empty).count() == 0


def brute_keep(rows):
    sets = {}
    for k, t in rows:
        w = t.lower().split()
        sets[k, t] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)} or {tuple(w)}
    u, keys = Union(), sorted(sets)
    for i, a in enumerate(keys):
        for b in keys[i + 1 :]:
            if a[1] == b[1] or len(sets[a] & sets[b]) / len(sets[a] | sets[b]) >= 0.8:
                u.join(a, b)
    return {k for k in keys if u.find(k) == k}


def test_one_of_each_against_brute_force(docs, texts):
    assert {(r["doc_id"], r["text"]) for r in simhash.one_of_each(docs).collect()} == brute_keep(list(texts.items()))


def test_one_of_each_of_messy_and_empty_tables(messy, empty, spark):
    rows = simhash.one_of_each(messy).collect()
    ids = [r["doc_id"] for r in rows]
    assert ids.count(1) == 1 and 2 not in ids and ids.count(3) == 1 and 4 not in ids
    assert simhash.one_of_each(empty).count() == 0 and simhash.one_of_each(messy).columns == messy.columns
    twice = spark.createDataFrame([(5, "same text"), (5, "same text"), (6, "same text")], "doc_id long, text string")
    assert [tuple(r) for r in simhash.one_of_each(twice).collect()] == [(5, "same text")]


def test_one_of_each_of_cut_appended_and_replaced_copies(spark):
    """Few of these pairs have SimHashes within 4 bits."""
    rows, r = [], random.Random(11)
    for i in range(60):
        w = prose(1000 + i, r.randint(60, 400)).split()
        n, more = len(w), prose(5000 + i, 400).split()
        at = r.randrange(n - n // 12)
        copy = [w[: n - n * 19 // 100], w + more[: n * 23 // 100], w[:at] + more[: n // 12] + w[at + n // 12 :]][i % 3]
        rows += [(2 * i, " ".join(w)), (2 * i + 1, " ".join(copy))]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    want = brute_keep(rows)
    assert len(want) < 70
    assert {(r["doc_id"], r["text"]) for r in simhash.one_of_each(docs).collect()} == want


@pytest.mark.parametrize("share", (0.06, 0.1, 0.13))
def test_one_of_each_of_a_family_of_templates(spark, share):
    """A large group in which many links of a spanning forest fail the exact test."""
    base, r, rows = prose(77, 200).split(), random.Random(12), []
    for i in range(60):
        w, n = list(base), int(200 * share)
        at = r.randrange(200 - n)
        w[at : at + n] = prose(9000 + i, n).split()
        rows.append((i, " ".join(w)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert {(r["doc_id"], r["text"]) for r in simhash.one_of_each(docs).collect()} == brute_keep(rows)


def test_one_of_each_of_equal_word_sets(spark):
    """Texts of the same words in another order need not be alike; whichever hash is least, B and C are."""
    rows = []
    for i in range(12):
        lines = [prose(100 * i + j, 6) for j in range(20)]
        b = " ".join(lines)
        random.Random(i).shuffle(lines)
        rows += [(3 * i, " ".join(lines)), (3 * i + 1, b), (3 * i + 2, b + " " + " ".join(b.split()[:6]))]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    want = brute_keep(rows)
    assert len(want) == 24
    assert {(r["doc_id"], r["text"]) for r in simhash.one_of_each(docs).collect()} == want


def test_first_shared_shingles_meet_every_similar_pair(spark):
    """Random sets of many sizes around the similarity; pairs of one root are left out, and most dissimilar ones too."""
    r, rows = random.Random(31), []
    for family in range(6):
        base = [family * 1000 + i for i in range(r.randint(4, 120))]
        for _ in range(25):
            own = set(r.sample(base, max(1, round(len(base) * r.uniform(0.7, 1)))))
            own |= {r.randrange(10_000, 10_060) for _ in range(r.randint(0, len(base) // 6))}
            rows.append((len(rows), len(rows) % 3 if family == 0 else len(rows), sorted(own)))
    sets = spark.createDataFrame([(k, s) for k, _, s in rows], "node long, s array<long>")
    members = spark.createDataFrame([(k, root) for k, root, _ in rows], "node long, root long")
    got = {tuple(x) for x in simhash.first_shared(members, sets, 0.8).collect()}
    want = {(a, b) for a, ra, sa in rows for b, rb, sb in rows if a < b and ra != rb and len(set(sa) & set(sb)) >= 0.8 * len(set(sa) | set(sb)) - 1e-9}
    assert want <= got and len(want) > 100
    assert all(rows[a][1] != rows[b][1] for a, b in got) and len(got) < len(rows) ** 2 / 4


def test_components_of_long_paths(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(60) if i != 30] + [(100, 101)], "a long, b long")
    got = {r["node"]: r["root"] for r in components.components(edges).collect()}
    assert {got[i] for i in range(31)} == {0} and {got[i] for i in range(31, 61)} == {31} and got[101] == 100


def brute_repeats(rows, length=50):
    """rows: (id, text), id order. Word places of repeats and of first places, by row."""
    seen = collections.defaultdict(list)
    for k, t in sorted(set(rows), key=lambda r: (r[0] is not None, r[0] or 0)):
        w = (t or "").encode().split()
        for i in range(len(w) - length + 1):
            seen[tuple(w[i : i + length])].append(((k, t), i))
    again = collections.defaultdict(set)
    for places in seen.values():
        for k, i in places[1:]:
            again[k].update(range(i, i + length))
    return again


def covered(rows):
    out = collections.defaultdict(set)
    for r in rows:
        if not r["first"]:
            out[r["doc_id"]].update(range(r["start_word"], r["end_word"]))
    return dict(out)


def test_repeated_words_against_brute_force(docs, texts):
    want = {k[0]: v for k, v in brute_repeats(list(texts.items())).items()}
    assert covered(repeats.spans(docs).collect()) == want


def planted(n=40):
    rows = [(i, prose(100 + i, 90)) for i in range(n)]
    passage = prose(7, 50)
    for i in (3, 9, 21):
        rows[i] = (i, prose(200 + i, i) + " " + passage + "  " + prose(300 + i, 31))
    rows.append((50, passage + " " + passage))
    rows.append((51, " ".join(prose(7, 50).split()[:49])))
    rows.append((52, "ab " * 120))
    return rows


def test_planted_passages(spark):
    frame = spark.createDataFrame(planted(), "doc_id long, text string").repartition(5)
    got = repeats.spans(frame).collect()
    assert covered(got) == {k[0]: v for k, v in brute_repeats(planted()).items()}
    assert {r["doc_id"] for r in got if r["first"]} == {3, 52}
    left = {r["doc_id"]: r["text"] for r in repeats.without_repeats(frame).collect()}
    assert left[9].split() == (prose(209, 9) + " " + prose(309, 31)).split() and left[3] == dict(planted())[3]
    assert 50 not in left and left[51] == dict(planted())[51]


def test_ranges_do_not_change_the_result(spark):
    """A passage that most rows share is cut over many tasks; what neighbouring tasks know together is right."""
    passage = prose(11, 60)
    rows = [(i, f"u{i} v{i} " + passage) for i in range(60)]
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    for n in ("2", "13"):
        spark.conf.set("spark.sql.shuffle.partitions", n)
        spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
        got = repeats.spans(frame).collect()
        assert covered(got) == {k[0]: v for k, v in brute_repeats(rows).items()}
        assert {r["doc_id"] for r in got if r["first"]} == {0}
    spark.conf.set("spark.sql.shuffle.partitions", "4")
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "true")


def test_repeats_of_messy_and_empty_tables(messy, empty):
    rows = repeats.without_repeats(messy).collect()
    ids = [r["doc_id"] for r in rows]
    assert ids.count(1) == 1 and 2 not in ids and 4 in ids and 3 in ids
    assert repeats.without_repeats(messy).columns == messy.columns
    assert repeats.spans(empty).count() == 0 and repeats.without_repeats(empty).count() == 0


def check_pages(rows, pages):
    first = {}
    for k, _, h in pages:
        h = h or ""
        if k is not None:
            first[h] = min(first.get(h, k), k)
    assert len(rows) == len(pages)
    want, led = collections.Counter(), set()
    for k, _, h in pages:
        raw = (h or "").encode()
        kind = "response" if first.get(h or "") is None or first[h or ""] == k and (k, h or "") not in led else "revisit"
        led.add((k, h or ""))
        want[k, len(raw), base64.b32encode(hashlib.sha1(raw).digest()).decode(), kind, None if kind == "response" else first[h or ""]] += 1
    assert collections.Counter((r["page_id"], r["payload_bytes"], r["payload_digest"], r["record_type"], r["refers_to"]) for r in rows) == want


def test_archives_round_trip(spark, sf_dir):
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet")
    rows = [tuple(r) for r in pages.select("page_id", "url", "html").collect()]
    folder, index = warc.write_archives(pages)
    back = warc.read_records(folder, index).collect()
    check_pages(back, rows)
    by_id = {k: h for k, _, h in rows}
    assert all(r["payload"] == by_id[r["page_id"]] for r in back if r["record_type"] == "response")
    some = warc.read_records(folder, index.where("page_id % 7 = 0")).collect()
    assert sorted(r["page_id"] for r in some) == sorted(k for k in by_id if k % 7 == 0)


def test_archives_of_messy_pages(spark):
    rows = [(1, "u", "same"), (0, "u 2", "same"), (2, None, "same"), (3, "x", None), (4, "x", ""), (None, "x", "same"), (None, "x", "lonely"), (5, "y", "\r\n\r\nWARC/1.1 €"), (5, "y", "\r\n\r\nWARC/1.1 €")]
    rows += [(5, None, "\r\n\r\nWARC/1.1 €"), (8, "a", "twice"), (8, "b", "twice"), (8, "a", "twice"), (9, "z", "twice"), (10, "long", "x€" * 3_000_000)]
    pages = spark.createDataFrame([(*r, 1, "z") for r in rows], "page_id long, url string, html string, file int, digest string").repartition(3)
    folder, index = warc.write_archives(pages)
    check_pages(warc.read_records(folder, index).collect(), rows)
    folder, index = warc.write_archives(pages.limit(0))
    assert warc.read_records(folder, index).count() == 0
    folder, index = warc.write_archives(pages, min_bytes=5)
    assert {r["record_type"] for r in warc.read_records(folder, index).collect() if r["payload_bytes"] < 5} == {"response"}


def test_reads_are_dealt_by_bytes(spark, monkeypatch):
    """Tasks grow with the archives' bytes, not with the index's."""
    noise = random.Random(2)
    pages = spark.createDataFrame([(i, "u", noise.randbytes(20_000).hex()) for i in range(64)], "page_id long, url string, html string")
    folder, index = warc.write_archives(pages)
    total = index.agg({"length": "sum"}).first()[0]
    monkeypatch.setattr(warc, "TASK_BYTES", total // 10)
    back = warc.read_records(folder, index, payloads=False)
    assert back.rdd.getNumPartitions() >= 10 and back.count() == 64


def test_blocks_are_bounded():
    assert warc.blocks([(0, 10), (10, 10), (200_000, 5)], block=100, gap=50) == [(0, 20, 2), (200_000, 200_005, 1)]
    assert warc.blocks([(0, 80), (80, 80)], block=100, gap=50) == [(0, 80, 1), (80, 160, 1)]
