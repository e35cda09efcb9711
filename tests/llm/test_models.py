"""Toxicity, licences, segmentation and the pipeline."""

import itertools
import math
import zlib

import numpy as np
import pytest

from steadyhop.llm import licenses, pieces, toxicity

from .conftest import prose


def slow_kernel(a: str, b: str, order: int, decay: float) -> float:
    places = lambda s: [c for c in itertools.combinations(range(len(s)), order)]
    return sum(decay ** (p[-1] - p[0] + 1 + q[-1] - q[0] + 1) for p in places(a) for q in places(b) if [a[i] for i in p] == [b[j] for j in q])


def test_kernel_is_the_subsequence_kernel():
    for a, b in (("idiot", "idxiot"), ("clown", "c-l-own"), ("abc", "xyz"), ("aaaa", "aaa"), ("scum", "scum")):
        got = toxicity.kernel(toxicity.encode([a]), toxicity.encode([b]))[0]
        assert got == pytest.approx(sum(slow_kernel(a, b, o, toxicity.DECAY) for o in toxicity.ORDERS), rel=1e-4)


INSULTS = ("grumbo", "snaffle", "plinkot")


@pytest.fixture(scope="module")
def model():
    texts, labels = [], []
    for i in range(240):
        t = prose(1000 + i, 80)
        if i % 4 == 0:
            w = t.split()
            w[i % 70] = INSULTS[i // 4 % 3]
            w[i % 50] = INSULTS[(i // 4 + 1) % 3]
            t = " ".join(w)
        texts.append(t)
        labels.append(int(i % 4 == 0))
    return toxicity.fit(texts, labels)


def test_insults_are_found_gapped_and_altered(model):
    def score(t):
        return float(model.score(*toxicity.Decisions(model).bags([t]))[0])

    base = prose(9, 40)
    for insult in INSULTS:
        for form in (insult, insult.upper(), "-".join(insult), " ".join(insult), insult[:3] + "." + insult[3:], insult[:2] + "x" + insult[2:], insult[:4] + " " + insult[4:], insult[:3] + " " + insult[3:5] + " " + insult[5:]):
            assert score(base + " " + form + " " + base) >= 0.7, form
    assert all(score(prose(5000 + i, 80)) < 0.7 for i in range(100))
    assert score("") < 0.7 and score(None) < 0.7


def test_training_needs_both_classes():
    for texts, labels in (([], []), (["a b"], [1]), (["a"] * 5, [0] * 5)):
        m = toxicity.fit(texts, labels)
        assert float(m.score(*toxicity.Decisions(m).bags(["x y"]))[0]) < 0.7


def test_scores_of_tables(docs, texts, labels, messy, empty):
    rows = toxicity.scores(docs, labels).collect()
    assert {r["doc_id"]: r["held_out"] for r in rows} == {k: zlib.crc32(str(k).encode()) % 3 == 1 for k in texts}
    assert all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.7) for r in rows)
    out = toxicity.scores(messy, labels).collect()
    assert len(out) == messy.count() and all(not r["held_out"] for r in out if r["doc_id"] is None)
    assert toxicity.scores(empty, labels).count() == 0
    assert toxicity.clean(messy, labels).columns == messy.columns


def test_labels_of_held_out_documents_are_not_read(docs, labels):
    from pyspark.sql import functions as F

    flipped = labels.withColumn("toxic", F.when(toxicity.held_out(F.col("doc_id")), 1 - F.col("toxic")).otherwise(F.col("toxic")))
    assert toxicity.training_rows(docs, labels) == toxicity.training_rows(docs, flipped)


def test_licences(docs, spark, messy, empty):
    lines = licenses.training_lines(docs)
    m = licenses.fit(lines)
    for family, templates in licenses.TEMPLATES.items():
        for t in templates:
            assert m.label(licenses.words_of("// " + t))[0] == family, t
    plain = [x for x in (prose(700 + i, 30) for i in range(100))]
    assert all(m.label(licenses.words_of(x))[0] == licenses.UNKNOWN for x in plain)
    assert m.label(licenses.words_of("the licence of the driver is under the seat"))[0] == licenses.UNKNOWN
    found = licenses.findings(m, "intro text\nReleased under the MIT License.\n\nLicensed under CC BY-NC 4.0.")
    assert [(f[0], f[2], f[5]) for f in found] == [(1, "mit", True), (3, "cc-by-nc-4.0", True)]
    got = {(r["doc_id"], r["first_line"], r["family"]) for r in licenses.scan(docs).where("confirmed").collect()}
    want = {(r["doc_id"], i) for r in docs.collect() for i, x in enumerate(r["text"].split("\n")) if "icensed under" in x or "Released under" in x}
    assert {g[:2] for g in got} == want
    assert licenses.scan(messy).count() == 0 and licenses.scan(empty).count() == 0


# Notices as they stand in files.
MIT = """Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:"""
GPL3 = """This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version."""
GPL2 = """This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License version 2 as published by the Free Software Foundation."""
BSD = """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:"""
ISC = """Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies."""
APACHE = """Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0"""


def test_wrapped_notices(docs):
    import textwrap

    m = licenses.fit(licenses.training_lines(docs))
    assert 0.3 < m.temperature < 3  # neither end of what is tried
    for width in (40, 60, 72, 78, 100):
        for family, notice in (("mit", MIT), ("gpl-3.0", GPL3), ("gpl-2.0", GPL2), ("bsd", BSD), ("isc", ISC), ("apache-2.0", APACHE)):
            for mark in ("", "# ", " * "):
                lines = [mark + x for x in textwrap.wrap(notice, width)]
                text = "\n".join([prose(1, 12), prose(2, 9), "", *lines, "", prose(3, 15), prose(4, 10)])
                found = licenses.findings(m, text)
                assert [(f[2], f[5]) for f in found] == [(family, True)], (width, family, found)
                assert found[0][0] in (3, 4) and 2 + len(lines) - 2 <= found[0][1] <= 2 + len(lines)
    # a mention is not a notice, and a text of licence words in another order confirms nothing
    assert not any(f[5] for f in licenses.findings(m, "He asked for permission to use the software of the foundation\nand was granted a copy free of charge"))
    assert not any(f[5] for f in licenses.findings(m, " ".join(sorted(MIT.split()))))
    long = "\n".join(prose(100 + i, 12) for i in range(3000)) + "\n" + BSD
    assert [(f[0], f[2], f[5]) for f in licenses.findings(m, long)] == [(3000, "bsd", True)]


@pytest.fixture(scope="module")
def vocabulary():
    return pieces.Vocabulary.read()


def all_paths(v, word):
    edges, _ = v.lattice(word)

    def go(z):
        return [(0.0, ())] if z == 0 else [(s + t, h + own) for a, t, own in edges[z] for s, h in go(a)]

    return sorted(go(len(word)), key=lambda x: -x[0])


def test_n_best_against_all_paths(vocabulary):
    for w in ("▁hello", "strange", "▁▁x", "ñççé", "▁thing", "日本", "€▁"):
        want, got = all_paths(vocabulary, w), vocabulary.n_best(w, 6)
        assert [s for s, _ in got] == pytest.approx([s for s, _ in want[:6]]) and len({i for _, i in got}) == len(got)
        score, ids, gap = vocabulary.first_and_gap(w)
        assert score == pytest.approx(want[0][0]) and (len(want) < 2 and gap == math.inf or gap == pytest.approx(want[0][0] - want[1][0], abs=1e-9))


def test_texts_against_products_of_words(vocabulary):
    e = pieces.Encoder(vocabulary, 5)
    for t in ("an odd text", "x", "a  b\nc", "one two three four five"):
        lists = [all_paths(vocabulary, w.replace(" ", pieces.SPACE)) for w in pieces.split(t)]
        sums = sorted((sum(s for s, _ in c) for c in itertools.product(*(x[:8] for x in lists))), reverse=True)[:5]
        assert [s for s, _ in e.encode(t)[1]] == pytest.approx(sums)


def test_lattices_of_many_words_agree_with_single_ones(vocabulary):
    e = pieces.Encoder(vocabulary)
    words = {w for i in range(30) for w in pieces.split(prose(i, 60) + " ñé€ ünïcödé 中文字 don't -- 42,000.5 \U0001f600x")}
    e.meet(sorted(words))
    e.learn()
    for w in words:
        k = e.number[w]
        score, ids, gap = vocabulary.first_and_gap(w.replace(" ", pieces.SPACE))
        assert e.score[k] == pytest.approx(score) and e.pool[e.start[k] : e.start[k] + e.size[k]].tolist() == list(ids)
        assert gap == e.gap[k] or e.gap[k] == pytest.approx(gap, abs=1e-9)


def test_round_trips(vocabulary, docs, messy, empty):
    e = pieces.Encoder(vocabulary)
    for t in ("", "a", "\n", "▁", "▁▁a", " ", "  ", "日本語 テキスト", "x" * 300, "e" + "́" * 70, "tab\tand\x00nul", "  \xa0"):
        assert e.decode(e.encode(t)[0]) == t
    rows = pieces.encode(docs).collect()
    assert len(rows) == docs.count() and all(r["decoded"] for r in rows)
    assert all(list(r["scores"]) == sorted(r["scores"], reverse=True) for r in rows)
    out = pieces.encode(messy).collect()
    assert len(out) == messy.count() and all(r["decoded"] for r in out)
    assert pieces.encode(empty).count() == 0
    assert [r["decoded_text"] for r in pieces.decode(pieces.encode(docs).select("doc_id", "ids")).orderBy("doc_id").collect()] == [r["text"] for r in docs.orderBy("doc_id").collect()]


def test_words_are_forgotten_safely(vocabulary, monkeypatch):
    monkeypatch.setattr(pieces, "REMEMBERED", 10)
    e, f = pieces.Encoder(vocabulary), pieces.Encoder(vocabulary)
    for i in range(20):
        t = prose(i, 30)
        assert np.array_equal(e.encode(t)[0], f.encode(t)[0]) and e.decode(e.encode(t)[0]) == t


def test_pipeline_stage_gives_the_n_best_and_decodes(messy, spark):
    import corpus_pipeline

    got = corpus_pipeline.encode(spark, messy, "").collect()
    want = {r["doc_id"]: r for r in pieces.encode(messy.where("doc_id is not null")).collect()}
    assert len(got) == messy.count() and all(r["piece_decoded"] for r in got)
    assert max(len(r["piece_scores"]) for r in got) == pieces.N_BEST
    for r in got:
        if r["doc_id"] is not None:
            w = want[r["doc_id"]]
            assert (r["piece_ids"], r["piece_scores"], r["piece_changes"]) == (w["ids"], w["scores"], w["changes"])
            assert r["piece_score"] == (w["scores"][0] if w["scores"] else 0.0)


def test_pipeline_against_its_parts(spark, sf_dir, docs):
    import collections
    import corpus_pipeline
    from steadyhop.llm import mixing

    from .test_searching import brute_keep, brute_repeats

    read = docs
    out = {}
    for name, stage in corpus_pipeline.STAGES:
        read = stage(spark, read, sf_dir).cache()
        out[name] = read.collect()
        if name != "pieces":
            assert read.columns == docs.columns
    bad = {r["doc_id"] for r in toxicity.scores(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")).where("predicted = 1").collect()}
    assert {r["doc_id"] for r in out["toxicity"]} == {r["doc_id"] for r in docs.collect()} - bad
    kept = {(r["doc_id"], r["text"]) for r in out["toxicity"]}
    assert {(r["doc_id"], r["text"]) for r in out["simhash"]} == brute_keep(sorted(kept))
    again = brute_repeats([(r["doc_id"], r["text"]) for r in out["simhash"]])
    want = {}
    for r in out["simhash"]:
        w = r["text"].encode().split()
        left = [x for i, x in enumerate(w) if i not in again.get((r["doc_id"], r["text"]), ())]
        if left or not w:
            want[r["doc_id"]] = left
    assert {r["doc_id"]: r["text"].encode().split() for r in out["suffixes"]} == want
    assert all(r["n_chars"] == len(r["text"]) for r in out["suffixes"])
    mixed = spark.createDataFrame(out["suffixes"], docs.schema)
    times = {r["doc_id"]: r["epochs"] + (r["part"] > 0) for r in mixing.mix(mixed).collect()}
    assert collections.Counter(r["doc_id"] for r in out["mixing"]) == collections.Counter({k: n for k, n in times.items() if n})
    e = pieces.Encoder(pieces.Vocabulary.read(), 1)
    assert len(out["pieces"]) == len(out["mixing"])
    assert all(e.decode(np.array(r["piece_ids"], np.int64)) == r["text"] for r in out["pieces"])
    assert corpus_pipeline.run(spark, sf_dir).count() == len(out["pieces"])
