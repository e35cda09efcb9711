import random

import pytest

COLUMNS = "doc_id long, text string, lang string, source string, n_chars long, size long, shard int, fp long, node long, score double, label string"


def prose(seed: int, n: int) -> str:
    r = random.Random(seed)
    return " ".join("".join(r.choice(("ka", "lo", "mi", "ver", "tu", "pa", "sen", "dor")) for _ in range(r.randint(1, 4))) for _ in range(n))


@pytest.fixture(scope="session")
def messy(spark):
    """Nulls in every column, empty and very long texts, ties, repeated rows, and columns that clash with the operators' own."""
    long_ = prose(1, 4000)
    rows = [
        (1, prose(2, 120)), (2, prose(2, 120)), (2, prose(2, 120)), (3, None), (4, ""), (5, " \t\n "), (None, "a b c"), (None, None), (6, long_), (7, "▁ 😀 é́ x\x00y"),
        (8, prose(3, 70) + "\n" + prose(4, 60)), (9, prose(4, 60) + " end"), (10, "one"), (11, "one two three four"),
    ]
    return spark.createDataFrame([(k, t, None if i % 3 else "en", None if i % 4 == 0 else f"s{i % 2}", None, i, i, i, i, 0.5, "x") for i, (k, t) in enumerate(rows)], COLUMNS)


@pytest.fixture(scope="session")
def empty(messy):
    return messy.limit(0)


@pytest.fixture(scope="session")
def docs(spark, sf_dir):
    return spark.read.parquet(f"{sf_dir}/documents.parquet").cache()


@pytest.fixture(scope="session")
def texts(docs):
    return {r["doc_id"]: r["text"] for r in docs.collect()}


@pytest.fixture(scope="session")
def labels(spark, sf_dir):
    return spark.read.parquet(f"{sf_dir}/labels.parquet")
