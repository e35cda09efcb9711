"""The corpus pipeline: stages over ``documents``, each written as Parquet and read again.

All stages but the last keep the columns of ``documents``: toxic documents go; of each group of equal or similar texts (Jaccard
similarity of five-word shingles of 0.8 or more) one stays; repeated passages of 50 words or more stay at their first place only;
sources are mixed to target weights, rows of the mix that it takes twice standing twice; and texts are encoded into the pieces
of a vocabulary, added as ``piece_ids`` and ``piece_score``, with the N best segmentations (``piece_scores``, ``piece_changes``)
and whether the ids decode to the text (``piece_decoded``).
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from steadyhop.llm import mixing, pieces, repeats, simhash, toxicity
from steadyhop.llm.common import stored, table

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return toxicity.clean(docs, table(spark, sf_dir, "labels"))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash.one_of_each(docs)


def cut_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return repeats.without_repeats(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mixed(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pieces.with_ids(docs)


STAGES: list[tuple[str, Stage]] = [
    ("toxicity", drop_toxic), ("simhash", drop_near_duplicates), ("suffixes", cut_repeats), ("mixing", mix_sources), ("pieces", encode),
]
#: SQL can't express the trained and searching stages; tests/llm/test_models.py checks the stages against brute-force versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = stored(stage(spark, docs, sf_dir), name)
    return docs
