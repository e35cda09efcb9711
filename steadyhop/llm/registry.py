"""The queries of this subpackage, by the name under which they are registered, and their SQL where SQL expresses them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import fingerprints, licenses, mixing, pieces, quality, repeats, sharding, simhash, toxicity, warc
from .common import table

Query = Callable[[SparkSession, str], DataFrame]


def op1_weighted_hash_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shard(table(spark, sf_dir, "documents"), 40)


def op2_simhash_variants(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.report(table(spark, sf_dir, "documents"))


def op3_sparse_suffix_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeats.spans(table(spark, sf_dir, "documents"))


def op4_warc_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder, index = warc.write_archives(table(spark, sf_dir, "pages"))
    return warc.read_records(folder, index, payloads=False).drop("payload", "url")


def op5_toxicity_string_kernel(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.scores(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op6_imatch_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.report(table(spark, sf_dir, "documents"))


def op7_risk_controlled_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = quality.judge(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    return judged.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op8_licence_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan(table(spark, sf_dir, "documents"))


def op9_nbest_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = pieces.encode(table(spark, sf_dir, "documents"))
    return found.select(
        "doc_id", F.size("ids").cast("long").alias("n_pieces"), F.xxhash64("ids").alias("ids_hash"), "scores",
        F.transform("changes", lambda c: F.size(c)).alias("n_changes"), "decoded",
    )


def op10_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


QUERIES: dict[str, Query] = {f.__name__: f for f in (op1_weighted_hash_tree, op2_simhash_variants, op3_sparse_suffix_repeats, op4_warc_index, op5_toxicity_string_kernel, op6_imatch_fingerprints, op7_risk_controlled_rules, op8_licence_classifier, op9_nbest_pieces, op10_source_mix)}
ORACLES: dict[str, str] = {"op4_warc_index": warc.SQL, "op10_source_mix": mixing.SQL}
