"""The registered queries of the text operators, each over its whole table with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from itemset_engine.llm import bpe, classifier, common, line_dedup, mixing, order_minhash, quality, repair, sharding, simhash, substring_dedup
from itemset_engine.plans import storage


def op1_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encode_documents(common.documents(spark, sf_dir), bpe.word_bpe_path(), ("n_tokens", "ids_sha256", "decoded_sha256"))


def op2_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(common.documents(spark, sf_dir), size=4, most=4)
    return found.select("doc_id", simhash.fingerprint_text("fp").alias("fingerprint"), "component_id")


def op3_repair(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = storage.new_path(spark, "repair-shards")
    repair.write_shards(common.documents(spark, sf_dir), bpe.word_bpe_path(), path)
    return repair.read_documents(spark, path)


def op4_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.judge(common.documents(spark, sf_dir))


def op5_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.line_report(common.documents(spark, sf_dir))


def op5_single_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.line_report(common.documents(spark, sf_dir), alone=line_dedup.ALONE)


def op6_order_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return order_minhash.edited_fingerprints(common.documents(spark, sf_dir))


def op7_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = substring_dedup.repeated_runs(common.documents(spark, sf_dir))
    return found.select("doc_id", "n_runs", "repeated_bytes", "removed_bytes", "first_doc_ids")


def op8_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(common.documents(spark, sf_dir)).select("doc_id", "size", "source_size", "target", "taken", "source", "copies")


def op9_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shard_documents(common.documents(spark, sf_dir))


def op10_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    found = classifier.classify(common.documents(spark, sf_dir), labels, [F.col("doc_id")], F.col("source"), F.col("lang"))
    return found.select("doc_id", "host", "path", "evidence", "host_posterior", "path_posterior", "final", "kept")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (op1_bpe, op2_simhash, op3_repair, op4_quality, op5_lines, op5_single_lines, op6_order_minhash, op7_substrings, op8_mix, op9_shards, op10_classifier)
}
ORACLES: dict[str, str] = {"op5_lines": line_dedup.ORACLE_SQL, "op5_single_lines": line_dedup.ALONE_SQL}
