"""The registered queries of the training-data operators, with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import decontam, hmm, host_reputation, jaccard_trie, lengths, mixing, oracle_sql, pu_quality, robust_rules, secret_scan, token_store


def tokenizer_path() -> str:
    from sample_upkeep import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix_plan(table(spark, sf_dir, "documents"), weights=(3, 1, 2), share=1.5, cap=2.0)


def op2_pu_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pu_quality.score_documents(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), folds=5, threshold=0.3)


def op3_token_planes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_store.read_shards(token_store.token_files(table(spark, sf_dir, "documents"), tokenizer_path(), end=0))


def op4_jaccard_trie(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_trie.jaccard_components(table(spark, sf_dir, "documents"), n=4, percent=85)


def op5_benchmark_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"), size=10)


def op6_robust_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return robust_rules.judge(table(spark, sf_dir, "documents"))


def op8_host_reputation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return host_reputation.judge_urls(table(spark, sf_dir, "pages"), table(spark, sf_dir, "labels"))


def op7_length_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lengths.suffix_sums(lengths.length_histogram(table(spark, sf_dir, "documents"), tokenizer_path()))


def op9_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_scan.scan_secrets(table(spark, sf_dir, "documents"))


def op10_hidden_markov(spark: SparkSession, sf_dir: str) -> DataFrame:
    return hmm.score_documents(table(spark, sf_dir, "documents"), folds=5, fold=1)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (op1_source_mix, op2_pu_quality, op3_token_planes, op4_jaccard_trie, op5_benchmark_windows, op6_robust_rules, op7_length_histogram, op8_host_reputation, op9_secret_scan, op10_hidden_markov)
}
ORACLES: dict[str, str] = {
    "op1_source_mix": mixing.ORACLE,
    "op4_jaccard_trie": oracle_sql.JACCARD,
    "op5_benchmark_windows": oracle_sql.WINDOWS,
    "op8_host_reputation": host_reputation.ORACLE,
}
