"""A training corpus from ``documents``: rules, near duplicates, benchmark leaks, mix, token ids."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from sample_upkeep.llm import decontam, jaccard_trie, mixing, robust_rules, token_store
from sample_upkeep.llm.common import stage_table
from sample_upkeep.llm.queries import table, tokenizer_path


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that fail the base rules or are outliers of their language and source go."""
    return robust_rules.keep_documents(docs)


def ngram_jaccard(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents linked by five-word shingles at 0.8 or more, the one of the smallest id stays."""
    return jaccard_trie.one_of_each(docs, n=5, percent=80)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold ten words in a row of a benchmark item go."""
    return decontam.decontaminate(docs, table(spark, sf_dir, "benchmark"), size=10, remove="documents")


def source_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources by weights 3, 1, 2 in turn, 150 % of all words, none above twice its size."""
    return mixing.mix_sources(docs, weights=(3, 1, 2), share=1.5, cap=2.0)


def token_planes(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token-id shards, read back: doc_id, start, n_tokens, ids_crc32."""
    return token_store.read_shards(token_store.token_files(docs, tokenizer_path(), end=0))


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality_rules", quality_rules),
    ("ngram_jaccard", ngram_jaccard),
    ("decontamination", decontamination),
    ("source_mix", source_mix),
    ("token_planes", token_planes),
]

#: SQL has no tokenizer; the run is tested against a brute-force version instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = stage_table(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
