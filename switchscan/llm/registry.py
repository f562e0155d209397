"""The queries of the training-data operators."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from switchscan.llm import decontaminate, embeddings, jaccard, mixing
from switchscan.llm.embeddings import near_duplicates
from switchscan.llm.jaccard import jaccard_groups
from switchscan.llm.language import identify_languages
from switchscan.llm.lines import dedup_lines
from switchscan.llm.mixing import mix_sources
from switchscan.llm.pii import find_personal_data
from switchscan.llm.quality import classify_quality
from switchscan.llm.sharding import shard_rows
from switchscan.llm.storage import table
from switchscan.llm.tokens import tokenize_corpus

TOKENIZER = "word_bpe_49k.json"


def op1_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = mix_sources(table(spark, sf_dir, "documents"))
    return mixed.select("doc_id", "size", "source_size", F.round("target", 4).alias("target"), "taken")


def op2_prefix_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontaminate.find_contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.drop("text_hash")


def op3_segment_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup_lines(table(spark, sf_dir, "documents"))


def op4_pstable_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "embeddings"))


def op5_token_planes(spark: SparkSession, sf_dir: str) -> DataFrame:
    from switchscan import _tokenizer_assets

    return tokenize_corpus(table(spark, sf_dir, "documents"), _tokenizer_assets.path(TOKENIZER))


def op6_trie_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_groups(table(spark, sf_dir, "documents"))


def op7_language_families(spark: SparkSession, sf_dir: str) -> DataFrame:
    return identify_languages(table(spark, sf_dir, "documents"))


def op8_histogram_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shard_rows(table(spark, sf_dir, "documents"))


def op9_quality_nbsvm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classify_quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op10_disclosing_terms(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find_personal_data(table(spark, sf_dir, "documents")).drop("found", "text_hash")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_mix_sources, op2_prefix_decontamination, op3_segment_lines, op4_pstable_vectors, op5_token_planes, op6_trie_jaccard, op7_language_families, op8_histogram_sharding, op9_quality_nbsvm, op10_disclosing_terms)}


def oracle_sql() -> dict[str, str]:
    return {"op1_mix_sources": mixing.ORACLE, "op2_prefix_decontamination": decontaminate.ORACLE, "op4_pstable_vectors": embeddings.ORACLE, "op6_trie_jaccard": jaccard.ORACLE}
