"""The opN_ queries: each applies one operator, with production parameters, to its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

Query = Callable[[SparkSession, str], DataFrame]
VOCABULARY = "word_bpe_49k.json"


def vocabulary_path(name: str = VOCABULARY) -> str:
    from cellbound import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    from cellbound.llm import langid

    return langid.language_table(read(spark, sf_dir, "documents").select("doc_id", "text", "lang"))


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from cellbound.llm import toxicity

    return toxicity.toxicity_table(read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels"))


def op3_embedding_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from cellbound.llm import pivots

    return pivots.near_duplicate_table(read(spark, sf_dir, "embeddings"))


def op4_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from cellbound.llm import bpe

    return bpe.token_counts(read(spark, sf_dir, "documents").select("doc_id", "text"), vocabulary_path(), keep_text=False)


def op5_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from cellbound.llm import packing

    return packing.pack(read(spark, sf_dir, "documents"), vocabulary_path())


def op5_instruction_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from cellbound.llm import packing

    return packing.pack_turns(read(spark, sf_dir, "conversations"), vocabulary_path())


def op6_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from cellbound.llm import jaccard

    return jaccard.component_table(read(spark, sf_dir, "documents"))


def op7_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from cellbound.llm import decontaminate

    return decontaminate.leak_table(read(spark, sf_dir, "documents"), read(spark, sf_dir, "benchmark"))


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from cellbound.llm import quality

    return quality.quality_table(read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels"))


def op9_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    from cellbound.llm import sharding

    return sharding.shard_by_bytes(read(spark, sf_dir, "documents"))


def op10_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from cellbound.llm import linededup

    return linededup.line_table(read(spark, sf_dir, "documents"))


def queries() -> dict[str, Query]:
    found = [op1_language_id, op2_toxicity, op3_embedding_near_dedup, op4_token_counts, op5_packing, op5_instruction_packing, op6_ngram_jaccard_join, op7_benchmark_decontamination, op8_quality, op9_sharding, op10_line_dedup]
    return {f.__name__: f for f in found}


def oracle_sql() -> dict[str, str]:
    from cellbound.llm import linededup

    return {"op10_line_dedup": linededup.LINE_SQL}
