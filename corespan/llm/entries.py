"""Queries of this package for ``__spark_entry__``: one a operator, over whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import langid, mixing, neighbours, overlap, packing, private, quality, repeats, topk


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeats.strip_byte_repeats(table(spark, sf_dir, "documents")).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")


def op2_compression_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op3_weak_supervision_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return private.find(table(spark, sf_dir, "documents"))


def op4_norm_bucketed_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = topk.integer_vectors(table(spark, sf_dir, "embeddings"))
    return topk.top_products(vectors, vectors.where("id % 50 = 0"), 5)


def op5_descent_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neighbours.approximate_neighbours(table(spark, sf_dir, "embeddings"))


def op6_suffix_tree_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeats.strip_word_repeats(table(spark, sf_dir, "documents")).select("doc_id", "n_words", "n_removed", "kept_sha256")


def op7_divide_skip_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return overlap.components(table(spark, sf_dir, "documents"), 4, 85)


def op8_sum_of_squares_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"))


def op9_output_code_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.identify(table(spark, sf_dir, "documents"))


def op10_pfair_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents").select("doc_id", "source"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {k: f for k, f in globals().items() if k.startswith("op") and callable(f)}


def oracle_sql() -> dict[str, str]:
    return {"op4_norm_bucketed_topk": topk.ORACLE, "op10_pfair_mixing": mixing.ORACLE}
