"""From documents to packed sequences, in five stages.

Each stage gets what the one before kept, written as Parquet and read again.  Every stage
gives an empty table for an empty one."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import MapType, VariantType

from corespan.llm import mixing, overlap, packing, private, quality
from corespan.llm.scratch import free_name, stored

#: Near duplicates share this many words a shingle, and this percentage of their shingles.
SHINGLE_WORDS, SIMILAR_PERCENT = 5, 80


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the compression classifier predicts to be good.  Null texts count as
    empty ones, and the score decides on those, too; very long texts are read whole; repeated
    rows stay or go together; further columns come along, whatever their names."""
    return quality.good_only(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each component of similar documents the one with the smallest doc_id.  Of rows equal
    in doc_id and text, the one whose other columns sort first.  Null, empty and blank texts
    are similar to none.  Documents without an id can't be told apart by it, and all stay."""
    found = overlap.components(docs, SHINGLE_WORDS, SIMILAR_PERCENT)
    kept = found.where("doc_id = component_id").select("doc_id").distinct()
    place = free_name(docs.columns, "place")
    others = [F.col(f"`{f.name}`") for f in docs.schema if f.name not in ("doc_id", "text") and not isinstance(f.dataType, MapType | VariantType)]
    named = docs.where("doc_id is not null").join(kept, "doc_id", "left_semi")
    named = named.withColumn(place, F.row_number().over(Window.partitionBy("doc_id", "text").orderBy(*others or [F.lit(0)]))).where(F.col(place) == 1).drop(place)
    return named.unionAll(docs.where("doc_id is null"))


def private_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, personal data in their texts replaced by its kind.  Null and empty texts
    stay as they are; very long ones are read whole; repeated rows get equal texts."""
    return private.mask(docs)


def source_mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, in the order of the mixture: the files hold consecutive stretches.  A
    null source is a source; ties and repeated rows go one after the other; further columns
    come along, whatever their names."""
    return mixing.ordered(docs)


def sequence_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the documents in sequences of 2048 tokens, each packer's in mixture order.
    Null and empty texts are an end mark alone; longer ones than a sequence are cut; repeated
    rows are packed each."""
    return packing.pack(docs, by_file_order=True)


STAGES = [
    ("quality_classifier", quality_classifier),
    ("near_duplicates", near_duplicates),
    ("private_data", private_data),
    ("source_mixing", source_mixing),
    ("sequence_packing", sequence_packing),
]

#: Compression and tokenisers are beyond SQL; tests compare with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
