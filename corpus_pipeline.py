"""The corpus pipeline: quality rules, near-dedup, source mixing, packing."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from featshard.llm import mixing, near_dedup, packing, quality
from featshard.llm.common import in_file_order, prepare, stage
from featshard.llm.encoders import vocabulary

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that no quality rule rejects."""
    prepare(spark)
    return quality.apply_cascade(docs, quality.learn_order(docs)).select(*COLUMNS)


def dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near duplicates (five words, 0.8): the smallest id. Where ids repeat or
    are null, rows are told apart by numbers of their own, and the first row of a class stays."""
    prepare(spark)
    docs, key = docs.select(*COLUMNS), "doc_id"
    if docs.groupBy("doc_id").count().where("count > 1 or doc_id is null").limit(1).count():
        docs, key = stage(spark, docs.withColumn("_row", F.monotonically_increasing_id()), "rows"), "_row"
    found = near_dedup.near_duplicates(spark, docs.select(F.col(key).alias("doc_id"), "text"), shingle=5, percent=80, parts=10)
    gone = found.where("not kept").select(F.col("doc_id").alias(key))
    return docs.join(gone, key, "left_anti").select(*COLUMNS)


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str, weights: dict | None = None) -> DataFrame:
    """The documents in the order of the mix, which the files written from the result keep."""
    prepare(spark)
    return mixing.mixed_order(mixing.mix_sources(spark, docs.select(*COLUMNS), weights)).select(*COLUMNS)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of documents with their places in sequences. Sequences are numbered by the place of their
    first piece in the order of the files read, so that reading them by number follows the mix."""
    prepare(spark)
    pieces = packing.token_pieces(in_file_order(docs, "mix_place"), vocabulary("byte_bpe_50k.json"), order="mix_place")
    return packing.number_by(packing.pack(spark, pieces), "mix_place")


STAGES = [("quality rules", quality_stage), ("near dedup", dedup_stage), ("source mixing", mixing_stage), ("packing", packing_stage)]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (_, step) in enumerate(STAGES):
        docs = step(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = stage(spark, docs, f"pipeline{i}")
    return docs
