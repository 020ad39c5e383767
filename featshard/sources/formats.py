"""Text and model files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def write_libsvm(points: DataFrame, path: str) -> None:
    """points: y, feats array<struct<feature_id, x>>; ids are written from 1, in order."""
    pairs = F.transform(F.array_sort("feats"), lambda f: F.concat_ws(":", (f["feature_id"] + 1).cast("string"), f["x"].cast("string")))
    points.select(F.concat_ws(" ", F.col("y").cast("string"), F.array_join(pairs, " ")).alias("value")).write.text(path)


def read_libsvm(spark: SparkSession, path: str) -> DataFrame:
    """y, feats array<struct<feature_id, x>>; blank lines are skipped, comments after # dropped."""
    line = F.trim(F.regexp_replace("value", "#.*$", ""))
    parts = spark.read.text(path).select(F.split(line, r"\s+").alias("p")).where("p[0] <> ''")

    def pair(t):
        kv = F.split(t, ":")
        return F.struct((F.get(kv, F.lit(0)).cast("bigint") - 1).alias("feature_id"), F.get(kv, F.lit(1)).cast("double").alias("x"))

    return parts.select(F.get("p", F.lit(0)).cast("double").alias("y"), F.transform(F.slice("p", F.lit(2), F.size("p")), pair).alias("feats"))


def save_model(model: DataFrame, path: str) -> None:
    """A folder per shard, so that a worker reads its own slice."""
    model.write.partitionBy("part_id").parquet(path)


def load_model(spark: SparkSession, path: str, units: int) -> DataFrame:
    return spark.read.schema("feature_id bigint, " + ", ".join(f"w{u} double" for u in range(units)) + ", part_id int").parquet(path)
