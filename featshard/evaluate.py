"""Measures of predictions: frames with label y (+1/-1) and margin s."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from featshard.functions.portable import softplus


def accuracy(scored: DataFrame) -> DataFrame:
    return scored.agg(F.round(F.avg(F.when(F.col("s") * F.col("y") > 0, 1.0).otherwise(0.0)), 6).alias("accuracy"))


def log_loss(scored: DataFrame) -> DataFrame:
    return scored.agg(F.expr(f"round(avg({softplus('(-y * s)')}), 6)").alias("log_loss"))


def rmse(scored: DataFrame) -> DataFrame:
    return scored.agg(F.round(F.sqrt(F.avg((F.col("s") - F.col("y")) ** 2)), 6).alias("rmse"))


def confusion(scored: DataFrame) -> DataFrame:
    p = F.when(F.col("s") > 0, 1).otherwise(-1)
    return scored.groupBy(F.col("y").cast("int").alias("actual"), p.alias("predicted")).agg(F.count(F.lit(1)).alias("n"))


def auc(scored: DataFrame) -> DataFrame:
    """By ranks, ties at their mean rank: margins are grouped first, so the ordered window runs over distinct
    margins with their counts."""
    by = scored.groupBy(F.round("s", 9).alias("s")).agg(F.count(F.lit(1)).alias("n"), F.sum(F.when(F.col("y") > 0, 1).otherwise(0)).alias("p"))
    w = Window.orderBy("s").rowsBetween(Window.unboundedPreceding, -1)
    ranked = by.withColumn("r", F.coalesce(F.sum("n").over(w), F.lit(0)) + (F.col("n") + 1) / 2)
    t = ranked.agg(F.sum(F.col("r") * F.col("p")).alias("rs"), F.sum("p").alias("p"), F.sum("n").alias("n"))
    return t.select(F.round((F.col("rs") - F.col("p") * (F.col("p") + 1) / 2) / (F.col("p") * (F.col("n") - F.col("p"))), 6).alias("auc"))


def calibration(scored: DataFrame, bins: int = 10) -> DataFrame:
    """(bin, n, mean_probability, share_positive) by equal intervals of probability."""
    p = F.lit(1.0) / (F.lit(1.0) + F.exp(-F.col("s")))
    b = F.least(F.floor(p * bins), F.lit(bins - 1)).cast("int")
    return scored.groupBy(b.alias("bin")).agg(
        F.count(F.lit(1)).alias("n"), F.round(F.avg(p), 6).alias("mean_probability"), F.round(F.avg(F.when(F.col("y") > 0, 1.0).otherwise(0.0)), 6).alias("share_positive")
    )
