"""One batch gradient in either order of summation."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from featshard.models.specs import ModelSpec


def horizontal(batch: DataFrame, model: DataFrame, spec: ModelSpec) -> DataFrame:
    """Row by row: whole dots in each row's partition, then sums over rows by feature (that exchange grows
    with the model). batch: point_no, feature_id, x, y; result: feature_id, g0.. (sums over the batch)."""
    rows = batch.repartition("point_no")
    stats = rows.join(model, "feature_id").groupBy("point_no").agg(F.first("y").alias("y"), *[F.expr(e).alias(f"s{u}") for u, e in enumerate(spec.partial)])
    return _gradient(rows, model, stats, spec, ["feature_id"])


def vertical(batch: DataFrame, model: DataFrame, spec: ModelSpec) -> DataFrame:
    """Feature by feature: partial dots in each shard, sums of statistics by point (that exchange grows
    with the batch), sums of features inside the shard. batch and model also have part_id."""
    keys = ["part_id", "feature_id"]
    stats = batch.join(model, keys).groupBy("point_no").agg(F.first("y").alias("y"), *[F.expr(e).alias(f"s{u}") for u, e in enumerate(spec.partial)])
    return _gradient(batch, model, stats, spec, keys).drop("part_id")


def _gradient(batch: DataFrame, model: DataFrame, stats: DataFrame, spec: ModelSpec, keys: list[str]) -> DataFrame:
    coef = stats.select("point_no", *[F.expr(e).alias(f"c{i}") for i, e in enumerate(spec.coefs)])
    sums = batch.join(F.broadcast(coef), "point_no").groupBy(*keys).agg(*[F.expr(e).alias(f"g{i}") for i, e in enumerate(spec.sums)])
    joined = sums.join(model, keys)
    # results get names of their own first: a gradient may use several sums
    return joined.select(*keys, *[F.expr(g).alias(f"r{u}") for u, g in enumerate(spec.grads)]).withColumnsRenamed({f"r{u}": f"g{u}" for u in range(spec.units)})
