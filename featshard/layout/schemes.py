"""Which shard a feature belongs to."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from featshard.functions.portable import hash32


def part_of(feature: str, shards: int, scheme: str = "round_robin", m: int | None = None) -> Column:
    """round_robin: id mod K; hash: portable hash mod K; range: K equal intervals of [0, m)."""
    f = F.col(feature)
    if scheme == "round_robin":
        return F.pmod(f, F.lit(shards)).cast("int")
    if scheme == "hash":
        return F.pmod(hash32(f.cast("string")), F.lit(shards)).cast("int")
    if scheme == "range":
        if m is None:
            raise ValueError("the range scheme needs the number of features")
        return F.least(F.floor(f / F.lit(-(-m // shards))), F.lit(shards - 1)).cast("int")
    raise ValueError(f"no such scheme: {scheme}")


def balanced_parts(cells: DataFrame, shards: int, heavy: int = 256) -> DataFrame:
    """(feature_id, part_id) of the ``heavy`` most frequent features, packed greedily onto the shard with
    the least cells so far; every other feature goes by hash. Only ``heavy`` counts reach the driver."""
    top = cells.groupBy("feature_id").count().orderBy(F.desc("count"), "feature_id").limit(heavy).collect()
    load, out = [0] * shards, []
    for r in top:
        k = min(range(shards), key=lambda i: (load[i], i))
        load[k] += r["count"]
        out.append((r["feature_id"], k))
    return cells.sparkSession.createDataFrame(out, "feature_id bigint, part_id int")


def assign_balanced(cells: DataFrame, shards: int, heavy: int = 256) -> DataFrame:
    top = F.broadcast(balanced_parts(cells, shards, heavy))
    return cells.join(top, "feature_id", "left").withColumn("part_id", F.coalesce("part_id", part_of("feature_id", shards, "hash")))


def with_part(cells: DataFrame, shards: int, scheme: str = "round_robin", m: int | None = None) -> DataFrame:
    """``cells`` with part_id by any scheme."""
    if scheme == "balanced":
        return assign_balanced(cells, shards)
    return cells.withColumn("part_id", part_of("feature_id", shards, scheme, m))
