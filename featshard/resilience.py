"""Redundant computation against stragglers, and recovery of lost shards."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from featshard.sampling import draw_hash


def plan_backup(spark: SparkSession, workers: int, backups: int) -> DataFrame:
    """(worker_id, group_id, part_id): groups of backups + 1 workers that all hold the group's shards."""
    if workers % (backups + 1):
        raise ValueError("backups + 1 must divide the number of workers")
    size = F.lit(backups + 1)
    w = spark.range(workers).select(F.col("id").cast("int").alias("worker_id"), F.floor(F.col("id") / size).cast("int").alias("group_id"))
    return w.withColumn("part_id", F.explode(F.sequence(F.col("group_id") * size, F.col("group_id") * size + backups))).withColumn("part_id", F.col("part_id").cast("int"))


def worker_stats(stats: DataFrame, placement: DataFrame) -> DataFrame:
    """(worker_id, group_id, point_no, s0..): each worker's sums over its shards. stats: part_id, point_no, s0..
    and perhaps y."""
    held = stats.join(F.broadcast(placement), "part_id")
    return held.groupBy("worker_id", "group_id", "point_no").agg(*_summed(stats))


def _summed(stats: DataFrame) -> list:
    kept = [F.first("y").alias("y")] if "y" in stats.columns else []
    return kept + [F.sum(c).alias(c) for c in stats.columns if c[0] == "s" and c[1:].isdigit()]


def recover_stats(replies: DataFrame, finish: DataFrame, groups: int) -> DataFrame:
    """(point_no, s0) from the first reply of every group. finish: worker_id, finish_time of the workers
    that replied. Raises if a group has no reply."""
    answered = replies.join(F.broadcast(finish), "worker_id")
    if answered.select("group_id").distinct().count() < groups:
        raise RuntimeError("a whole group has not replied: its shards' statistics cannot be recovered")
    first = answered.select("group_id", "worker_id", "finish_time").distinct()
    w = Window.partitionBy("group_id").orderBy("finish_time", "worker_id")
    first = first.withColumn("n", F.row_number().over(w)).where("n = 1").select("group_id", "worker_id")
    return answered.join(F.broadcast(first), ["group_id", "worker_id"]).groupBy("point_no").agg(*_summed(replies))


def backup_cost(spark: SparkSession, backups: int = 4) -> DataFrame:
    """(backups, memory_factor, compute_factor, traffic_factor)."""
    return spark.range(backups + 1).select(F.col("id").cast("int").alias("backups"), *[(F.col("id") + 1).cast("int").alias(c) for c in ("memory_factor", "compute_factor")], F.lit(1).alias("traffic_factor"))


def simulate_stragglers(spark: SparkSession, workers: int, iterations: int, levels: tuple[int, ...] = (0, 1, 5), seed: int = 7) -> DataFrame:
    """(level, without_backup, with_backup): mean time of an iteration, a normal worker taking 1. In each
    iteration one worker, drawn by hash, takes 1 + level. Without backup all must end; with one backup
    a pair's faster member is enough."""
    at = spark.range(iterations).select((F.col("id") + 1).cast("int").alias("t"))
    slow = at.withColumn("slow", F.pmod(draw_hash(seed, F.col("t"), F.lit(0), "straggler"), F.lit(workers)))
    each = slow.crossJoin(spark.range(workers).withColumnRenamed("id", "w")).withColumn("level", F.explode(F.array(*[F.lit(x) for x in levels])))
    each = each.withColumn("time", F.lit(1.0) + F.when(F.col("w") == F.col("slow"), F.col("level")).otherwise(0))
    pairs = each.groupBy("level", "t", F.floor(F.col("w") / 2).alias("g")).agg(F.max("time").alias("all"), F.min("time").alias("one"))
    steps = pairs.groupBy("level", "t").agg(F.max("all").alias("a"), F.max("one").alias("b"))
    return steps.groupBy("level").agg(F.round(F.avg("a"), 6).alias("without_backup"), F.round(F.avg("b"), 6).alias("with_backup"))


def lose_shard(model: DataFrame, part_id: int, fill: float | str = 0.0, seed: int = 7) -> DataFrame:
    """The model after the worker of ``part_id`` was lost and its shard restarted at ``fill``, or at small
    values drawn by hash ('random': from -0.01 to 0.01)."""
    if fill == "random":
        value = lambda c: (F.pmod(F.xxhash64(F.lit(seed), F.lit(c), "feature_id"), F.lit(2001)) - 1000) / F.lit(1e5)
        return model.select(*[c if c in ("part_id", "feature_id") else F.when(F.col("part_id") == part_id, value(c) if c[0] == "w" else F.lit(0.0)).otherwise(F.col(c)).alias(c) for c in model.columns])
    return model.select(*[F.when(F.col("part_id") == part_id, F.lit(fill)).otherwise(F.col(c)).alias(c) if c not in ("part_id", "feature_id") else F.col(c) for c in model.columns])


def fail_first_attempts(df: DataFrame) -> DataFrame:
    """``df``, each of whose tasks fails when first tried: Spark runs them again (needs a master that allows
    retries, such as local[2, 3])."""

    def run(batches):
        from pyspark import TaskContext

        if TaskContext.get().attemptNumber() == 0:
            raise RuntimeError("injected failure")
        yield from batches

    return df.mapInArrow(run, df.schema)
