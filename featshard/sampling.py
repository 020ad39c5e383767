"""Access to mini-batches: all draws come from one portable hash of (seed, iteration, point)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from featshard.functions.portable import hash32, hash32_duck


def draw_hash(seed: int, t, j, stream: str):
    return hash32(F.concat_ws(":", F.lit(str(seed)), t.cast("string"), j.cast("string"), F.lit(stream)))


def draw_hash_duck(seed: int, t: str, j: str, stream: str) -> str:
    return hash32_duck(f"'{seed}:' || {t}::VARCHAR || ':' || {j}::VARCHAR || ':{stream}'")


def manifest(rows: DataFrame) -> DataFrame:
    return rows.groupBy("block_id").agg(F.count(F.lit(1)).alias("n_rows"))


def points(spark: SparkSession, iterations: int, batch: int) -> DataFrame:
    """(t, point_no) of every draw of every iteration."""
    ids = spark.range(iterations * batch)
    return ids.select((F.floor(F.col("id") / batch) + 1).cast("int").alias("t"), (F.col("id") % batch).cast("int").alias("point_no"))


def two_phase(spark: SparkSession, blocks: DataFrame, iterations: int, batch: int, seed: int, n_blocks: int) -> DataFrame:
    """(t, point_no, block_id, offset): block, then place in it, with replacement. ``blocks`` is the manifest."""
    p = points(spark, iterations, batch).withColumn("block_id", F.pmod(draw_hash(seed, F.col("t"), F.col("point_no"), "block"), F.lit(n_blocks)).cast("int"))
    p = p.join(blocks, "block_id")
    return p.select("t", "point_no", "block_id", F.pmod(draw_hash(seed, F.col("t"), F.col("point_no"), "row"), F.col("n_rows")).cast("int").alias("offset"))


def two_phase_duck(iterations: int, batch: int, seed: int, n_blocks: int) -> str:
    """CTE ``draws`` over ``pts``."""
    return (
        f"sizes AS (SELECT block_id, count(*) AS n_rows FROM pts GROUP BY block_id), "
        f"draws AS MATERIALIZED (SELECT t, p AS point_no, d.block_id, ({draw_hash_duck(seed, 't', 'p', 'row')} % n_rows)::INT AS off FROM "
        f"(SELECT t, p, ({draw_hash_duck(seed, 't', 'p', 'block')} % {n_blocks})::INT AS block_id FROM range(1, {iterations + 1}) a(t), range({batch}) b(p)) d JOIN sizes s ON d.block_id = s.block_id)"
    )


def weighted(spark: SparkSession, blocks: DataFrame, iterations: int, batch: int, seed: int) -> DataFrame:
    """Uniform over rows even when blocks differ in size: a draw among all rows, found in the running
    sums of the manifest (a range join against a few numbers per block)."""
    w = Window.orderBy("block_id").rowsBetween(Window.unboundedPreceding, -1)
    starts = blocks.select("block_id", "n_rows", F.coalesce(F.sum("n_rows").over(w), F.lit(0)).alias("first"))
    total = blocks.agg(F.sum("n_rows").alias("total"))
    p = points(spark, iterations, batch).crossJoin(F.broadcast(total))
    p = p.withColumn("r", F.pmod(draw_hash(seed, F.col("t"), F.col("point_no"), "row"), F.col("total")))
    hit = (F.col("r") >= F.col("first")) & (F.col("r") < F.col("first") + F.col("n_rows"))
    return p.join(F.broadcast(starts), hit).select("t", "point_no", "block_id", (F.col("r") - F.col("first")).cast("int").alias("offset"))


def clustered(spark: SparkSession, blocks: DataFrame, iterations: int, batch: int, seed: int, n_blocks: int, per_batch: int) -> DataFrame:
    """A batch from ``per_batch`` blocks only, for worksets on disk."""
    p = points(spark, iterations, batch).withColumn("c", F.col("point_no") % per_batch)
    p = p.withColumn("block_id", F.pmod(draw_hash(seed, F.col("t"), F.col("c"), "block"), F.lit(n_blocks)).cast("int")).join(blocks, "block_id")
    return p.select("t", "point_no", "block_id", F.pmod(draw_hash(seed, F.col("t"), F.col("point_no"), "row"), F.col("n_rows")).cast("int").alias("offset"))


def row_hash(seed: int, t: int, stream: str):
    return hash32(F.concat_ws(":", F.lit(f"{seed}:{t}"), F.col("block_id").cast("string"), F.col("offset").cast("string"), F.lit(stream)))


def bernoulli(rows: DataFrame, t: int, fraction: float, seed: int) -> DataFrame:
    """One coin per row; a scan of everything."""
    hit = rows.where(row_hash(seed, t, "coin") < int(fraction * 2**32))
    return hit.select(F.lit(t).alias("t"), "block_id", "offset")


def sequential(rows: DataFrame, batch: int, seed: int, epoch: int = 1) -> DataFrame:
    """Batches cut in advance within each block from a shuffled order that changes every epoch."""
    w = Window.partitionBy("block_id").orderBy(row_hash(seed, epoch, "order"), "offset")
    return rows.select("block_id", "offset", F.floor((F.row_number().over(w) - 1) / batch).cast("int").alias("batch_no"))


def per_worker(rows: DataFrame, t: int, workers: int, batch: int, seed: int) -> DataFrame:
    """batch / workers rows of each worker's own (blocks are dealt by number)."""
    owned = rows.withColumn("worker", (F.col("block_id") % workers).cast("int")).withColumn("h", row_hash(seed, t, "own"))
    w = Window.partitionBy("worker").orderBy("h", "block_id", "offset")
    return owned.withColumn("n", F.row_number().over(w)).where(F.col("n") <= batch // workers).select("worker", "block_id", "offset")


def full(rows: DataFrame, iterations: int) -> DataFrame:
    """Every row, in every iteration."""
    numbered = rows.withColumn("point_no", F.col("block_id").cast("bigint") * (1 << 32) + F.col("offset"))
    return numbered.withColumn("t", F.explode(F.sequence(F.lit(1), F.lit(iterations)))).select("t", "point_no", "block_id", "offset")


SAMPLERS = ("two_phase", "weighted", "clustered", "bernoulli", "sequential", "per_worker", "full")


def _numbered(rows: DataFrame) -> DataFrame:
    """Points of each batch numbered from 0."""
    w = Window.partitionBy("t").orderBy("block_id", "offset")
    return rows.select("t", (F.row_number().over(w) - 1).cast("int").alias("point_no"), "block_id", "offset")


def draws(spark: SparkSession, rows: DataFrame, sizes: DataFrame, cfg, n_blocks: int) -> DataFrame:
    """(t, point_no, block_id, offset) of all batches of ``cfg``, by its sampler. rows: block_id, offset;
    sizes: the manifest. Samplers of more or fewer than cfg.batch points number what they drew."""
    if cfg.sampler == "two_phase":
        return two_phase(spark, sizes, cfg.iterations, cfg.batch, cfg.seed, n_blocks)
    if cfg.sampler == "weighted":
        return weighted(spark, sizes, cfg.iterations, cfg.batch, cfg.seed)
    if cfg.sampler == "clustered":
        return clustered(spark, sizes, cfg.iterations, cfg.batch, cfg.seed, n_blocks, cfg.blocks_per_batch)
    each = range(1, cfg.iterations + 1)
    if cfg.sampler == "bernoulli":
        total = sizes.agg(F.sum("n_rows")).first()[0]
        made = [bernoulli(rows, t, cfg.batch / max(1, total), cfg.seed) for t in each]
    elif cfg.sampler == "per_worker":
        made = [per_worker(rows, t, cfg.shards, cfg.batch, cfg.seed).select(F.lit(t).alias("t"), "block_id", "offset") for t in each]
    elif cfg.sampler == "sequential":
        own = max(1, cfg.batch // n_blocks)  # rows of each block in a batch
        per_epoch = -(-int(sizes.agg(F.max("n_rows")).first()[0]) // own)
        made = []
        for epoch in range(1, -(-cfg.iterations // per_epoch) + 1):
            t = F.lit((epoch - 1) * per_epoch + 1) + F.col("batch_no")
            made.append(sequential(rows, own, cfg.seed, epoch).select(t.alias("t"), "block_id", "offset").where(F.col("t") <= cfg.iterations))
    else:
        raise ValueError(f"no such sampler: {cfg.sampler}")
    out = made[0]
    for m in made[1:]:
        out = out.unionByName(m)
    return _numbered(out)


def draws_duck(cfg, n_blocks: int) -> str:
    """CTE ``draws`` over ``pts`` for the Bernoulli and the pre-cut sampler (one epoch)."""
    h = lambda stream, t: hash32_duck(f"'{cfg.seed}:' || {t} || ':' || block_id::VARCHAR || ':' || off::VARCHAR || ':{stream}'")
    if cfg.sampler == "bernoulli":
        rows = f"SELECT t, block_id, off FROM pts, range(1, {cfg.iterations + 1}) a(t) WHERE {h('coin', 't::VARCHAR')} < floor({cfg.batch} / (SELECT count(*) FROM pts)::DOUBLE * 4294967296)"
    else:
        own = max(1, cfg.batch // n_blocks)
        order = h("order", "'1'")
        rows = f"SELECT ((row_number() OVER (PARTITION BY block_id ORDER BY {order}, off) - 1) // {own}) + 1 AS t, block_id, off FROM pts"
    return f"draws AS MATERIALIZED (SELECT t, row_number() OVER (PARTITION BY t ORDER BY block_id, off) - 1 AS point_no, block_id, off FROM ({rows}) WHERE t <= {cfg.iterations})"
