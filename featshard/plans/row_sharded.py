"""Row-sharded SGD, the baselines: rows are dealt to workers, and the model (or the part of it that a
batch needs) travels to them and gradients travel back.

exchange 'master': one model table, broadcast whole while it is under ``broadcast_rows`` (beyond that it is
joined by shuffle). 'dense_pull': the model is cut over servers and all of it is pulled. 'sparse_pull': only
the features of the batch are pulled. All three take the same steps as the feature-sharded plan.
'average': workers take steps of their own on their own rows and average their models."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from featshard.models.specs import ModelSpec
from featshard.plans.feature_sharded import drawn_cells, updated
from featshard.session import checkpointed
from featshard.sources.fixtures import Fixture
from featshard.updaters import TrainConfig

EXCHANGES = ("master", "dense_pull", "sparse_pull")


def batch_rows(spark: SparkSession, fx: Fixture, cfg: TrainConfig) -> DataFrame:
    """(worker, t, point_no, feature_id, x, y): the batches' cells, each row on the worker of its block."""
    hit = drawn_cells(spark, fx, cfg).select((F.col("block_id") % cfg.shards).cast("int").alias("worker"), "t", "point_no", "feature_id", "x", "y")
    return hit.repartition(cfg.shards, "worker")


def _initial(rows: DataFrame, spec: ModelSpec, cfg: TrainConfig, keys: list[str]) -> DataFrame:
    cols = [F.expr(e).alias(f"w{u}") for u, e in enumerate(spec.init_sql)]
    state = [F.lit(0.0).alias(f"{s}{u}") for s in cfg.updater.state for u in range(spec.units)]
    return rows.select(*keys).distinct().select(*keys, *cols, *state)


def pulled(model: DataFrame, batch: DataFrame, exchange: str, broadcast_rows: int) -> DataFrame:
    """What the workers get of the model for one batch."""
    weights = model.select("feature_id", *[c for c in model.columns if c.startswith("w")])
    if exchange == "sparse_pull":
        return weights.join(batch.select("feature_id").distinct(), "feature_id", "left_semi")
    if exchange == "master" and model.count() <= broadcast_rows:
        return F.broadcast(weights)
    return weights


def train(spark: SparkSession, fx: Fixture, spec: ModelSpec, cfg: TrainConfig, exchange: str = "master", broadcast_rows: int = 1_000_000, seconds: list[float] | None = None) -> DataFrame:
    """(feature_id, w0..) after all iterations, for the features that any batch touched. Each iteration's seconds
    are added to ``seconds``."""
    if exchange not in EXCHANGES:
        raise ValueError(f"no such exchange: {exchange}")
    rows = batch_rows(spark, fx, cfg).persist()
    try:
        model = checkpointed(_initial(rows, spec, cfg, ["feature_id"]))
        points = cfg.batch if cfg.sampler != "full" else fx.rows.count()
        for t in range(1, cfg.iterations + 1):
            start = time.perf_counter()
            batch = rows.where(F.col("t") == t)
            local = pulled(model, batch, exchange, broadcast_rows)
            stats = batch.join(local, "feature_id").groupBy("point_no").agg(F.first("y").alias("y"), *[F.expr(e).alias(f"s{u}") for u, e in enumerate(spec.partial)])
            model = checkpointed(updated(model, batch, stats, spec, cfg, t, points, ["feature_id"]))
            if seconds is not None:
                seconds.append(time.perf_counter() - start)
        return model
    finally:
        rows.unpersist()


def train_average(spark: SparkSession, fx: Fixture, spec: ModelSpec, cfg: TrainConfig, rounds: int = 1, local_steps: int = 2) -> DataFrame:
    """Model averaging. In each round worker k takes ``local_steps`` steps on its own part of the batches; a
    worker's step is the mean over its own points. The models are then averaged by feature (one
    exchange: the reduce-scatter), and every worker starts from the average (the all-gather)."""
    if rounds * local_steps > cfg.iterations:
        raise ValueError("needs a drawn batch for every local step")
    rows = batch_rows(spark, fx, cfg).persist()
    keys = ["worker", "feature_id"]
    try:
        places = checkpointed(rows.select(*keys).distinct())
        average = _initial(rows, spec, cfg, ["feature_id"])
        t = 0
        for _ in range(rounds):
            model = checkpointed(places.join(average, "feature_id"))
            for _ in range(local_steps):
                t += 1
                batch = rows.where(F.col("t") == t)
                stats = batch.join(model, keys).groupBy("worker", "point_no").agg(F.first("y").alias("y"), *[F.expr(e).alias(f"s{u}") for u, e in enumerate(spec.partial)])
                own = stats.groupBy("worker").agg(F.count(F.lit(1)).alias("points"))
                coef = stats.join(own, "worker").select("worker", "point_no", "points", *[F.expr(e).alias(f"c{i}") for i, e in enumerate(spec.coefs)])
                sums = batch.join(coef, ["worker", "point_no"]).groupBy(*keys).agg(F.first("points").alias("points"), *[F.expr(e).alias(f"g{i}") for i, e in enumerate(spec.sums)])
                joined = model.join(sums, keys, "left")
                cols = []
                for u, g in enumerate(spec.grads):
                    total = f"(coalesce(({g}) / points, 0e0) + {cfg.reg_sql(f'w{u}')})"
                    cols += [F.expr(e).alias(f"{n}{u}") for n, e in cfg.updater.sql(f"w{u}", total, {s: f"{s}{u}" for s in cfg.updater.state}, t).items()]
                model = checkpointed(joined.select(*keys, *cols))
            mean = [F.avg(c).alias(c) for c in model.columns if c not in keys]
            average = checkpointed(model.groupBy("feature_id").agg(*mean))
        return average
    finally:
        rows.unpersist()


def average_sql(fixture: str, spec: ModelSpec, cfg: TrainConfig, local_steps: int, blocks: int = 16) -> str:
    """One round of ``train_average`` for DuckDB."""
    from featshard.sampling import two_phase_duck

    ctes = [fixture, two_phase_duck(cfg.iterations, cfg.batch, cfg.seed, blocks)]
    ctes.append(f"slice AS MATERIALIZED (SELECT block_id % {cfg.shards} AS worker, t, point_no, feature_id, x, y FROM cells JOIN draws USING (block_id, off))")
    init = ", ".join(f"{e} AS w{u}" for u, e in enumerate(spec.init_sql))
    ctes.append(f"m0 AS MATERIALIZED (SELECT worker, feature_id, {init} FROM (SELECT DISTINCT worker, feature_id FROM slice))")
    for t in range(1, local_steps + 1):
        stats = ", ".join(f"{e} AS s{u}" for u, e in enumerate(spec.partial))
        ctes.append(f"s{t} AS MATERIALIZED (SELECT worker, point_no, any_value(y) AS y, {stats} FROM slice JOIN m{t - 1} USING (worker, feature_id) WHERE t = {t} GROUP BY worker, point_no)")
        ctes.append(f"c{t} AS MATERIALIZED (SELECT worker, point_no, count(*) OVER (PARTITION BY worker) AS points, {', '.join(f'{e} AS c{i}' for i, e in enumerate(spec.coefs))} FROM s{t})")
        sums = ", ".join(f"{e} AS g{i}" for i, e in enumerate(spec.sums))
        ctes.append(f"g{t} AS MATERIALIZED (SELECT worker, feature_id, any_value(points) AS points, {sums} FROM slice JOIN c{t} USING (worker, point_no) WHERE t = {t} GROUP BY worker, feature_id)")
        cols = [f"{e} AS {n}{u}" for u, g in enumerate(spec.grads) for n, e in cfg.updater.sql(f"w{u}", f"coalesce(({g}) / points, 0e0)", {}, t).items()]
        ctes.append(f"m{t} AS MATERIALIZED (SELECT worker, feature_id, {', '.join(cols)} FROM m{t - 1} LEFT JOIN g{t} USING (worker, feature_id))")
    out = ", ".join(f"round(avg(w{u}), 6) + 0e0 AS w{u}" for u in range(spec.units))
    return f"WITH {', '.join(ctes)} SELECT feature_id, {out} FROM m{local_steps} GROUP BY feature_id"
