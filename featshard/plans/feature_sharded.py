"""Feature-sharded SGD as DataFrame plans: data and model cut by feature, kept together.

Training reads the converted store (``layout.store``), never the row tables: the cells of a window of batches
are cut from the worksets where they lie and kept. Each iteration has one exchange, of statistics (units
numbers per batch point and shard); the summed statistics are broadcast, and neither weights nor
gradients leave their partition.  Loop settings are in ``session.loop_conf``."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from featshard import sampling
from featshard.layout.schemes import with_part
from featshard.layout.store import Store, store_of
from featshard.models.specs import ModelSpec
from featshard.resilience import lose_shard, plan_backup, recover_stats, worker_stats
from featshard.session import checkpointed, loop_conf
from featshard.sources.fixtures import Fixture
from featshard.updaters import TrainConfig

KEYS = ["part_id", "feature_id"]

#: Model rows up to which a pass over all cells looks weights up in hash tables; beyond, cells are sorted.
HASHED_ROWS = 1 << 18


def draws_for(spark: SparkSession, fx: Fixture, cfg: TrainConfig) -> DataFrame:
    """(t, point_no, block_id, offset) of all batches, from the row tables."""
    if cfg.sampler == "full":
        return sampling.full(fx.rows, cfg.iterations)
    return sampling.draws(spark, fx.rows, sampling.manifest(fx.rows), cfg, fx.blocks)


def drawn_cells(spark: SparkSession, fx: Fixture, cfg: TrainConfig) -> DataFrame:
    """Cells of the row tables joined with the draws of their rows (for the row-sharded plans)."""
    draws = draws_for(spark, fx, cfg)
    if cfg.sampler == "full":
        return fx.cells.join(draws, ["block_id", "offset"])
    return fx.cells_for(draws).join(F.broadcast(draws), ["block_id", "offset"])


def store_slices(spark: SparkSession, store: Store, cfg: TrainConfig, first: int = 1, last: int | None = None) -> DataFrame:
    """(part_id, t, point_no, feature_id, x, y) of batches first..last, by shard as the store lies; with the full
    sampler all rows once, as t = 0."""
    if cfg.sampler == "full":
        return store.full()
    draws = sampling.draws(spark, store.rows(), store.sizes, cfg, store.blocks)
    return store.slices(draws.where(F.col("t").between(first, last or cfg.iterations)))


def batch_slices(spark: SparkSession, fx: Fixture, cfg: TrainConfig, scheme: str = "round_robin") -> DataFrame:
    """``store_slices`` of all batches, from the fixture's store."""
    return store_slices(spark, store_of(spark, fx, cfg.shards, scheme), cfg)


def batch_sizes(spark: SparkSession, store: Store, cfg: TrainConfig) -> dict[int, int]:
    """Points of each batch."""
    each = range(1, cfg.iterations + 1)
    if cfg.sampler == "full":
        return dict.fromkeys(each, int(store.sizes.agg(F.sum("n_rows")).first()[0] or 0))
    if cfg.sampler in ("two_phase", "weighted", "clustered"):
        return dict.fromkeys(each, cfg.batch)
    found = sampling.draws(spark, store.rows(), store.sizes, cfg, store.blocks).groupBy("t").count().collect()
    return dict.fromkeys(each, 0) | {r["t"]: r["count"] for r in found}


def initial_model(slices: DataFrame, spec: ModelSpec, cfg: TrainConfig) -> DataFrame:
    cols = [F.expr(e).alias(f"w{u}") for u, e in enumerate(spec.init_sql)]
    state = [F.lit(0.0).alias(f"{s}{u}") for s in cfg.updater.state for u in range(spec.units)]
    return slices.select(*KEYS).distinct().select(*KEYS, *cols, *state)


def looked_up(model: DataFrame) -> DataFrame:
    """``model`` for a join with all cells: as a hash table in each shard if it is small, so that cells aren't sorted."""
    return model.hint("shuffle_hash") if model.limit(HASHED_ROWS + 1).count() <= HASHED_ROWS else model


def statistics(batch: DataFrame, model: DataFrame, spec: ModelSpec) -> DataFrame:
    """(point_no, y, s0..): partial sums in every shard, then the one exchange."""
    sums = [F.expr(e).alias(f"s{u}") for u, e in enumerate(spec.partial)]
    return batch.join(model, KEYS).groupBy("point_no").agg(F.first("y").alias("y"), *sums)


def updated(model: DataFrame, batch: DataFrame, stats: DataFrame, spec: ModelSpec, cfg: TrainConfig, t: int, points: int, keys: list[str] = KEYS) -> DataFrame:
    """The model after one step; joins and sums stay inside the partitions of ``keys``."""
    coef = stats.select("point_no", *[F.expr(e).alias(f"c{i}") for i, e in enumerate(spec.coefs)])
    per_feature = batch.join(F.broadcast(coef), "point_no").groupBy(*keys).agg(*[F.expr(e).alias(f"g{i}") for i, e in enumerate(spec.sums)])
    joined = model.join(per_feature.withColumn("touched", F.lit(True)), keys, "left")
    scale = repr(1.0 / points if cfg.reduction == "mean" else 1.0)
    cols = []
    for u, g in enumerate(spec.grads):
        reg = cfg.reg_sql(f"w{u}")
        lazy = cfg.lazy or getattr(cfg.updater, "touched_only", False)
        total = f"(coalesce({scale} * ({g}), 0e0) + {f'if(touched, {reg}, 0e0)' if cfg.lazy else reg})"
        new = cfg.updater.sql(f"w{u}", total, {s: f"{s}{u}" for s in cfg.updater.state}, t)
        for name, e in new.items():
            old = f"{name}{u}"
            cols.append(F.expr(f"if(touched, {e}, {old})" if lazy else e).alias(old))
    return joined.select(*keys, *cols)


def _grown(model: DataFrame | None, slices: DataFrame, spec: ModelSpec, cfg: TrainConfig) -> DataFrame:
    """The model with initial weights for features that the window touches first; nothing is moved."""
    fresh = initial_model(slices, spec, cfg)
    if model is None:
        return fresh
    old = model.select(*KEYS, *[F.col(x).alias(f"old_{x}") for x in fresh.columns if x not in KEYS])
    both = fresh.join(old, KEYS, "full_outer")
    return both.select(*KEYS, *[F.coalesce(f"old_{x}", x).alias(x) for x in fresh.columns if x not in KEYS])


def backed_statistics(batch: DataFrame, model: DataFrame, spec: ModelSpec, placement: DataFrame, finish: DataFrame, groups: int) -> DataFrame:
    """``statistics`` when groups of workers all hold the group's shards: the first reply of each group
    counts (``finish``: worker_id, finish_time of those that replied)."""
    sums = [F.expr(e).alias(f"s{u}") for u, e in enumerate(spec.partial)]
    own = batch.join(model, KEYS).groupBy("part_id", "point_no").agg(F.first("y").alias("y"), *sums)
    return recover_stats(worker_stats(own, placement), finish, groups)


def iterate(
    spark: SparkSession,
    fx: Fixture | Store,
    spec: ModelSpec,
    cfg: TrainConfig,
    scheme: str = "round_robin",
    lost: dict[int, int] | None = None,
    start: tuple[int, DataFrame] | None = None,
    fill: float | str = 0.0,
    backups: int = 0,
    finish=None,
) -> Iterator[tuple[int, DataFrame, DataFrame]]:
    """(t, model after t, statistics of batch t before the step) for t = 1..iterations. ``lost``: after
    iteration t, shard lost[t] is lost and restarts at ``fill``. ``start``: (t, model with its state columns)
    saved after iteration t by an earlier run, which goes on from there. ``backups``: shards are held by groups of so
    many workers more, and finish(t) gives the workers (worker_id, finish_time) that reply in iteration t.
    With cfg.tol, ends when the mean batch loss over cfg.check_every iterations changes by less than that share."""
    if not spec.coefs:
        raise ValueError(f"{spec.name} has no SQL form: train it with plans.kernels")
    if type(spec).combine is not ModelSpec.combine:
        raise ValueError(f"{spec.name} combines statistics in its own way: train it with plans.kernels")
    store = fx if isinstance(fx, Store) else store_of(spark, fx, cfg.shards, scheme)
    points = batch_sizes(spark, store, cfg)
    placement = plan_backup(spark, cfg.shards, backups) if backups else None
    done, model, losses = 0, None, []
    with loop_conf(spark):
        slices, kept = None, None
        try:
            if start:
                done, model = start[0], start[1].repartition(cfg.shards, "part_id")
            for t in range(done + 1, cfg.iterations + 1):
                if slices is None or (cfg.sampler != "full" and (t - done - 1) % cfg.window == 0):
                    if slices is not None:
                        slices.unpersist()
                    # all cells go to disk: in memory they would leave the tasks that read them too little to work in
                    level = StorageLevel.DISK_ONLY if cfg.sampler == "full" else StorageLevel.MEMORY_AND_DISK_DESER
                    slices = store_slices(spark, store, cfg, t, min(cfg.iterations, t + cfg.window - 1)).persist(level)
                    model = checkpointed(_grown(model, slices, spec, cfg))
                batch = slices if cfg.sampler == "full" else slices.where(F.col("t") == t)
                if backups:
                    stats = backed_statistics(batch, model, spec, placement, finish(t), cfg.shards // (backups + 1)).persist()
                else:
                    stats = statistics(batch, looked_up(model) if cfg.sampler == "full" else model, spec).persist()
                if points[t]:
                    model = updated(model, batch, stats, spec, cfg, t, points[t])
                if lost and t in lost:
                    model = lose_shard(model, lost[t], fill)
                if t % cfg.checkpoint_every == 0 or t == cfg.iterations or lost:
                    model = checkpointed(model)
                else:
                    model = model.persist()
                    model.count()
                yield t, model, stats
                if cfg.tol is not None and points[t]:
                    losses.append(float(stats.agg(F.expr(f"sum({spec.loss})")).first()[0]) / points[t])
                stats.unpersist()
                if kept is not None:
                    kept.unpersist()
                kept = model
                if settled(losses, cfg):
                    break
        finally:
            if slices is not None:
                slices.unpersist()


def settled(losses: list[float], cfg: TrainConfig) -> bool:
    """Whether the mean loss of the last cfg.check_every batches is within cfg.tol of that of those before."""
    n = cfg.check_every
    if cfg.tol is None or len(losses) < 2 * n or len(losses) % n:
        return False
    a, b = sum(losses[-2 * n : -n]) / n, sum(losses[-n:]) / n
    return abs(a - b) < cfg.tol * abs(a)


def train(spark: SparkSession, fx: Fixture | Store, spec: ModelSpec, cfg: TrainConfig, scheme: str = "round_robin", lost: dict[int, int] | None = None, **options) -> DataFrame:
    """(part_id, feature_id, w0..) after all iterations, for the features that any batch touched; all
    others still have their initial value."""
    model = None
    for _, model, _ in iterate(spark, fx, spec, cfg, scheme, lost, **options):
        pass
    return model


def loss_curve(spark: SparkSession, fx: Fixture, spec: ModelSpec, cfg: TrainConfig) -> list[tuple[int, float]]:
    """(t, mean loss of batch t before step t)."""
    return [(t, float(s.agg(F.expr(f"sum({spec.loss})")).first()[0]) / cfg.batch) for t, _, s in iterate(spark, fx, spec, cfg)]


class FeatureShard:
    """Estimator over fixtures: fit returns itself, transform gives margins and probabilities."""

    def __init__(self, spec: ModelSpec, cfg: TrainConfig | None = None, scheme: str = "round_robin"):
        self.spec, self.cfg, self.scheme, self.model = spec, cfg or TrainConfig(), scheme, None

    def fit(self, spark: SparkSession, fx: Fixture) -> "FeatureShard":
        self.model = train(spark, fx, self.spec, self.cfg, self.scheme)
        return self

    def transform(self, fx: Fixture) -> DataFrame:
        """(block_id, offset, y, s)."""
        return scores(fx, self.model, self.spec, self.cfg.shards, self.scheme).select("block_id", "offset", "y", F.expr(self.spec.score).alias("s"))


def rounded_model(model: DataFrame, spec: ModelSpec) -> DataFrame:
    return model.select("feature_id", *[F.expr(f"round(w{u}, 6) + 0e0").alias(f"w{u}") for u in range(spec.units)])


def scores(fx: Fixture | Store, model: DataFrame, spec: ModelSpec, shards: int = 4, scheme: str = "round_robin") -> DataFrame:
    """(block_id, offset, y, s0..) of every row: a statistics pass over all data. Features without a model
    row have their initial weights; rows without features have zero statistics.

    Cells stay where the store has them and only the model may move to them; each shard sums its part of
    every row's statistics, and only these sums are exchanged. They are written once, under the loop's
    settings."""
    spark = model.sparkSession
    store = fx if isinstance(fx, Store) else store_of(spark, fx, shards, scheme)
    return store.rows().join(shard_sums(store, model, spec), ["block_id", "offset"], "left").select(
        "block_id", "offset", "y", *[F.coalesce(F.col(f"s{u}"), F.lit(0.0)).alias(f"s{u}") for u in range(spec.units)]
    )


def shard_sums(store: Store, model: DataFrame, spec: ModelSpec, run: bool = True) -> DataFrame:
    """(block_id, offset, s0..) of rows with features; with ``run`` written, else the plan."""
    spark = model.sparkSession
    with loop_conf(spark, store.shards):
        weights = [c for c in model.columns if c.startswith("w")]
        own = model.select("feature_id", *weights)
        parts = own.withColumn("part_id", F.pmod("feature_id", F.lit(store.shards)).cast("int")) if store.scheme == "round_robin" else with_part(own, store.shards, store.scheme, store.m)
        if "part_id" in model.columns:
            parts = model.select("part_id", "feature_id", *weights)
        cells = store.cells().join(looked_up(parts), KEYS, "left")
        for u, e in enumerate(spec.init_sql):
            cells = cells.withColumn(f"w{u}", F.coalesce(F.col(f"w{u}"), F.expr(e)))
        sums = cells.groupBy("block_id", "offset").agg(*[F.expr(e).alias(f"s{u}") for u, e in enumerate(spec.partial)])
        return checkpointed(sums) if run else sums


def objective(fx: Fixture, model: DataFrame, spec: ModelSpec, cfg: TrainConfig) -> DataFrame:
    """One row (objective): mean loss over all rows and the regulariser, which is summed shard by shard."""
    loss = scores(fx, model, spec, cfg.shards).agg(F.expr(f"avg({spec.loss})").alias("loss"))
    if cfg.reg == "none":
        return loss.select(F.expr("round(loss, 6) + 0e0").alias("objective"))
    each = {"l2": "w{0} * w{0}", "l1": "abs(w{0})"}[cfg.reg]
    total = " + ".join(each.format(u) for u in range(spec.units))
    return loss.crossJoin(model.agg(F.expr(f"sum({total})").alias("p"))).select(F.expr(f"round(loss + {cfg.lam!r} * p, 6) + 0e0").alias("objective"))
