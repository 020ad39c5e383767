"""Feature-sharded SGD over packed worksets: NumPy kernels on a partitioned RDD.

Python operators of DataFrames forget their partitioning, and the model would be shuffled in every
iteration; an RDD of (shard, workset, model) keeps both in place.  A job updates a shard with the last
statistics and at once computes the next partial ones, so an iteration is one job; only units * batch
numbers per shard travel, summed in a tree."""

from __future__ import annotations

import copy
import time
import uuid
from concurrent.futures import ThreadPoolExecutor, as_completed
from dataclasses import dataclass, field
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from featshard.layout.store import Store, store_of
from featshard.models.specs import Csr, ModelSpec
from featshard.plans.feature_sharded import batch_sizes, settled, store_slices
from featshard.session import ensure_checkpoint_dir
from featshard.sources.fixtures import Fixture
from featshard.updaters import TrainConfig


@dataclass
class History:
    """Loss, seconds and numbers sent (each way) of every iteration."""

    loss: list[float] = field(default_factory=list)
    seconds: list[float] = field(default_factory=list)
    sent: list[int] = field(default_factory=list)
    spec: ModelSpec | None = None


@dataclass
class Shard:
    features: np.ndarray
    weights: np.ndarray
    state: dict
    batches: dict

    def partial(self, spec: ModelSpec, t: int, batch: int) -> np.ndarray:
        csr, _ = self.batches.get(t, (None, None))
        return spec.partial_stats(csr, self.weights) if csr is not None else np.zeros((batch, spec.units))

    def update(self, spec: ModelSpec, cfg: TrainConfig, t: int, coef: np.ndarray, points: int, key: int) -> None:
        """Step t with the coefficients of the batch ``key`` of ``points`` points."""
        if not points:
            return
        csr, _ = self.batches.get(key, (None, None))
        grad = spec.gradient(csr, coef, self.weights) if csr is not None else np.zeros_like(self.weights)
        touched = np.bincount(csr.index, minlength=len(self.weights)) > 0 if csr is not None else np.zeros(len(self.weights), bool)
        grad = grad / points if cfg.reduction == "mean" else grad
        reg = cfg.reg_grad(self.weights)
        grad = grad + (np.where(touched[:, None], reg, 0.0) if cfg.lazy and cfg.reg != "none" else reg)
        if cfg.lazy or getattr(cfg.updater, "touched_only", False):
            old = self.weights.copy()
            cfg.updater.step(self.weights, grad, self.state, t)
            self.weights[~touched] = old[~touched]
        else:
            cfg.updater.step(self.weights, grad, self.state, t)


def _arrays(batches):
    """One packed record for each shard of a partition of cells (part_id, t, point_no, feature_id, x)."""
    held = [[c.to_numpy(zero_copy_only=False) for c in b.columns] for b in batches if len(b)]
    if not held:
        return
    part, *cols = (np.concatenate(c) for c in zip(*held))
    for k in np.unique(part):
        at = np.flatnonzero(part == k)
        packed = [c[at].astype(kind).tobytes() for c, kind in zip(cols, ("<i4", "<i8", "<i8", "<f8"))]
        yield pa.RecordBatch.from_arrays([pa.array([int(k)], pa.int32()), *(pa.array([x], pa.binary()) for x in packed)], names=["part_id", "t", "p", "f", "x"])


def _pack(spec: ModelSpec, cfg: TrainConfig, sizes: dict[int, int]):
    """One shard from its packed cells."""

    def run(r) -> tuple[int, Shard]:
        t_of, point, feature, x = (np.frombuffer(r[i], kind) for i, kind in enumerate(("<i4", "<i8", "<i8", "<f8"), 1))
        features, index = np.unique(feature, return_inverse=True)
        batches = {}
        for t in np.unique(t_of):
            at = np.flatnonzero(t_of == t)
            at = at[np.argsort(point[at], kind="stable")]
            indptr = np.searchsorted(point[at], np.arange(sizes[max(int(t), 1)] + 1))
            batches[int(t)] = (Csr(indptr, index[at], x[at]), None)
        w = spec.init(features).astype(float)
        return r[0], Shard(features, w, {s: np.zeros_like(w) for s in cfg.updater.state}, batches)

    return run


def _first_reply(spark: SparkSession, jobs: list, combine) -> np.ndarray:
    """The combined result of the RDD that is done first; the others are given up."""
    sc = spark.sparkContext
    name = uuid.uuid4().hex

    def run(i: int):
        sc.setJobGroup(f"{name}-{i}", "a set of replicas", True)
        return jobs[i].reduce(combine)

    with ThreadPoolExecutor(len(jobs)) as pool:
        waiting = [pool.submit(inheritable_thread_target(spark)(run), i) for i in range(len(jobs))]
        first = next(as_completed(waiting))
        for i in range(len(jobs)):
            sc.cancelJobGroup(f"{name}-{i}")
        return first.result()


def train(
    spark: SparkSession, fx: Fixture | Store, spec: ModelSpec, cfg: TrainConfig, scheme: str = "round_robin", depth: int = 2, backups: int = 0, delay=None
) -> tuple[DataFrame, History]:
    """The model as a DataFrame (part_id, feature_id, w0..) and the history, whose ``spec`` holds what workers
    have a copy of. cfg.tol stops early when the mean batch loss over cfg.check_every iterations changes by
    less than that share. ``backups``: so many more sets of replicas compute each iteration's statistics, and the
    first set that is done counts; delay(replica, part, t) gives seconds for which a worker is held up."""
    ensure_checkpoint_dir(spark)
    spec = copy.deepcopy(spec)  # upper layers are trained in place
    store = fx if isinstance(fx, Store) else store_of(spark, fx, cfg.shards, scheme)
    sizes = batch_sizes(spark, store, cfg)
    slices = store_slices(spark, store, cfg).persist()
    whole = cfg.sampler == "full"
    labels = _labels(slices, cfg, sizes)
    packed = slices.select("part_id", "t", "point_no", "feature_id", "x").mapInArrow(_arrays, "part_id int, t binary, p binary, f binary, x binary")
    shards = packed.rdd.map(_pack(spec, cfg, sizes)).persist()
    history, old, coef = History(spec=spec), shards, None
    for t in range(1, cfg.iterations + 1):
        start = time.perf_counter()
        shared = spark.sparkContext.broadcast(coef) if coef is not None else None
        n, y = sizes[t], labels[0 if whole else t]
        key = 0 if whole else t

        def advance(kv, t=t, shared=shared, key=key, before=sizes.get(t - 1, 0)):
            part, shard = kv
            if shared is not None:
                shard = Shard(shard.features, shard.weights.copy(), {k: x.copy() for k, x in shard.state.items()}, shard.batches)
                shard.update(spec, cfg, t - 1, shared.value, before, key if whole else t - 1)
            return part, shard

        def reply(kv, replica=0, t=t, n=n, key=key):
            if delay:
                time.sleep(delay(replica, kv[0], t))
            return kv[1].partial(spec, key, n)

        now = old.map(advance).persist()
        if t % max(1, cfg.checkpoint_every * 10) == 0:
            now.checkpoint()
        if backups:
            now.count()  # replicas hold equal copies of the shards
            total = _first_reply(spark, [now.map(partial(reply, replica=r)) for r in range(backups + 1)], spec.combine)
        else:
            sums = now.map(reply)
            total = sums.treeReduce(spec.combine, depth) if cfg.shards > 64 or n * spec.units > 200_000 else sums.reduce(spec.combine)
        history.loss.append(float(spec.losses(total, y).mean()) if n else float("nan"))
        coef = spec.coefficients(total, y)
        spec.replicated_step(total, y, cfg.updater.eta)
        if old is not shards:
            old.unpersist()
        old = now
        history.seconds.append(time.perf_counter() - start)
        history.sent.append(2 * cfg.shards * n * spec.width)
        if settled(history.loss, cfg):
            break
    last = t
    done = old.map(lambda kv, c=coef, t=last: (kv[0], _final(kv[1], spec, cfg, t, c, sizes[t], 0 if whole else t)))
    units = range(spec.units)
    rows = done.flatMap(lambda kv: [(int(kv[0]), int(f), *map(float, w)) for f, w in zip(kv[1].features, kv[1].weights)])
    schema = "part_id int, feature_id bigint, " + ", ".join(f"w{u} double" for u in units)
    return spark.createDataFrame(rows, schema), history


def _final(shard: Shard, spec: ModelSpec, cfg: TrainConfig, t: int, coef: np.ndarray, points: int, key: int) -> Shard:
    made = Shard(shard.features, shard.weights.copy(), {k: x.copy() for k, x in shard.state.items()}, shard.batches)
    made.update(spec, cfg, t, coef, points, key)
    return made


def _labels(slices: DataFrame, cfg: TrainConfig, sizes: dict[int, int]) -> dict[int, np.ndarray]:
    """Labels of the drawn points: iterations * batch numbers (of all rows with the full sampler, t = 0)."""
    found = slices.groupBy("t", "point_no").agg(F.first("y").alias("y")).toArrow()
    t, p, y = (found.column(i).to_numpy() for i in range(3))
    out = {}
    for k in [0] if cfg.sampler == "full" else sizes:
        out[k] = np.zeros(sizes[max(k, 1)])
        out[k][p[t == k]] = y[t == k]
    return out
