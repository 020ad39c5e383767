"""Row-sharded SGD that really moves dense models: every worker is sent all m numbers and sends m numbers back.

'master': the driver holds the model, broadcasts it whole and sums the workers' gradients in a tree.
'dense_pull': the model is cut over servers; each server sends its slice to every worker, and workers send
each server its slice of their gradient, both by shuffle.  Batches are Bernoulli draws or those of
any other sampler.  These are yardsticks: m is bounded by what a worker can hold."""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from featshard.models.specs import Csr, ModelSpec
from featshard.plans.kernels import History
from featshard.plans.row_sharded import batch_rows
from featshard.sources.fixtures import Fixture
from featshard.updaters import TrainConfig

#: Numbers of a dense model: more would not fit into a worker.
MOST_NUMBERS = 50_000_000


def _batches(spark: SparkSession, fx: Fixture, cfg: TrainConfig):
    """RDD of (worker, {t: (csr with feature ids, y)})."""
    rows = batch_rows(spark, fx, cfg).select("worker", "t", F.col("point_no").cast("long").alias("point_no"), "feature_id", "x", "y")

    def pack(worker: int, part) -> tuple:
        data = np.array([tuple(r)[1:] for r in part], dtype=[("t", "i4"), ("p", "i8"), ("f", "i8"), ("x", "f8"), ("y", "f8")])
        out = {}
        for t in np.unique(data["t"]):
            d = data[data["t"] == t]
            d = d[np.argsort(d["p"], kind="stable")]
            points, first = np.unique(d["p"], return_index=True)
            out[int(t)] = (Csr(np.append(first, len(d)), d["f"], d["x"]), d["y"][first])
        return worker, out

    return rows.rdd.map(lambda r: (r[0], r)).groupByKey(cfg.shards).map(lambda kv: pack(kv[0], kv[1]), preservesPartitioning=True)


def _gradient(spec: ModelSpec, batch, w: np.ndarray) -> tuple[np.ndarray, int, float]:
    """Sum of the worker's gradients (dense), its points and their loss."""
    if batch is None:
        return np.zeros_like(w), 0, 0.0
    csr, y = batch
    s = spec.partial_stats(csr, w)
    return spec.gradient(csr, spec.coefficients(s, y), w), len(y), float(spec.losses(s, y).sum())


def train(spark: SparkSession, fx: Fixture, spec: ModelSpec, cfg: TrainConfig, exchange: str = "master", servers: int | None = None) -> tuple[np.ndarray, History]:
    """The model (m, units) and the history; ``sent`` counts the numbers moved each iteration."""
    if exchange not in ("master", "dense_pull"):
        raise ValueError(f"no such exchange: {exchange}")
    if fx.m is None or fx.m * spec.units > MOST_NUMBERS:
        raise ValueError("too wide for a dense model")
    work = _batches(spark, fx, cfg).persist()
    work.count()
    w, history = spec.init(np.arange(fx.m)).astype(float), History(spec=spec)
    state = {s: np.zeros_like(w) for s in cfg.updater.state}
    cuts = np.linspace(0, fx.m, (servers or cfg.shards) + 1).astype(int)
    for t in range(1, cfg.iterations + 1):
        start = time.perf_counter()
        add = lambda a, b: (a[0] + b[0], a[1] + b[1], a[2] + b[2])
        if exchange == "master":
            shared = spark.sparkContext.broadcast(w)
            grad, points, loss = work.map(lambda kv, t=t: _gradient(spec, kv[1].get(t), shared.value)).treeReduce(add)
            shared.destroy()
        else:
            slices = spark.sparkContext.parallelize([(k, w[a:b]) for k, (a, b) in enumerate(zip(cuts, cuts[1:]))], len(cuts) - 1)
            pulled = slices.flatMap(lambda s: [(worker, s) for worker in range(cfg.shards)]).groupByKey(cfg.shards)

            def push(kv, t=t):
                batch, parts = kv[1]
                g, n, loss = _gradient(spec, batch.get(t), np.concatenate([x for _, x in sorted(parts, key=lambda p: p[0])]))
                return [(k, (g[a:b], n, loss)) for k, (a, b) in enumerate(zip(cuts, cuts[1:]))]

            pushed = sorted(work.join(pulled, cfg.shards).flatMap(push).reduceByKey(add, len(cuts) - 1).collect())
            grad, points, loss = np.concatenate([g for _, (g, _, _) in pushed]), pushed[0][1][1], pushed[0][1][2]
        if points:
            grad = grad / points if cfg.reduction == "mean" else grad
            cfg.updater.step(w, grad + cfg.reg_grad(w), state, t)
        history.loss.append(loss / points if points else float("nan"))
        history.seconds.append(time.perf_counter() - start)
        history.sent.append(2 * cfg.shards * w.size)
    work.unpersist()
    return w, history
