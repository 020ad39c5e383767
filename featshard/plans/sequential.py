"""Plain sequential mini-batch SGD in NumPy: the reference for tests, on samples of bounded size."""

from __future__ import annotations

import numpy as np
from pyspark.sql import SparkSession

from featshard.models.specs import Csr, ModelSpec
from featshard.plans.feature_sharded import batch_slices
from featshard.sources.fixtures import Fixture
from featshard.updaters import TrainConfig

MOST_CELLS = 2_000_000


def train_arrays(batches: list[tuple[Csr, np.ndarray]], features: np.ndarray, spec: ModelSpec, cfg: TrainConfig) -> tuple[np.ndarray, list[float]]:
    """Weights after one step per batch (csr, y), and each batch's mean loss before its step."""
    w = spec.init(features).astype(float)
    state = {s: np.zeros_like(w) for s in cfg.updater.state}
    losses = []
    for t, (csr, y) in enumerate(batches, 1):
        s = spec.partial_stats(csr, w)
        losses.append(float(spec.losses(s, y).mean()))
        g = spec.gradient(csr, spec.coefficients(s, y), w)
        g = g / len(y) if cfg.reduction == "mean" else g
        cfg.updater.step(w, g + cfg.reg_grad(w), state, t)
    return w, losses


def train(spark: SparkSession, fx: Fixture, spec: ModelSpec, cfg: TrainConfig) -> tuple[np.ndarray, np.ndarray, list[float]]:
    """(feature ids, weights, losses) from the same batches as the distributed plans."""
    rows = batch_slices(spark, fx, cfg).select("t", "point_no", "feature_id", "x", "y").limit(MOST_CELLS + 1).toPandas()
    if len(rows) > MOST_CELLS:
        raise ValueError(f"more than {MOST_CELLS} cells: use a distributed plan")
    features, index = np.unique(rows["feature_id"].to_numpy(), return_inverse=True)
    batches = []
    for t in range(1, cfg.iterations + 1):
        at = np.flatnonzero(rows["t"].to_numpy() == t)
        at = at[np.argsort(rows["point_no"].to_numpy()[at], kind="stable")]
        p = rows["point_no"].to_numpy()[at]
        y = np.zeros(cfg.batch)
        y[p] = rows["y"].to_numpy()[at]
        batches.append((Csr(np.searchsorted(p, np.arange(cfg.batch + 1)), index[at], rows["x"].to_numpy()[at]), y))
    w, losses = train_arrays(batches, features, spec, cfg)
    return features, w, losses
