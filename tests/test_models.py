"""Models, updaters and sequential training, on arrays alone."""

import numpy as np
import pytest

from featshard.models.specs import Csr, FactorizationMachine, FullyConnected, Hinge, LeastSquares, Logistic, Multinomial
from featshard.plans.sequential import train_arrays
from featshard.updaters import AdaGrad, Adam, InvSqrt, Sgd, TrainConfig

SPECS = [LeastSquares(), Logistic(), Hinge(), Multinomial(4), FactorizationMachine(3), FactorizationMachine(3, "square"), FactorizationMachine(0), FullyConnected(3)]


def data(spec, n=12, m=9, seed=0):
    rng = np.random.default_rng(seed)
    x = np.where(rng.random((n, m)) < 0.5, rng.normal(size=(n, m)), 0.0)
    x[3] = 0.0  # a row without features
    index = [np.flatnonzero(r) for r in x]
    csr = Csr(np.cumsum([0, *map(len, index)]), np.concatenate(index), np.concatenate([r[i] for r, i in zip(x, index)]))
    y = rng.integers(0, 4, n).astype(float) if isinstance(spec, Multinomial) else rng.choice([-1.0, 1.0], n)
    return x, csr, y, rng.normal(0, 0.4, (m, spec.units))


@pytest.mark.parametrize("spec", SPECS, ids=lambda s: s.name)
def test_gradients_are_derivatives(spec):
    x, csr, y, w = data(spec)
    g = spec.gradient(csr, spec.coefficients(spec.partial_stats(csr, w), y), w)
    for i, u in np.ndindex(w.shape):
        d = np.zeros_like(w)
        d[i, u] = 1e-6
        up, down = (spec.losses(spec.partial_stats(csr, w + s * d), y).sum() for s in (1, -1))
        assert abs((up - down) / 2e-6 - g[i, u]) < 1e-5


@pytest.mark.parametrize("spec", SPECS, ids=lambda s: s.name)
@pytest.mark.parametrize("shards", [1, 2, 3, 9])
def test_statistics_add_up_over_shards(spec, shards):
    x, csr, y, w = data(spec)
    whole = spec.partial_stats(csr, w)
    total = np.zeros_like(whole)
    for k in range(shards):
        at = csr.index % shards == k
        indptr = np.concatenate([[0], np.cumsum(np.bincount(csr.row[at], minlength=csr.n_rows))])
        total = spec.combine(total, spec.partial_stats(Csr(indptr, csr.index[at], csr.value[at]), w))
    assert np.allclose(total, whole)
    assert whole.shape[1] == spec.width


def test_machine_equals_pairwise_form():
    spec = FactorizationMachine(3)
    x, csr, y, w = data(spec)
    pair = [sum((w[i, 1:] @ w[j, 1:]) * r[i] * r[j] for i in range(len(r)) for j in range(i)) + r @ w[:, 0] for r in x]
    assert np.allclose(spec.predict(spec.partial_stats(csr, w)), pair)


def test_hand_example():
    x = np.array([[1, 0, 2, 0], [0, 1, 0, 1], [1, 1, 0, 0], [0, 0, 1, 3.0]])
    y = np.array([1.0, -1, 1, -1])
    index = [np.flatnonzero(r) for r in x]
    csr = Csr(np.cumsum([0, *map(len, index)]), np.concatenate(index), x[x != 0])
    w, losses = train_arrays([(csr, y)] * 2, np.arange(4), Logistic(), TrainConfig(updater=Sgd(1.0)))
    assert np.allclose(losses, [0.693147, 0.437377], atol=1e-6)
    assert np.allclose(w[:, 0], [0.453841, 0.015071, 0.263317, -0.745745], atol=1e-6)
    w, _ = train_arrays([(csr, y)], np.arange(4), Hinge(), TrainConfig(updater=Sgd(1.0)))
    assert np.allclose(w[:, 0], [0.5, 0, 0.25, -1.0])


def test_two_classes_are_logistic():
    x, csr, y, _ = data(Logistic())
    a, _ = train_arrays([(csr, y)] * 5, np.arange(9), Logistic(), TrainConfig(updater=Sgd(1.0)))
    b, _ = train_arrays([(csr, (y > 0).astype(float))] * 5, np.arange(9), Multinomial(2), TrainConfig(updater=Sgd(0.5)))
    assert np.allclose(a[:, 0], b[:, 1] - b[:, 0])


@pytest.mark.parametrize("updater", [Sgd(0.3), InvSqrt(0.5), AdaGrad(0.3), Adam(0.05)], ids=lambda u: type(u).__name__)
@pytest.mark.parametrize("spec", [Logistic(), Multinomial(4), FactorizationMachine(3)], ids=lambda s: s.name)
def test_training_lowers_the_loss(spec, updater):
    x, csr, y, _ = data(spec, n=60)
    _, losses = train_arrays([(csr, y)] * 40, np.arange(9), spec, TrainConfig(updater=updater))
    assert losses[-1] < losses[0] - 0.02


def test_machine_learns_what_a_line_cannot():
    a, b = np.random.default_rng(1).integers(0, 2, (2, 400))
    y = np.where(a != b, 1.0, -1.0)
    csr = Csr(np.arange(0, 801, 2), np.stack([a, b + 2], 1).ravel(), np.ones(800))
    end = {}
    for spec in (Logistic(), FactorizationMachine(4)):
        _, losses = train_arrays([(csr, y)] * 300, np.arange(4), spec, TrainConfig(updater=Sgd(2.0)))
        end[spec.name] = losses[-1]
    assert end["logistic"] > 0.68 and end["fm4_logistic"] < 0.05


def test_regularisers():
    cfg = TrainConfig(reg="l2", lam=0.1)
    w = np.array([[1.0], [-2.0]])
    assert np.allclose(cfg.reg_grad(w), 0.2 * w) and np.isclose(cfg.penalty(w), 0.5)
    assert np.isclose(TrainConfig(reg="l1", lam=0.1).penalty(w), 0.3)
