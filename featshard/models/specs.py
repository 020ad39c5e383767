"""Models whose gradient needs only additive statistics of a point.

A ``ModelSpec`` says the same things twice: as SQL text, for plans that Catalyst runs (``w0..`` weights,
``s0..`` summed statistics, ``c0..`` what goes back to the shards, ``g0..`` sums of a feature), and as four NumPy
functions, for the packed kernels.  Users subclass it for models of their own."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

from featshard.functions.portable import softplus


@dataclass
class Csr:
    """A batch's rows on one shard: ``index`` are places in the shard's model slice."""

    indptr: np.ndarray
    index: np.ndarray
    value: np.ndarray

    @property
    def n_rows(self) -> int:
        return len(self.indptr) - 1

    @property
    def row(self) -> np.ndarray:
        return np.repeat(np.arange(self.n_rows), np.diff(self.indptr))


def row_sums(csr: Csr, x: np.ndarray) -> np.ndarray:
    return np.bincount(csr.row, weights=x, minlength=csr.n_rows)


@dataclass
class ModelSpec:
    name: str
    units: int
    partial: list[str]
    coefs: list[str]
    sums: list[str]
    grads: list[str]
    loss: str
    score: str = "s0"
    init_sql: list[str] = field(default_factory=list)

    @property
    def width(self) -> int:
        """Numbers per batch point that cross the network, each way."""
        return self.units

    # NumPy side -------------------------------------------------------
    def init(self, features: np.ndarray) -> np.ndarray:
        return np.zeros((len(features), self.units))

    def partial_stats(self, csr: Csr, w: np.ndarray) -> np.ndarray:
        return np.stack([row_sums(csr, csr.value * w[csr.index, u]) for u in range(self.units)], axis=1)

    def combine(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return a + b

    def coefficients(self, s: np.ndarray, y: np.ndarray) -> np.ndarray:
        raise NotImplementedError

    def losses(self, s: np.ndarray, y: np.ndarray) -> np.ndarray:
        raise NotImplementedError

    def replicated_step(self, s: np.ndarray, y: np.ndarray, eta: float) -> None:
        """Updates what every worker holds a copy of (upper layers); most models have nothing."""

    def gradient(self, csr: Csr, c: np.ndarray, w: np.ndarray) -> np.ndarray:
        row = csr.row
        return np.stack([np.bincount(csr.index, weights=csr.value * c[row, u], minlength=len(w)) for u in range(self.units)], axis=1)


class _Margin(ModelSpec):
    """One dot product for each point; subclasses give coefficient and loss."""

    def __init__(self, name: str, coef: str, loss: str):
        super().__init__(name, 1, ["sum(w0 * x)"], [coef], ["sum(c0 * x)"], ["g0"], loss, init_sql=["0e0"])


class LeastSquares(_Margin):
    def __init__(self):
        super().__init__("least_squares", "s0 - y", "0.5e0 * (s0 - y) * (s0 - y)")

    def coefficients(self, s, y):
        return s - y[:, None]

    def losses(self, s, y):
        return 0.5 * (s[:, 0] - y) ** 2


class Logistic(_Margin):
    def __init__(self):
        super().__init__("logistic", "-y / (1e0 + exp(least(y * s0, 700e0)))", softplus("(-y * s0)"))

    def coefficients(self, s, y):
        return (-y / (1 + np.exp(np.minimum(y * s[:, 0], 700))))[:, None]

    def losses(self, s, y):
        return np.logaddexp(0, -y * s[:, 0])


class Hinge(_Margin):
    def __init__(self):
        super().__init__("hinge", "CASE WHEN 1e0 - y * s0 > 0e0 THEN -y ELSE 0e0 END", "greatest(0e0, 1e0 - y * s0)")

    def coefficients(self, s, y):
        return np.where(1 - y * s[:, 0] > 0, -y, 0.0)[:, None]

    def losses(self, s, y):
        return np.maximum(0, 1 - y * s[:, 0])


class Multinomial(ModelSpec):
    """Softmax over C dot products; y is the class number."""

    def __init__(self, classes: int):
        u = range(classes)
        top = f"greatest({', '.join(f's{k}' for k in u)})" if classes > 1 else "s0"
        total = " + ".join(f"exp(s{k} - {top})" for k in u)
        own = f"CASE {' '.join(f'WHEN y = {k}e0 THEN s{k}' for k in u)} END"
        super().__init__(
            f"multinomial{classes}",
            classes,
            [f"sum(w{k} * x)" for k in u],
            [f"exp(s{k} - {top}) / ({total}) - CASE WHEN y = {k}e0 THEN 1e0 ELSE 0e0 END" for k in u],
            [f"sum(c{k} * x)" for k in u],
            [f"g{k}" for k in u],
            f"({top}) + ln({total}) - ({own})",
            init_sql=["0e0"] * classes,
        )

    def coefficients(self, s, y):
        p = np.exp(s - s.max(1, keepdims=True))
        p /= p.sum(1, keepdims=True)
        p[np.arange(len(y)), y.astype(int)] -= 1
        return p

    def losses(self, s, y):
        top = s.max(1)
        return top + np.log(np.exp(s - top[:, None]).sum(1)) - s[np.arange(len(y)), y.astype(int)]


class FactorizationMachine(ModelSpec):
    """Degree 2. Statistic 0 is the linear part less half the factors' squares, statistics 1..F are the
    factors' dot products: F + 1 additive numbers. Factors start at small values fixed by feature id."""

    def __init__(self, factors: int, loss: str = "logistic"):
        self.factors, self.kind = factors, loss
        f = range(1, factors + 1)
        squares = " + ".join(f"w{k} * w{k}" for k in f) or "0e0"
        score = "s0" + (" + 0.5e0 * (" + " + ".join(f"s{k} * s{k}" for k in f) + ")" if factors else "")
        if loss == "logistic":
            coef, cost = f"-y / (1e0 + exp(least(y * ({score}), 700e0)))", softplus(f"(-y * ({score}))")
        else:
            coef, cost = f"({score}) - y", f"0.5e0 * (({score}) - y) * (({score}) - y)"
        super().__init__(
            f"fm{factors}_{loss}",
            factors + 1,
            [f"sum(w0 * x - 0.5e0 * x * x * ({squares}))", *(f"sum(w{k} * x)" for k in f)],
            [coef, *(f"s{k}" for k in f)],
            ["sum(c0 * x)", *(f"sum(c0 * x * c{k})" for k in f), "sum(c0 * x * x)"],
            ["g0", *(f"g{k} - w{k} * g{factors + 1}" for k in f)],
            cost,
            score,
            ["0e0", *(f"(((feature_id * 31 + {k * 17}) % 101) / 1010e0 - 0.05e0)" for k in f)],
        )

    def init(self, features):
        w = np.zeros((len(features), self.units))
        for k in range(1, self.units):
            w[:, k] = ((features * 31 + k * 17) % 101) / 1010 - 0.05
        return w

    def partial_stats(self, csr, w):
        s = super().partial_stats(csr, w)
        s[:, 0] -= 0.5 * row_sums(csr, csr.value**2 * (w[csr.index, 1:] ** 2).sum(1))
        return s

    def predict(self, s):
        return s[:, 0] + 0.5 * (s[:, 1:] ** 2).sum(1)

    def coefficients(self, s, y):
        p = self.predict(s)
        c = -y / (1 + np.exp(np.minimum(y * p, 700))) if self.kind == "logistic" else p - y
        return np.concatenate([c[:, None], s[:, 1:]], axis=1)

    def losses(self, s, y):
        p = self.predict(s)
        return np.logaddexp(0, -y * p) if self.kind == "logistic" else 0.5 * (p - y) ** 2

    def gradient(self, csr, c, w):
        row, n = csr.row, len(w)
        cx = c[row, 0] * csr.value
        g = np.empty_like(w)
        g[:, 0] = np.bincount(csr.index, weights=cx, minlength=n)
        square = np.bincount(csr.index, weights=cx * csr.value, minlength=n)
        for k in range(1, self.units):
            g[:, k] = np.bincount(csr.index, weights=cx * c[row, k], minlength=n) - w[:, k] * square
        return g


class FullyConnected(ModelSpec):
    """Hidden layers of tanh units over the features, and a logistic output. The first layer is cut by features:
    its pre-activations are the statistic that the forward pass sums over shards, and its deltas are what
    the backward pass sends back. The layers above are small, and their matrices (``upper``) are copied and
    trained in place; trainers work on a copy of the spec."""

    def __init__(self, hidden: int | tuple[int, ...], seed: int = 1):
        sizes = (hidden,) if isinstance(hidden, int) else tuple(hidden)
        u, rng = range(sizes[0]), np.random.default_rng(seed)
        self.upper = [rng.normal(0, 1 / np.sqrt(a), (a, b)) for a, b in zip(sizes, (*sizes[1:], 1))]
        super().__init__("fully_connected", sizes[0], [f"sum(w{k} * x)" for k in u], [], [], [], "", init_sql=[f"(((feature_id * 29 + {k * 13}) % 97) / 485e0 - 0.1e0)" for k in u])

    def init(self, features):
        return np.stack([((features * 29 + k * 13) % 97) / 485 - 0.1 for k in range(self.units)], axis=1)

    def _forward(self, s):
        """Activations of the hidden layers, and the score."""
        acts = [np.tanh(s)]
        for w in self.upper[:-1]:
            acts.append(np.tanh(acts[-1] @ w))
        return acts, (acts[-1] @ self.upper[-1])[:, 0]

    def _backward(self, s, y):
        """Deltas of the first layer's pre-activations, and gradients of the upper layers' matrices."""
        acts, score = self._forward(s)
        delta, grads = (-y / (1 + np.exp(np.minimum(y * score, 700))))[:, None], []
        for a, w in zip(reversed(acts), reversed(self.upper)):
            grads.append(a.T @ delta)
            delta = (delta @ w.T) * (1 - a * a)
        return delta, grads[::-1]

    def coefficients(self, s, y):
        return self._backward(s, y)[0]

    def replicated_step(self, s, y, eta):
        if len(y):
            self.upper = [w - eta * g / len(y) for w, g in zip(self.upper, self._backward(s, y)[1])]

    def losses(self, s, y):
        return np.logaddexp(0, -y * self._forward(s)[1])
