"""Update rules, local to a shard: as SQL over (w, g, state columns) and as NumPy."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass(frozen=True)
class Sgd:
    eta: float
    state: tuple[str, ...] = ()

    def sql(self, w: str, g: str, state: dict[str, str], t: int) -> dict[str, str]:
        return {"w": f"{w} - {self.eta!r} * {g}"}

    def step(self, w, g, state, t):
        w -= self.eta * g


@dataclass(frozen=True)
class InvSqrt(Sgd):
    """Rate eta / sqrt(t)."""

    def sql(self, w, g, state, t):
        return {"w": f"{w} - {self.eta / t**0.5!r} * {g}"}

    def step(self, w, g, state, t):
        w -= self.eta / t**0.5 * g


@dataclass(frozen=True)
class AdaGrad:
    eta: float
    eps: float = 1e-8
    state: tuple[str, ...] = ("acc",)

    def sql(self, w, g, state, t):
        acc = f"({state['acc']} + {g} * {g})"
        return {"w": f"{w} - {self.eta!r} * {g} / (sqrt({acc}) + {self.eps!r})", "acc": acc}

    def step(self, w, g, state, t):
        state["acc"] += g * g
        w -= self.eta * g / (np.sqrt(state["acc"]) + self.eps)


@dataclass(frozen=True)
class Adam:
    eta: float
    b1: float = 0.9
    b2: float = 0.999
    eps: float = 1e-8
    touched_only: bool = False
    state: tuple[str, ...] = ("m1", "m2")

    def sql(self, w, g, state, t):
        m1 = f"({self.b1!r} * {state['m1']} + {1 - self.b1!r} * {g})"
        m2 = f"({self.b2!r} * {state['m2']} + {1 - self.b2!r} * {g} * {g})"
        return {"w": f"{w} - {self.eta!r} * ({m1} / {1 - self.b1**t!r}) / (sqrt({m2} / {1 - self.b2**t!r}) + {self.eps!r})", "m1": m1, "m2": m2}

    def step(self, w, g, state, t):
        at = np.flatnonzero(np.any(g != 0, axis=1)) if self.touched_only else slice(None)
        m1, m2 = state["m1"], state["m2"]
        m1[at] = self.b1 * m1[at] + (1 - self.b1) * g[at]
        m2[at] = self.b2 * m2[at] + (1 - self.b2) * g[at] ** 2
        w[at] -= self.eta * (m1[at] / (1 - self.b1**t)) / (np.sqrt(m2[at] / (1 - self.b2**t)) + self.eps)


@dataclass(frozen=True)
class TrainConfig:
    """reg 'l2' adds lam * sum(w^2), 'l1' lam * sum(|w|); both act on tracked features (eager) or on
    those of the batch (lazy). ``window``: batches whose cells are read and kept at a time."""

    iterations: int = 3
    batch: int = 100
    updater: object = Sgd(10.0)
    reduction: str = "mean"
    reg: str = "none"
    lam: float = 0.0
    lazy: bool = False
    seed: int = 7
    shards: int = 4
    sampler: str = "two_phase"
    blocks_per_batch: int = 4
    window: int = 64
    checkpoint_every: int = 4
    tol: float | None = None
    check_every: int = 10

    def reg_sql(self, w: str) -> str:
        return {"none": "0e0", "l2": f"{2 * self.lam!r} * {w}", "l1": f"{self.lam!r} * sign({w})"}[self.reg]

    def reg_grad(self, w):
        return {"none": 0.0, "l2": 2 * self.lam * w, "l1": self.lam * np.sign(w)}[self.reg]

    def penalty(self, w) -> float:
        return float({"none": 0.0, "l2": self.lam * (w**2).sum(), "l1": self.lam * np.abs(w).sum()}[self.reg])
