"""Losses of the margin, the penalty, and what both modes of the learner share: weights, bounds, ties, the step.

A gradient weight is a whole number, the slope scaled by SCALE, so sums are exact and ties do not hang on the order of rows.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

SCALE = 1 << 30


class Logistic:
    name = "logistic"

    @staticmethod
    def value(m):
        return np.logaddexp(0.0, -m)

    @staticmethod
    def slope(m):
        return -1.0 / (1.0 + np.exp(np.minimum(m, 700.0)))

    @staticmethod
    def value_column(m: Column) -> Column:
        return F.when(m > -30, F.log1p(F.exp(-m))).otherwise(-m)

    @staticmethod
    def slope_column(m: Column) -> Column:
        return -1.0 / (1.0 + F.exp(F.least(m, F.lit(700.0))))


class SquaredHinge:
    name = "squared_hinge"

    @staticmethod
    def value(m):
        return np.maximum(1.0 - m, 0.0) ** 2

    @staticmethod
    def slope(m):
        return -2.0 * np.maximum(1.0 - m, 0.0)

    @staticmethod
    def value_column(m: Column) -> Column:
        short = F.greatest(1.0 - m, F.lit(0.0))
        return short * short

    @staticmethod
    def slope_column(m: Column) -> Column:
        return -2.0 * F.greatest(1.0 - m, F.lit(0.0))


LOSSES = {x.name: x for x in (Logistic, SquaredHinge)}


@dataclass(frozen=True)
class Settings:
    """Of a fit: loss, penalty C (alpha |b| + (1 - alpha) b**2 / 2), tolerance, limits of runs, and when to stop."""

    loss: str = "squared_hinge"
    C: float = 1.0
    alpha: float = 0.2
    theta: int = 0
    weight: str = "indicator"
    letters: int = 4
    min_len: int = 1
    max_len: int | None = None
    max_iter: int = 100
    tol: float = 0.005
    eps: float = 1e-6
    prune: bool = True

    def x(self, distance, length, word: int):
        """The value of a feature at a least distance: 1, or a similarity within the tolerance."""
        if self.weight == "indicator":
            return (distance <= self.theta) * 1.0
        z = (self.letters - 1) * (word if self.weight == "similarity" else length)
        return np.where(distance <= self.theta, 1.0 - distance / z, 0.0)


def penalty(beta: dict[str, float], C: float, alpha: float) -> float:
    return C * sum(alpha * abs(b) + (1 - alpha) / 2 * b * b for b in beta.values())


def penalty_column(b: Column, C: float, alpha: float) -> Column:
    """The penalty of one coefficient; sums of it are penalty()."""
    return C * (alpha * F.abs(b) + (1 - alpha) / 2 * b * b)


def slope_at(loss_gradient: float, b: float, C: float, alpha: float) -> float:
    """The derivative along a coordinate; at 0, where the penalty has a kink, the least of its subgradients."""
    if b:
        return loss_gradient + C * (alpha * math.copysign(1.0, b) + (1 - alpha) * b)
    return math.copysign(max(abs(loss_gradient) - C * alpha, 0.0), loss_gradient)


def bound(p: int, q: int, below: float, C: float, alpha: float) -> float:
    """No run that begins with this one has a larger |derivative|. p, q: weights of its rows of either class, scaled;
    below: the largest |alpha sgn b + (1 - alpha) b| of coefficients of such runs, 0 if none is in the model."""
    return max(p, q) / SCALE + (C * below if below else -min(C * alpha, max(p, q) / SCALE))


def better(g: float, run: tuple, than: tuple[float, tuple] | None) -> bool:
    """Larger |g|; of equals the shorter run, then the first in order."""
    return than is None or (-abs(g), len(run), run) < (-abs(than[0]), len(than[1]), than[1])


def step_length(objective: Callable[[list[float]], list[float]], g: float, grid: int = 64, rounds: int = 5) -> float:
    """How far against the slope the objective is least: by a grid on a scale of powers, then ever finer ones about its best.

    objective: values at several changes of the coefficient, in one call, so the distributed mode asks once a round."""
    sign = -math.copysign(1.0, g)
    steps = [0.0] + [2.0 ** (k / 2 - 20) for k in range(grid)]
    values = objective([sign * s for s in steps])
    k = min(range(len(steps)), key=lambda i: (values[i], i))
    lo, hi = steps[max(k - 1, 0)], steps[min(k + 1, len(steps) - 1)]
    best = (values[k], steps[k])
    for _ in range(rounds):
        steps = [lo + (hi - lo) * i / (grid - 1) for i in range(grid)]
        values = objective([sign * s for s in steps])
        k = min(range(grid), key=lambda i: (values[i], i))
        best = min(best, (values[k], steps[k]))
        lo, hi = steps[max(k - 1, 0)], steps[min(k + 1, grid - 1)]
    return sign * best[1]
