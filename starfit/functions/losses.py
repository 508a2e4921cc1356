"""Losses of linear scores: value and slope for a score a and a target y.

Each has Spark expressions (they stay in generated code) and numpy twins for Arrow tasks.
Classes are -1 and 1.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


class Loss:
    name = ""
    #: Cycles of one slope and one value (used by the page and cycle cost model).
    slope_cycles = 150
    value_cycles = 200

    def value(self, y: Column, a: Column) -> Column:
        raise NotImplementedError

    def slope(self, y: Column, a: Column) -> Column:
        raise NotImplementedError

    def value_np(self, y: np.ndarray, a: np.ndarray) -> np.ndarray:
        raise NotImplementedError

    def slope_np(self, y: np.ndarray, a: np.ndarray) -> np.ndarray:
        raise NotImplementedError

    def value_sql(self, y: str, a: str) -> str:
        raise NotImplementedError

    def slope_sql(self, y: str, a: str) -> str:
        raise NotImplementedError


class Squared(Loss):
    name = "squared"
    slope_cycles, value_cycles = 20, 20

    def value(self, y, a):
        return (a - y) * (a - y)

    def slope(self, y, a):
        return 2.0 * (a - y)

    def value_np(self, y, a):
        return (a - y) ** 2

    def slope_np(self, y, a):
        return 2.0 * (a - y)

    def value_sql(self, y, a):
        return f"(({a}) - ({y})) * (({a}) - ({y}))"

    def slope_sql(self, y, a):
        return f"2e0 * (({a}) - ({y}))"


class Logistic(Loss):
    name = "logistic"

    def value(self, y, a):
        m = y * a
        return F.greatest(-m, F.lit(0.0)) + F.log1p(F.exp(-F.abs(m)))

    def slope(self, y, a):
        # exp of a large margin is infinite, and y / infinity is the right zero
        return -y / (1.0 + F.exp(y * a))

    def value_np(self, y, a):
        m = y * a
        return np.maximum(-m, 0) + np.log1p(np.exp(-np.abs(m)))

    def slope_np(self, y, a):
        with np.errstate(over="ignore"):
            return -y / (1.0 + np.exp(y * a))

    def value_sql(self, y, a):
        return f"ln(1e0 + exp(-({y}) * ({a})))"

    def slope_sql(self, y, a):
        return f"-({y}) / (1e0 + exp(({y}) * ({a})))"


class Hinge(Loss):
    """At a margin of one exactly the slope is zero."""

    name = "hinge"
    slope_cycles, value_cycles = 25, 25

    def value(self, y, a):
        return F.greatest(F.lit(0.0), 1.0 - y * a)

    def slope(self, y, a):
        return F.when(y * a < 1.0, -y).otherwise(F.lit(0.0))

    def value_np(self, y, a):
        return np.maximum(0.0, 1.0 - y * a)

    def slope_np(self, y, a):
        return np.where(y * a < 1.0, -y, 0.0)

    def value_sql(self, y, a):
        return f"greatest(0e0, 1e0 - ({y}) * ({a}))"

    def slope_sql(self, y, a):
        return f"CASE WHEN ({y}) * ({a}) < 1e0 THEN -({y}) ELSE 0e0 END"


class SquaredHinge(Loss):
    name = "squared_hinge"
    slope_cycles, value_cycles = 35, 35

    def value(self, y, a):
        short = F.greatest(F.lit(0.0), 1.0 - y * a)
        return short * short

    def slope(self, y, a):
        return -2.0 * y * F.greatest(F.lit(0.0), 1.0 - y * a)

    def value_np(self, y, a):
        return np.maximum(0.0, 1.0 - y * a) ** 2

    def slope_np(self, y, a):
        return -2.0 * y * np.maximum(0.0, 1.0 - y * a)

    def value_sql(self, y, a):
        return f"greatest(0e0, 1e0 - ({y}) * ({a})) * greatest(0e0, 1e0 - ({y}) * ({a}))"

    def slope_sql(self, y, a):
        return f"-2e0 * ({y}) * greatest(0e0, 1e0 - ({y}) * ({a}))"


class Huber(Loss):
    """Squared up to an error of one, linear beyond."""

    name = "huber"
    slope_cycles, value_cycles = 25, 35

    def value(self, y, a):
        e = F.abs(a - y)
        return F.when(e <= 1.0, 0.5 * e * e).otherwise(e - 0.5)

    def slope(self, y, a):
        return F.greatest(F.lit(-1.0), F.least(F.lit(1.0), a - y))

    def value_np(self, y, a):
        e = np.abs(a - y)
        return np.where(e <= 1.0, 0.5 * e * e, e - 0.5)

    def slope_np(self, y, a):
        return np.clip(a - y, -1.0, 1.0)

    def value_sql(self, y, a):
        e = f"abs(({a}) - ({y}))"
        return f"CASE WHEN {e} <= 1e0 THEN 5e-1 * {e} * {e} ELSE {e} - 5e-1 END"

    def slope_sql(self, y, a):
        return f"greatest(-1e0, least(1e0, ({a}) - ({y})))"


class Poisson(Loss):
    """For counts, with the exponential of the score as their mean; the targets' factorials, which no weight moves, are left out."""

    name = "poisson"
    slope_cycles, value_cycles = 140, 160

    def value(self, y, a):
        return F.exp(a) - y * a

    def slope(self, y, a):
        return F.exp(a) - y

    def value_np(self, y, a):
        return np.exp(a) - y * a

    def slope_np(self, y, a):
        return np.exp(a) - y

    def value_sql(self, y, a):
        return f"exp({a}) - ({y}) * ({a})"

    def slope_sql(self, y, a):
        return f"exp({a}) - ({y})"


LOSSES: dict[str, Loss] = {x.name: x for x in (Squared(), Logistic(), Hinge(), SquaredHinge(), Huber(), Poisson())}
