"""Optimisers. All touch the data only through an evaluator's `evaluate` (mean loss and
gradient); weights live on the driver."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from starfit.functions.vectors import dot


@dataclass(frozen=True)
class Penalty:
    """l1 |w| + l2/2 |w|^2, not on features named `free` (the intercept)."""

    l1: float = 0.0
    l2: float = 0.0
    free: tuple[str, ...] = ("one",)

    def mask(self, names: list[str]) -> np.ndarray:
        return np.array([n not in self.free for n in names], float)

    def value(self, w, m):
        return self.l1 * np.abs(w * m).sum() + 0.5 * self.l2 * (m * w * w).sum()

    def slope(self, w, m):
        return m * (self.l1 * np.sign(w) + self.l2 * w)

    def shrink(self, w, m, step):
        """The proximal step of the l1 part."""
        t = step * self.l1 * m
        return np.sign(w) * np.maximum(np.abs(w) - t, 0)


@dataclass(frozen=True)
class Schedule:
    """Steps: 'sqrt' a/sqrt(k+1), 'inverse' a/(1+b k), 'constant' a."""

    a: float = 1.0
    kind: str = "sqrt"
    b: float = 1.0

    def __call__(self, k: int) -> float:
        return {"sqrt": self.a / (k + 1) ** 0.5, "inverse": self.a / (1 + self.b * k), "constant": self.a}[self.kind]


@dataclass(frozen=True)
class Stop:
    """Whichever comes first: rounds, relative fall of the loss, size of the gradient."""

    max_iter: int = 20
    rel_tol: float = 0.0
    grad_tol: float = 0.0

    def __call__(self, k: int, before: float | None, now: float | None, grad) -> bool:
        if k >= self.max_iter:
            return True
        if self.rel_tol and before is not None and now is not None and abs(before - now) <= self.rel_tol * max(abs(before), 1e-12):
            return True
        return bool(self.grad_tol and grad is not None and np.linalg.norm(grad) <= self.grad_tol)


@dataclass
class FitResult:
    w: np.ndarray
    names: list[str]
    rows: list[tuple] = field(default_factory=list)
    evaluations: int = 0

    @property
    def loss(self) -> float:
        return self.rows[-1][1]

    def history(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, "iter long, loss double, grad_norm double, step double, seconds double, strategy string")


class Objective:
    """Counts passes and adds the penalty."""

    def __init__(self, evaluator, penalty: Penalty | None = None):
        self.ev, self.penalty, self.passes = evaluator, penalty or Penalty(), 0
        self.mask = self.penalty.mask(evaluator.star.names)

    def full(self, w):
        self.passes += 1
        e = self.ev.evaluate(w, mean=True)
        return float(e.loss + self.penalty.value(w, self.mask)), e.grad + self.penalty.slope(w, self.mask), e.seconds

    def value(self, w):
        self.passes += 1
        return self.ev.evaluate(w, want_grad=False, mean=True).loss + float(self.penalty.value(w, self.mask))

    def along(self, w, direction, steps: list[float]) -> list[float]:
        """Loss at several steps in one scan: the score there is a + t b for two inner products."""
        self.passes += 1
        star, loss, names = self.ev.star, self.ev.loss, self.ev.star.names
        df, own, rest = star.slim_entity(), *self.ev.blocks(w)
        own_d, rest_d = self.ev.blocks(direction)
        a, b = dot(list(star.entity.features), own), dot(list(star.entity.features), own_d)
        for i, at in enumerate(star.attributes):
            fs = list(at.features)
            r = star.slim_attribute(i).select(f"__key{i}", dot(fs, rest[i]).alias(f"__a{i}"), dot(fs, rest_d[i]).alias(f"__b{i}"))
            df = df.join(r, F.col(f"__fk{i}") == F.col(f"__key{i}"), star.how)
            a, b = a + F.coalesce(f"__a{i}", F.lit(0.0)), b + F.coalesce(f"__b{i}", F.lit(0.0))
        del names
        got = df.select("__y", a.alias("a"), b.alias("b")).agg(*[F.avg(loss.value(F.col("__y"), F.col("a") + F.lit(t) * F.col("b"))).alias(f"t{k}") for k, t in enumerate(steps)]).first()
        return [got[k] + self.penalty.value(np.asarray(w) + t * np.asarray(direction), self.mask) for k, t in enumerate(steps)]


@dataclass(frozen=True)
class Backtracking:
    """Armijo's rule. batched: all trial steps in one scan."""

    c: float = 1e-4
    shrink: float = 0.5
    first: float = 1.0
    trials: int = 12
    batched: bool = True

    def __call__(self, f: Objective, w, value: float, grad, direction, first: float | None = None) -> float:
        slope = float(grad @ direction)
        steps = [(first or self.first) * self.shrink**k for k in range(self.trials)]
        for t, v in zip(steps, f.along(w, direction, steps) if self.batched else map(lambda t: f.value(w + t * direction), steps)):
            if v <= value + self.c * t * slope:
                return t
        return 0.0


def _result(f: Objective, w, rows) -> FitResult:
    return FitResult(np.asarray(w), f.ev.star.names, rows, f.passes)


def fit_bgd(ev, w0=None, schedule: Callable | None = None, stop: Stop | None = None, penalty: Penalty | None = None, search: Backtracking | None = None) -> FitResult:
    """Batch gradient descent with a schedule of steps, or a line search."""
    f, stop, schedule = Objective(ev, penalty), stop or Stop(), schedule or Schedule()
    w = np.zeros(len(ev.star.names)) if w0 is None else np.asarray(w0, float)
    before = now = grad = None
    k, rows = 0, []
    while not stop(k, before, now, grad):
        before = now
        now, grad, seconds = f.full(w)
        step = search(f, w, now, grad, -grad) if search else schedule(k)
        rows.append((k, now, float(np.linalg.norm(grad)), float(step), seconds, ev.strategy))
        w = w - step * grad
        if search and step == 0:
            break
        k += 1
    return _result(f, w, rows)


def fit_proximal(ev, penalty: Penalty, w0=None, schedule: Callable | None = None, stop: Stop | None = None) -> FitResult:
    """Gradient steps on the smooth part, then the l1 part's shrinkage."""
    smooth = Penalty(0.0, penalty.l2, penalty.free)
    f, stop, schedule = Objective(ev, smooth), stop or Stop(), schedule or Schedule()
    w = np.zeros(len(ev.star.names)) if w0 is None else np.asarray(w0, float)
    before = now = grad = None
    k, rows = 0, []
    while not stop(k, before, now, grad):
        before = now
        now, grad, seconds = f.full(w)
        now += float(penalty.l1 * np.abs(w * f.mask).sum())
        step = schedule(k)
        rows.append((k, now, float(np.linalg.norm(grad)), step, seconds, ev.strategy))
        w = penalty.shrink(w - step * grad, f.mask, step)
        k += 1
    return _result(f, w, rows)


def _descend(ev, direction: Callable, w0, stop, penalty, search) -> FitResult:
    f, stop, search = Objective(ev, penalty), stop or Stop(), search or Backtracking()
    w = np.zeros(len(ev.star.names)) if w0 is None else np.asarray(w0, float)
    now, grad, seconds = f.full(w)
    before, k, rows, state = None, 0, [], {}
    while not stop(k, before, now, grad):
        d = direction(state, w, grad)
        if grad @ d >= 0:  # not downhill: start anew
            state.clear()
            d = direction(state, w, grad)
        step = search(f, w, now, grad, d)
        rows.append((k, now, float(np.linalg.norm(grad)), step, seconds, ev.strategy))
        if step == 0:
            break
        state["s"], state["old"], state["d"] = step * d, grad, d
        before, w = now, w + step * d
        now, grad, seconds = f.full(w)
        k += 1
    rows.append((k, now, float(np.linalg.norm(grad)), 0.0, seconds, ev.strategy))
    return _result(f, w, rows)


def fit_cg(ev, w0=None, stop=None, penalty=None, search=None) -> FitResult:
    """Nonlinear conjugate gradient, Polak-Ribiere with restarts."""

    def direction(st, w, g):
        if "old" not in st:
            return -g
        beta = max(0.0, float(g @ (g - st["old"]) / max(st["old"] @ st["old"], 1e-300)))
        return -g + beta * st["d"]

    return _descend(ev, direction, w0, stop, penalty, search)


def fit_lbfgs(ev, w0=None, stop=None, penalty=None, search=None, history: int = 10) -> FitResult:
    """Limited-memory quasi-Newton, two-loop recursion."""

    def direction(st, w, g):
        pairs = st.setdefault("pairs", [])
        if "old" in st:
            y = g - st["old"]
            if st["s"] @ y > 1e-12:
                pairs.append((st["s"], y))
                del pairs[:-history]
        q, alphas = g.copy(), []
        for s, y in reversed(pairs):
            a = (s @ q) / (s @ y)
            alphas.append(a)
            q = q - a * y
        if pairs:
            s, y = pairs[-1]
            q = q * ((s @ y) / (y @ y))
        for (s, y), a in zip(pairs, reversed(alphas)):
            q = q + s * (a - (y @ q) / (s @ y))
        return -q

    return _descend(ev, direction, w0, stop, penalty, search)


def fit_bfgs(ev, w0=None, stop=None, penalty=None, search=None) -> FitResult:
    """Quasi-Newton with a dense inverse, for few features."""

    def direction(st, w, g):
        h = st.setdefault("h", np.eye(len(g)))
        if "old" in st:
            s, y = st["s"], g - st["old"]
            if s @ y > 1e-12:
                rho, eye = 1 / (s @ y), np.eye(len(g))
                st["h"] = h = (eye - rho * np.outer(s, y)) @ h @ (eye - rho * np.outer(y, s)) + rho * np.outer(s, s)
        return -h @ g

    return _descend(ev, direction, w0, stop, penalty, search)


def timed(fn: Callable):
    began = time.perf_counter()
    out = fn()
    return out, time.perf_counter() - began
