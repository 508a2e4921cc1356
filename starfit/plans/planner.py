"""Choice of a strategy by predicted cost, before or during a fit."""

from __future__ import annotations

import time
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from starfit.plans.cost import STRATEGIES, ClusterModel, PageModel, Sizes
from starfit.plans.optim import FitResult, Objective, Schedule, Stop
from starfit.plans.schema import Star

RUNNABLE = ("materialized", "lazy_join", "copartitioned", "factorized", "factorized_two_scan", "factorized_wide", "factorized_partitioned")


@dataclass(frozen=True)
class Choice:
    strategy: str
    seconds: float
    table: tuple[tuple[str, float], ...]


def sizes(star: Star) -> Sizes:
    d = star.dims()
    return Sizes(d.n_s, sum(d.n_r), d.d_s, sum(d.d_r))


def choose(x: Sizes, iters: int, model: ClusterModel | PageModel | None = None, m: int | None = None, among=RUNNABLE) -> Choice:
    """The cheapest feasible strategy for so many evaluations."""
    model = model or ClusterModel()
    if isinstance(model, PageModel):
        rows = [(s, model.total(s, x, iters, m)) for s in among if model.feasible(s, x, m)]
    else:
        rows = [(s, model.seconds(s, x, iters)) for s in among]
    best = min(rows, key=lambda r: r[1])
    return Choice(*best, tuple(rows))


def explain(spark: SparkSession, x: Sizes, iters: int, m: int, model: PageModel | None = None) -> DataFrame:
    """strategy, region, redundancy ratio, pages, cycles in seconds, total seconds, feasible."""
    model = model or PageModel()
    rows = [(s, model.region(x, m), model.ratio(x), float(model.io(s, x, iters, m)), model.cpu(s, x, iters, m) / model.p.cycles_per_second, float(model.total(s, x, iters, m)), model.feasible(s, x, m)) for s in STRATEGIES]
    return spark.createDataFrame(rows, "strategy string, region string, ratio double, io_pages double, cpu_seconds double, total_seconds double, feasible boolean")


def fit_adaptive(star: Star, loss, schedule=None, stop: Stop | None = None, model: ClusterModel | None = None, ahead: int = 5, among=("lazy_join", "factorized", "materialized")) -> FitResult:
    """Descent that may change its strategy after any round: measured seconds replace predicted ones, and
    a change has to pay for its preparation within the next `ahead` rounds. Weights are the only state."""
    from starfit.operators.evaluators import STRATEGIES as CLASSES

    model, stop, schedule = model or ClusterModel(), stop or Stop(), schedule or Schedule()
    x = sizes(star)
    once = {s: model.seconds(s, x, 2) - model.seconds(s, x, 1) for s in among}
    setup = {s: max(0.0, model.seconds(s, x, 1) - once[s]) for s in among}
    name = min(among, key=lambda s: setup[s] + ahead * once[s])
    ev = CLASSES[name](star, loss).prepare()
    f = Objective(ev)
    w = np.zeros(len(star.names))
    before = now = grad = None
    k, rows, seen = 0, [], {}
    while not stop(k, before, now, grad):
        before = now
        now, grad, seconds = f.full(w)
        seen[name] = min(seconds, seen.get(name, seconds))
        step = schedule(k)
        rows.append((k, now, float(np.linalg.norm(grad)), step, seconds, name))
        w, k = w - step * grad, k + 1
        scale = seen[name] / max(once[name], 1e-9)  # how far off the model is here
        cost = {s: ahead * seen.get(s, once[s] * scale) + (0 if s == name else setup[s] * scale) for s in among}
        best = min(cost, key=cost.get)
        if best != name and cost[best] < 0.9 * cost[name]:
            ev.close()
            name = best
            began = time.perf_counter()
            ev = CLASSES[name](star, loss).prepare()
            setup[name] = time.perf_counter() - began
            f.ev = ev
    ev.close()
    return FitResult(w, star.names, rows, f.passes)
