"""Runs along the axes of the experiments, with the cluster model's seconds beside the measured ones.

Each case is a synthetic star, written once, over which strategies are prepared and evaluated. Frames have the columns that
`accuracy` reads: case, strategy, measured, predicted. Strategies run one after the other on the driver's call; all rows stay in Spark.
"""

from __future__ import annotations

import time
import uuid
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from starfit.functions.losses import LOSSES
from starfit.operators.evaluators import STRATEGIES, drop_path
from starfit.plans import accuracy
from starfit.plans.cost import ClusterModel, Sizes
from starfit.plans.schema import Star
from starfit.sources import synth
from starfit.sources.io import scratch_dir
from starfit.sources.tables import weights

WAYS = ("materialized", "lazy_join", "copartitioned", "factorized")


def stored(star: Star, path: str) -> Star:
    """The star with one attribute table, written and read again, so that scans cost what scans cost."""
    spark, a = star.entity.df.sparkSession, star.attributes[0]
    star.entity.df.write.parquet(f"{path}/s")
    a.df.write.parquet(f"{path}/r")
    read = spark.read.parquet
    return replace(star, entity=replace(star.entity, df=read(f"{path}/s")), attributes=(replace(a, df=read(f"{path}/r")),))


def run(star: Star, way: str, loss: str = "logistic", repeat: int = 2, **options) -> tuple[float, float]:
    """Seconds of the preparation and of the fastest of some evaluations after one that warms up. The star's checks come before."""
    star.dims()
    began = time.perf_counter()
    ev = STRATEGIES[way](star, LOSSES[loss], options).prepare()
    ready = time.perf_counter() - began
    w = weights(len(star.names))
    try:
        ev.evaluate(w)
        return ready, min(ev.evaluate(w).seconds for _ in range(repeat))
    finally:
        ev.close()


def sweep(spark: SparkSession, model: ClusterModel, vary: str, values: list, n_s: int, n_r: int, d_s: int, d_r: int, iters: int = 20, ways: tuple[str, ...] = WAYS, parts: int = 8, **options) -> DataFrame:
    """case, vary, value, ratio, strategy, prepare, evaluate, measured, predicted (seconds of the preparation and all iterations).
    Cases that differ in iterations only share their runs. Options go to the strategies, such as `budget=0`, under which state is not sent to all tasks on our demand."""
    rows, done = [], {}
    for x in synth.sweep(vary, values, n_s, n_r, d_s, d_r, iters):
        shape = (x["n_s"], x["n_r"], x["d_s"], x["d_r"])
        if shape not in done:
            path = f"{scratch_dir(spark)}/sweep-{uuid.uuid4().hex}"
            star = stored(synth.star(spark, *shape, seed=1, parts=parts), path)
            done[shape] = ({way: run(star, way, **options) for way in ways}, star.dims().ratio)
            drop_path(spark, path)
        times, ratio = done[shape]
        for way, (ready, once) in times.items():
            rows.append((f"{vary}={x['value']:g}", vary, x["value"], ratio, way, ready, once, ready + x["iters"] * once, float(model.seconds(way, Sizes(*shape), x["iters"]))))
    return spark.createDataFrame(rows, "case string, vary string, value double, ratio double, strategy string, prepare double, evaluate double, measured double, predicted double")


def agreement(df: DataFrame) -> DataFrame:
    """name, value: share of cases whose fastest strategy was foreseen, and by strategy the variance explained and the median error in per cent."""
    hit = accuracy.fastest_hit_rate(df).select(F.lit("hit_rate").alias("name"), F.col("hit_rate").alias("value"))
    fit = accuracy.r2(df).select(F.concat(F.lit("r2_"), "strategy"), "r2")
    return hit.union(fit).union(accuracy.median_pct_error(df).select(F.concat(F.lit("err_"), "strategy"), "median_pct_error"))


def scaling(spark: SparkSession, nodes: list[int], n_s: int, n_r: int, d_s: int, d_r: int, way: str = "factorized") -> DataFrame:
    """kind, nodes, seconds, gain: an evaluation whose entity lies in as many parts as nodes take part, for fixed data ('speedup') and for
    data that grow with the nodes ('scaleup'). A part keeps one core busy, so one session shows the shape; clusters of other sizes need other sessions."""
    rows = []
    for kind in ("speedup", "scaleup"):
        for n in nodes:
            path = f"{scratch_dir(spark)}/scaling-{uuid.uuid4().hex}"
            star = stored(synth.star(spark, n_s * (n if kind == "scaleup" else 1), n_r, d_s, d_r, seed=1, parts=n), path)
            star = replace(star, entity=replace(star.entity, df=star.entity.df.coalesce(n)))
            rows.append((kind, n, run(star, way)[1]))
            drop_path(spark, path)
    return accuracy.scaling(spark.createDataFrame(rows, "kind string, nodes int, seconds double"))


def startup_share(spark: SparkSession, work) -> float:
    """The share of a call's seconds that as many empty jobs would take as it starts."""
    empty = lambda: spark.range(1).agg(F.sum("id")).first()
    empty()
    jobs, began = len(spark.sparkContext.statusTracker().getJobIdsForGroup(None)), time.perf_counter()
    empty()
    each = time.perf_counter() - began
    before, began = len(spark.sparkContext.statusTracker().getJobIdsForGroup(None)), time.perf_counter()
    work()
    spent = time.perf_counter() - began
    after = len(spark.sparkContext.statusTracker().getJobIdsForGroup(None))
    return min(1.0, each * (after - before) / max(1, before - jobs) / spent)
