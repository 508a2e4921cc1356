"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

For each strategy and workload: seconds of preparation and of an evaluation (the least of three, after one warm-up),
speedup over the joined table written first, and the redundancy ratio beside it.
"""

from __future__ import annotations

import json
import os
import tempfile
import time
from functools import reduce


def main() -> None:
    from pyspark.sql import DataFrame, SparkSession

    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = int(os.environ.get("BENCH_CPUS", "8"))
    base = tempfile.mkdtemp(prefix="starfit-bench-")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", str(cpus)).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").config("spark.checkpoint.dir", base).config("spark.sql.warehouse.dir", f"{base}/warehouse").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")

    from starfit.functions.losses import LOSSES
    from starfit.operators.evaluators import STRATEGIES, FactorizedStar
    from starfit.plans import experiments
    from starfit.plans.cost import ClusterModel, Sizes, calibrate
    from starfit.plans.optim import Schedule, Stop, fit_bgd
    from starfit.sources import synth, tables

    queries: dict[str, float] = {}
    detail: dict[str, dict] = {}
    loss = LOSSES["logistic"]

    def measure(name: str, make, n: int = 3) -> float:
        began = time.perf_counter()
        ev = make().prepare()
        setup = time.perf_counter() - began
        w = tables.weights(len(ev.star.names))
        ev.evaluate(w)
        best = min(ev.evaluate(w).seconds for _ in range(n))
        ev.close()
        queries[name] = round(best, 4)
        detail[name] = {"prepare": round(setup, 4), "evaluate": round(best, 4)}
        return best

    # Equality of work: the same star for every strategy; the synthetic one has many features for each entity row.
    workloads = {
        "li_part": lambda: tables.star(spark, sf_dir, "li_part"),
        "li_ord": lambda: tables.star(spark, sf_dir, "li_ord"),
        "wide": lambda: synth.star(spark, 400_000, 1_000, 4, 60, parts=cpus),
    }
    ways = [("materialized", {}), ("lazy_join", {}), ("copartitioned", {}), ("factorized", {}), ("factorized_arrow", {"state": "arrow"}), ("factorized_two_scan", {}), ("factorized_wide", {}), ("factorized_partitioned", {}), ("copartitioned_factorized", {})]
    params = ClusterModel(calibrate(spark, cpus))
    hits = cases = 0
    for load, make in workloads.items():
        star = make()
        if load == "wide":  # generated values are written once, so that scans cost what scans cost
            for df, name in ((star.entity.df, "s"), (star.attributes[0].df, "r")):
                df.write.parquet(f"{base}/wide-{name}")
            from dataclasses import replace

            star = replace(star, entity=replace(star.entity, df=spark.read.parquet(f"{base}/wide-s")), attributes=(replace(star.attributes[0], df=spark.read.parquet(f"{base}/wide-r")),))
        d = star.dims()
        for name, options in ways:
            measure(f"{name}_{load}", lambda: STRATEGIES[name.removesuffix("_arrow")](star, loss, dict(options)))
        total = {n: detail[f"{n}_{load}"]["prepare"] + 20 * detail[f"{n}_{load}"]["evaluate"] for n, _ in ways}
        for n, _ in ways:
            detail[f"{n}_{load}"] |= {"seconds_20": round(total[n], 3), "speedup_20": round(total["materialized"] / total[n], 3), "ratio": round(d.ratio, 3)}
        own = [n for n in total if n in ("materialized", "lazy_join", "copartitioned", "factorized", "factorized_two_scan", "factorized_partitioned")]
        guess = min(own, key=lambda n: params.seconds(n, Sizes(d.n_s, sum(d.n_r), d.d_s, sum(d.d_r)), 20))
        cases, hits = cases + 1, hits + (guess == min(own, key=total.get))
    measure("factorized_star_star3", lambda: FactorizedStar(tables.star(spark, sf_dir, "star3"), loss))
    measure("materialized_star3", lambda: STRATEGIES["materialized"](tables.star(spark, sf_dir, "star3"), loss))

    ev = STRATEGIES["factorized"](tables.star(spark, sf_dir, "li_part"), loss).prepare()
    began = time.perf_counter()
    fit_bgd(ev, schedule=Schedule(2.0), stop=Stop(5))
    queries["bgd_5_li_part"] = round(time.perf_counter() - began, 4)
    # The axes of the experiments, small: measured seconds beside the cluster model's. Kept out of the summed value.
    axes = [("tuple_ratio", [2, 20, 100], 200_000, 2_000, 6, 12), ("feature_ratio", [1, 4, 10], 100_000, 2_000, 6, 6), ("iters", [1, 5, 20], 200_000, 2_000, 6, 24)]
    runs = reduce(DataFrame.union, [experiments.sweep(spark, params, vary, values, *shape, parts=cpus) for vary, values, *shape in axes]).cache()
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    low = experiments.sweep(spark, params, "tuple_ratio", [20], 40_000, 2_000, 6, 12, ways=("copartitioned", "factorized_two_scan", "factorized_wide", "factorized_partitioned"), parts=cpus, budget=0)
    spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    redundant = experiments.sweep(spark, params, "iters", [20], 200_000, 100, 4, 300, ways=("materialized", "lazy_join", "factorized"), parts=cpus)
    seconds = lambda df: [{k: round(v, 4) if isinstance(v, float) else v for k, v in r.asDict().items()} for r in df.collect()]
    trials = {"sweeps": seconds(runs), "low_memory": seconds(low), "extreme_redundancy": seconds(redundant), "agreement": {r["name"]: round(r["value"], 4) for r in experiments.agreement(runs).collect()}}
    trials["scaling"] = seconds(experiments.scaling(spark, [1, 2, 4, 8], 200_000, 2_000, 6, 24))
    trials["startup_share"] = {n: round(experiments.startup_share(spark, lambda: experiments.run(tables.star(spark, sf_dir, "li_part"), n)), 4) for n in ("lazy_join", "factorized")}
    print(json.dumps({"metric": "seconds of one evaluation, all queries together", "value": round(sum(queries.values()), 4), "unit": "sec", "queries": queries, "sf": sf_dir.rstrip("/").rpartition("/")[2], "detail": detail, "fastest_foreseen": f"{hits} of {cases}", "experiments": trials}))
    spark.stop()


if __name__ == "__main__":
    main()
