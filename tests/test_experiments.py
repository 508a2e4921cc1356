"""Baselines, products of columns, residency on hard sizes, and the runner of experiments."""

import numpy as np

from starfit.catalog_methods import HARD, HARD_MEMORY
from starfit.functions.losses import LOSSES
from starfit.operators import mllib, model
from starfit.operators.evaluators import Factorized
from starfit.plans import experiments, residency
from starfit.plans.cost import ClusterModel
from starfit.sources import synth, tables


def test_products_are_those_of_the_join(spark, sf):
    for pair in ("ord_cust", "star3"):
        star = tables.star(spark, sf, pair, "squared")
        if pair == "star3":
            star = star.select_features(["one", "qty", "p_size_s", "s_bal", "o_total"])
        wide = star.joined().toPandas().astype(float)
        got = {(r["a"], r["b"]): r["value"] for r in model.gram(star).collect()}
        assert got.pop(("__n", "__n")) == len(wide)
        k = len(star.names)
        assert len(got) == k * (k + 1) // 2 + k
        for (a, b), v in got.items():
            np.testing.assert_allclose(v, (wide[a] * wide[b]).sum(), rtol=1e-9, atol=1e-9)


def test_products_of_no_rows(spark):
    star = synth.star(spark, 0, 4, 3, 2, parts=1)
    assert all(not r["value"] for r in model.gram(star).collect())


def test_library_models_reach_the_same_minimum(spark, sf):
    star = tables.star(spark, sf, "ord_cust", "squared").select_features(["one", "total", "c_bal"])
    np.testing.assert_allclose(mllib.fit(star, "squared"), model.least_squares(star), atol=1e-5)
    classes = tables.star(spark, sf, "ord_cust").select_features(["one", "c_bal"])
    assert np.abs(Factorized(classes, LOSSES["logistic"]).prepare().evaluate(mllib.fit(classes), mean=True).grad).max() < 1e-4


def test_greedy_is_not_always_best():
    sizes = [residency.TableSize(*t) for t in HARD]
    saved = {m: residency.plan(sizes, HARD_MEMORY, m).savings for m in residency.METHODS}
    assert saved == {"partition_all": 0, "exact": 100, "dp": 100, "greedy": 67, "greedy_strict": 60, "greedy_or_best": 100}


def test_sweep_and_agreement(spark):
    m = ClusterModel()
    df = experiments.sweep(spark, m, "iters", [1, 3], 300, 20, 3, 2, ways=("materialized", "factorized"), parts=2)
    rows = df.collect()
    assert len(rows) == 4 and all(r["measured"] >= r["value"] * r["evaluate"] > 0 and r["predicted"] > 0 for r in rows)
    names = {r["name"]: r["value"] for r in experiments.agreement(df).collect()}
    assert 0 <= names["hit_rate"] <= 1 and set(names) == {"hit_rate", "r2_materialized", "r2_factorized", "err_materialized", "err_factorized"}
    gains = experiments.scaling(spark, [1, 2], 300, 20, 3, 2).collect()
    assert {(r["kind"], r["nodes"]) for r in gains} == {(k, n) for k in ("speedup", "scaleup") for n in (1, 2)}
    share = experiments.startup_share(spark, lambda: [spark.range(5).count() for _ in range(3)])
    assert 0 < share <= 1


def test_low_memory_forms_agree_without_broadcast(spark):
    star = synth.star(spark, 300, 20, 3, 2, parts=2)
    w = tables.weights(len(star.names))
    whole = Factorized(star, LOSSES["hinge"]).prepare().evaluate(w)
    shuffled = Factorized(star, LOSSES["hinge"], {"budget": 0}).prepare()
    asks = lambda ev: "strategy=broadcast" in ev.pieces(w)[0]._jdf.queryExecution().analyzed().toString()
    assert asks(Factorized(star, LOSSES["hinge"]).prepare()) and not asks(shuffled)
    np.testing.assert_allclose(shuffled.evaluate(w).grad, whole.grad, rtol=1e-9)
