"""The methods: hand values, equality of all strategies, edges, plans and optimisers."""

import numpy as np
import pytest

from starfit.functions.losses import LOSSES
from starfit.operators import model
from starfit.operators.evaluators import STRATEGIES, Factorized, FactorizedStar, FactorizedTwoScan, FactorizedWide, KeyAsFeature
from starfit.plans import planner
from starfit.plans.optim import Backtracking, Penalty, Schedule, Stop, fit_bfgs, fit_bgd, fit_cg, fit_lbfgs, fit_proximal
from starfit.plans.schema import AttributeSpec, EntitySpec, Star
from starfit.sources import synth, tables

WAYS = [(n, {}) for n in STRATEGIES if n != "entity_only"] + [("factorized", {"state": "arrow"}), ("factorized", {"semi": True, "pin": True}), ("materialized", {"sink": "persist"}), ("copartitioned", {"store": "bucketed", "parts": 3}), ("factorized_partitioned", {"store": "bucketed", "parts": 3})]


def micro(spark, entity=None, attribute=None, dangling="drop"):
    r = spark.createDataFrame(attribute or [(1, 1.0), (2, -2.0), (3, 5.0)], "k long, r double")
    s = spark.createDataFrame([(10, 1.0, 1.0, 0.5, 1), (11, -1.0, 1.0, -1.0, 1), (12, 1.0, 1.0, 2.0, 2), (13, -1.0, 1.0, 0.0, 2)] if entity is None else entity, "sid long, y double, one double, x double, fk long")
    return Star(EntitySpec(s, "y", ("one", "x")), (AttributeSpec("r", r, "k", "fk", ("r",)),), dangling)


HAND = {
    ("logistic", 0): (2.772589, [0, -1.75, 0]), ("squared", 0): (4, [0, -7, 0]), ("hinge", 0): (4, [0, -3.5, 0]),
    ("logistic", 1): (2.647933, [0.294781, -1.163282, -0.960563]), ("squared", 1): (4.47, [2.6, -1.9, -8.2]), ("hinge", 1): (3.4, [1.0, -1.5, -2.0]),
}


@pytest.mark.parametrize("name,options", WAYS)
def test_hand_values(spark, name, options):
    star = micro(spark)
    for (loss, k), (value, grad) in HAND.items():
        ev = STRATEGIES[name](star, LOSSES[loss], dict(options)).prepare()
        e = ev.evaluate([0, 0, 0] if k == 0 else [0.1, 0.2, -0.3])
        ev.close()
        assert e.n == 4 and abs(e.loss - value) < 1e-6
        np.testing.assert_allclose(e.grad, grad, atol=1e-6)


def test_losses_agree_with_numpy_and_differences(spark):
    m = np.array([-800.0, -3, -1, 0, 0.5, 1, 2, 800])
    df = spark.createDataFrame([(float(a), y) for a in m for y in (1.0, -1.0)], "a double, y double")
    for loss in LOSSES.values():
        if loss.name == "poisson":  # its mean is the score's exponential, which is infinite beyond 709
            df = df.where("abs(a) < 700")
        got = df.select("a", "y", loss.value(df.y, df.a).alias("f"), loss.slope(df.y, df.a).alias("g")).toPandas()
        assert np.isfinite(got[["f", "g"]].to_numpy()).all()
        np.testing.assert_allclose(got.f, loss.value_np(got.y, got.a), rtol=1e-12)
        np.testing.assert_allclose(got.g, loss.slope_np(got.y, got.a), rtol=1e-12)
        a, y, e = np.array([0.3, -0.7]), np.array([1.0, -1.0]), 1e-6
        np.testing.assert_allclose((loss.value_np(y, a + e) - loss.value_np(y, a - e)) / (2 * e), loss.slope_np(y, a), atol=1e-5)
    assert LOSSES["hinge"].slope_np(np.array([1.0]), np.array([1.0]))[0] == 0


@pytest.mark.parametrize("pair", ["ev_cust", "lab_doc", "lab_emb"])
@pytest.mark.parametrize("dangling", ["drop", "zero"])
def test_strategies_agree(spark, sf, pair, dangling):
    star = tables.star(spark, sf, pair, dangling=dangling)
    w = tables.weights(len(star.names))
    ref = STRATEGIES["materialized"](star, LOSSES["logistic"]).prepare().evaluate(w)
    for name, options in (("factorized", {}), ("factorized", {"state": "arrow"}), ("factorized_two_scan", {}), ("factorized_partitioned", {}), ("copartitioned_factorized", {})):
        e = STRATEGIES[name](star, LOSSES["logistic"], dict(options)).prepare().evaluate(w)
        assert e.n == ref.n
        np.testing.assert_allclose(e.grad, ref.grad, rtol=1e-9, atol=1e-9)


@pytest.mark.parametrize("name,options", WAYS)
def test_edges(spark, name, options):
    make = lambda star: STRATEGIES[name](star, LOSSES["logistic"], dict(options)).prepare()
    empty = make(micro(spark, entity=[])).evaluate([0.1, 0.2, 0.3])
    assert (empty.n, empty.loss, list(empty.grad)) == (0, 0.0, [0.0, 0.0, 0.0])
    rows = [(1, 1.0, 1.0, 1.0, 7), (2, -1.0, 1.0, 1.0, None), (3, 1.0, 1.0, 1.0, 1)]
    assert make(micro(spark, entity=rows)).evaluate([0, 0, 0]).n == 1
    zero = make(micro(spark, entity=rows, dangling="zero")).evaluate([0, 0, 0])
    assert zero.n == 3
    np.testing.assert_allclose(zero.grad, [-0.5, -0.5, -0.5])


def test_validation(spark):
    with pytest.raises(ValueError, match="repeat"):
        micro(spark, attribute=[(1, 1.0), (1, 2.0)]).validate()
    with pytest.raises(ValueError, match="not there"):
        micro(spark, attribute=[(1, 1.0)], dangling="error").validate()
    with pytest.raises(ValueError, match="no such columns"):
        Star(EntitySpec(spark.range(1), "y", ()), ())


def test_metamorphic(spark, sf):
    star = tables.star(spark, sf, "ord_cust")
    w = tables.weights(len(star.names))
    one = Factorized(star, LOSSES["logistic"]).prepare().evaluate(w)
    double = Star(EntitySpec(star.entity.df.union(star.entity.df).repartition(7), "y", star.entity.features), star.attributes)
    two = Factorized(double, LOSSES["logistic"]).prepare().evaluate(w)
    np.testing.assert_allclose(two.grad, 2 * one.grad, rtol=1e-9)
    # slopes summed over keys are the intercept's gradient
    g = KeyAsFeature(star, LOSSES["logistic"]).gradient([0.1, 0.2]).agg({"slope": "sum", "n": "sum"}).first()
    own = STRATEGIES["entity_only"](star, LOSSES["logistic"]).prepare().evaluate([0.1, 0.2])
    assert abs(g["sum(slope)"] - own.grad[0]) < 1e-9 and g["sum(n)"] == own.n


def plan_of(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_plans(spark, sf):
    star = tables.star(spark, sf, "li_part")
    w = tables.weights(len(star.names))
    for store in ("persist", "bucketed"):
        for name in ("copartitioned", "factorized_partitioned"):
            ev = STRATEGIES[name](star, LOSSES["logistic"], {"store": store, "parts": 4}).prepare()
            plan = plan_of(ev.pieces(w)[0])
            top = plan.split("InMemoryRelation")[0] if store == "persist" else plan
            assert "hashpartitioning" not in top, plan
            ev.close()
    fact = Factorized(star, LOSSES["logistic"]).prepare()
    plan = plan_of(fact.pieces(w)[0])
    assert "BroadcastHashJoin" in plan and "Cartesian" not in plan
    scans = lambda ev: sum(plan_of(p).count("lineitem.parquet") for p in ev.prepare().pieces(w))
    assert scans(FactorizedWide(star, LOSSES["logistic"])) * 2 == scans(FactorizedTwoScan(star, LOSSES["logistic"]))
    pruned = plan_of(Factorized(star.select_features(["qty"]), LOSSES["logistic"]).prepare().pieces([0.1])[0])
    assert "p_size" not in pruned and "l_tax" not in pruned


def test_star(spark, sf):
    star = tables.star(spark, sf, "star3")
    w = tables.weights(len(star.names))
    ref = STRATEGIES["lazy_join"](star, LOSSES["logistic"]).evaluate(w)
    for keep in (None, (True, False, False), (False, False, False)):
        e = FactorizedStar(star, LOSSES["logistic"], {"resident": keep}).prepare().evaluate(w)
        assert e.n == ref.n
        np.testing.assert_allclose(e.grad, ref.grad, rtol=1e-9, atol=1e-9)


def test_optimisers(spark):
    star = synth.star(spark, 400, 20, 3, 2, seed=1, parts=2)
    ev = Factorized(star, LOSSES["squared"]).prepare()
    exact = model.least_squares(star)
    best = ev.evaluate(exact, mean=True).loss
    slow = fit_bgd(ev, schedule=Schedule(0.1), stop=Stop(6))
    for fit in (fit_cg, fit_lbfgs, fit_bfgs):
        r = fit(ev, stop=Stop(6))
        assert best - 1e-9 <= r.loss <= slow.loss + 1e-12
        assert all(a[1] >= b[1] - 1e-12 for a, b in zip(r.rows, r.rows[1:]))
    np.testing.assert_allclose(fit_lbfgs(ev, stop=Stop(20)).w, exact, atol=1e-3)
    a = fit_bgd(ev, stop=Stop(2), search=Backtracking())
    b = fit_bgd(ev, stop=Stop(2), search=Backtracking(batched=False))
    np.testing.assert_allclose(a.w, b.w, rtol=1e-9)
    assert a.evaluations <= b.evaluations
    np.testing.assert_allclose(fit_cg(ev, stop=Stop(1)).w, a.w * 0 + fit_bgd(ev, stop=Stop(1), search=Backtracking()).w)
    sparse = fit_proximal(ev, Penalty(l1=10.0, free=()), schedule=Schedule(0.1), stop=Stop(3))
    assert np.count_nonzero(sparse.w) == 0
    assert slow.history(spark).count() == 6


def test_model_use(spark, sf, tmp_path):
    star = tables.star(spark, sf, "ord_cust")
    w = np.array(tables.weights(len(star.names)))
    model.save_model(spark, star, w, str(tmp_path / "m"))
    np.testing.assert_allclose(model.load_model(spark, str(tmp_path / "m")), w)
    p = model.predict(star, w).toPandas()
    pos, neg = p[p.y > 0].score.to_numpy(), p[p.y <= 0].score.to_numpy()
    brute = ((pos[:, None] > neg[None]).mean() + 0.5 * (pos[:, None] == neg[None]).mean())
    assert abs(model.auc(model.predict(star, w)).first()["auc"] - brute) < 1e-9


def test_adaptive_matches_fixed(spark, sf):
    star = tables.star(spark, sf, "ord_cust")
    a = planner.fit_adaptive(star, LOSSES["logistic"], Schedule(1.0), Stop(3))
    b = fit_bgd(Factorized(star, LOSSES["logistic"]).prepare(), schedule=Schedule(1.0), stop=Stop(3))
    np.testing.assert_allclose(a.w, b.w, rtol=1e-9, atol=1e-12)


def test_synthesis_does_not_depend_on_partitions(spark):
    a, b = (synth.star(spark, 300, 10, 3, 2, seed=5, parts=p) for p in (1, 7))
    assert sorted(map(tuple, a.joined().collect())) == sorted(map(tuple, b.joined().collect()))
