"""All strategies give one result or one error: nulls, doubled keys, large keys, other key types; one scan a star; streams that start again."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from starfit.functions.encoders import index
from starfit.functions.losses import LOSSES
from starfit.operators.evaluators import STRATEGIES, FactorizedStar, bucket_count
from starfit.plans.schema import AttributeSpec, EntitySpec, Star
from starfit.sources import io, tables
from starfit.streaming import streams

WAYS = [(n, {}) for n in STRATEGIES if n != "entity_only"] + [("factorized", {"state": "arrow"}), ("copartitioned", {"store": "bucketed", "parts": 3}), ("factorized_partitioned", {"overpartition": 3})]
BIG = 2**60


def make(spark, s, r, key="long", **more):
    s = spark.createDataFrame(s, f"y double, one double, x double, fk {key}")
    r = spark.createDataFrame(r, f"k {key}, r double")
    return Star(EntitySpec(s, "y", ("one", "x")), (AttributeSpec("r", r, "k", "fk", ("r",)),), **more)


def run(star, name, options):
    ev = STRATEGIES[name](star, LOSSES["squared"], dict(options)).prepare()
    e = ev.evaluate([0.1, 0.2, 0.3])
    ev.close()
    return e


def plain(s, r, zero=False, nulls=False):
    """The same by hand."""
    of, n, loss, grad = {k: v or 0.0 for k, v in r if k is not None}, 0, 0.0, np.zeros(3)
    for y, one, x, fk in s:
        if fk in of or zero:
            v = np.array([one, (x or 0.0) if nulls else x, of.get(fk, 0.0)])
            a = v @ [0.1, 0.2, 0.3]
            n, loss, grad = n + 1, loss + (a - y) ** 2, grad + 2 * (a - y) * v
    return n, loss, grad


@pytest.mark.parametrize("name,options", WAYS)
def test_one_result(spark, name, options):
    s = [(1.0, 1.0, 0.5, BIG + 1), (-1.0, 1.0, 2.0, BIG + 2), (1.0, 1.0, 1.0, None), (0.5, 1.0, -1.0, 7), (2.0, 1.0, 0.0, BIG + 2)]
    r = [(BIG + 1, 1.0), (BIG + 2, 5.0), (None, 9.0), (None, 8.0)]
    for policy in ("drop", "zero"):
        got, want = run(make(spark, s, r, dangling=policy), name, options), plain(s, r, policy == "zero")
        assert got.n == want[0] and abs(got.loss - want[1]) < 1e-9
        np.testing.assert_allclose(got.grad, want[2], atol=1e-9)
    gaps = [(1.0, 1.0, None, BIG + 1), (3.0, 1.0, 1.0, BIG + 2)], [(BIG + 1, None), (BIG + 2, 5.0)]
    got, want = run(make(spark, *gaps, nulls="zero"), name, options), plain(*gaps, nulls=True)
    assert got.n == want[0] and abs(got.loss - want[1]) < 1e-9
    np.testing.assert_allclose(got.grad, want[2], atol=1e-9)
    text = [(y, o, x, f"k{k}") for y, o, x, k in s], [(f"k{k}", v) for k, v in r[:2]]
    got, want = run(make(spark, *text, key="string"), name, options), plain(*text)
    assert got.n == want[0]
    np.testing.assert_allclose(got.grad, want[2], atol=1e-9)


@pytest.mark.parametrize("name,options", [w for w in WAYS if w[0] in ("materialized", "lazy_join", "factorized_partitioned", "factorized_star")])
def test_one_error(spark, name, options):
    s = [(1.0, 1.0, 0.5, 1), (-1.0, 1.0, 2.0, 2)]
    for star, why in (
        (make(spark, s, [(1, 1.0), (1, 2.0), (2, 3.0)]), "keys repeat"),
        (make(spark, s, [(1, None), (2, 3.0)]), "null features"),
        (make(spark, [(1.0, 1.0, None, 1)], [(1, 2.0)]), "null labels or features"),
        (make(spark, [(None, 1.0, 1.0, 1)], [(1, 2.0)], nulls="zero"), "null labels"),
        (make(spark, s, [(1, 2.0)], dangling="error"), "not there"),
    ):
        with pytest.raises(ValueError, match=why):
            STRATEGIES[name](star, LOSSES["squared"], dict(options)).prepare()


def test_star_scans_the_entity_once(spark, sf):
    star = tables.star(spark, sf, "star3")
    w = tables.weights(len(star.names))
    for keep in (None, (False, False, False)):
        pieces = FactorizedStar(star, LOSSES["logistic"], {"resident": keep}).prepare().pieces(w)
        assert len(pieces) == 1
        assert pieces[0]._jdf.queryExecution().executedPlan().toString().count("lineitem.parquet") == 1


def test_parts_follow_the_state(spark, sf):
    star = tables.star(spark, sf, "li_ord")
    assert bucket_count(star) == 1 and bucket_count(star, 3400) == 15
    ev = STRATEGIES["factorized_partitioned"](star, LOSSES["logistic"], {"core_bytes": 3400, "overpartition": 2}).prepare()
    assert ev.s.rdd.getNumPartitions() == 30
    ev.close()


def test_index_numbers_levels_in_order(spark):
    df = spark.createDataFrame([(x,) for x in ["b", "a", None, "c", "a", "é"]], "v string")
    assert sorted((r["v"] or "", r["v_index"]) for r in index(df, "v").collect()) == [("", 0), ("a", 1), ("a", 1), ("b", 2), ("c", 3), ("é", 4)]


def test_stream_goes_on_after_a_restart(spark, sf, tmp_path):
    """Files that arrive between two runs of one checkpoint are added to the sums of the first run."""
    star = tables.star(spark, sf, "ev_cust")
    w = tables.weights(len(star.names))
    rows = star.entity.df.withColumn("half", F.pmod(F.xxhash64("fk_customer", "val"), F.lit(2)))
    where, kept = str(tmp_path / "in"), str(tmp_path / "sums")
    for half in (0, 1):
        rows.where(F.col("half") == half).drop("half").coalesce(1).write.mode("append").parquet(where)
        stream = spark.readStream.schema(star.entity.df.schema).parquet(where)
        total = streams.GradientSum(star, LOSSES["logistic"], w, kept)
        streams.run_available(stream, batch=total, checkpoint=str(tmp_path / "cp"))
    want = STRATEGIES["factorized"](star, LOSSES["logistic"]).prepare().evaluate(w)
    got = total.totals()
    assert got["n"] == want.n and abs(got["loss"] - want.loss) < 1e-6
    np.testing.assert_allclose([got[f] for f in star.names], want.grad, atol=1e-6)


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    path = str(tmp_path / "late")
    for k, times in enumerate((["2024-01-01 00:00:00", "2024-01-01 10:00:00"], ["2024-01-01 20:00:00"], ["2024-01-01 01:00:00", "2024-01-02 10:00:00"])):
        spark.createDataFrame([(t,) for t in times], "t string").select(F.col("t").cast("timestamp").alias("ts")).coalesce(1).write.mode("append").parquet(path)
        stream = streams.source(spark, path, spark.read.parquet(path).schema)
        agg = streams.windowed(stream, "tumbling", "1 hour", watermark="2 hours")
        q = agg.writeStream.outputMode("append").format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
        q.awaitTermination()
        if k == 2:
            assert streams.late_rows(q) == 1
    assert io.read(spark, str(tmp_path / "out")).count() == 3
