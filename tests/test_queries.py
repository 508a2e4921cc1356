"""A few registered queries against DuckDB (all of them run outside the test suite), and the import contract."""

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from starfit.operators import relational as rel

NAMES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SOME = [
    "eval_logistic_factorized_li_part", "eval_squared_copartitioned_li_part", "eval_hinge_factorized_two_scan_li_part", "bgd_hinge_ev_cust_k5", "step2_grouped_slopes", "fk_onehot_gradient",
    "metrics_auc", "join_asof_events", "join_interval_events", "agg_cube", "win_range_frame", "fn_losses_sql_functions", "str_session", "str_gradient_accumulate", "sink_bucketed_join", "udtf_feature_rows",
]


def plain(v):
    return repr(float(v)) if isinstance(v, float) else str(v)


@pytest.mark.parametrize("name", SOME)
def test_against_sql(spark, sf, name):
    con = duckdb.connect()
    for t in NAMES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df = entry.queries()[name](spark, sf)
    got = con.execute(entry.oracle_sql()[name])
    cols = [c[0] for c in got.description]
    assert sorted(cols) == sorted(df.columns)
    assert sorted(tuple(plain(r[c]) for c in cols) for r in df.collect()) == sorted(tuple(map(plain, r)) for r in got.fetchall())


def test_salted_join_broadcasts_no_repeats(spark, sf):
    """Its right side is repeated 16 times, which Spark's size estimate leaves out."""
    df = entry.queries()["join_salted"](spark, sf)
    got = sorted(map(tuple, df.collect()))
    plan = df._jdf.queryExecution().executedPlan().toString()  # after the run, so with what adaptive execution made of it
    assert "SortMergeJoin" in plan and "BroadcastExchange" not in plan
    con = duckdb.connect()
    for t in ("orders", "customer"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    assert got == sorted(con.execute(entry.oracle_sql()["join_salted"]).fetchall())


def test_salted_join_by_hand(spark):
    """A hot key, keys of one side only, null keys and a repeated right key; a right side marked for broadcast is shuffled as well."""
    l = spark.createDataFrame([(1, i) for i in range(200)] + [(2, 1), (3, 1), (None, 1)], "k long, a long")
    r = spark.createDataFrame([(1, "x"), (2, "y"), (2, "z"), (4, "w"), (None, "n")], "k long, b string")
    for right in (r, F.broadcast(r)):
        df = rel.salted_join(l, right, "k")
        assert df.columns == ["k", "a", "b"]
        assert sorted(map(tuple, df.collect())) == [(1, i, "x") for i in range(200)] + [(2, 1, "y"), (2, 1, "z")]
        assert "BroadcastExchange" not in df._jdf.queryExecution().executedPlan().toString()


def test_entry(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_queries_are_listed_without_a_session():
    """A fresh process without Spark lists every query and its SQL; only calling one needs a session."""
    import subprocess
    import sys

    code = "import __spark_entry__ as e; q, o = e.queries(), e.oracle_sql(); assert set(o) <= set(q); from pyspark.sql import SparkSession; assert SparkSession.getActiveSession() is None; print(len(q))"
    import os

    out = subprocess.run([sys.executable, "-c", code], cwd=os.path.dirname(os.path.abspath(entry.__file__)), capture_output=True, text=True, timeout=300)
    assert out.returncode == 0, out.stderr[-2000:]
    assert int(out.stdout.split()[-1]) > 200
