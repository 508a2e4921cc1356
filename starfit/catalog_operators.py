"""Queries on the operators around the methods: sources and sinks, relational operators, functions, streams."""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from starfit.functions import udfs
from starfit.functions.encoders import OneHot, Scaler, bucketize, frequency, impute, index, poly2
from starfit.functions.losses import LOSSES
from starfit.functions.vectors import array_dot, exploded_sums, pack
from starfit.operators import relational as rel
from starfit.plans.schema import Star
from starfit.sources import checks, io, tables
from starfit.sources.tables import names, weights
from starfit.streaming import streams

ENTRIES: dict[str, tuple] = {}


def entry(name: str, sql: str | None = None):
    def keep(fn):
        ENTRIES[name] = (fn, sql)
        return fn

    return keep


def T(spark: SparkSession, d: str, *which: str):
    got = [tables.table(spark, d, w) for w in which]
    return got[0] if len(got) == 1 else got


def r6(c) -> object:
    return F.round(c, 6) + F.lit(0.0)


def n_rows():
    """Columns are made when a query is called: without a session there is no JVM to make them."""
    return F.count(F.lit(1)).alias("n")


# --- sources and sinks ---
SHIP = "SELECT l_returnflag, count(*) AS n, CAST(sum(l_linenumber) AS BIGINT) AS total FROM lineitem GROUP BY 1"


def ship(df: DataFrame) -> DataFrame:
    return df.groupBy("l_returnflag").agg(n_rows(), F.sum("l_linenumber").cast("long").alias("total"))


@entry("src_parquet_counts", SHIP)
def _(s, d):
    return ship(io.read(s, f"{d}/lineitem.parquet", columns=["l_returnflag", "l_linenumber"]))


def roundtrip(kind: str):
    def run(s, d):
        df = T(s, d, "lineitem").select("l_returnflag", "l_linenumber")
        path = f"{io.scratch_dir(s)}/{kind}-{uuid.uuid4().hex}"
        io.write(df, path, kind)
        return ship(io.read(s, path, kind, schema=df.schema))

    return run


for kind in ("csv", "json", "orc"):
    entry(f"src_{kind}_roundtrip", SHIP)(roundtrip(kind))


@entry("sink_partitioned", "SELECT count(*) AS n, CAST(sum(l_linenumber) AS BIGINT) AS total FROM lineitem WHERE l_returnflag = 'R'")
def _(s, d):
    path = f"{io.scratch_dir(s)}/part-{uuid.uuid4().hex}"
    io.write(T(s, d, "lineitem").select("l_returnflag", "l_linenumber"), path, partition_by=["l_returnflag"])
    return io.read(s, path).where("l_returnflag = 'R'").agg(n_rows(), F.sum("l_linenumber").cast("long").alias("total"))


@entry("sink_bucketed_join", "SELECT p_type, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")
def _(s, d):
    li, part = T(s, d, "lineitem", "part")
    a, b = (f"b_{x}_{uuid.uuid4().hex}" for x in "lp")
    io.write(li.select("l_partkey"), a, bucket_by=(8, "l_partkey"), sort_by=["l_partkey"])
    io.write(part.select("p_partkey", "p_type"), b, bucket_by=(8, "p_partkey"), sort_by=["p_partkey"])
    return rel.join(s.table(a), s.table(b), F.col("l_partkey") == F.col("p_partkey"), strategy="merge").groupBy("p_type").agg(n_rows())


# --- projection and filter ---
@entry("flt_range_lineitem", "SELECT count(*) AS n, round(avg(l_quantity), 6) + 0e0 AS q FROM lineitem WHERE l_discount BETWEEN 0.03 AND 0.07 AND l_shipdate >= TIMESTAMP '1998-01-01' AND l_shipdate < TIMESTAMP '1999-01-01'")
def _(s, d):
    keep = F.col("l_discount").between(0.03, 0.07) & (F.col("l_shipdate") >= F.expr("TIMESTAMP_NTZ '1998-01-01'")) & (F.col("l_shipdate") < F.expr("TIMESTAMP_NTZ '1999-01-01'"))
    return T(s, d, "lineitem").where(keep).agg(n_rows(), r6(F.avg("l_quantity")).alias("q"))


@entry("flt_in_like_part", "SELECT p_partkey, p_name FROM part WHERE p_brand IN ('Brand#3', 'Brand#7') AND p_name LIKE '%ring%' AND regexp_matches(p_type, '^(S|L)') AND p_size IS NOT NULL")
def _(s, d):
    p = T(s, d, "part")
    return p.where(p.p_brand.isin("Brand#3", "Brand#7") & p.p_name.like("%ring%") & p.p_type.rlike("^(S|L)") & p.p_size.isNotNull()).select("p_partkey", "p_name")


@entry("proj_case_expr", "SELECT CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'mid' ELSE 'large' END AS band, count(*) AS n FROM part GROUP BY 1")
def _(s, d):
    return T(s, d, "part").select(F.when(F.col("p_size") < 10, "small").when(F.col("p_size") < 30, "mid").otherwise("large").alias("band")).groupBy("band").agg(n_rows())


# --- joins ---
for hint in ("broadcast", "shuffle_hash", "merge"):

    def run(s, d, hint=hint):
        o, c = T(s, d, "orders", "customer")
        return rel.join(o, c, F.col("o_custkey") == F.col("c_custkey"), strategy=hint).groupBy("c_mktsegment").agg(n_rows())

    entry(f"join_inner_{hint}", "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")(run)

for how, sql in (("left", "LEFT"), ("right", "RIGHT"), ("full", "FULL")):

    def run(s, d, how=how):
        lab, e = T(s, d, "labels", "embeddings")
        return lab.select("doc_id", "toxic").join(e.select("vec_id", "label"), F.col("doc_id") == F.col("vec_id"), how).select("doc_id", "toxic", "vec_id", "label")

    entry(f"join_{how}", f"SELECT doc_id, toxic, vec_id, label FROM labels {sql} JOIN embeddings ON doc_id = vec_id")(run)


@entry("join_semi_referenced", "SELECT count(*) AS n FROM customer WHERE c_custkey IN (SELECT user_id FROM events)")
def _(s, d):
    c, e = T(s, d, "customer", "events")
    return rel.semi(c, e, F.col("c_custkey") == F.col("user_id")).agg(n_rows())


@entry("join_anti_unreferenced", "SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")
def _(s, d):
    o, li = T(s, d, "orders", "lineitem")
    return rel.anti(o, li, F.col("o_orderkey") == F.col("l_orderkey")).select("o_orderkey")


@entry("join_null_safe", "SELECT count(*) AS n FROM (SELECT nullif(p_size, 1) AS a FROM part) x JOIN (SELECT DISTINCT nullif(p_size, 1) AS b FROM part) y ON a IS NOT DISTINCT FROM b")
def _(s, d):
    p = T(s, d, "part").select(F.nullif("p_size", F.lit(1)).alias("a"))
    return p.join(p.distinct().withColumnRenamed("a", "b"), F.col("a").eqNullSafe(F.col("b"))).agg(n_rows())


@entry("join_theta_band", "WITH b(lo, hi) AS (VALUES (1, 10), (11, 30), (25, 50)) SELECT lo, count(*) AS n FROM part JOIN b ON p_size BETWEEN lo AND hi GROUP BY 1")
def _(s, d):
    bands = s.createDataFrame([(1, 10), (11, 30), (25, 50)], "lo int, hi int")
    return rel.theta(T(s, d, "part"), bands, F.col("p_size").between(F.col("lo"), F.col("hi"))).groupBy("lo").agg(n_rows())


@entry("join_cross_region_nation", "SELECT count(*) AS n, count(*) FILTER (n_regionkey = r_regionkey) AS own FROM region, nation")
def _(s, d):
    r, n = T(s, d, "region", "nation")  # five and twenty-five rows
    return n.crossJoin(F.broadcast(r)).agg(n_rows(), F.sum((F.col("n_regionkey") == F.col("r_regionkey")).cast("long")).alias("own"))


@entry("join_asof_events", "SELECT p.event_id, v.event_id AS view_id, v.value AS view_value FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') v ON p.user_id = v.user_id AND p.ts >= v.ts")
def _(s, d):
    e = T(s, d, "events")
    p = e.where("event_type = 'purchase'").select("event_id", "user_id", "ts")
    v = e.where("event_type = 'view'").select(F.col("event_id").alias("view_id"), "user_id", "ts", F.col("value").alias("view_value"))
    return rel.asof(p, v, "ts", ["user_id"], ["view_id", "view_value"]).select("event_id", "view_id", "view_value")


@entry("join_interval_events", "SELECT a.event_id, b.event_id AS event_id_r FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND epoch_us(b.ts) // 1000000 BETWEEN epoch_us(a.ts) // 1000000 - 3600 AND epoch_us(a.ts) // 1000000 + 3600")
def _(s, d):
    e = T(s, d, "events").select("event_id", "user_id", "event_type", F.unix_seconds(F.col("ts").cast("timestamp")).alias("t"))
    pick = lambda k: e.where(F.col("event_type") == k).drop("event_type")
    return rel.interval(pick("view"), pick("purchase"), "t", ["user_id"], 3600, 3600).select("event_id", "event_id_r")


@entry("join_salted", "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def _(s, d):
    o, c = T(s, d, "orders", "customer")
    return rel.salted_join(o.select(F.col("o_custkey").alias("k"), "o_orderkey"), c.select(F.col("c_custkey").alias("k"), "c_mktsegment"), "k").groupBy("c_mktsegment").agg(n_rows())


@entry("join_star3_features", "SELECT p_type, s_nationkey, o_orderstatus, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2, 3")
def _(s, d):
    li, p, su, o = T(s, d, "lineitem", "part", "supplier", "orders")
    j = li.join(p, F.col("l_partkey") == F.col("p_partkey")).join(su, F.col("l_suppkey") == F.col("s_suppkey")).join(o, F.col("l_orderkey") == F.col("o_orderkey"))
    return j.groupBy("p_type", "s_nationkey", "o_orderstatus").agg(n_rows())


@entry("join_snowflake_fold", "SELECT r_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1")
def _(s, d):
    c, n, r = T(s, d, "customer", "nation", "region")
    return c.join(n, F.col("c_nationkey") == F.col("n_nationkey")).join(r, F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name").agg(n_rows())


# --- aggregation ---
@entry("agg_basic", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(avg(l_quantity), 6) + 0e0 AS a, min(l_discount) AS lo, max(l_extendedprice) AS hi FROM lineitem GROUP BY 1, 2")
def _(s, d):
    return rel.group(T(s, d, "lineitem"), ["l_returnflag", "l_linestatus"], [n_rows(), r6(F.avg("l_quantity")).alias("a"), F.min("l_discount").alias("lo"), F.max("l_extendedprice").alias("hi")])


@entry("agg_distinct", "SELECT l_returnflag, count(DISTINCT l_suppkey) AS k, CAST(sum(DISTINCT l_linenumber) AS BIGINT) AS t FROM lineitem GROUP BY 1")
def _(s, d):
    return T(s, d, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_suppkey").alias("k"), F.sum_distinct("l_linenumber").cast("long").alias("t"))


@entry("agg_filter_clause", "SELECT count(*) FILTER (l_tax > 0.05) AS a, CAST(sum(l_linenumber) FILTER (l_returnflag = 'N') AS BIGINT) AS b FROM lineitem")
def _(s, d):
    T(s, d, "lineitem").createOrReplaceTempView("v_lineitem")
    return s.sql("SELECT count(*) FILTER (WHERE l_tax > 0.05D) AS a, sum(l_linenumber) FILTER (WHERE l_returnflag = 'N') AS b FROM v_lineitem")


@entry("agg_moments", "SELECT round(stddev_samp(l_quantity), 6) AS sd, round(var_pop(l_discount), 8) AS v, round(corr(l_quantity, l_tax), 6) + 0e0 AS c, round(covar_pop(l_quantity, l_tax), 6) + 0e0 AS k FROM lineitem")
def _(s, d):
    return T(s, d, "lineitem").agg(F.round(F.stddev("l_quantity"), 6).alias("sd"), F.round(F.var_pop("l_discount"), 8).alias("v"), r6(F.corr("l_quantity", "l_tax")).alias("c"), r6(F.covar_pop("l_quantity", "l_tax")).alias("k"))


@entry("agg_percentile", "SELECT l_returnflag, round(quantile_cont(l_extendedprice, 0.25), 6) AS q1, round(quantile_cont(l_extendedprice, 0.5), 6) AS q2 FROM lineitem GROUP BY 1")
def _(s, d):
    return T(s, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.percentile("l_extendedprice", 0.25), 6).alias("q1"), F.round(F.percentile("l_extendedprice", 0.5), 6).alias("q2"))


@entry("agg_max_by_mode", "SELECT c_mktsegment, arg_max(c_custkey, c_acctbal) AS k, CAST(max(c_acctbal) AS DOUBLE) AS m FROM customer GROUP BY 1")
def _(s, d):
    return T(s, d, "customer").groupBy("c_mktsegment").agg(F.max_by("c_custkey", "c_acctbal").alias("k"), F.max("c_acctbal").alias("m"))


@entry("agg_collect_set", "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY 1")
def _(s, d):
    return T(s, d, "nation").groupBy("n_regionkey").agg(F.array_join(F.array_sort(F.collect_set("n_name")), ",").alias("names"))


@entry("agg_approx_distinct")
def _(s, d):
    return T(s, d, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey").alias("k"), F.percentile_approx("l_extendedprice", 0.5).alias("m"))


for mode in ("rollup", "cube"):

    def run(s, d, mode=mode):
        return rel.group(T(s, d, "orders"), ["o_orderstatus", "o_orderpriority"], [n_rows(), F.grouping_id().cast("long").alias("g")], mode)

    entry(f"agg_{mode}", f"SELECT o_orderstatus, o_orderpriority, count(*) AS n, CAST(grouping_id(o_orderstatus, o_orderpriority) AS BIGINT) AS g FROM orders GROUP BY {mode.upper()} (o_orderstatus, o_orderpriority)")(run)


@entry("agg_grouping_sets", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")
def _(s, d):
    o = T(s, d, "orders")
    return rel.group(o, ["o_orderstatus", "o_orderpriority"], [n_rows()], "sets", [["o_orderstatus"], ["o_orderpriority"], []])


@entry("agg_pivot", "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS F, count(*) FILTER (o_orderstatus = 'O') AS O, count(*) FILTER (o_orderstatus = 'P') AS P FROM orders GROUP BY 1")
def _(s, d):
    return rel.pivot(T(s, d, "orders"), ["o_orderpriority"], "o_orderstatus", ["F", "O", "P"], F.count(F.lit(1)))


@entry("agg_unpivot", "SELECT c_custkey, 'nation' AS name, CAST(c_nationkey AS BIGINT) AS value FROM customer UNION ALL SELECT c_custkey, 'len', length(c_name) FROM customer")
def _(s, d):
    c = T(s, d, "customer").select("c_custkey", F.col("c_nationkey").cast("long").alias("nation"), F.length("c_name").cast("long").alias("len"))
    return rel.unpivot(c, ["c_custkey"], ["nation", "len"])


# --- windows, order, sets ---
@entry("win_rank_topn", "SELECT o_custkey, o_orderkey, rank() OVER w AS r, dense_rank() OVER w AS dr, row_number() OVER w AS rn FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey)")
def _(s, d):
    return rel.window(T(s, d, "orders"), ["o_custkey"], [F.desc("o_totalprice"), "o_orderkey"], {"r": F.rank(), "dr": F.dense_rank(), "rn": F.row_number()}).select("o_custkey", "o_orderkey", *[F.col(c).cast("long").alias(c) for c in ("r", "dr", "rn")])


@entry("win_lag_lead", "SELECT event_id, lag(event_id) OVER w AS p, lead(event_id, 2) OVER w AS f, first_value(event_id) OVER w AS a FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def _(s, d):
    return rel.window(T(s, d, "events"), ["user_id"], ["ts", "event_id"], {"p": F.lag("event_id"), "f": F.lead("event_id", 2), "a": F.first("event_id")}).select("event_id", "p", "f", "a")


@entry("win_rows_frame", "SELECT event_id, count(*) OVER w AS c, min(event_id) OVER w AS m, nth_value(event_id, 2) OVER w AS k FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)")
def _(s, d):
    return rel.window(T(s, d, "events"), ["user_id"], ["ts", "event_id"], {"c": F.count(F.lit(1)), "m": F.min("event_id"), "k": F.nth_value("event_id", 2)}, ("rows", -2, 0)).select("event_id", "c", "m", "k")


@entry("win_range_frame", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY CAST(floor(o_totalprice) AS BIGINT) RANGE BETWEEN 50000 PRECEDING AND 50000 FOLLOWING) AS c FROM orders")
def _(s, d):
    o = T(s, d, "orders").withColumn("t", F.floor("o_totalprice"))
    return rel.window(o, ["o_custkey"], ["t"], {"c": F.count(F.lit(1))}, ("range", -50000, 50000)).select("o_orderkey", "c")


@entry("win_ntile", "SELECT c_custkey, CAST(ntile(4) OVER w AS BIGINT) AS q, round(percent_rank() OVER w, 6) + 0e0 AS p FROM customer WINDOW w AS (PARTITION BY c_mktsegment ORDER BY c_acctbal, c_custkey)")
def _(s, d):
    return rel.window(T(s, d, "customer"), ["c_mktsegment"], ["c_acctbal", "c_custkey"], {"q": F.ntile(4), "p": F.percent_rank()}).select("c_custkey", F.col("q").cast("long").alias("q"), r6("p").alias("p"))


@entry("topk_global", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
def _(s, d):
    return rel.top_k(T(s, d, "orders"), 10, [F.desc("o_totalprice"), "o_orderkey"]).select("o_orderkey", "o_totalprice")


@entry("topk_per_group", "SELECT p_brand, p_partkey FROM (SELECT *, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS k FROM part) WHERE k <= 3")
def _(s, d):
    return rel.top_k(T(s, d, "part"), 3, [F.desc("p_retailprice"), "p_partkey"], ["p_brand"]).select("p_brand", "p_partkey")


@entry("sort_limit_offset", "SELECT c_custkey FROM customer ORDER BY c_acctbal NULLS LAST, c_custkey LIMIT 7 OFFSET 5")
def _(s, d):
    return T(s, d, "customer").orderBy(F.col("c_acctbal").asc_nulls_last(), "c_custkey").offset(5).limit(7).select("c_custkey")


SETS = {"union_all": ("union", True, "UNION ALL"), "union": ("union", False, "UNION"), "intersect": ("intersect", False, "INTERSECT"), "intersect_all": ("intersect", True, "INTERSECT ALL"), "except": ("except", False, "EXCEPT"), "except_all": ("except", True, "EXCEPT ALL")}
for label, (kind, every, word) in SETS.items():

    def run(s, d, kind=kind, every=every):
        c, su = T(s, d, "customer", "supplier")
        return rel.setop(c.select(F.col("c_nationkey").alias("k")), su.select(F.col("s_nationkey").alias("k")), kind, every)

    entry(f"set_{label}", f"SELECT c_nationkey AS k FROM customer {word} SELECT s_nationkey FROM supplier")(run)


@entry("set_distinct", "SELECT DISTINCT p_type, p_brand FROM part")
def _(s, d):
    return T(s, d, "part").select("p_type", "p_brand").dropDuplicates()


@entry("set_union_by_name", "SELECT s_suppkey AS k, s_name AS n, NULL::VARCHAR AS seg FROM supplier UNION ALL SELECT c_custkey, c_name, c_mktsegment FROM customer")
def _(s, d):
    c, su = T(s, d, "customer", "supplier")
    a = su.select(F.col("s_suppkey").alias("k"), F.col("s_name").alias("n"))
    return a.unionByName(c.select(F.col("c_mktsegment").alias("seg"), F.col("c_name").alias("n"), F.col("c_custkey").alias("k")), allowMissingColumns=True)


# --- subqueries and SQL text ---
SQLS = {
    "sub_scalar": "SELECT c_custkey FROM customer WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer)",
    "sub_correlated": "SELECT p_partkey FROM part p WHERE p_retailprice >= (SELECT max(p_retailprice) FROM part q WHERE q.p_brand = p.p_brand)",
    "sub_exists": "SELECT count(*) AS n FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_quantity > 49)",
    "sub_not_in": "SELECT count(*) AS n FROM part WHERE p_partkey NOT IN (SELECT l_partkey FROM lineitem WHERE l_quantity > 45)",
    "fn_string_part": "SELECT p_partkey, upper(p_name) AS u, substring(p_name, 2, 3) AS s, length(trim(p_name)) AS n, instr(p_name, 'ring') AS i, lpad(p_brand, 12, '*') AS l, replace(p_type, 'O', '0') AS t FROM part",
    "fn_date_orders": "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, date_trunc('month', o_orderdate) = date_trunc('month', o_orderdate + INTERVAL 1 DAY) AS same FROM orders",
    "fn_math": "SELECT l_orderkey, round(ln(1e0 + l_quantity), 6) AS a, round(exp(-l_tax), 6) AS b, abs(l_linenumber - 4) AS c, greatest(l_discount, l_tax) AS g, round(sqrt(l_quantity), 6) AS q, CAST(floor(l_extendedprice) AS BIGINT) AS f FROM lineitem",
    "fn_decimal_exact": "SELECT l_returnflag, CAST(sum(CAST(l_extendedprice AS DECIMAL(18, 2))) AS DOUBLE) AS total FROM lineitem GROUP BY l_returnflag",
    "fn_null_logic": "SELECT coalesce(nullif(p_size, 10), -1) AS v, count(*) AS n, count(nullif(p_size, 10)) AS k FROM part GROUP BY coalesce(nullif(p_size, 10), -1)",
    "sql_factorized_steps": "WITH hr AS (SELECT p_partkey AS k, 5e-1 * p_size / 50e0 AS ip FROM part), e AS (SELECT l_partkey AS k, CASE WHEN l_returnflag = 'R' THEN 1e0 ELSE -1e0 END AS y, 3e-1 * l_quantity / 50e0 + ip AS a FROM lineitem JOIN hr ON l_partkey = k), hs AS (SELECT k, sum(-y / (1e0 + exp(y * a))) AS g, count(*) AS n FROM e GROUP BY k) SELECT round(sum(g * p_size / 50e0) / sum(n), 6) + 0e0 AS d FROM hs JOIN part ON p_partkey = k",
}
for label, text in SQLS.items():

    def run(s, d, text=text):
        for t in ("customer", "part", "orders", "lineitem"):
            T(s, d, t).createOrReplaceTempView(t)
        return s.sql(text)

    entry(label, text)(run)


# --- functions ---
@entry("fn_url_parts", "SELECT page_id, regexp_extract(url, '^https?://([^/]+)', 1) AS host, regexp_extract(url, '/(de|en|es|fr)/', 1) AS lang FROM pages")
def _(s, d):
    return T(s, d, "pages").select("page_id", F.regexp_extract("url", "^https?://([^/]+)", 1).alias("host"), F.regexp_extract("url", "/(de|en|es|fr)/", 1).alias("lang"))


@entry("fn_interval_ship", "SELECT l_returnflag, count(*) FILTER (l_shipdate > o_orderdate + INTERVAL 30 DAY) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def _(s, d):
    li, o = T(s, d, "lineitem", "orders")
    late = (F.col("l_shipdate") > F.col("o_orderdate") + F.expr("INTERVAL 30 DAYS")).cast("long")
    return li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).groupBy("l_returnflag").agg(F.sum(late).alias("n"))


LOSS_SQL = " UNION ALL ".join(f"SELECT '{k}' AS kind, round(avg({r.value_sql('y', 'a')}), 6) AS f, round(avg({r.slope_sql('y', 'a')}), 6) + 0e0 AS g FROM (SELECT l_discount * 40e0 - 2e0 AS a, CASE WHEN l_returnflag = 'R' THEN 1e0 ELSE -1e0 END AS y FROM lineitem)" for k, r in LOSSES.items())


@entry("fn_losses", LOSS_SQL)
def _(s, d):
    t = T(s, d, "lineitem").select((F.col("l_discount") * 40 - 2).alias("a"), F.when(F.col("l_returnflag") == "R", 1.0).otherwise(-1.0).alias("y"))
    parts = [t.agg(F.lit(k).alias("kind"), F.round(F.avg(r.value(F.col("y"), F.col("a"))), 6).alias("f"), r6(F.avg(r.slope(F.col("y"), F.col("a")))).alias("g")) for k, r in LOSSES.items()]
    return reduce(DataFrame.union, parts)


@entry("fn_losses_sql_functions", LOSS_SQL)
def _(s, d):
    udfs.register(s)
    t = T(s, d, "lineitem").select(F.expr("CAST(l_discount * 40e0 - 2e0 AS DOUBLE)").alias("a"), F.expr("CASE WHEN l_returnflag = 'R' THEN 1e0 ELSE -1e0 END").alias("y"))
    kinds = t.select("a", "y", F.explode(F.array(*map(F.lit, LOSSES))).alias("kind"))
    return kinds.groupBy("kind").agg(F.round(F.expr("avg(glm_loss(kind, y, a))"), 6).alias("f"), r6(F.expr("avg(glm_slope(kind, y, a))")).alias("g"))


DOT = " + ".join(f"CAST(embedding[{k + 1}] AS DOUBLE) * ({w!r})" for k, w in enumerate(weights(64)))


@entry("fn_array_dot_emb", f"SELECT vec_id, round({DOT}, 6) + 0e0 AS v FROM embeddings")
def _(s, d):
    return T(s, d, "embeddings").select("vec_id", r6(array_dot("embedding", weights(64))).alias("v"))


@entry("fn_array_norm_emb", "SELECT vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE)))), 5) AS v FROM embeddings")
def _(s, d):
    sq = F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda a, b: a + b)
    return T(s, d, "embeddings").select("vec_id", F.round(F.sqrt(sq), 5).alias("v"))


@entry("fn_explode_pos_emb", "SELECT CAST(p - 1 AS INTEGER) AS pos, round(avg(x), 6) + 0e0 AS a FROM (SELECT unnest(embedding)::DOUBLE AS x, generate_subscripts(embedding, 1) AS p FROM embeddings) GROUP BY 1")
def _(s, d):
    return T(s, d, "embeddings").select(F.posexplode("embedding").alias("pos", "x")).groupBy("pos").agg(r6(F.avg(F.col("x").cast("double"))).alias("a"))


@entry("fn_map_weights", "SELECT p_type, round(avg(p_size * CASE p_type WHEN 'PROMO' THEN 2e0 WHEN 'SMALL' THEN 5e-1 ELSE 0e0 END), 6) + 0e0 AS v FROM part GROUP BY 1")
def _(s, d):
    m = F.create_map(F.lit("PROMO"), F.lit(2.0), F.lit("SMALL"), F.lit(0.5))
    return T(s, d, "part").groupBy("p_type").agg(r6(F.avg(F.col("p_size") * F.coalesce(F.try_element_at(m, F.col("p_type")), F.lit(0.0)))).alias("v"))


@entry("fn_json_props", "SELECT event_type, CAST(sum(CAST(json_extract(props, '$.k') AS INTEGER)) AS BIGINT) AS k FROM events GROUP BY 1")
def _(s, d):
    return T(s, d, "events").groupBy("event_type").agg(F.sum(F.from_json("props", "k int")["k"]).alias("k"))


@entry("fn_text_stats", "SELECT lang, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars, max(length(text)) AS longest FROM documents GROUP BY 1")
def _(s, d):
    return T(s, d, "documents").groupBy("lang").agg(n_rows(), F.sum("n_chars").alias("chars"), F.max(F.length("text")).cast("long").alias("longest"))


@entry("smp_hash_split")
def _(s, d):
    a, b = rel.split(T(s, d, "orders"), [0.8, 0.2], ["o_orderkey"])
    return a.agg(F.lit("train").alias("part"), n_rows()).union(b.agg(F.lit("test").alias("part"), n_rows()))


@entry("smp_key_split", "SELECT o_orderkey % 5 = 0 AS test, count(*) AS n FROM orders GROUP BY 1")
def _(s, d):
    return T(s, d, "orders").groupBy((F.col("o_orderkey") % 5 == 0).alias("test")).agg(n_rows())


@entry("udf_sigmoid", "SELECT c_custkey, round(1e0 / (1e0 + exp(-c_acctbal / 1e3)), 6) AS p FROM customer")
def _(s, d):
    return T(s, d, "customer").select("c_custkey", F.round(udfs.sigmoid()(F.col("c_acctbal") / 1000), 6).alias("p"))


@entry("udaf_vector_sum", "SELECT label, round(sum(CAST(embedding[1] AS DOUBLE)), 5) + 0e0 AS a, round(sum(CAST(embedding[64] AS DOUBLE)), 5) + 0e0 AS b FROM embeddings GROUP BY 1")
def _(s, d):
    t = T(s, d, "embeddings").select("label", F.col("embedding").cast("array<double>").alias("v"))
    g = t.groupBy("label").agg(udfs.vector_sum()("v").alias("v"))
    return g.select("label", (F.round(F.col("v")[0], 5) + 0.0).alias("a"), (F.round(F.col("v")[63], 5) + 0.0).alias("b"))


@entry("udtf_feature_rows", "SELECT n_nationkey, CAST(p AS INTEGER) AS pos, CASE WHEN p = 0 THEN CAST(n_nationkey AS DOUBLE) ELSE CAST(n_regionkey AS DOUBLE) END AS value FROM nation, (VALUES (0), (1)) AS t(p)")
def _(s, d):
    udfs.register(s)
    T(s, d, "nation").select("n_nationkey", pack(["n_nationkey", "n_regionkey"]).alias("v")).createOrReplaceTempView("v_nation")
    return s.sql("SELECT n_nationkey, pos, value FROM v_nation, LATERAL feature_rows(v)")


@entry("vec_exploded_sums", "SELECT CAST(p - 1 AS INTEGER) AS pos, round(sum(label * x), 4) + 0e0 AS total FROM (SELECT label, unnest(embedding)::DOUBLE AS x, generate_subscripts(embedding, 1) AS p FROM embeddings) GROUP BY 1")
def _(s, d):
    e = T(s, d, "embeddings").select("label", F.col("embedding").cast("array<double>").alias("v"))
    return exploded_sums(e, "label", "v").select("pos", (F.round("total", 4) + 0.0).alias("total"))


# --- encoders ---
@entry("enc_one_hot", "SELECT CAST(sum(CASE WHEN c_mktsegment = 'BUILDING' THEN 1 ELSE 0 END) AS DOUBLE) AS b, CAST(sum(CASE WHEN c_mktsegment = 'MACHINERY' THEN 1 ELSE 0 END) AS DOUBLE) AS m FROM customer")
def _(s, d):
    c = T(s, d, "customer")
    x = c.select(*OneHot("c_mktsegment", drop_first=True).fit(c).columns())
    return x.agg(F.sum("c_mktsegment_1").alias("b"), F.sum("c_mktsegment_4").alias("m"))


@entry("enc_index_frequency", "SELECT p_type, CAST(dense_rank() OVER (ORDER BY p_type) - 1 AS BIGINT) AS i, round(count(*) / sum(count(*)) OVER (), 6) AS f FROM part GROUP BY 1")
def _(s, d):
    p = frequency(index(T(s, d, "part").select("p_type"), "p_type"), "p_type")
    return p.select("p_type", F.col("p_type_index").cast("long").alias("i"), F.round("p_type_frequency", 6).alias("f")).distinct()


@entry("enc_standard_over_join", "SELECT round(avg(p_size), 6) AS m, round(stddev_samp(p_size), 6) AS sd FROM lineitem JOIN part ON l_partkey = p_partkey")
def _(s, d):
    li, p = T(s, d, "lineitem", "part")
    refs = li.groupBy("l_partkey").agg(n_rows())
    sc = Scaler(["p_size"]).fit(p, refs, "p_partkey")
    return s.createDataFrame([tuple(round(float(x), 6) for x in sc.bounds["p_size"])], "m double, sd double")


@entry("enc_minmax", "SELECT round(avg((c_acctbal - lo) / (hi - lo)), 6) AS a FROM customer, (SELECT min(c_acctbal) AS lo, max(c_acctbal) AS hi FROM customer)")
def _(s, d):
    c = T(s, d, "customer")
    return c.select(*Scaler(["c_acctbal"], "minmax").fit(c).outputs()).agg(F.round(F.avg("c_acctbal_scaled"), 6).alias("a"))


@entry("enc_bucket_poly_impute", "SELECT p_size // 10 + 1 AS b, count(*) AS n, round(avg(p_size * p_size), 6) AS q FROM part GROUP BY 1")
def _(s, d):
    p = T(s, d, "part").select(impute("p_size"))
    x = p.select(bucketize("p_size", 0.0, 100.0, 10).cast("int").alias("b"), *poly2(["p_size"]))
    return x.groupBy("b").agg(n_rows(), F.round(F.avg("p_size_x_p_size"), 6).alias("q"))


# --- streams ---
def event_stream(s, d):
    e = T(s, d, "events")
    return streams.source(s, streams.replayable(e, "ts"), e.schema)


@entry("str_tumbling", "SELECT date_trunc('day', ts) AS start, count(*) AS n FROM events GROUP BY 1")
def _(s, d):
    out = streams.run_available(streams.windowed(event_stream(s, d), "tumbling", "1 day"), "complete")
    return out.select(F.col("start").cast("timestamp_ntz").alias("start"), "n")


@entry("str_sliding", "SELECT CAST(t AS TIMESTAMP) AS start, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL 6 HOUR, ts) - i * INTERVAL 6 HOUR FOR i IN range(4)]) AS t FROM events) GROUP BY 1")
def _(s, d):
    out = streams.run_available(streams.windowed(event_stream(s, d), "sliding", "1 day", "6 hours"), "complete")
    return out.select(F.col("start").cast("timestamp_ntz").alias("start"), "n")


@entry("str_session", "WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 2 HOUR THEN 0 ELSE 1 END AS f FROM events), h AS (SELECT user_id, ts, sum(f) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, min(ts) AS start, count(*) AS n FROM h GROUP BY user_id, k")
def _(s, d):
    out = streams.run_available(streams.windowed(event_stream(s, d), "session", "2 hours", by=("user_id",)), "complete")
    return out.select("user_id", F.col("start").cast("timestamp_ntz").alias("start"), "n")


@entry("str_dedup", "SELECT count(*) AS n FROM events")
def _(s, d):
    e = T(s, d, "events")
    path = streams.replayable(e.union(e.where("event_id % 100 = 0")), "ts")
    out = streams.run_available(streams.dedup(streams.source(s, path, e.schema), ["event_id"]))
    return out.agg(n_rows())


@entry("str_join", "SELECT a.event_id, b.event_id AS event_id_r FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def _(s, d):
    e = event_stream(s, d).select("event_id", "user_id", "ts", "event_type")
    pick = lambda k: e.where(F.col("event_type") == k).drop("event_type")
    return streams.run_available(streams.stream_join(pick("view"), pick("purchase"), "user_id", "1 HOUR")).select("event_id", "event_id_r")


@entry("str_gradient_accumulate", checks.evaluation("ev_cust", "logistic"))
def _(s, d):
    star: Star = tables.star(s, d, "ev_cust")
    path = streams.replayable(star.entity.df.withColumn("o", F.xxhash64("fk_customer", "val")), "o")
    rows = s.readStream.schema(s.read.parquet(path).schema).option("maxFilesPerTrigger", 2).parquet(path)
    total = streams.GradientSum(star, LOSSES["logistic"], weights(len(star.names)))
    streams.run_available(rows, "append", batch=total)
    got = total.totals()
    out = [("n", "n", float(got["n"])), ("loss", "loss", got["loss"] / got["n"]), *(("grad", f, float(got[f] / got["n"])) for f in names("ev_cust"))]
    return s.createDataFrame(out, "component string, name string, value double").withColumn("value", r6("value"))


SLOPES_SQL = checks.joined("ev_cust", "logistic").replace("t AS (SELECT y,", "t AS (SELECT s.fk_customer, y,") + f",\na AS (SELECT *, {checks.dot(names('ev_cust'), weights(len(names('ev_cust'))))} AS a FROM t)\nSELECT fk_customer AS key, count(*) AS n, round(sum({LOSSES['logistic'].slope_sql('y', 'a')}), 6) + 0e0 AS slope FROM a GROUP BY fk_customer"


@entry("str_slopes_by_key", SLOPES_SQL)
def _(s, d):
    star: Star = tables.star(s, d, "ev_cust")
    path = streams.replayable(star.entity.df.withColumn("o", F.xxhash64("fk_customer", "val")), "o")
    rows = s.readStream.schema(s.read.parquet(path).schema).option("maxFilesPerTrigger", 3).parquet(path)
    sums = streams.run_available(streams.slopes_by_key(rows, star, LOSSES["logistic"], weights(len(star.names))), "update")
    last = sums.groupBy("key").agg(F.max_by(F.struct("n", "slope"), "__batch").alias("x"))
    return last.select("key", "x.n", r6(F.col("x.slope")).alias("slope"))


def queries() -> dict:
    return {k: fn for k, (fn, _) in ENTRIES.items()}


def oracle_sql() -> dict[str, str]:
    return {k: sql for k, (_, sql) in ENTRIES.items() if sql}
