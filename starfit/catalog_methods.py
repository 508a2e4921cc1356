"""Queries that apply the methods: evaluators, optimisers, baselines, costs, planning, experiments."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from starfit.functions.losses import LOSSES
from starfit.operators import mllib, model
from starfit.operators.evaluators import STRATEGIES, EntityOnly, Factorized, FactorizedStar, KeyAsFeature
from starfit.plans import accuracy, planner, residency
from starfit.plans.cost import PageModel, Sizes
from starfit.plans.optim import Backtracking, Penalty, Schedule, Stop, fit_bfgs, fit_bgd, fit_cg, fit_lbfgs, fit_proximal
from starfit.sources import checks, synth, tables
from starfit.sources.tables import ATTRIBUTES, STARS, names, weights

#: Query suffix -> (strategy, options).
WAYS = {
    "materialized": ("materialized", {}),
    "materialized_persist": ("materialized", {"sink": "persist"}),
    "materialized_arrow": ("materialized_arrow", {}),
    "lazy_join": ("lazy_join", {}),
    "lazy_join_broadcast": ("lazy_join", {"join": "broadcast"}),
    "lazy_join_shuffle_hash": ("lazy_join", {"join": "shuffle_hash"}),
    "lazy_join_merge": ("lazy_join", {"join": "merge"}),
    "copartitioned": ("copartitioned", {}),
    "copartitioned_bucketed": ("copartitioned", {"store": "bucketed", "parts": 8}),
    "factorized": ("factorized", {}),
    "factorized_pinned": ("factorized", {"pin": True}),
    "factorized_semi": ("factorized", {"semi": True}),
    "factorized_arrow": ("factorized", {"state": "arrow"}),
    "factorized_two_scan": ("factorized_two_scan", {}),
    "factorized_wide": ("factorized_wide", {}),
    "factorized_partitioned": ("factorized_partitioned", {}),
    "factorized_partitioned_bucketed": ("factorized_partitioned", {"store": "bucketed", "parts": 8}),
    "copartitioned_factorized": ("copartitioned_factorized", {}),
    "factorized_star": ("factorized_star", {}),
}
#: Losses run over all strategies; the others over the few ways in SOME_WAYS.
MAIN_LOSSES = ("squared", "logistic", "hinge")
SOME_WAYS = ("materialized", "lazy_join", "factorized", "factorized_arrow")
PAIRS = ("li_supp", "li_ord", "ord_cust", "ev_cust", "cust_nation", "lab_doc", "lab_emb", "li_emb")
TALL = "component string, name string, value double"


def rounded(rows: list[tuple], spark: SparkSession, schema: str = TALL) -> DataFrame:
    df = spark.createDataFrame(rows, schema)
    return df.withColumn("value", F.round("value", 6) + F.lit(0.0))


def evaluated(ev, spark: SparkSession, w=None) -> DataFrame:
    """Runs an evaluator at the fixed weights: one number a feature reaches the driver."""
    ev.prepare()
    fs = ev.star.names
    try:
        e = ev.evaluate(w or weights(len(fs)), mean=True)
    finally:
        ev.close()
    return rounded([("n", "n", float(e.n)), ("loss", "loss", e.loss), *(("grad", f, float(g)) for f, g in zip(fs, e.grad))], spark)


def method(star: str, loss: str, way: str, dangling: str = "drop", where: str | None = None, pick: list[str] | None = None):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        strategy, options = WAYS[way]
        s = tables.star(spark, sf_dir, star, loss, dangling, where)
        return evaluated(STRATEGIES[strategy](s.select_features(pick) if pick else s, LOSSES[loss], dict(options)), spark)

    return run


def descent(star: str, loss: str, steps: int, rate: float, way: str = "factorized"):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        strategy, options = WAYS[way]
        ev = STRATEGIES[strategy](tables.star(spark, sf_dir, star, loss), LOSSES[loss], dict(options)).prepare()
        try:
            r = fit_bgd(ev, schedule=Schedule(rate), stop=Stop(steps))
        finally:
            ev.close()
        rows = [(k, "loss", v) for k, v, *_ in r.rows] + [(steps, f, float(x)) for f, x in zip(r.names, r.w)]
        return rounded(rows, spark, "iter int, name string, value double")

    return run


def fitted(fit, star: str = "ord_cust", loss: str = "squared", rounds: int = 8, **more):
    """Final loss, evaluations, and the loss at the start."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        ev = Factorized(tables.star(spark, sf_dir, star, loss), LOSSES[loss]).prepare()
        r = fit(ev, stop=Stop(rounds), **more)
        return spark.createDataFrame([("first", round(r.rows[0][1], 4)), ("last", round(r.loss, 4)), ("passes", float(r.evaluations))], "name string, value double")

    return run


def fixed(fn):
    """A query whose rows come from a cost model or planner and need no table."""
    return lambda spark, sf_dir: fn(spark)


SWEPT_SIZES = Sizes(1e8, 1e7, 40, 60)
MEMORIES = [1024, 2048, 4096, 8192, 16384, 32768, 65536, 131072]
LOW = Sizes(1e9, 2e8, 2, 6)
REGIONS = {"small": (Sizes(5e8, 5e7, 40, 60), 4096), "medium": (Sizes(1e8, 1e7, 40, 60), 24576), "large": (Sizes(5e7, 5e6, 6, 9), 24576)}


def memory_sweep(spark):
    rows = [(m, reg, s, round(io, 0), round(c, 1)) for m, reg, s, io, c, _ in PageModel().table(SWEPT_SIZES, 20, MEMORIES)]
    return spark.createDataFrame(rows, "memory_pages int, region string, strategy string, io_pages double, cpu_seconds double")


def region_sweeps(spark):
    """Predicted seconds while one of tuple ratio, feature ratio and rounds varies, in the three memory regions."""
    rows = []
    for region, (x, m) in REGIONS.items():
        for vary, values in (("tuple_ratio", [1, 2, 5, 10, 20]), ("feature_ratio", [0.5, 1, 1.5, 2, 5]), ("iters", [1, 5, 10, 20])):
            for case in synth.sweep(vary, values, int(x.n_s), int(x.n_r), x.d_s, x.d_r, 20):
                y = Sizes(case["n_s"], case["n_r"], case["d_s"], case["d_r"])
                for s in ("materialized", "lazy_join", "copartitioned", "factorized"):
                    if PageModel().feasible(s, y, m):
                        rows.append((region, vary, case["value"], s, round(PageModel().total(s, y, case["iters"], m), 1)))
    return spark.createDataFrame(rows, "region string, vary string, value double, strategy string, seconds double")


def low_memory(spark):
    rows = []
    for label, x in {"base": LOW, "n_s=4e8": Sizes(4e8, 2e8, 2, 6), "n_s=2e9": Sizes(2e9, 2e8, 2, 6), "d_r=1": Sizes(1e9, 2e8, 2, 1), "d_r=24": Sizes(1e9, 2e8, 2, 24)}.items():
        for s in ("materialized", "copartitioned", "factorized_two_scan", "factorized_wide", "factorized_partitioned"):
            rows.append((label, s, float(round(PageModel().io(s, x, 20, 4096) / 1000))))
    return spark.createDataFrame(rows, "varied string, strategy string, kilo_pages double")


LOW_MEMORY_ROWS = {
    "base": (1465, 875, 2089, 1810, 854), "n_s=4e8": (555, 482, 1295, 1413, 474), "n_s=2e9": (2982, 1530, 3412, 2472, 1486),
    "d_r=1": (596, 600, 1771, 1170, 696), "d_r=24": (4443, 1494, 3234, 3481, 1423),
}


def region_of(spark):
    m = PageModel()
    return spark.createDataFrame([(p, m.region(SWEPT_SIZES, p)) for p in (1024, 4096, 8192, 32768, 131072)], "memory_pages int, region string")


def redundancy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ratio of each pair from the tables' counts."""
    rows = []
    for p in ("li_part", "li_supp", "li_ord", "ord_cust", "ev_cust", "cust_nation"):
        d = tables.star(spark, sf_dir, p).dims()
        rows.append((p, d.n_s, d.n_r[0], round(d.ratio, 6)))
    return spark.createDataFrame(rows, "pair string, n_s long, n_r long, ratio double")


def storage(spark):
    """Extra pages each strategy writes, as memory grows."""
    rows = [(m, s, float(PageModel().storage(s, SWEPT_SIZES, m))) for m in MEMORIES for s in ("materialized", "lazy_join", "copartitioned", "factorized", "factorized_two_scan", "factorized_wide", "factorized_partitioned")]
    return spark.createDataFrame([(m, s, round(v, 3)) for m, s, v in rows], "memory_pages int, strategy string, pages double")


STORAGE_SQL = """WITH x AS (SELECT ceil(8e0 * 1e7 * 61 / 1048576) AS r, ceil(8e0 * 1e8 * 42 / 1048576) AS s, ceil(8e0 * 1e8 * 101 / 1048576) AS t,
  ceil(8e0 * 1e7 * 2 / 1048576) AS h, ceil(8e0 * 1e7 * 42 / 1048576) AS w, ceil(24e0 * 1.4e0 * 1e7 / 1048576) AS state),
m AS (SELECT 1024 * (1 << i) AS m FROM range(8) AS t(i)),
q AS (SELECT *, CASE WHEN m - 1 > ceil(1.4e0 * r) THEN 0e0 ELSE (r + s) * (1 - ceil((m - 2 - ceil((1.4e0 * r - (m - 2)) / (m - 3))) / 1.4e0) / r) END AS parts FROM m, x)
SELECT CAST(m AS INTEGER) AS memory_pages, strategy, round(pages, 3) AS pages FROM (
  SELECT m, 'materialized' AS strategy, t + parts AS pages FROM q UNION ALL SELECT m, 'lazy_join', parts FROM q UNION ALL SELECT m, 'copartitioned', parts FROM q
  UNION ALL SELECT m, 'factorized', 0e0 FROM q UNION ALL SELECT m, 'factorized_two_scan', 2 * h FROM q UNION ALL SELECT m, 'factorized_wide', h + w FROM q
  UNION ALL SELECT m, 'factorized_partitioned', CASE WHEN m - 1 > state THEN 0e0 ELSE r + s END FROM q)"""
COUNTED = ("li_part", "li_supp", "li_ord", "ord_cust", "ev_cust", "cust_nation")


def flop_ratios(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Multiplications saved by factorising, beside the redundancy that bounds them, from the tables' counts."""
    rows = []
    for p in COUNTED:
        x = planner.sizes(tables.star(spark, sf_dir, p))
        rows.append((p, round(PageModel().flop_ratio(x), 6)))
    return spark.createDataFrame(rows, "pair string, ratio double")


def flop_sql(p: str) -> str:
    kind, ((a, _),) = STARS[p]
    d_s, d_r = len(tables.ENTITIES[kind].features), len(ATTRIBUTES[a].features)
    return f"SELECT '{p}' AS pair, round(s.n * {d_s + d_r}e0 / (s.n * {d_s}e0 + r.n * {d_r}e0), 6) AS ratio FROM (SELECT count(*) AS n FROM {tables.ENTITIES[kind].table}) s, (SELECT count(*) AS n FROM {ATTRIBUTES[a].table}) r"


def gram_means(pair: str):
    """Mean products of all pairs of features, and of the target and each."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = model.gram(tables.star(spark, sf_dir, pair, "squared"))
        n = g.where("a = '__n'").select(F.col("value").alias("n"))  # one row
        return g.where("a <> '__n'").join(F.broadcast(n)).select("a", "b", (F.round(F.col("value") / F.col("n"), 6) + F.lit(0.0)).alias("value"))

    return run


def gram_sql(pair: str) -> str:
    kind, links = STARS[pair]
    own, rest = list(tables.ENTITIES[kind].features), [f for a, _ in links for f in ATTRIBUTES[a].features]
    left = (["y", *own], rest) if len(links) == 1 else (["y"], [*own, *rest])
    cells = [(a, b) for i, a in enumerate(left[0]) for b in left[0][i:] if a != "y" or b != "y"] + [(a, b) for a in left[0] for b in left[1]] + [(a, b) for i, a in enumerate(left[1]) for b in left[1][i:]]
    z = ",\nz AS MATERIALIZED (SELECT " + ", ".join(f"avg({a} * {b}) AS c{k}" for k, (a, b) in enumerate(cells)) + " FROM t)\n"
    shown = lambda c: "__y" if c == "y" else c
    return checks.joined(pair, "squared") + z + "\nUNION ALL ".join(f"SELECT '{shown(a)}' AS a, '{b}' AS b, round(c{k}, 6) + 0e0 AS value FROM z" for k, (a, b) in enumerate(cells))


def line(fit):
    """A line through the customers' balances and the planted totals of orders: two weights, which SQL knows in closed form."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        s = tables.star(spark, sf_dir, "ord_cust", "squared").select_features(["one", "c_bal"])
        return rounded([(f, round(float(v), 6)) for f, v in zip(s.names, fit(s))], spark, "name string, value double")

    return run


LINE_SQL = "\nSELECT 'one' AS name, round(regr_intercept(y, c_bal), 6) + 0e0 AS value FROM t UNION ALL SELECT 'c_bal', round(regr_slope(y, c_bal), 6) + 0e0 FROM t"


def mllib_loss(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The least logistic loss that the library finds over the joined table, and ours."""
    s = tables.star(spark, sf_dir, "ord_cust")
    ev = Factorized(s, LOSSES["logistic"]).prepare()
    theirs = ev.evaluate(mllib.fit(s), mean=True).loss
    return spark.createDataFrame([("joined_mllib", round(theirs, 3)), ("factorized_lbfgs", round(fit_lbfgs(ev, stop=Stop(20)).loss, 3))], "name string, value double")


#: Sizes on which taking the best ratio first is far from the best, and room for ten pages of state.
HARD, HARD_MEMORY = [(60, 6), (100, 11), (7, 3)], 14


def kept_hard(way: str):
    def run(spark):
        p = residency.plan([residency.TableSize(*t) for t in HARD], HARD_MEMORY, way)
        return spark.createDataFrame([(i, k) for i, k in enumerate(p.keep)], "id int, keep boolean")

    return fixed(run)


def residency_sql(way: str, given: list, m: int, columns: str) -> str:
    """By rule: subsets that fit, or tables taken one by one in the order of pages for each page of state."""
    k = len(given)
    head = f"t(id, pages, state) AS (VALUES {', '.join(f'({i}, {p}, {s})' for i, (p, s) in enumerate(given))}), n AS (SELECT *, state - 1 AS need, row_number() OVER (ORDER BY CASE WHEN state = 1 THEN 1e300 ELSE pages / (state - 1e0) END DESC, id) AS pos FROM t)"
    room = m - 1 - k
    after = "CASE WHEN need <= room THEN room - need ELSE room END" if way != "greedy_strict" else "CASE WHEN need <= room THEN room - need ELSE -1 END"
    greedy = f", g(pos, room, mask, value) AS (SELECT 0, {room}, 0, 0 UNION ALL SELECT g.pos + 1, {after}, mask + CASE WHEN need <= room THEN 1 << id ELSE 0 END, value + CASE WHEN need <= room THEN pages ELSE 0 END FROM g JOIN n ON n.pos = g.pos + 1)"
    subsets = f", f AS (SELECT b AS mask, sum(CASE WHEN (b >> id) & 1 = 1 THEN pages ELSE 0 END) AS value, sum(CASE WHEN (b >> id) & 1 = 1 THEN need ELSE 0 END) AS used FROM (SELECT unnest(range({2**k})) AS b), n GROUP BY b)"
    best = {
        "exact": f"SELECT mask FROM f WHERE used <= {room} ORDER BY value DESC LIMIT 1",
        "greedy": f"SELECT mask FROM g WHERE pos = {k}",
        "greedy_or_best": f"SELECT mask FROM (SELECT mask, value FROM g WHERE pos = {k} UNION ALL SELECT 1 << id, pages FROM n WHERE need <= {room}) ORDER BY value DESC, mask LIMIT 1",
    }
    pick = best[{"dp": "exact", "greedy_strict": "greedy"}.get(way, way)]
    return f"WITH RECURSIVE {head}{greedy}{subsets}, best AS ({pick})\nSELECT CAST(id AS INTEGER) AS id, {columns}(mask >> id) & 1 = 1 AS keep FROM t, best"


TABLES = [(100, 11), (60, 6), (50, 6), (5, 1), (80, 41)]


def kept(way: str, m: int = 17):
    def run(spark):
        p = residency.plan([residency.TableSize(*t) for t in TABLES], m, way)
        return spark.createDataFrame([(i, *TABLES[i], k) for i, k in enumerate(p.keep)], "id int, pages int, state int, keep boolean")

    return fixed(run)


def star_io(spark):
    """Random sizes in the published ranges: partitioning and total pages of each method, 5 and 10 tables."""
    model, rows, m = PageModel(), [], 4096
    for k in (5, 10):
        rng = [((17 * i + 5 * k) % 51 / 50, (29 * i + 3 * k) % 86 / 85) for i in range(k)]
        shapes = [(1e7 + 5e7 * a, int(35 + 85 * b)) for a, b in rng]
        sizes = [residency.TableSize(model.pages(n, 1 + d), model.state(Sizes(2e8, n, 10, d))) for n, d in shapes]
        entity = model.pages(2e8, 1 + k + 10)
        for way in ("partition_all", "greedy", "exact"):
            p = residency.plan(sizes, m, way)
            rows.append((k, way, sum(not x for x in p.keep), p.partition_io, p.total_io(10, entity)))
        # joined once, with all inputs split on the way, then written and scanned ten times
        split = residency.plan(sizes, m, "partition_all")
        wide = model.pages(2e8, 1 + 10 + sum(d for _, d in shapes))
        rows.append((k, "materialized", k, split.partition_io, split.total_io(0, entity) + entity + split.partition_io // 2 + 11 * wide))
    return spark.createDataFrame(rows, "tables int, method string, partitioned int, partition_io long, total_io long")


def chosen(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = []
    for p in ("li_part", "li_supp", "li_ord", "ord_cust"):
        x = planner.sizes(tables.star(spark, sf_dir, p))
        for iters in (1, 20):
            c = planner.choose(x, iters)
            rows.append((p, iters, c.strategy, float(c.seconds)))
    return spark.createDataFrame(rows, "pair string, iters int, strategy string, seconds double")


MEASURES = [("c1", "materialized", 10.0, 9.0), ("c1", "factorized", 5.0, 6.0), ("c2", "materialized", 4.0, 5.0), ("c2", "factorized", 6.0, 4.5), ("c3", "materialized", 8.0, 8.0), ("c3", "factorized", 3.0, 3.5)]


def measures(spark):
    df = spark.createDataFrame(MEASURES, "case string, strategy string, measured double, predicted double")
    hit = accuracy.fastest_hit_rate(df).select(F.lit("hit_rate").alias("name"), F.col("hit_rate").alias("value"))
    fit = accuracy.r2(df).select(F.concat(F.lit("r2_"), "strategy").alias("name"), F.col("r2").alias("value"))
    err = accuracy.median_pct_error(df).select(F.concat(F.lit("err_"), "strategy").alias("name"), F.col("median_pct_error").alias("value"))
    return hit.union(fit).union(err).select("name", (F.round("value", 6) + F.lit(0.0)).alias("value"))


def step(which: int):
    """The three steps as tables: partial products, slopes by key, attribute gradient."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        s = tables.star(spark, sf_dir, "li_part")
        ev = Factorized(s, LOSSES["logistic"]).prepare()
        w = weights(len(s.names))
        r6 = lambda c: (F.round(c, 6) + F.lit(0.0)).alias("value")
        if which == 1:
            return ev.partials(w).select(F.col("__key0").alias("key"), r6("__ip"))
        hs = ev.grouped(w)
        if which == 2:
            return hs.select(F.col("__fk0").alias("key"), "n", r6(F.col("__sg") / F.col("n")))
        own = s.attributes[0].features
        wide = ev.finish(hs)[0]
        return wide.select(F.explode(F.array(*[F.struct(F.lit(f).alias("name"), (F.col(f) / F.col("n")).alias("v")) for f in own])).alias("r")).select("r.name", r6("r.v"))

    return run


def step_sql(which: int) -> str:
    fs, a = names("li_part"), list(ATTRIBUTES["part"].features)
    w = weights(len(fs))
    head = checks.joined("li_part", "logistic")
    if which == 1:
        return head + f"\nSELECT key, round({checks.dot(a, w[len(fs) - len(a):])}, 6) + 0e0 AS value FROM r_part"
    rule = LOSSES["logistic"]
    head = head.replace("t AS (SELECT y,", "t AS (SELECT s.fk_part, y,") + f",\na AS (SELECT *, {checks.dot(fs, w)} AS a FROM t),\ng AS (SELECT *, {rule.slope_sql('y', 'a')} AS g FROM a)"
    if which == 2:
        return head + "\nSELECT fk_part AS key, count(*) AS n, round(avg(g), 6) + 0e0 AS value FROM g GROUP BY fk_part"
    head += ",\nz AS (SELECT " + ", ".join(f"avg(g * {f}) AS {f}" for f in a) + " FROM g)"
    return head + "\n" + "\nUNION ALL ".join(f"SELECT '{f}' AS name, round({f}, 6) + 0e0 AS value FROM z" for f in a)


def entity_only(spark, sf_dir):
    return evaluated(EntityOnly(tables.star(spark, sf_dir, "li_part"), LOSSES["logistic"]), spark, weights(5))


def key_gradient(spark, sf_dir):
    g = KeyAsFeature(tables.star(spark, sf_dir, "li_part"), LOSSES["logistic"]).gradient(weights(5))
    return g.select("key", "n", (F.round(F.col("slope") / F.col("n"), 6) + F.lit(0.0)).alias("value"))


def entity_sql(last: str, group: str = "") -> str:
    e = tables.ENTITIES["lineitem"]
    fs, rule = list(e.features), LOSSES["logistic"]
    return f"WITH t AS (SELECT {tables.label_sql(e, 'logistic')} AS y, l_partkey AS key, " + ", ".join(f"{x} AS {f}" for f, x in e.features.items()) + f" FROM lineitem),\na AS (SELECT *, {checks.dot(fs, weights(5))} AS a FROM t),\ng AS (SELECT *, {rule.slope_sql('y', 'a')} AS g, {rule.value_sql('y', 'a')} AS f FROM a)\n" + last


def predictions(spark, sf_dir):
    s = tables.star(spark, sf_dir, "li_part")
    p = model.predict(s, weights(len(s.names)), ["fk_part"])
    return p.groupBy(F.col("fk_part").alias("key")).agg(F.count(F.lit(1)).alias("n"), (F.round(F.avg("score"), 6) + F.lit(0.0)).alias("value"))


def scored(spark, sf_dir, pair="li_part"):
    s = tables.star(spark, sf_dir, pair)
    return model.predict(s, weights(len(s.names)))


def scored_sql(last: str, loss: str = "logistic") -> str:
    fs = names("li_part")
    return checks.joined("li_part", loss) + f",\na AS (SELECT y, {checks.dot(fs, weights(len(fs)))} AS score FROM t)\n" + last


def confusion(spark, sf_dir):
    return model.confusion(model.classify(scored(spark, sf_dir)))


def area(spark, sf_dir):
    return model.auc(scored(spark, sf_dir)).select((F.round("auc", 6) + F.lit(0.0)).alias("auc"))


def regression(spark, sf_dir):
    s = tables.star(spark, sf_dir, "li_part", "squared")
    return model.regression_measures(model.predict(s, weights(len(s.names)))).select((F.round("rmse", 6)).alias("rmse"), F.round("r2", 6).alias("r2"))


def adaptive(spark, sf_dir):
    r = planner.fit_adaptive(tables.star(spark, sf_dir, "ord_cust"), LOSSES["logistic"], Schedule(2.0), Stop(4))
    return spark.createDataFrame([(int(k), round(v, 6)) for k, v, *_ in r.rows], "iter int, loss double")


def synthetic(spark, sf_dir):
    s = synth.star(spark, 5000, 200, 5, 4, seed=3)
    y = s.entity.df
    return y.agg(F.count(F.lit(1)).alias("n"), F.countDistinct("fk").alias("keys"), F.sum((F.col("y") > 0).cast("long")).alias("positive"))


def dangling(spark, sf_dir):
    s = tables.star(spark, sf_dir, "lab_emb")
    return s.dangling_rows(s.attributes[0]).agg(F.count(F.lit(1)).alias("dangling"))


def references(spark, sf_dir):
    s = tables.star(spark, sf_dir, "li_ord")
    n = s.entity.df.groupBy("fk_orders").agg(F.count(F.lit(1)).alias("n"))
    all_keys = s.attributes[0].df.select("key").join(n, F.col("key") == F.col("fk_orders"), "left")
    return all_keys.agg(F.count(F.lit(1)).alias("keys"), F.sum(F.col("n").isNull().cast("long")).alias("unreferenced"), F.max("n").alias("most"))


def churn(spark, sf_dir):
    """Orders and their customers, logistic: descent on the factorised plan, then accuracy."""
    s = tables.star(spark, sf_dir, "ord_cust")
    ev = Factorized(s, LOSSES["logistic"]).prepare()
    r = fit_lbfgs(ev, stop=Stop(6), penalty=Penalty(l2=1e-4))
    hit = model.classify(model.predict(s, r.w)).agg(F.avg((F.col("y") == F.col("predicted")).cast("double")).alias("a")).first()["a"]
    return spark.createDataFrame([("loss", round(float(r.loss), 3)), ("accuracy", round(float(hit), 3))], "name string, value double")


def star5_resident(keep):
    def run(spark, sf_dir):
        s = tables.star(spark, sf_dir, "star3")
        return evaluated(FactorizedStar(s, LOSSES["logistic"], {"resident": keep}), spark)

    return run


def queries() -> dict:
    q = {}
    for loss in LOSSES:
        for way in WAYS if loss in MAIN_LOSSES else SOME_WAYS:
            q[f"eval_{loss}_{way}_li_part"] = method("li_part", loss, way)
    for p in PAIRS:
        for way in ("factorized", "factorized_wide", "lazy_join"):
            q[f"eval_logistic_{way}_{p}"] = method(p, "logistic", way)
    q["eval_logistic_factorized_arrow_li_emb"] = method("li_emb", "logistic", "factorized_arrow")
    q["eval_squared_factorized_zero_lab_emb"] = method("lab_emb", "squared", "factorized", "zero")
    q["eval_logistic_subset_li_part"] = method("li_part", "logistic", "factorized", pick=["one", "qty", "p_size_s", "pt3"])
    for s in ("star3", "star5"):
        q[f"eval_logistic_factorized_star_{s}"] = method(s, "logistic", "factorized_star")
    q["eval_logistic_materialized_star3"] = method("star3", "logistic", "materialized")
    q["eval_logistic_star3_none_resident"] = star5_resident((False, False, False))
    q |= {"bgd_logistic_li_part_k5": descent("li_part", "logistic", 5, 2.0), "bgd_squared_ord_cust_k5": descent("ord_cust", "squared", 5, 0.1), "bgd_hinge_ev_cust_k5": descent("ev_cust", "hinge", 5, 1.0), "bgd_logistic_li_part_k5_materialized": descent("li_part", "logistic", 5, 2.0, "materialized")}
    q |= {"fit_cg_ord_cust": fitted(fit_cg), "fit_lbfgs_ord_cust": fitted(fit_lbfgs), "fit_bfgs_ord_cust": fitted(fit_bfgs, rounds=5), "fit_line_search_ord_cust": fitted(fit_bgd, rounds=5, search=Backtracking()), "fit_line_search_unbatched_ord_cust": fitted(fit_bgd, rounds=2, search=Backtracking(batched=False)), "fit_proximal_ord_cust": fitted(lambda ev, stop: fit_proximal(ev, Penalty(l1=0.01), schedule=Schedule(0.1), stop=stop), rounds=5)}
    for k in (1, 2, 3):
        q[("step1_partial_products", "step2_grouped_slopes", "step3_attribute_gradient")[k - 1]] = step(k)
    q |= {"entity_only_eval": entity_only, "fk_onehot_gradient": key_gradient, "predict_factorized_li_part": predictions, "metrics_confusion": confusion, "metrics_auc": area, "metrics_regression": regression}
    q |= {"cost_memory_sweep": fixed(memory_sweep), "cost_region_sweeps": fixed(region_sweeps), "cost_low_memory": fixed(low_memory), "cost_regions": fixed(region_of), "redundancy_by_pair": redundancy}
    q |= {f"residency_{w}_k5": kept(w) for w in residency.METHODS}
    q |= {f"residency_{w}_hard": kept_hard(w) for w in ("exact", "dp", "greedy", "greedy_strict", "greedy_or_best")}
    q |= {"cost_storage": fixed(storage), "flop_ratio_by_pair": flop_ratios, "gram_cust_nation": gram_means("cust_nation"), "least_squares_line": line(model.least_squares), "mllib_squared_line": line(lambda s: mllib.fit(s, "squared")), "mllib_logistic_ord_cust": mllib_loss}
    q |= {"residency_star_io": fixed(star_io), "accuracy_measures": fixed(measures), "planner_choice": chosen, "planner_adaptive": adaptive, "synth_small": synthetic, "chk_dangling_lab_emb": dangling, "chk_ref_counts": references, "churn_ord_cust": churn}
    return q


def oracle_sql() -> dict[str, str]:
    o = {}
    for loss in LOSSES:
        for way in WAYS if loss in MAIN_LOSSES else SOME_WAYS:
            o[f"eval_{loss}_{way}_li_part"] = checks.evaluation("li_part", loss)
    for p in PAIRS:
        for way in ("factorized", "factorized_wide", "lazy_join"):
            o[f"eval_logistic_{way}_{p}"] = checks.evaluation(p, "logistic")
    o["eval_logistic_factorized_arrow_li_emb"] = checks.evaluation("li_emb", "logistic")
    o["eval_squared_factorized_zero_lab_emb"] = checks.evaluation("lab_emb", "squared", "LEFT JOIN")
    o["eval_logistic_subset_li_part"] = checks.evaluation("li_part", "logistic", pick=["one", "qty", "p_size_s", "pt3"])
    for s in ("star3", "star5"):
        o[f"eval_logistic_factorized_star_{s}"] = checks.evaluation(s, "logistic")
    o["eval_logistic_materialized_star3"] = o["eval_logistic_star3_none_resident"] = o["eval_logistic_factorized_star_star3"]
    o |= {"bgd_logistic_li_part_k5": checks.descent("li_part", "logistic", 5, 2.0), "bgd_squared_ord_cust_k5": checks.descent("ord_cust", "squared", 5, 0.1), "bgd_hinge_ev_cust_k5": checks.descent("ev_cust", "hinge", 5, 1.0)}
    o["bgd_logistic_li_part_k5_materialized"] = o["bgd_logistic_li_part_k5"]
    for k in (1, 2, 3):
        o[("step1_partial_products", "step2_grouped_slopes", "step3_attribute_gradient")[k - 1]] = step_sql(k)
    fs = list(tables.ENTITIES["lineitem"].features)
    z = ", z AS (SELECT CAST(count(*) AS DOUBLE) AS n, avg(f) AS loss, " + ", ".join(f"avg(g * {f}) AS {f}" for f in fs) + " FROM g)\n"
    o["entity_only_eval"] = entity_sql(z + checks.tall([("n", "n", "n"), ("loss", "loss", "loss"), *(("grad", f, f) for f in fs)], "z"))
    o["fk_onehot_gradient"] = entity_sql("SELECT key, count(*) AS n, round(avg(g), 6) + 0e0 AS value FROM g GROUP BY key")
    o["predict_factorized_li_part"] = checks.joined("li_part", "logistic").replace("t AS (SELECT y,", "t AS (SELECT s.fk_part, y,") + f"\nSELECT fk_part AS key, count(*) AS n, round(avg({checks.dot(names('li_part'), weights(len(names('li_part'))))}), 6) + 0e0 AS value FROM t GROUP BY fk_part"
    o["metrics_confusion"] = scored_sql("SELECT y, CASE WHEN score > 0 THEN 1e0 ELSE -1e0 END AS predicted, count(*) AS n FROM a GROUP BY ALL")
    o["metrics_auc"] = scored_sql(", r AS (SELECT y, rank() OVER (ORDER BY score) + (count(*) OVER (PARTITION BY score) - 1) / 2e0 AS k FROM a), c AS (SELECT sum(CASE WHEN y > 0 THEN k END) AS s, CAST(count(*) FILTER (y > 0) AS DOUBLE) AS p, CAST(count(*) FILTER (y <= 0) AS DOUBLE) AS q FROM r)\nSELECT round((s - p * (p + 1) / 2) / (p * q), 6) + 0e0 AS auc FROM c")
    o["metrics_regression"] = scored_sql("SELECT round(sqrt(avg((score - y) * (score - y))), 6) AS rmse, round(1 - sum((score - y) * (score - y)) / (var_pop(y) * count(y)), 6) AS r2 FROM a", "squared")
    order = ("materialized", "copartitioned", "factorized_two_scan", "factorized_wide", "factorized_partitioned")
    o["cost_low_memory"] = "SELECT * FROM (VALUES " + ", ".join(f"('{k}', '{s}', {v}e0)" for k, vs in LOW_MEMORY_ROWS.items() for s, v in zip(order, vs)) + ") AS t(varied, strategy, kilo_pages)"
    o["cost_regions"] = "SELECT CAST(m AS INTEGER) AS memory_pages, CASE WHEN m - 1 <= ceil(1.4 * 4654) THEN 'small' WHEN m - 1 >= 1.4 * 4654 + 32044 + 77057 THEN 'large' ELSE 'medium' END AS region FROM (VALUES (1024), (4096), (8192), (32768), (131072)) AS t(m)"
    o["redundancy_by_pair"] = " UNION ALL ".join(
        f"SELECT '{p}' AS pair, a.n AS n_s, b.n AS n_r, round(a.n * (1e0 + {1 + len(tables.ENTITIES[STARS[p][0]].features)} + {len(ATTRIBUTES[STARS[p][1][0][0]].features)}) / (a.n * (2e0 + {1 + len(tables.ENTITIES[STARS[p][0]].features)}) + b.n * (1e0 + {len(ATTRIBUTES[STARS[p][1][0][0]].features)})), 6) AS ratio FROM (SELECT count(*) AS n FROM {tables.ENTITIES[STARS[p][0]].table}) a, (SELECT count(*) AS n FROM {ATTRIBUTES[STARS[p][1][0][0]].table}) b"
        for p in ("li_part", "li_supp", "li_ord", "ord_cust", "ev_cust", "cust_nation")
    )
    values = ", ".join(f"({i}, {p}, {s})" for i, (p, s) in enumerate(TABLES))
    subsets = f"WITH t(id, pages, state) AS (VALUES {values}), m AS (SELECT unnest(range(32)) AS b), f AS (SELECT b, sum(CASE WHEN (b >> id) & 1 = 1 THEN pages ELSE 0 END) AS v, sum(CASE WHEN (b >> id) & 1 = 1 THEN state - 1 ELSE 0 END) AS c FROM m, t GROUP BY b), best AS (SELECT b FROM f WHERE c <= 17 - 1 - 5 ORDER BY v DESC, b LIMIT 1)\n"
    for w in ("exact", "dp", "greedy", "greedy_or_best"):  # greedy is optimal on these sizes
        o[f"residency_{w}_k5"] = subsets + "SELECT CAST(id AS INTEGER) AS id, CAST(pages AS INTEGER) AS pages, CAST(state AS INTEGER) AS state, (best.b >> id) & 1 = 1 AS keep FROM t, best"
    o["residency_greedy_strict_k5"] = residency_sql("greedy_strict", TABLES, 17, "CAST(pages AS INTEGER) AS pages, CAST(state AS INTEGER) AS state, ")
    o |= {f"residency_{w}_hard": residency_sql(w, HARD, HARD_MEMORY, "") for w in ("exact", "dp", "greedy", "greedy_strict", "greedy_or_best")}
    o |= {"cost_storage": STORAGE_SQL, "flop_ratio_by_pair": " UNION ALL ".join(map(flop_sql, COUNTED)), "gram_cust_nation": gram_sql("cust_nation")}
    o["least_squares_line"] = o["mllib_squared_line"] = checks.joined("ord_cust", "squared", pick=["one", "c_bal"]) + LINE_SQL
    o["fit_cg_ord_cust"] = checks.search("ord_cust", "squared", 8, "conjugate")
    o["fit_line_search_ord_cust"] = checks.search("ord_cust", "squared", 5)
    o["fit_line_search_unbatched_ord_cust"] = checks.search("ord_cust", "squared", 2, batched=False)
    o["fit_proximal_ord_cust"] = checks.proximal("ord_cust", "squared", 5, 0.1, 0.01)
    o["residency_partition_all_k5"] = f"SELECT CAST(id AS INTEGER) AS id, CAST(pages AS INTEGER) AS pages, CAST(state AS INTEGER) AS state, false AS keep FROM (VALUES {values}) AS t(id, pages, state)"
    rows = ", ".join(f"('{c}', '{s}', {m!r}::DOUBLE, {p!r}::DOUBLE)" for c, s, m, p in MEASURES)
    o["accuracy_measures"] = f"""WITH d(c, s, m, p) AS (VALUES {rows}),
      h AS (SELECT c, arg_min(s, m) = arg_min(s, p) AS hit FROM d GROUP BY c), mu AS (SELECT s, avg(m) AS mu FROM d GROUP BY s)
      SELECT 'hit_rate' AS name, round(avg(CASE WHEN hit THEN 1e0 ELSE 0e0 END), 6) AS value FROM h
      UNION ALL SELECT 'r2_' || s, round(1 - sum((m - p) * (m - p)) / sum((m - mu) * (m - mu)), 6) FROM d JOIN mu USING (s) GROUP BY s
      UNION ALL SELECT 'err_' || s, round(100 * quantile_cont(abs(m - p) / m, 0.5), 6) FROM d GROUP BY s"""
    o["chk_dangling_lab_emb"] = "SELECT count(*) AS dangling FROM labels WHERE doc_id NOT IN (SELECT vec_id FROM embeddings)"
    o["chk_ref_counts"] = "WITH n AS (SELECT l_orderkey AS k, count(*) AS n FROM lineitem GROUP BY 1) SELECT count(*) AS keys, CAST(sum(CASE WHEN n IS NULL THEN 1 ELSE 0 END) AS BIGINT) AS unreferenced, max(n) AS most FROM orders LEFT JOIN n ON o_orderkey = k"
    return o
