"""Use of a fitted model: scores, classes, measures, storage, and an exact solution to check against."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from starfit.functions.vectors import dot
from starfit.plans.schema import Star


def predict(star: Star, w, keep: list[str] = ()) -> DataFrame:
    """y and score of each entity row. Attribute rows are scored once and join as one number, so the entity
    is never widened."""
    w = [float(x) for x in w]
    at = len(star.entity.features)
    df = star.entity.df
    score = dot(list(star.entity.features), w[:at])
    for i, a in enumerate(star.attributes):
        part = a.df.select(F.col(a.key).alias(f"__key{i}"), dot(list(a.features), w[at : at + len(a.features)]).alias(f"__ip{i}"))
        at += len(a.features)
        df = df.join(part, F.col(a.fk) == F.col(f"__key{i}"), star.how)
        score = score + F.coalesce(f"__ip{i}", F.lit(0.0))
    return df.select(F.col(star.entity.label).alias("y"), *keep, score.alias("score"))


def classify(scored: DataFrame, threshold: float = 0.0) -> DataFrame:
    return scored.withColumn("predicted", F.when(F.col("score") > threshold, 1.0).otherwise(-1.0))


def confusion(classified: DataFrame) -> DataFrame:
    return classified.groupBy("y", "predicted").agg(F.count(F.lit(1)).alias("n"))


def regression_measures(scored: DataFrame) -> DataFrame:
    e = F.col("score") - F.col("y")
    return scored.agg(F.sqrt(F.avg(e * e)).alias("rmse"), (1 - F.sum(e * e) / (F.var_pop("y") * F.count("y"))).alias("r2"))


def auc(scored: DataFrame) -> DataFrame:
    """Area under the curve from ranks: counts by distinct score first, then running sums by score range.
    Ranges are dealt to tasks, and only the totals of ranges meet."""
    by = scored.groupBy("score").agg(F.sum(F.when(F.col("y") > 0, 1).otherwise(0)).alias("p"), F.sum(F.when(F.col("y") > 0, 0).otherwise(1)).alias("q"))
    ranged = by.repartitionByRange("score").withColumn("part", F.spark_partition_id())
    inside = Window.partitionBy("part").orderBy("score").rowsBetween(Window.unboundedPreceding, -1)
    local = ranged.withColumn("below", F.coalesce(F.sum("q").over(inside), F.lit(0)))
    parts = local.groupBy("part").agg(F.sum("p").alias("p"), F.sum("q").alias("q"), F.sum(F.col("p") * (F.col("below") + F.col("q") / 2)).alias("won"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # one row a range
    total = parts.withColumn("all", F.coalesce(F.sum("q").over(before), F.lit(0)))
    return total.agg((F.sum(F.col("won") + F.col("p") * F.col("all")) / (F.sum("p").cast("double") * F.sum("q"))).alias("auc"))


def save_model(spark: SparkSession, star: Star, w, path: str, mode: str = "overwrite") -> None:
    rows, at = [], 0
    for block, fs in [("entity", star.entity.features), *((a.name, a.features) for a in star.attributes)]:
        for f in fs:
            rows.append((block, f, at, float(w[at])))
            at += 1
    spark.createDataFrame(rows, "block string, feature string, position int, weight double").coalesce(1).write.mode(mode).parquet(path)


def load_model(spark: SparkSession, path: str) -> np.ndarray:
    return np.array([r["weight"] for r in spark.read.parquet(path).orderBy("position").collect()])


def _products(df: DataFrame, left: list[str], pairs: list[tuple[str, str]], right: list[str]) -> DataFrame:
    """a, b, value: sums over rows of pairs of columns, where `__n` is a row's weight, `left` and `pairs` (columns __p0, ...) are
    sums already, and columns of `right` are plain values. A task adds matrices and emits each entry once."""
    names = [(a, b) for a, b in pairs] + [(a, b) for a in left for b in right] + [(right[i], right[j]) for i in range(len(right)) for j in range(i, len(right))] + [("__n", "__n")]
    upper = np.triu_indices(len(right))
    width = (len(left), len(pairs))

    def run(batches):
        total = np.zeros(len(names))
        for b in batches:
            x = np.array([c.fill_null(0.0).to_numpy(zero_copy_only=False) for c in b.columns], float).reshape(b.num_columns, b.num_rows)
            n, l, p, r = x[0], x[1 : 1 + width[0]], x[1 + width[0] : 1 + sum(width)], x[1 + sum(width) :]
            total += np.concatenate([p.sum(1), (l @ r.T).ravel(), ((r * n) @ r.T)[upper], [n.sum()]])
        yield pa.RecordBatch.from_arrays([pa.array([a for a, _ in names]), pa.array([b for _, b in names]), pa.array(total)], ["a", "b", "value"])

    cols = [F.col("__n").cast("double"), *[F.col(f"`{c}`").cast("double") for c in left], *[F.col(f"__p{k}").cast("double") for k in range(len(pairs))], *[F.col(f"`{c}`").cast("double").alias(f"__r{k}") for k, c in enumerate(right)]]
    return df.select(*cols).mapInArrow(run, "a string, b string, value double").groupBy("a", "b").agg(F.sum("value").alias("value"))


def gram(star: Star) -> DataFrame:
    """a, b, value: sums over examples of products of two features, of the target (`__y`) and a feature, and the number of
    examples (`__n`, `__n`). Over one attribute table it is factorised: entity rows are summed by key first, and each
    attribute row takes part once, however many entity rows refer to it. Over several, rows of the join are multiplied."""
    star.dims()
    if len(star.attributes) != 1:
        return _products(star.joined().withColumn("__n", F.lit(1)), ["__y"], [], star.names)
    own, other = list(star.entity.features), list(star.attributes[0].features)
    left = ["__y", *own]
    pairs = [(a, b) for i, a in enumerate(left) for b in left[i:] if (a, b) != ("__y", "__y")]
    sums = [F.count(F.lit(1)).alias("__n"), *[F.sum(c).alias(c) for c in left], *[F.sum(F.col(a) * F.col(b)).alias(f"__p{k}") for k, (a, b) in enumerate(pairs)]]
    by = star.slim_entity().groupBy("__fk0").agg(*sums)
    return _products(by.join(star.slim_attribute(0), F.col("__fk0") == F.col("__key0"), star.how), left, pairs, other)


def least_squares(star: Star, ridge: float = 0.0) -> np.ndarray:
    """The exact minimum of the squared loss, from the products of columns; a number a pair of features reaches the driver."""
    got = {(r["a"], r["b"]): r["value"] for r in gram(star).collect()}
    at = lambda a, b: got.get((a, b), got.get((b, a), 0.0))
    names = star.names
    g = np.array([[at(a, b) for b in names] for a in names]).reshape(len(names), len(names))
    return np.linalg.lstsq(g + ridge * at("__n", "__n") * np.eye(len(names)), np.array([at("__y", f) for f in names]), rcond=None)[0]
