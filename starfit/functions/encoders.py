"""From raw columns to double features. Encoders fitted on a base table stay within it, so
features keep factorising; products across tables do not."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


@dataclass
class OneHot:
    column: str
    levels: list | None = None
    drop_first: bool = False

    def fit(self, df: DataFrame, most: int = 1000) -> OneHot:
        """Levels are sorted; more than `most` call for the key-as-feature evaluator instead."""
        if self.levels is None:
            got = [r[0] for r in df.select(self.column).where(F.col(self.column).isNotNull()).distinct().orderBy(self.column).limit(most + 1).collect()]
            if len(got) > most:
                raise ValueError(f"{self.column} has over {most} levels")
            self.levels = got
        return self

    def columns(self) -> list[Column]:
        return [F.when(F.col(self.column) == v, 1.0).otherwise(0.0).alias(f"{self.column}_{k}") for k, v in enumerate(self.levels) if k or not self.drop_first]


def index(df: DataFrame, column: str) -> DataFrame:
    """Levels numbered from 0 in sorted order, joined back. Levels are sorted in ranges, and only the ranges' sizes meet in
    one task; how the numbers join is left to Spark, which knows their size."""
    levels = df.select(column).distinct().repartitionByRange(column).withColumn("__part", F.spark_partition_id())
    inside = levels.withColumn("__k", F.row_number().over(Window.partitionBy("__part").orderBy(column)))
    before = Window.orderBy("__p").rowsBetween(Window.unboundedPreceding, -1)  # one row a range
    parts = inside.groupBy(F.col("__part").alias("__p")).agg(F.count(F.lit(1)).alias("__n")).withColumn("__before", F.coalesce(F.sum("__n").over(before), F.lit(0)))
    numbered = inside.join(parts, F.col("__part") == F.col("__p")).select(F.col(column).alias("__level"), (F.col("__before") + F.col("__k") - 1).alias(f"{column}_index"))
    return df.join(numbered, F.col(column).eqNullSafe(F.col("__level")), "left").drop("__level")


def frequency(df: DataFrame, column: str) -> DataFrame:
    counts = df.groupBy(column).agg(F.count(F.lit(1)).alias("__n"))
    total = df.agg(F.count(F.lit(1)).alias("__t"))
    return df.join(counts, column, "left").join(F.broadcast(total)).withColumn(f"{column}_frequency", F.col("__n") / F.col("__t")).drop("__n", "__t")


@dataclass
class Scaler:
    """kind: 'minmax', 'standard' or 'range' (fixed bounds). Moments are one aggregate over the base table; with `weights`
    (key, count) rows count as often as the entity refers to them, which gives the joined table's moments."""

    columns: list[str]
    kind: str = "standard"
    bounds: dict[str, tuple[float, float]] = field(default_factory=dict)
    ddof: int = 1

    def fit(self, df: DataFrame, weights: DataFrame | None = None, key: str | None = None) -> Scaler:
        if self.kind == "range":
            return self
        n = F.lit(1.0)
        if weights is not None:
            df, n = df.join(weights.toDF("__k", "__n"), F.col(key) == F.col("__k")), F.col("__n").cast("double")
        aggs = []
        for c in self.columns:
            aggs += [F.min(c).alias(f"lo_{c}"), F.max(c).alias(f"hi_{c}"), (F.sum(n * F.col(c)) / F.sum(n)).alias(f"m_{c}"), F.sum(n * F.col(c) * F.col(c)).alias(f"q_{c}")]
        r = df.agg(F.sum(n).alias("n"), *aggs).first()
        for c in self.columns:
            if self.kind == "minmax":
                self.bounds[c] = (r[f"lo_{c}"], (r[f"hi_{c}"] - r[f"lo_{c}"]) or 1.0)
            else:
                var = (r[f"q_{c}"] - r["n"] * r[f"m_{c}"] ** 2) / max(1.0, r["n"] - self.ddof)
                self.bounds[c] = (r[f"m_{c}"], max(var, 0.0) ** 0.5 or 1.0)
        return self

    def outputs(self) -> list[Column]:
        return [((F.col(c) - F.lit(float(self.bounds[c][0]))) / F.lit(float(self.bounds[c][1]))).alias(f"{c}_scaled") for c in self.columns]


def bucketize(column: str, low: float, high: float, n: int) -> Column:
    return F.width_bucket(F.col(column).cast("double"), F.lit(low), F.lit(high), F.lit(n)).cast("double")


def hash_feature(column: str, bits: int, at: int) -> Column:
    """1 where the hashed value falls into slot `at` of 2^bits."""
    return F.when(F.pmod(F.xxhash64(column), F.lit(1 << bits)) == at, 1.0).otherwise(0.0)


def poly2(columns: list[str]) -> list[Column]:
    """Squares and products within one table."""
    return [(F.col(a) * F.col(b)).alias(f"{a}_x_{b}") for i, a in enumerate(columns) for b in columns[i:]]


def impute(column: str, how: str = "zero", df: DataFrame | None = None) -> Column:
    if how == "zero":
        return F.coalesce(F.col(column), F.lit(0.0)).alias(column)
    return F.coalesce(F.col(column), F.lit(df.agg(F.avg(column)).first()[0])).alias(column)
