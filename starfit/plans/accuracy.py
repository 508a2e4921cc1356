"""How well predicted times agree with measured ones. Frames hold case, strategy, measured, predicted
(and region where measures are by region)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def fastest_hits(df: DataFrame) -> DataFrame:
    """case, fastest, foreseen, hit."""
    first = lambda c: F.row_number().over(Window.partitionBy("case").orderBy(c, "strategy"))
    ranked = df.select("case", "strategy", first("measured").alias("m"), first("predicted").alias("p"))
    one = ranked.groupBy("case").agg(F.max(F.when(F.col("m") == 1, F.col("strategy"))).alias("fastest"), F.max(F.when(F.col("p") == 1, F.col("strategy"))).alias("foreseen"))
    return one.withColumn("hit", F.col("fastest") == F.col("foreseen"))


def fastest_hit_rate(df: DataFrame) -> DataFrame:
    return fastest_hits(df).agg(F.avg(F.col("hit").cast("double")).alias("hit_rate"))


def r2(df: DataFrame, by: tuple[str, ...] = ("strategy",)) -> DataFrame:
    """Share of the variance explained, against the mean of each group."""
    mean = F.avg("measured").over(Window.partitionBy(*by))
    parts = df.withColumn("__e", F.pow(F.col("measured") - F.col("predicted"), 2)).withColumn("__v", F.pow(F.col("measured") - mean, 2))
    return parts.groupBy(*by).agg((1 - F.sum("__e") / F.sum("__v")).alias("r2"))


def median_pct_error(df: DataFrame, by: tuple[str, ...] = ("strategy",)) -> DataFrame:
    return df.groupBy(*by).agg((100 * F.percentile(F.abs(F.col("measured") - F.col("predicted")) / F.col("measured"), 0.5)).alias("median_pct_error"))


def speedups(df: DataFrame, over: str = "materialized") -> DataFrame:
    base = df.where(F.col("strategy") == over).select(F.col("case").alias("__c"), F.col("measured").alias("__b"))
    return df.join(base, F.col("case") == F.col("__c")).select("case", "strategy", (F.col("__b") / F.col("measured")).alias("speedup"))


def crossovers(df: DataFrame, a: str, b: str, along: str) -> DataFrame:
    """Values of the swept column at which the faster of two strategies changes."""
    pair = df.groupBy(along).agg(F.max(F.when(F.col("strategy") == a, F.col("measured"))).alias("__a"), F.max(F.when(F.col("strategy") == b, F.col("measured"))).alias("__b"))
    sign = pair.select(along, (F.col("__a") < F.col("__b")).alias("first_wins"))
    before = F.lag("first_wins").over(Window.orderBy(along))  # one row a swept value
    return sign.withColumn("__p", before).where("__p is not null and __p <> first_wins").select(along, "first_wins")


def scaling(df: DataFrame) -> DataFrame:
    """nodes, data, seconds -> speedup over the fewest nodes (fixed data) and scaleup (data grown with nodes)."""
    first = Window.partitionBy("kind").orderBy("nodes").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return df.select("kind", "nodes", "seconds", (F.first("seconds").over(first) / F.col("seconds")).alias("gain"))
