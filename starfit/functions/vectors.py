"""Sums of products over many features, without one wide row of state a group where avoidable."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from operator import add

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def dot(names: list[str], w: list[float]) -> Column:
    """Inner product of feature columns with fixed weights; zero if there are none. Made from one text, since each part of
    an expression built in Python is a call to the JVM, which for hundreds of features takes longer than the sum itself."""
    w = [float(x) for x in w]
    if not np.isfinite(w).all():
        return reduce(add, (F.col(quoted(n)) * F.lit(x) for n, x in zip(names, w)), F.lit(0.0))
    return F.expr(" + ".join(["0D", *(f"{quoted(n)} * {x!r}D" for n, x in zip(names, w))]))


def quoted(name: str) -> str:
    return "`" + name.replace("`", "``") + "`"


def array_dot(values: str | Column, w: list[float]) -> Column:
    """Inner product of an array column with fixed weights."""
    weights = F.array(*[F.lit(float(x)) for x in w])
    return F.aggregate(F.zip_with(values, weights, lambda a, b: a.cast("double") * b), F.lit(0.0), lambda a, b: a + b)


def pack(names: list[str]) -> Column:
    return F.array(*[F.col(n).cast("double") for n in names])


def unpack(column: str, n: int, prefix: str) -> list[Column]:
    return [F.col(column)[i].cast("double").alias(f"{prefix}{i}") for i in range(n)]


def sums(g: str, names: list[str], prefix: str = "") -> list[Column]:
    return [F.expr(f"coalesce(sum({quoted(g)} * {quoted(n)}), 0D) AS {quoted(prefix + n)}") for n in names]


def arrow_sums(df: DataFrame, g: str, names: list[str]) -> DataFrame:
    """The same sums by matrix products: a row of partial sums a task, then one small aggregate."""
    schema = ", ".join(f"{quoted(n)} double" for n in names)
    at = [quoted(n) for n in names]

    def run(batches: Iterator[pa.RecordBatch]):
        total = np.zeros(len(names))
        for b in batches:
            x = np.stack([b.column(i + 1).to_numpy(zero_copy_only=False) for i in range(len(names))])
            total += x @ b.column(0).to_numpy(zero_copy_only=False)
        yield pa.RecordBatch.from_arrays([pa.array([v]) for v in total], names)

    return df.select(g, *at).mapInArrow(run, schema).agg(*[F.expr(f"coalesce(sum({c}), 0D) AS {c}") for c in at])


def tree_sums(partials: DataFrame, names: list[str], fanin: int = 64) -> DataFrame:
    """Add rows in two levels: with very many tasks and features, one reducer would get them all."""
    level = partials.withColumn("__part", F.pmod(F.monotonically_increasing_id(), F.lit(fanin)))
    level = level.groupBy("__part").agg(*[F.sum(n).alias(n) for n in names])
    return level.agg(*[F.coalesce(F.sum(n), F.lit(0.0)).alias(n) for n in names])


def exploded_sums(df: DataFrame, g: str, array: str) -> DataFrame:
    """pos, total: for checks, since it multiplies rows by the vector's length."""
    return df.select(g, F.posexplode(array).alias("pos", "x")).groupBy("pos").agg(F.sum(F.col(g) * F.col("x")).alias("total"))
