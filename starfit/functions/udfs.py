"""Functions for SQL. Built-in expressions are preferred; these are for SQL text and for tests."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F


def sigmoid():
    """The logistic function, as a vectorised function. Made on demand: its type needs a session."""

    @F.pandas_udf("double")
    def sigmoid(x: pd.Series) -> pd.Series:
        return 0.5 * (1 + np.tanh(0.5 * x))

    return sigmoid


def vector_sum():
    """Sum of arrays by position. Spark gives such a function a whole group at once, in one task and without partial
    sums: it shows the aggregate interface, while `vectors.sums` and `vectors.arrow_sums` serve large groups."""

    @F.pandas_udf("array<double>")
    def vector_sum(v: pd.Series) -> list[float]:
        total = 0.0
        for x in v:
            total = total + np.asarray(x)
        return np.asarray(total).tolist()

    return vector_sum


def feature_rows():
    """Position and value of each entry of an array, as a table function."""

    class FeatureRows:
        def eval(self, values: list[float]) -> Iterator[tuple[int, float]]:
            yield from enumerate(values or [])

    return F.udtf(FeatureRows, returnType="pos int, value double")


def register(spark: SparkSession) -> None:
    """glm_loss, glm_slope (by loss name, SQL expressions), dot, sigmoid, vector_sum, feature_rows."""
    spark.udf.register("sigmoid", sigmoid())
    spark.udf.register("vector_sum", vector_sum())
    spark.udtf.register("feature_rows", feature_rows())
    for name, body in {
        "glm_loss(kind STRING, y DOUBLE, a DOUBLE) RETURNS DOUBLE": "CASE kind WHEN 'squared' THEN (a - y) * (a - y) WHEN 'hinge' THEN greatest(0e0, 1e0 - y * a) WHEN 'squared_hinge' THEN power(greatest(0e0, 1e0 - y * a), 2e0) WHEN 'huber' THEN CASE WHEN abs(a - y) <= 1e0 THEN 5e-1 * (a - y) * (a - y) ELSE abs(a - y) - 5e-1 END WHEN 'poisson' THEN exp(a) - y * a ELSE greatest(-y * a, 0e0) + log1p(exp(-abs(y * a))) END",
        "glm_slope(kind STRING, y DOUBLE, a DOUBLE) RETURNS DOUBLE": "CASE kind WHEN 'squared' THEN 2e0 * (a - y) WHEN 'hinge' THEN CASE WHEN y * a < 1e0 THEN -y ELSE 0e0 END WHEN 'squared_hinge' THEN -2e0 * y * greatest(0e0, 1e0 - y * a) WHEN 'huber' THEN greatest(-1e0, least(1e0, a - y)) WHEN 'poisson' THEN exp(a) - y ELSE -y / (1e0 + exp(y * a)) END",
        "dot(x ARRAY<DOUBLE>, w ARRAY<DOUBLE>) RETURNS DOUBLE": "aggregate(zip_with(x, w, (p, q) -> p * q), 0e0, (p, q) -> p + q)",
    }.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name} RETURN {body}")
