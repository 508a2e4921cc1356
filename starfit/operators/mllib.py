"""The library's own linear models over the joined table, as a baseline: they need the wide rows that the factorised
strategies avoid."""

from __future__ import annotations

import numpy as np

from starfit.plans.schema import Star


def fit(star: Star, loss: str = "logistic", rounds: int = 100, constant: str = "one") -> np.ndarray:
    """Weights in the order of the star's names, without penalty. The constant feature, if the star has it, is the library's
    intercept, since it gives columns without variance no weight."""
    from pyspark.ml.classification import LinearSVC, LogisticRegression
    from pyspark.ml.feature import VectorAssembler
    from pyspark.ml.regression import LinearRegression
    from pyspark.sql import functions as F

    star.dims()
    rest = [f for f in star.names if f != constant]
    wide = VectorAssembler(inputCols=rest, outputCol="features").transform(star.joined())
    target = F.col("__y") if loss == "squared" else (F.col("__y") > 0).cast("double")
    common = {"maxIter": rounds, "tol": 1e-9, "regParam": 0.0, "fitIntercept": constant in star.names, "standardization": False}
    made = {"logistic": LogisticRegression, "squared": LinearRegression, "hinge": LinearSVC}[loss](**common)
    got = made.fit(wide.select(target.alias("label"), "features"))
    at = dict(zip(rest, got.coefficients.toArray())) | {constant: got.intercept}
    return np.array([at[f] for f in star.names])
