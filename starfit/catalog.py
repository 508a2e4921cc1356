"""All queries of the engine, and SQL that checks those SQL can express.

Queries on methods return (component, name, value) with means over rows, rounded to six places.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from starfit import catalog_methods, catalog_operators


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Loss and gradient of the logistic loss over the main pair, factorised."""
    return queries()["eval_logistic_factorized_li_part"](spark, sf_dir)


def queries() -> dict:
    return catalog_methods.queries() | catalog_operators.queries()


def oracle_sql() -> dict[str, str]:
    return catalog_methods.oracle_sql() | catalog_operators.oracle_sql()
