"""Reading and writing of tables, and scratch space that all executors share."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession

FORMATS = ("parquet", "csv", "json", "orc", "text")


def scratch_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir; a temporary one only where none is set (tests)."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if base:
        return base.rstrip("/")
    known = spark.sparkContext._jsc.sc().getCheckpointDir()
    if known.isDefined():
        return known.get()
    spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="starfit-"))
    return spark.sparkContext._jsc.sc().getCheckpointDir().get()


def read(spark: SparkSession, source: str, format: str = "parquet", schema=None, columns: list[str] | None = None, **options) -> DataFrame:
    """A file source or ('table') a catalog table; `columns` prunes at the scan."""
    if format == "table":
        df = spark.table(source)
    elif format in FORMATS:
        reader = spark.read.format(format).options(**options)
        if format == "csv" and "header" not in options:
            reader = reader.option("header", True)
        df = (reader.schema(schema) if schema is not None else reader).load(source)
    else:
        raise ValueError(f"unknown format {format!r}")
    return df.select(*columns) if columns else df


def write(df: DataFrame, target: str, format: str = "parquet", mode: str = "errorifexists", partition_by=(), bucket_by: tuple[int, str] | None = None, sort_by=(), **options) -> None:
    """Files, partitioned by columns if asked; with bucket_by a catalog table."""
    writer = df.write.format(format).mode(mode).options(**options)
    if format == "csv" and "header" not in options:
        writer = writer.option("header", True)
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    if bucket_by:
        writer = writer.bucketBy(bucket_by[0], bucket_by[1])
        if sort_by:
            writer = writer.sortBy(*sort_by)
        writer.saveAsTable(target)
    elif format == "table":
        df.write.mode(mode).saveAsTable(target)
    else:
        writer.save(target)
