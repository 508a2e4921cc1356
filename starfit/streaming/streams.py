"""Structured Streaming: file sources replayed to their end, windows, dedup, state, and the evaluation of a star
as entity rows arrive. Sums are additive, so totals over micro-batches equal the batch result."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from starfit.functions.losses import Loss
from starfit.functions.vectors import dot, sums
from starfit.plans.schema import Star
from starfit.sources.io import scratch_dir


def source(spark: SparkSession, path: str, schema: StructType, files: int = 1, time: str = "ts") -> DataFrame:
    """A stream over parquet files, so many at a time; zone-less times become timestamps, as watermarks need."""
    df = spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)
    return df.withColumn(time, F.col(time).cast("timestamp"))


def replayable(df: DataFrame, by, files: int = 8) -> str:
    """A copy of df in files sorted by time, under the shared folder; its path. File streams go by
    modification time, so the files get times in their order (they are written at once, in any)."""
    spark = df.sparkSession
    path = f"{scratch_dir(spark)}/stream-{uuid.uuid4().hex}"
    df.repartitionByRange(files, by).write.parquet(path)
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    fs = where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    parts = sorted(str(f.getPath().toString()) for f in fs.listStatus(where) if f.getPath().getName().startswith("part-"))
    for k, f in enumerate(parts):
        fs.setTimes(spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f), 1_700_000_000_000 + 60_000 * k, -1)
    return path


def run_available(df: DataFrame, mode: str = "append", checkpoint: str | None = None, batch=None) -> DataFrame | None:
    """Run to the end of what is there. With `batch` each micro-batch goes to that function (frame, number); else the result
    is read back from files in the shared folder: those of all batches ('append'; 'update', with their numbers as `__batch`), or of
    the last one ('complete')."""
    spark = df.sparkSession
    base = f"{scratch_dir(spark)}/stream-out-{uuid.uuid4().hex}"
    writer = df.writeStream.outputMode(mode).option("checkpointLocation", checkpoint or f"{base}-cp").trigger(availableNow=True)
    if batch is not None:
        writer.foreachBatch(batch).start().awaitTermination()
        return None
    if mode == "append":
        writer.format("parquet").option("path", base).start().awaitTermination()
        return spark.read.schema(df.schema).parquet(base)
    if mode == "update":
        writer.foreachBatch(lambda rows, number: rows.write.mode("overwrite").parquet(f"{base}/__batch={number}")).start().awaitTermination()
        return spark.read.schema(df.schema.add("__batch", "long")).parquet(base)
    last: list[int] = []

    def keep(rows: DataFrame, number: int) -> None:
        rows.write.mode("overwrite").parquet(f"{base}/{number}")
        last[:] = [number]

    writer.foreachBatch(keep).start().awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{base}/{last[0]}") if last else spark.createDataFrame([], df.schema)


def windowed(df: DataFrame, kind: str, size: str, slide: str | None = None, by: tuple = (), watermark: str | None = "2 hours", time: str = "ts", aggs=()) -> DataFrame:
    """kind: 'tumbling', 'sliding' or 'session' (size is the gap)."""
    if watermark:
        df = df.withWatermark(time, watermark)
    w = {"tumbling": lambda: F.window(time, size), "sliding": lambda: F.window(time, size, slide), "session": lambda: F.session_window(time, size)}[kind]()
    return df.groupBy(w.alias("w"), *by).agg(*(aggs or [F.count(F.lit(1)).alias("n")])).select("w.start", "w.end", *by, *[a for a in ("n", "total")][: max(1, len(aggs))])


def dedup(df: DataFrame, keys: list[str], watermark: str = "2 hours", time: str = "ts") -> DataFrame:
    return df.withWatermark(time, watermark).dropDuplicatesWithinWatermark(keys)


def stream_join(left: DataFrame, right: DataFrame, key: str, within: str, watermark: str = "2 hours", time: str = "ts") -> DataFrame:
    """Left rows with right rows of the same key that follow within a span; columns of the right get `_r`."""
    l = left.withWatermark(time, watermark)
    r = right.select(*[F.col(c).alias(f"{c}_r") for c in right.columns]).withWatermark(f"{time}_r", watermark)
    follows = (F.col(f"{time}_r") >= F.col(time)) & (F.col(f"{time}_r") <= F.col(time) + F.expr(f"INTERVAL {within}"))
    return l.join(r, (F.col(key) == F.col(f"{key}_r")) & follows)


def slopes_by_key(rows: DataFrame, star: Star, loss: Loss, w) -> DataFrame:
    """key, n, slope: running sums by reference at fixed weights, kept as state of the stream; each batch gives the new sums of
    the keys it touches. Rows whose key is null or unknown are dropped. A batch's rows are summed by key as they come, in Arrow batches."""
    a, at = star.attributes[0], len(star.entity.features)
    hr = a.df.select(F.col(a.key).cast("long").alias("__key"), dot(list(a.features), w[at:]).alias("__ip"))
    scored = rows.join(hr, F.col(a.fk) == F.col("__key")).withColumn("__a", dot(list(star.entity.features), w[:at]) + F.col("__ip"))
    slopes = scored.select(F.col("__key").alias("key"), loss.slope(F.col(star.entity.label), F.col("__a")).alias("g"))

    def add(key, frames, state):
        n, total = state.get if state.exists else (0, 0.0)
        for f in frames:
            n, total = n + len(f), total + float(f["g"].sum())
        state.update((n, total))
        yield pd.DataFrame({"key": [key[0]], "n": [n], "slope": [total]})

    return slopes.groupBy("key").applyInPandasWithState(add, "key long, n long, slope double", "n long, slope double", "update", "NoTimeout")


class GradientSum:
    """Totals of loss and gradient at fixed weights over a stream of entity rows (with the star's columns y, fk_*,
    features). A batch's sums are a file of its number under `path`, so a replayed batch counts once and a stream that is
    started again from its checkpoint, with the same path, goes on where it was."""

    def __init__(self, star: Star, loss: Loss, w, path: str | None = None):
        self.star, self.loss, self.w = star, loss, [float(x) for x in w]
        self.path = path or f"{scratch_dir(star.entity.df.sparkSession)}/sums-{uuid.uuid4().hex}"

    def evaluate(self, rows: DataFrame) -> dict:
        star, at = self.star, len(self.star.entity.features)
        df, score = rows, dot(list(star.entity.features), self.w[:at])
        a = star.attributes[0]
        r = a.df.select(F.col(a.key).alias("__key"), *a.features)
        hr = r.select("__key", dot(list(a.features), self.w[at:]).alias("__ip"))
        df = df.join(hr, F.col(a.fk) == F.col("__key")).withColumn("__a", score + F.col("__ip"))
        y = F.col(star.entity.label)
        df = df.withColumns({"__g": self.loss.slope(y, F.col("__a")), "__f": self.loss.value(y, F.col("__a"))})
        hs = df.groupBy(a.fk).agg(F.count(F.lit(1)).alias("n"), F.sum("__f").alias("loss"), F.sum("__g").alias("__sg"), *sums("__g", list(star.entity.features)))
        out = hs.join(r, F.col(a.fk) == F.col("__key")).agg(*[F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("n", "loss", *star.entity.features)], *sums("__sg", list(a.features)))
        return out.first().asDict()

    def __call__(self, rows: DataFrame, number: int) -> None:
        got = self.evaluate(rows)
        spark = rows.sparkSession
        spark.createDataFrame([tuple(float(v) for v in got.values())], ", ".join(f"`{c}` double" for c in got)).coalesce(1).write.mode("overwrite").parquet(f"{self.path}/batch={number}")

    def totals(self) -> dict[str, float]:
        spark = self.star.entity.df.sparkSession
        names = ["n", "loss", *self.star.names]
        rows = spark.read.schema(", ".join(f"`{c}` double" for c in names)).parquet(self.path)
        return rows.agg(*[F.sum(f"`{c}`").alias(c) for c in names]).first().asDict()


def late_rows(query) -> int:
    """Rows dropped behind the watermark, from a query's progress."""
    return sum(s["numRowsDroppedByWatermark"] for p in query.recentProgress for s in p["stateOperators"])
