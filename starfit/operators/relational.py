"""Relational operators around the methods, as thin compositions of DataFrame operations."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

HINTS = {"broadcast": "broadcast", "shuffle_hash": "shuffle_hash", "merge": "merge", "nested_loop": "shuffle_replicate_nl"}


def join(left: DataFrame, right: DataFrame, on, how: str = "inner", strategy: str | None = None) -> DataFrame:
    return left.join(right.hint(HINTS[strategy]) if strategy else right, on, how)


def semi(left: DataFrame, right: DataFrame, on) -> DataFrame:
    return left.join(right, on, "left_semi")


def anti(left: DataFrame, right: DataFrame, on) -> DataFrame:
    return left.join(right, on, "left_anti")


def theta(left: DataFrame, right: DataFrame, condition: Column, most: int = 1_000_000) -> DataFrame:
    """A join on any condition. The right side is sent to all tasks, so its rows are counted first."""
    if right.limit(most + 1).count() > most:
        raise ValueError(f"the right side has over {most} rows; use interval() or an equality")
    return left.join(F.broadcast(right), condition)


def asof(left: DataFrame, right: DataFrame, on: str, by: list[str], values: list[str], tolerance: str | None = None) -> DataFrame:
    """For each left row the last right row of the same key at or before it: one shuffle by key, both
    sides in one sorted run, no pairs. Values are null where there is none (or it is older than
    the tolerance, an interval)."""
    names = left.columns
    tag = lambda df, side: df.withColumn("__side", F.lit(side))
    l = tag(left, 1).withColumn("__r", F.lit(None).cast(right.select(F.struct(on, *values)).schema[0].dataType))
    r = tag(right, 0).select(on, *by, "__side", F.struct(on, *values).alias("__r"))
    both = l.unionByName(r, allowMissingColumns=True)
    w = Window.partitionBy(*by).orderBy(on, "__side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    out = both.withColumn("__last", F.last("__r", ignorenulls=True).over(w)).where("__side = 1")
    if tolerance:
        out = out.withColumn("__last", F.when(F.col("__last")[on] >= F.col(on) - F.expr(f"INTERVAL {tolerance}"), F.col("__last")))
    return out.select(*names, *[F.col("__last")[v].alias(v) for v in values])


def interval(left: DataFrame, right: DataFrame, on: str, by: list[str], before: int, after: int) -> DataFrame:
    """Pairs of the same key whose right second lies in [left - before, left + after] (`on` in seconds).
    Time is cut into buckets as wide as the interval, so each left row meets two at most and the join stays an
    equality. Right columns come with the suffix `_r`."""
    width = max(1, before + after)
    lo, hi = F.floor((F.col(on) - before) / width), F.floor((F.col(on) + after) / width)
    l = left.withColumn("__b", F.explode(F.sequence(lo, hi)))
    r = right.select(*[F.col(c).alias(f"{c}_r") for c in right.columns]).withColumn("__br", F.floor(F.col(f"{on}_r") / width))
    same = reduce(lambda a, b: a & b, [F.col(k) == F.col(f"{k}_r") for k in by], F.col("__b") == F.col("__br"))
    near = F.col(f"{on}_r").between(F.col(on) - before, F.col(on) + after)
    return l.join(r, same & near).drop("__b", "__br")


def group(df: DataFrame, keys: list, aggs: list[Column], mode: str = "plain", sets: list | None = None) -> DataFrame:
    if mode == "sets":
        return df.groupingSets(sets, *keys).agg(*aggs)
    return {"plain": df.groupBy, "cube": df.cube, "rollup": df.rollup}[mode](*keys).agg(*aggs)


def window(df: DataFrame, partition: list, order: list, exprs: dict[str, Column], frame: tuple | None = None) -> DataFrame:
    """exprs: name -> function; frame: ('rows' or 'range', from, to)."""
    w = Window.partitionBy(*partition).orderBy(*order)
    if frame:
        w = w.rowsBetween(*frame[1:]) if frame[0] == "rows" else w.rangeBetween(*frame[1:])
    return df.withColumns({k: e.over(w) for k, e in exprs.items()})


def top_k(df: DataFrame, k: int, order: list, per: list | None = None) -> DataFrame:
    """The first k rows, over all (each task keeps k) or of each group (rows beyond k are dropped before the shuffle
    by Spark's window group limit)."""
    if not per:
        return df.orderBy(*order).limit(k)
    return df.withColumn("__k", F.row_number().over(Window.partitionBy(*per).orderBy(*order))).where(F.col("__k") <= k).drop("__k")


def setop(a: DataFrame, b: DataFrame, kind: str, all: bool = False) -> DataFrame:
    return {
        ("union", True): a.union, ("union", False): lambda x: a.union(x).distinct(), ("intersect", False): a.intersect,
        ("intersect", True): a.intersectAll, ("except", False): a.subtract, ("except", True): a.exceptAll,
    }[kind, all](b)


def sample(df: DataFrame, fraction: float, key: list[str], seed: int = 0) -> DataFrame:
    """Rows by hashed key: the same rows in each run and for each partitioning."""
    return df.where(F.pmod(F.xxhash64(*key, F.lit(seed)), F.lit(1_000_000)) < int(fraction * 1_000_000))


def split(df: DataFrame, shares: list[float], key: list[str], seed: int = 0) -> list[DataFrame]:
    spot, out, at = F.pmod(F.xxhash64(*key, F.lit(seed)), F.lit(1_000_000)), [], 0
    for k, s in enumerate(shares):
        end = 1_000_000 if k == len(shares) - 1 else at + int(s * 1_000_000)
        out.append(df.where((spot >= at) & (spot < end)))
        at = end
    return out


def pivot(df: DataFrame, keys: list, column: str, values: list, agg: Column) -> DataFrame:
    return df.groupBy(*keys).pivot(column, values).agg(agg)


def unpivot(df: DataFrame, ids: list, values: list, name: str = "name", value: str = "value") -> DataFrame:
    return df.unpivot(ids, values, name, value)


def salted_join(left: DataFrame, right: DataFrame, key: str, salts: int = 16) -> DataFrame:
    """An equality join whose hot keys are spread: the left key gets a salt, the right side is repeated for each.
    Both sides are shuffled: Spark's estimate of the right side leaves out the repeats, so without a hint it
    would broadcast them all from the driver."""
    l = left.withColumn("__salt", F.pmod(F.xxhash64(*left.columns), F.lit(salts)).cast("int"))
    r = right.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return join(l, r, [key, "__salt"], strategy="merge").drop("__salt")
