"""Synthetic stars: a random class boundary plus noise. Values are hashes of row numbers, so
they do not depend on how rows are dealt."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

from starfit.plans.schema import AttributeSpec, EntitySpec, Star


def uniform(*parts) -> Column:
    """A number in [0, 1) from a hash."""
    return F.pmod(F.xxhash64(*[F.lit(p) if isinstance(p, (int, str)) and not isinstance(p, Column) else p for p in parts]), F.lit(1 << 40)) / float(1 << 40)


def star(spark: SparkSession, n_s: int, n_r: int, d_s: int, d_r: int, seed: int = 0, skew: float = 0.0, noise: float = 0.2, ref_fraction: float = 1.0, parts: int | None = None) -> Star:
    """d_s counts the target. skew > 0 makes low keys frequent; only ref_fraction of the keys are referred to."""
    key = F.col("id")
    r = spark.range(0, n_r, 1, parts or 8).select(key.alias("key"), *[(2 * uniform(key, F.lit(j), F.lit(seed + 1)) - 1).alias(f"r{j}") for j in range(d_r)])
    spot = F.pow(uniform(key, F.lit(-1), F.lit(seed)), F.lit(1.0 + skew))
    fk = F.floor(spot * max(1, int(n_r * ref_fraction))).cast("long")
    xs = [F.lit(1.0).alias("s0"), *[(2 * uniform(key, F.lit(j), F.lit(seed + 2)) - 1).alias(f"s{j}") for j in range(1, d_s - 1)]][: d_s - 1]
    s = spark.range(0, n_s, 1, parts or 8).select("id", fk.alias("fk"), *xs)
    plane = lambda k: ((k * 7919 + seed) % 17 - 8) / 8.0
    score = sum((F.lit(plane(j)) * F.col(f"s{j}") for j in range(1, d_s - 1)), F.lit(0.0))
    # the attribute part of the boundary, from the same hashes as the features
    score = score + sum((F.lit(plane(100 + j)) * (2 * uniform(F.col("fk"), F.lit(j), F.lit(seed + 1)) - 1) for j in range(min(d_r, 8))), F.lit(0.0))
    y = F.when(score + noise * (2 * uniform(F.col("id"), F.lit(-2), F.lit(seed)) - 1) > 0, 1.0).otherwise(-1.0)
    s = s.withColumn("y", y)
    return Star(EntitySpec(s, "y", tuple(f"s{j}" for j in range(d_s - 1))), (AttributeSpec("r", r, "key", "fk", tuple(f"r{j}" for j in range(d_r))),))


def sweep(vary: str, values: list, n_s: int, n_r: int, d_s: int, d_r: int, iters: int) -> list[dict]:
    """Settings that vary one of 'tuple_ratio', 'feature_ratio' or 'iters', all else fixed."""
    out = []
    for v in values:
        x = {"n_s": n_s, "n_r": n_r, "d_s": d_s, "d_r": d_r, "iters": iters}
        x |= {"tuple_ratio": {"n_s": int(v * n_r)}, "feature_ratio": {"d_r": max(1, int(v * d_s))}, "iters": {"iters": int(v)}}[vary]
        out.append(x | {"vary": vary, "value": float(v)})
    return out
