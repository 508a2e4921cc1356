"""Entity and attribute tables, and the star they form.

Specifications carry ready feature columns of double type; `functions.encoders` makes
them. A star is logical only: no method but the materialised one writes the joined table.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from functools import reduce
from operator import or_

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class AttributeSpec:
    """A table of one row per key, and the entity's column that refers to it."""

    name: str
    df: DataFrame
    key: str
    fk: str
    features: tuple[str, ...]


@dataclass(frozen=True)
class EntitySpec:
    df: DataFrame
    label: str
    features: tuple[str, ...]


@dataclass(frozen=True)
class Dims:
    """Rows and widths; d_s counts the target, as the cost model does."""

    n_s: int
    n_r: tuple[int, ...]
    d_s: int
    d_r: tuple[int, ...]

    @property
    def ratio(self) -> float:
        """Values of the joined table over those of the base tables."""
        joined = self.n_s * (1 + self.d_s + sum(self.d_r))
        base = self.n_s * (1 + len(self.n_r) + self.d_s) + sum(n * (1 + d) for n, d in zip(self.n_r, self.d_r))
        return joined / base


@dataclass(frozen=True)
class Star:
    """dangling: 'drop' entity rows whose key is null or unknown (as a join does), count their attribute
    features as 'zero', or raise an 'error'. nulls: a null feature is an 'error' or counts as 'zero'; a null label is
    an error always; attribute rows of a null key are never referred to."""

    entity: EntitySpec
    attributes: tuple[AttributeSpec, ...]
    dangling: str = "drop"
    nulls: str = "error"
    known: Dims | None = field(default=None, compare=False)

    def __post_init__(self):
        names = [*self.entity.features, *(f for a in self.attributes for f in a.features)]
        if len(set(names)) != len(names):
            raise ValueError(f"feature names are not unique: {sorted(n for n in names if names.count(n) > 1)}")
        if self.dangling not in ("drop", "zero", "error"):
            raise ValueError(f"unknown policy {self.dangling!r}")
        if self.nulls not in ("error", "zero"):
            raise ValueError(f"unknown policy {self.nulls!r}")
        for df, cols in [(self.entity.df, [self.entity.label, *self.entity.features, *(a.fk for a in self.attributes)]), *((a.df, [a.key, *a.features]) for a in self.attributes)]:
            if missing := set(cols) - set(df.columns):
                raise ValueError(f"no such columns: {sorted(missing)}")

    @property
    def names(self) -> list[str]:
        return [*self.entity.features, *(f for a in self.attributes for f in a.features)]

    @property
    def how(self) -> str:
        return "left" if self.dangling == "zero" else "inner"

    def select_features(self, names: list[str]) -> Star:
        """Only these features; the others are pruned down to the scans."""
        keep = set(names)
        known = self.known and replace(self.known, d_s=1 + sum(f in keep for f in self.entity.features), d_r=tuple(sum(f in keep for f in a.features) for a in self.attributes))
        pick = lambda fs: tuple(f for f in fs if f in keep)
        return replace(self, known=known, entity=replace(self.entity, features=pick(self.entity.features)), attributes=tuple(replace(a, features=pick(a.features)) for a in self.attributes))

    def dims(self) -> Dims:
        """Rows and widths, of a star that `validate` has let pass; a job for each table, once."""
        if self.known is None:
            self.validate()
        return self.known

    def validate(self) -> None:
        """What all strategies rely on, checked in the passes that count rows: keys are unique (a double one would repeat examples
        in joins, but not in arrays), labels are there, and so are features unless nulls count as zero; under the policy
        'error' all references are known."""
        absent = lambda cols: F.coalesce(F.sum(F.when(reduce(or_, [F.col(c).isNull() for c in cols], F.lit(False)), 1)), F.lit(0)).alias("nulls")
        strict = self.nulls == "error"
        n_s, n_r = self.entity.df.agg(F.count(F.lit(1)).alias("n"), absent([self.entity.label, *(self.entity.features if strict else ())])).first(), []
        if n_s["nulls"]:
            raise ValueError(f"the entity has {n_s['nulls']} rows with null labels or features")
        for a in self.attributes:
            keyed = a.df.where(F.col(a.key).isNotNull())
            by = keyed.groupBy(a.key).agg(F.count(F.lit(1)).alias("n"), absent(a.features if strict else ()))
            got = by.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.coalesce(F.max("n"), F.lit(0)).alias("most"), F.coalesce(F.sum("nulls"), F.lit(0)).alias("nulls")).first()
            if got["most"] > 1:
                raise ValueError(f"{a.name}: keys repeat")
            if got["nulls"]:
                raise ValueError(f"{a.name}: {got['nulls']} rows have null features")
            if self.dangling == "error" and self.dangling_rows(a).take(1):
                raise ValueError(f"{a.name}: the entity refers to keys that are not there")
            n_r.append(got["n"])
        object.__setattr__(self, "known", Dims(n_s["n"], tuple(n_r), 1 + len(self.entity.features), tuple(len(a.features) for a in self.attributes)))

    def dangling_rows(self, a: AttributeSpec) -> DataFrame:
        return self.entity.df.join(a.df.select(F.col(a.key).alias("__k")), F.col(a.fk) == F.col("__k"), "left_anti")

    def slim_entity(self) -> DataFrame:
        return self.entity.df.select(F.col(self.entity.label).cast("double").alias("__y"), *[F.col(a.fk).alias(f"__fk{i}") for i, a in enumerate(self.attributes)], *self.ready(self.entity.features))

    def slim_attribute(self, i: int) -> DataFrame:
        a = self.attributes[i]
        return a.df.where(F.col(a.key).isNotNull()).select(F.col(a.key).alias(f"__key{i}"), *self.ready(a.features))

    def ready(self, features) -> list:
        return [F.coalesce(f, F.lit(0.0)).alias(f) if self.nulls == "zero" else F.col(f) for f in features]

    def joined(self, hint: str | None = None) -> DataFrame:
        """The logical training set: target and all features."""
        out = self.slim_entity()
        for i, a in enumerate(self.attributes):
            r = self.slim_attribute(i)
            out = out.join(r.hint(hint) if hint else r, F.col(f"__fk{i}") == F.col(f"__key{i}"), self.how)
            if self.how == "left":
                out = out.withColumns({f: F.coalesce(f, F.lit(0.0)) for f in a.features})
        return out.select("__y", *self.names)
