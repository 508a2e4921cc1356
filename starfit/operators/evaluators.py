"""Ways to evaluate a loss and its gradient over a star, all with the same result.

Each evaluator has `prepare` (work done once), `pieces` (for given weights, one-row frames
whose columns are n, loss and the gradient's sums by feature) and `close`. `evaluate` runs the
pieces and gives numbers; `tall` lays them out as rows for use in further queries.
Nothing is collected but one number a feature.
"""

from __future__ import annotations

import shutil
import time
import uuid
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from starfit.functions.losses import Loss
from starfit.functions.vectors import arrow_sums, dot, sums
from starfit.plans.schema import Star
from starfit.sources.io import scratch_dir

#: Bytes of state for an attribute row: key, partial product and summed slope, with slack.
STATE_BYTES = 34
#: State up to this size may be sent to every executor.
BROADCAST_BYTES = 256 << 20
#: A core's share of memory for the state of a part.
CORE_BYTES = 256 << 20


def bucket_count(star: Star, core_bytes: int = CORE_BYTES) -> int:
    """Parts so that the state of one fits a core's share of memory."""
    return max(1, -(-STATE_BYTES * max(star.dims().n_r, default=0) // core_bytes))


@dataclass
class Evaluation:
    n: int
    loss: float
    grad: np.ndarray | None
    seconds: float = 0.0


@dataclass
class Evaluator:
    """Sums over rows; `mean=True` divides by their number."""

    star: Star
    loss: Loss
    options: dict = field(default_factory=dict)
    strategy = ""

    def prepare(self) -> Evaluator:
        """Work done once. Every strategy first has the star checked, so that all of them give one result or one error."""
        self.star.dims()
        return self

    def close(self) -> None:
        pass

    def pieces(self, w: np.ndarray, want_grad: bool = True) -> list[DataFrame]:
        raise NotImplementedError

    # --- shared ---
    def blocks(self, w: np.ndarray) -> tuple[list[float], list[list[float]]]:
        """Weights split into the entity's and each attribute table's."""
        w = [float(x) for x in w]
        at = len(self.star.entity.features)
        own, rest = w[:at], []
        for a in self.star.attributes:
            rest.append(w[at : at + len(a.features)])
            at += len(a.features)
        if at != len(w):
            raise ValueError(f"{len(w)} weights for {at} features")
        return own, rest

    def scored(self, df: DataFrame, score) -> DataFrame:
        y = F.col("__y")
        return df.withColumn("__a", score).withColumns({"__g": self.loss.slope(y, F.col("__a")), "__f": self.loss.value(y, F.col("__a"))})

    def totals(self) -> list:
        return [F.count(F.lit(1)).alias("n"), F.coalesce(F.sum("__f"), F.lit(0.0)).alias("loss")]

    def evaluate(self, w: np.ndarray, want_grad: bool = True, mean: bool = False) -> Evaluation:
        began, got = time.perf_counter(), {}
        for piece in self.pieces(np.asarray(w, float), want_grad):
            got |= piece.first().asDict()
        n = int(got["n"])
        by = max(1, n) if mean else 1
        grad = np.array([got[x] for x in self.star.names], float) / by if want_grad else None
        return Evaluation(n, float(got["loss"]) / by, grad, time.perf_counter() - began)

    def tall(self, w: np.ndarray) -> DataFrame:
        """component, name, value: the row count, the summed loss and the gradient's sums."""
        out = None
        for piece in self.pieces(np.asarray(w, float)):
            rows = [F.struct(F.lit("grad" if c not in ("n", "loss") else c).alias("component"), F.lit(c).alias("name"), F.col(f"`{c}`").cast("double").alias("value")) for c in piece.columns]
            part = piece.select(F.explode(F.array(*rows)).alias("r")).select("r.*")
            out = part if out is None else out.union(part)
        return out

    def over_joined(self, df: DataFrame, w: np.ndarray, want_grad: bool) -> list[DataFrame]:
        scored = self.scored(df, dot(self.star.names, list(w)))
        return [scored.agg(*self.totals(), *(sums("__g", self.star.names) if want_grad else []))]


class Materialized(Evaluator):
    """Join first, write the joined table once, scan it at each evaluation.
    sink: 'parquet' files in the shared folder, or 'persist' in the block store."""

    strategy = "materialized"

    def prepare(self):
        super().prepare()
        joined = self.star.joined(self.options.get("join"))
        if self.options.get("sink", "parquet") == "parquet":
            self.path = f"{scratch_dir(joined.sparkSession)}/t-{uuid.uuid4().hex}"
            joined.write.parquet(self.path)
            self.table = joined.sparkSession.read.schema(joined.schema).parquet(self.path)
        else:
            self.table = joined.persist()
        return self

    def close(self):
        if hasattr(self, "path"):
            drop_path(self.table.sparkSession, self.path)
        else:
            self.table.unpersist()

    def pieces(self, w, want_grad=True):
        return self.over_joined(self.table, w, want_grad)


class LazyJoin(Evaluator):
    """The join is part of every evaluation and nothing is written. join: None, 'broadcast',
    'shuffle_hash' or 'merge'."""

    strategy = "lazy_join"

    def pieces(self, w, want_grad=True):
        return self.over_joined(self.star.joined(self.options.get("join")), w, want_grad)


class Copartitioned(Evaluator):
    """Both inputs are dealt by the key once and kept; later joins need no exchange.
    store: 'persist' or 'bucketed' (tables, which survive a lost executor). One attribute table. parts: by default as many as
    shuffles have, or more if the state of a part would not fit a core's memory; `overpartition` times as many are made.
    A key of very many entity rows stays in one part; `factorized` adds such a key up before it moves."""

    strategy = "copartitioned"

    def prepare(self):
        super().prepare()
        star = self.star
        if len(star.attributes) != 1:
            raise ValueError("kept partitions serve one attribute table; use the star evaluator for more")
        s, r = star.slim_entity(), star.slim_attribute(0)
        spark = s.sparkSession
        n = int(self.options.get("parts") or max(int(spark.conf.get("spark.sql.shuffle.partitions")), bucket_count(star, self.options.get("core_bytes", CORE_BYTES))))
        n *= int(self.options.get("overpartition", 1))
        if self.options.get("store", "persist") == "bucketed":
            self.names = [f"starfit_{k}_{uuid.uuid4().hex}" for k in ("s", "r")]
            for df, key, name in ((s, "__fk0", self.names[0]), (r, "__key0", self.names[1])):
                df.write.bucketBy(n, key).sortBy(key).format("parquet").saveAsTable(name)
            self.s, self.r = (spark.table(x) for x in self.names)
        else:
            self.names = []
            self.s, self.r = s.repartition(n, "__fk0").persist(), r.repartition(n, "__key0").persist()
            self.s.count(), self.r.count()  # only filled caches tell later plans how they are dealt
        return self

    def close(self):
        spark = self.s.sparkSession
        for x in self.names:
            spark.sql(f"DROP TABLE IF EXISTS {x}")
        if not self.names:
            self.s.unpersist(), self.r.unpersist()

    def joined(self, columns: list) -> DataFrame:
        """Matching partitions joined; `columns` are taken from the attribute side."""
        r = self.r.select("__key0", *columns).hint(self.options.get("join", "shuffle_hash"))
        return self.s.join(r, F.col("__fk0") == F.col("__key0"), self.star.how)

    def pieces(self, w, want_grad=True):
        a = self.star.attributes[0]
        joined = self.joined(list(a.features))
        if self.star.how == "left":
            joined = joined.withColumns({f: F.coalesce(f, F.lit(0.0)) for f in a.features})
        return self.over_joined(joined, w, want_grad)


class Factorized(Evaluator):
    """Partial products for each attribute row, completed for each entity row; slopes are
    summed by key, and only those sums are multiplied by the attribute features.

    state: 'broadcast' sends (key, partial product) to every task and groups in Spark; 'arrow'
    keeps the sums of a task in arrays (for many entity features); both only up to a checked size,
    beyond which the join is left to Spark's shuffle. semi: reduce the attribute table to referenced keys first
    (for entities smaller than the attribute table). pin: keep the attribute table between its two scans."""

    strategy = "factorized"

    def prepare(self):
        super().prepare()
        star = self.star
        if len(star.attributes) != 1:
            raise ValueError("use the star evaluator for several attribute tables")
        self.s, self.r = star.slim_entity(), star.slim_attribute(0)
        self.fits = star.dims().n_r[0] * STATE_BYTES <= self.options.get("budget", BROADCAST_BYTES)
        if self.options.get("semi", star.dims().n_s <= star.dims().n_r[0]):
            refs = self.s.select(F.col("__fk0").alias("__ref")).where("__ref is not null").distinct()
            self.r = self.r.join(refs, F.col("__key0") == F.col("__ref"), "left_semi")
        if self.options.get("pin", False):
            self.r = self.r.persist()
        return self

    def close(self):
        if self.options.get("pin", False):
            self.r.unpersist()

    def partials(self, w) -> DataFrame:
        """Key and partial inner product of each attribute row."""
        return self.r.select("__key0", dot(list(self.star.attributes[0].features), self.blocks(w)[1][0]).alias("__ip"))

    def probe(self, w) -> DataFrame:
        """Entity rows with their slope and loss."""
        own, _ = self.blocks(w)
        hr = self.partials(w)
        joined = self.s.join(F.broadcast(hr) if self.fits else hr, F.col("__fk0") == F.col("__key0"), self.star.how)
        return self.scored(joined, dot(list(self.star.entity.features), own) + F.coalesce("__ip", F.lit(0.0)))

    def grouped(self, w) -> DataFrame:
        """By key: rows, summed loss, slopes, and slopes times entity features."""
        return self.probe(w).groupBy("__fk0").agg(*self.totals(), F.sum("__g").alias("__sg"), *sums("__g", list(self.star.entity.features)))

    def finish(self, grouped: DataFrame) -> list[DataFrame]:
        """Totals, and the attribute block from the sums by key."""
        a = self.star.attributes[0]
        own = ["n", "loss", *self.star.entity.features]
        joined = grouped.join(self.r, F.col("__fk0") == F.col("__key0"), "left" if self.star.how == "left" else "inner")
        return [joined.agg(*[F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in own], *sums("__sg", list(a.features)))]

    def pieces(self, w, want_grad=True):
        if not want_grad:
            return [self.probe(w).agg(*self.totals())]
        if self.options.get("state", "broadcast") == "arrow" and self.fits and self.whole_keys():
            return self.arrow_pieces(w)
        return self.finish(self.grouped(w))

    def whole_keys(self) -> bool:
        """Arrays of 64-bit keys serve whole numbers only; for other keys Spark's joins do the same."""
        return all(df.schema[c].dataType.typeName() in ("byte", "short", "integer", "long") for df, c in ((self.s, "__fk0"), (self.r, "__key0")))

    def arrow_pieces(self, w) -> list[DataFrame]:
        """Tasks add in arrays: sums by key and their own totals (the row without a key)."""
        star, loss = self.star, self.loss
        rows = self.partials(w).toArrow()  # at most the checked size; no key is null
        known, ip_of = rows.column(0).to_numpy().astype(np.int64), rows.column(1).to_numpy()
        order = np.argsort(known, kind="stable")
        shared = self.s.sparkSession.sparkContext.broadcast((known[order], ip_of[order]))
        own = np.array(self.blocks(w)[0])
        features, zero = list(star.entity.features), star.how == "left"
        names = ["__fk0", "n", "loss", "__sg", *features]

        def run(batches):
            keys, ip = shared.value
            by_key, n, f, grad = np.zeros(len(keys) + 1), 0, 0.0, np.zeros(len(features))
            for b in batches:
                y = b.column(0).to_numpy(zero_copy_only=False)
                known = ~b.column(1).is_null().to_numpy(zero_copy_only=False)
                fk = b.column(1).cast(pa.int64()).fill_null(0).to_numpy(zero_copy_only=False)  # never as doubles, which merge keys over 2^53
                x = np.stack([b.column(2 + i).to_numpy(zero_copy_only=False) for i in range(len(features))]) if features else np.zeros((0, len(y)))
                at = np.searchsorted(keys, fk) if len(keys) else np.zeros(len(fk), int)
                hit = known & (at < len(keys))
                hit[hit] = keys[at[hit]] == fk[hit]
                if not zero:
                    y, x, at, hit = y[hit], x[:, hit], at[hit], hit[hit]
                a = own @ x + np.where(hit, ip[np.minimum(at, max(0, len(ip) - 1))] if len(ip) else 0.0, 0.0)
                g = loss.slope_np(y, a)
                n, f = n + len(y), f + loss.value_np(y, a).sum()
                grad += x @ g
                by_key += np.bincount(np.where(hit, at, len(keys)), weights=g, minlength=len(keys) + 1)
            some = np.flatnonzero(by_key[:-1])
            fks = pa.array([None, *keys[some].tolist()], pa.int64())
            pad = lambda v, kind=pa.float64(): pa.array([v, *[0] * len(some)], kind)
            yield pa.RecordBatch.from_arrays([fks, pad(n, pa.int64()), pad(float(f)), pa.array([0.0, *by_key[some]]), *[pad(float(v)) for v in grad]], names)

        schema = "__fk0 long, n long, loss double, __sg double" + "".join(f", `{x}` double" for x in features)
        tagged = self.s.mapInArrow(run, schema).groupBy("__fk0").agg(*[F.sum(c).alias(c) for c in ("n", "loss", "__sg", *features)])
        out = tagged.join(self.r, F.col("__fk0") == F.col("__key0"), "left")
        a = star.attributes[0]
        return [out.agg(*[F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("n", "loss", *features)], *sums("__sg", list(a.features)))]


class FactorizedTwoScan(Factorized):
    """Plain SQL steps: totals and sums by key are separate queries, so the entity is scanned twice."""

    strategy = "factorized_two_scan"

    def pieces(self, w, want_grad=True):
        star = self.star
        total = self.probe(w).agg(*self.totals(), *(sums("__g", list(star.entity.features)) if want_grad else []))
        if not want_grad:
            return [total]
        hs = self.probe(w).groupBy("__fk0").agg(F.sum("__g").alias("__sg"))
        block = hs.join(self.r, F.col("__fk0") == F.col("__key0")).agg(*sums("__sg", list(star.attributes[0].features)))
        return [total, block] if star.attributes[0].features else [total]


class FactorizedWide(Factorized):
    """One entity scan whose groups carry the loss and all slopes; left to Spark's joins."""

    strategy = "factorized_wide"

    def prepare(self):
        super().prepare()
        self.fits = False
        return self


class FactorizedPartitioned(Factorized):
    """Both tables are dealt by key once; the three steps then run inside matching partitions,
    so the state of a partition is all a task holds and neither join nor grouping exchanges rows."""

    strategy = "factorized_partitioned"

    def prepare(self):
        self.kept = Copartitioned(self.star, self.loss, self.options).prepare()
        self.s, self.r = self.kept.s, self.kept.r
        return self

    def close(self):
        self.kept.close()

    def probe(self, w):
        own, rest = self.blocks(w)
        hr = self.r.select("__key0", dot(list(self.star.attributes[0].features), rest[0]).alias("__ip")).hint("shuffle_hash")
        joined = self.s.join(hr, F.col("__fk0") == F.col("__key0"), self.star.how)
        return self.scored(joined, dot(list(self.star.entity.features), own) + F.coalesce("__ip", F.lit(0.0)))


class CopartitionedFactorized(FactorizedPartitioned):
    """As partitioned, but the join brings the attribute features along, so that table is read once
    an evaluation; the multiplications stay one a key."""

    strategy = "copartitioned_factorized"

    def pieces(self, w, want_grad=True):
        own, rest = self.blocks(w)
        mine, theirs = list(self.star.entity.features), list(self.star.attributes[0].features)
        r = self.r.withColumn("__ip", dot(theirs, rest[0])).hint("shuffle_hash")
        joined = self.s.join(r, F.col("__fk0") == F.col("__key0"), self.star.how)
        scored = self.scored(joined, dot(mine, own) + F.coalesce("__ip", F.lit(0.0)))
        if not want_grad:
            return [scored.agg(*self.totals())]
        grouped = scored.groupBy("__fk0").agg(*self.totals(), F.sum("__g").alias("__sg"), *sums("__g", mine), *[F.max(f).alias(f) for f in theirs])
        return [grouped.agg(*[F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("n", "loss", *mine)], *sums("__sg", theirs))]


class FactorizedStar(Evaluator):
    """Several attribute tables. Tables that `resident` names are sent to every task, others are joined
    by Spark's shuffle. The entity is scanned once an evaluation, in one job: its slopes are grouped for all keys in one
    aggregation of tagged rows, and those few rows meet the attribute tables one after the other."""

    strategy = "factorized_star"

    def prepare(self):
        super().prepare()
        star = self.star
        self.s, self.rs = star.slim_entity(), [star.slim_attribute(i) for i in range(len(star.attributes))]
        room, self.resident = self.options.get("budget", BROADCAST_BYTES), self.options.get("resident")
        if self.resident is None:
            from starfit.plans.residency import TableSize, plan

            n = star.dims().n_r
            sizes = [TableSize(8 * k * (1 + d), STATE_BYTES * k) for k, d in zip(n, star.dims().d_r)]
            self.resident = plan(sizes, room, "greedy", reserve=0).keep
        return self

    def pieces(self, w, want_grad=True):
        star, (own, rest) = self.star, self.blocks(w)
        df, score = self.s, dot(list(star.entity.features), own)
        for i, a in enumerate(star.attributes):
            hr = self.rs[i].select(f"__key{i}", dot(list(a.features), rest[i]).alias(f"__ip{i}"))
            df = df.join(F.broadcast(hr) if self.resident[i] else hr, F.col(f"__fk{i}") == F.col(f"__key{i}"), star.how)
            score = score + F.coalesce(f"__ip{i}", F.lit(0.0))
        scored = self.scored(df, score)
        if not want_grad:
            return [scored.agg(*self.totals())]
        mine, k = list(star.entity.features), len(star.attributes)
        whole = all(self.s.schema[f"__fk{i}"].dataType.typeName() in ("byte", "short", "integer", "long") for i in range(k))
        kind = "long" if whole else "string"
        tags = [F.struct(F.lit(-1).alias("i"), F.lit(None).cast(kind).alias("k")), *[F.struct(F.lit(i).alias("i"), F.col(f"__fk{i}").cast(kind).alias("k")) for i in range(k)]]
        tagged = scored.select("__g", "__f", *mine, F.explode(F.array(*tags)).alias("__t"))
        total = F.col("__t.i") == -1
        hs = tagged.groupBy(F.col("__t.i").alias("__i"), F.col("__t.k").alias("__k")).agg(
            F.sum(F.when(total, 1).otherwise(0)).alias("n"), F.sum("__g").alias("__sg"), F.sum(F.when(total, F.col("__f"))).alias("loss"),
            *[F.sum(F.when(total, F.col("__g") * F.col(f))).alias(f) for f in mine],
        )
        for i in range(k):  # a row of sums meets the table of its tag only, so the others' features stay null and add nothing
            r = self.rs[i].withColumn(f"__key{i}", F.col(f"__key{i}").cast(kind))
            hs = hs.join(r, (F.col("__i") == i) & (F.col("__k") == F.col(f"__key{i}")), "left")
        rest = [x for i, a in enumerate(star.attributes) for x in a.features]
        return [hs.agg(*[F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("n", "loss", *mine)], *sums("__sg", rest))]


class EntityOnly(Evaluator):
    """Baseline: the attribute tables are ignored."""

    strategy = "entity_only"

    def prepare(self):
        self.star = Star(self.star.entity, (), nulls=self.star.nulls)
        return super().prepare()

    def pieces(self, w, want_grad=True):
        return self.over_joined(self.star.slim_entity(), w, want_grad)


class KeyAsFeature(Evaluator):
    """Baseline: the foreign key itself is a sparse feature, a weight a key. Its gradient block is the slopes
    summed by key, so no indicator column is ever built. Weights are a frame (key, weight)."""

    strategy = "key_as_feature"

    def gradient(self, own: list[float], weights: DataFrame | None = None) -> DataFrame:
        """key, n, summed slope."""
        self.star.dims()
        s = self.star.slim_entity()
        score = dot(list(self.star.entity.features), own)
        if weights is not None:
            s = s.join(weights.toDF("__key0", "__kw"), F.col("__fk0") == F.col("__key0"), "left")
            score = score + F.coalesce("__kw", F.lit(0.0))
        return self.scored(s, score).groupBy(F.col("__fk0").alias("key")).agg(F.count(F.lit(1)).alias("n"), F.sum("__g").alias("slope"))


class JoinedArrow(Materialized):
    """The joined table kept, evaluated by matrix products in Arrow tasks: for wide vectors."""

    strategy = "materialized_arrow"

    def pieces(self, w, want_grad=True):
        scored = self.scored(self.table, dot(self.star.names, list(w)))
        total = scored.agg(*self.totals())
        return [total, arrow_sums(scored, "__g", self.star.names)] if want_grad else [total]


def drop_path(spark, path: str) -> None:
    if path.startswith("/"):
        shutil.rmtree(path, ignore_errors=True)
    else:
        jvm = spark.sparkContext._jvm
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


STRATEGIES: dict[str, type[Evaluator]] = {c.strategy: c for c in (Materialized, LazyJoin, Copartitioned, Factorized, FactorizedTwoScan, FactorizedWide, FactorizedPartitioned, CopartitionedFactorized, FactorizedStar, JoinedArrow, EntityOnly)}
