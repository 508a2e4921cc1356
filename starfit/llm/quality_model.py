"""Quality classifier: hashed word n-gram logistic regression, learned by follow the
regularised leader.

Tokens are runs of word characters or of other marks, case kept; single tokens and
neighbouring pairs hash to a fixed number of weights. A text is a sparse vector (counts over
the root of its tokens); its score is the logistic function of a sparse dot product.

Learning takes at most `bound` labelled rows, those whose hashed id is smallest, in that
order; of several rows with one id it takes one, that of the least vector. Scoring is a map over all rows. Null and empty texts score by the intercept alone; rows without a
label are scored only; a document labelled twice learns from its largest label; repeated rows score
alike; with no labels at all every score is one half; empty tables give no rows. Further columns of
the input are ignored, except by `keep_good`, which passes them on.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType

from starfit.llm.common import HASH_BYTES, ROLL, WHITE, crc_mod, id_and_text, lean, mixed, slices, span_hashes, table, text_buffer

BITS = 18
#: Labelled rows that learning uses at most.
BOUND = 6000
#: All pairs of a token and itself are one pair, whatever the token.
AGAIN = np.uint64(0x5851F42D4C957F2D)
CLASS = np.full(256, 2, np.uint8)
CLASS[0x30:0x3A] = CLASS[0x41:0x5B] = CLASS[0x61:0x7B] = CLASS[0x80:] = 1
CLASS[WHITE] = 0


def tokens(raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hash of each run of one class of bytes, and the number of runs before each text."""
    if not len(raw):
        return np.zeros(0, np.uint64), np.zeros(len(off), np.int64)
    kind = CLASS[raw]
    turn = np.ones(len(raw), bool)
    turn[1:] = kind[1:] != kind[:-1]
    turn[off[:-1][off[:-1] < len(raw)]] = True
    at = np.flatnonzero(turn)
    ends = np.append(at[1:], len(raw))
    word = kind[at] > 0
    s, e = at[word], ends[word]
    return span_hashes(raw, s, e), np.searchsorted(s, off)


def features(raw: np.ndarray, off: np.ndarray, bits: int = BITS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Weight numbers of single tokens, of pairs (-1 at a text's first token), and first tokens."""
    h, first = tokens(raw, off)
    down = np.uint64(64 - bits)
    one = (h >> down).astype(np.int64)
    two = np.full(len(h), -1, np.int64)
    if len(h) > 1:
        pair = np.where(h[:-1] == h[1:], AGAIN, h[:-1] * ROLL + h[1:])
        two[1:] = (mixed(pair) >> down).astype(np.int64)
    two[first[:-1][first[:-1] < first[1:]]] = -1
    return one, two, first


class Leader:
    """Per-coordinate follow the regularised leader with L1 and L2 terms."""

    def __init__(self, size: int, alpha: float = 0.3, beta: float = 1.0, l1: float = 0.01, l2: float = 0.1):
        self.z, self.n = np.zeros(size), np.zeros(size)
        self.alpha, self.beta, self.l1, self.l2 = alpha, beta, l1, l2

    def weights(self, at) -> np.ndarray:
        z, n = self.z[at], self.n[at]
        w = -(z - np.sign(z) * self.l1) / ((self.beta + np.sqrt(n)) / self.alpha + self.l2)
        return np.where(np.abs(z) <= self.l1, 0.0, w)

    def learn(self, at: np.ndarray, x: np.ndarray, y: float) -> float:
        w = self.weights(at)
        p = 1 / (1 + np.exp(-np.clip(w @ x, -30, 30)))
        g = (p - y) * x
        n = self.n[at]
        self.z[at] += g - (np.sqrt(n + g * g) - np.sqrt(n)) / self.alpha * w
        self.n[at] = n + g * g
        return p


def learn(docs: DataFrame, labels: DataFrame, bound: int = BOUND, passes: int = 3, held: int = 5, bits: int = BITS) -> np.ndarray:
    """Weights; the last one is the intercept's. Held-out rows (crc32 of the id modulo `held` is 0) are not seen."""
    size = 1 << bits
    known = labels.where(F.col("quality").isNotNull() & F.col("doc_id").isNotNull() & (crc_mod(F.col("doc_id"), held) != 0))
    known = known.groupBy("doc_id").agg(F.max("quality").cast("int").alias("y"))
    known = known.withColumn("o", F.xxhash64("doc_id")).orderBy("o", "doc_id").limit(bound)
    spark = docs.sparkSession
    chosen = spark.createDataFrame([tuple(r) for r in known.collect()], known.schema)  # `bound` rows of three numbers
    rows = id_and_text(docs).join(F.broadcast(chosen), "doc_id").select("o", "doc_id", "y", "text")

    def vectors(batches):
        for b in slices(batches, limit=HASH_BYTES):
            one, two, first = features(*text_buffer(b.column(3)), bits)
            at, x = [], []
            for s, e in zip(first, first[1:]):
                every = np.concatenate([one[s:e], two[s:e]])
                k, c = np.unique(every[every >= 0], return_counts=True)
                at.append(k.astype("<u4").tobytes())
                x.append((c / np.sqrt(max(1, e - s))).astype("<f4").tobytes())
            yield pa.RecordBatch.from_arrays([*b.columns[:3], pa.array(at, pa.binary()), pa.array(x, pa.binary())], ["o", "doc_id", "y", "at", "x"])

    seen = rows.mapInArrow(vectors, f"o long, doc_id {rows.schema['doc_id'].dataType.simpleString()}, y int, at binary, x binary")
    one = seen.groupBy("o", "doc_id", "y").agg(F.min(F.struct("at", "x")).alias("v")).select("o", "doc_id", "y", "v.at", "v.x")
    got = sorted(one.collect(), key=lambda r: (r["o"], r["doc_id"]))  # `bound` rows at most, a vector each
    return train([(r["at"], r["x"], r["y"]) for r in got], size, passes)


def train(rows: list[tuple], size: int, passes: int) -> np.ndarray:
    """Weights after so many passes over rows of packed numbers of features, packed values, and label."""
    model = Leader(size + 1)
    for _ in range(passes):
        for at, x, y in rows:  # packed until their turn
            model.learn(np.append(np.frombuffer(at, "<u4").astype(np.int64), size), np.append(np.frombuffer(x, "<f4").astype(float), 1.0), float(y))
    return model.weights(np.arange(size + 1)).astype(np.float32)


def scores(raw: np.ndarray, off: np.ndarray, w: np.ndarray, bits: int = BITS) -> np.ndarray:
    one, two, first = features(raw, off, bits)
    part = w[one].astype(np.float64)
    part[two >= 0] += w[two[two >= 0]]
    total = np.concatenate([[0.0], np.cumsum(part)])
    n = np.diff(first)
    return 1 / (1 + np.exp(-np.clip((total[first[1:]] - total[first[:-1]]) / np.sqrt(np.maximum(n, 1)) + w[-1], -30, 30)))


def score(docs: DataFrame, weights: np.ndarray, bits: int = BITS, name: str = "score", step=lambda run: run) -> DataFrame:
    """All columns of docs and the score (a column of its name in docs is replaced). `step` may wrap the map."""
    docs = docs.drop(name)
    shared = docs.sparkSession.sparkContext.broadcast(weights)  # 2^bits weights, whatever the data
    at, names = docs.columns.index("text"), [*docs.columns, name]

    def run(batches):
        for b in slices(batches, limit=HASH_BYTES):
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(scores(*text_buffer(b.column(at)), shared.value, bits))], names)

    return docs.mapInArrow(step(run), StructType([*docs.schema.fields, StructField(name, DoubleType())]))


def keep_good(docs: DataFrame, labels: DataFrame, least: float = 0.3) -> DataFrame:
    """The rows of docs whose score is at least `least`, with all their columns, one called `score` included."""
    name = "__score"
    while name in docs.columns:
        name += "_"
    return score(docs, learn(docs, labels), name=name, step=lean).where(F.col(name) >= least).select(*[F.col(f"`{c}`") for c in docs.columns])


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = id_and_text(table(spark, sf_dir, "documents"))
    scored = score(docs, learn(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", (crc_mod(F.col("doc_id"), 5) == 0).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))
