"""Shared pieces: table access, cut points for lineage, vectorised word scanning."""

from __future__ import annotations

import contextlib
import ctypes
import os
import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes of text that one numpy step takes at once; only memory depends on it.
SLICE_BYTES = 3_000_000
#: The same for steps that hold several 64-bit values for each byte.
HASH_BYTES = 500_000
#: Rows of an Arrow batch where rows hold whole texts or sets of shingles; Spark's 10,000 of them take up to 64 MB on each side.
BATCH_ROWS = 1000
#: Caches that an operator keeps in a Python worker between its tasks; a `lean` step of another empties them.
KEPT: list = []


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def id_and_text(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Only the two columns an operator reads, so that further columns never clash.
    A null text counts as empty."""
    return df.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))


def shared_dir(spark: SparkSession) -> str:
    """A new folder under the one the cluster shares; a temporary one where none is set (tests)."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not base:
        known = spark.sparkContext._jsc.sc().getCheckpointDir()
        base = known.get() if known.isDefined() else tempfile.mkdtemp(prefix="starfit-")
        if not known.isDefined():
            spark.sparkContext.setCheckpointDir(base)
    return f"{base.rstrip('/')}/cut-{uuid.uuid4().hex}"


@contextlib.contextmanager
def batches_of(spark: SparkSession, rows: int):
    """Meanwhile the session sends Python at most so many rows at once; a smaller setting stays."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    own = spark.conf.get(key)
    spark.conf.set(key, str(min(rows, int(own)) if int(own) > 0 else rows))
    try:
        yield
    finally:
        spark.conf.set(key, own)


def cut(df: DataFrame, rows: int | None = None) -> DataFrame:
    """Write df to the shared folder and read it back: later plans start from files,
    which survive a lost executor and are computed once. Its Python steps get at most `rows` rows at once, if given."""
    spark = df.sparkSession
    path = shared_dir(spark)
    with batches_of(spark, rows) if rows else contextlib.nullcontext():
        df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def release() -> None:
    """Give memory that is free back to the system; else it stays with the Python worker, beside the JVM's."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # not every C library has it
        ctypes.CDLL(None).malloc_trim(0)


def lean(step):
    """The same map over batches, which neither holds what other operators keep in the worker nor leaves freed memory there."""

    def run(batches):
        for cache in KEPT:
            cache.cache_clear()
        release()
        yield from step(batches)
        release()

    return run


def crc_mod(col: Column, m: int) -> Column:
    """crc32 of the id's text, modulo m; a null id counts as the empty text."""
    return F.crc32(F.coalesce(col.cast("string"), F.lit(""))) % m


def single_threaded() -> None:
    for k in ("TOKENIZERS_PARALLELISM", "OMP_NUM_THREADS", "RAYON_NUM_THREADS"):
        os.environ[k] = {"TOKENIZERS_PARALLELISM": "false"}.get(k, "1")


def slices(batches, column: str = "text", limit: int = SLICE_BYTES):
    """Cut Arrow batches into runs of rows of about `limit` text bytes (one row at least)."""
    for batch in batches:
        n = batch.num_rows
        if not n:
            continue
        _, off = text_buffer(batch.column(batch.schema.get_field_index(column)))
        start = 0
        while start < n:
            end = int(np.searchsorted(off, off[start] + limit, side="right")) - 1
            end = min(n, max(start + 1, end))
            yield batch.slice(start, end - start)
            start = end


def text_buffer(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The UTF-8 bytes of a string column without copying, and its offsets (from 0)."""
    if pa.types.is_large_string(col.type):
        kind = np.int64
    elif pa.types.is_string(col.type):
        kind = np.int32
    else:
        col, kind = col.cast(pa.string()), np.int32
    if col.null_count:
        col = col.fill_null("")
    if not len(col):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    off = np.frombuffer(col.buffers()[1], kind)[col.offset : col.offset + len(col) + 1].astype(np.int64)
    data = col.buffers()[2]
    raw = np.frombuffer(data, np.uint8)[off[0] : off[-1]] if data is not None else np.zeros(0, np.uint8)
    return raw, off - off[0]


def byte_class(chars: bytes) -> np.ndarray:
    lut = np.zeros(256, bool)
    lut[list(chars)] = True
    return lut


#: Space, tab to carriage return.
WHITE = byte_class(bytes([0x20, *range(0x09, 0x0E)]))
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

_rng = np.random.Generator(np.random.PCG64(20240611))
#: A random 64-bit value for each byte.
BYTE_KEYS = _rng.integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
ROLL = np.uint64(0x9E3779B97F4A7C15)  # odd, so it has an inverse modulo 2^64
INV_ROLL = np.uint64(pow(0x9E3779B97F4A7C15, -1, 2**64))
_powers: dict = {}


def powers(base: np.uint64, n: int) -> np.ndarray:
    """base^0 .. base^(n-1) modulo 2^64."""
    have = _powers.get(int(base))
    if have is None or len(have) < n:
        size = max(n, 1 << 16)
        have = np.full(size, base, np.uint64)
        have[0] = 1
        np.multiply.accumulate(have, out=have)
        _powers[int(base)] = have
    return have[:n]


def mixed(h: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser, so that sums of its values have no linear structure."""
    h = h ^ (h >> np.uint64(31))
    h *= np.uint64(0x7FB5D329728EA185)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x81DADEF4BC2DD44D)
    h ^= h >> np.uint64(33)
    return h


def word_spans(raw: np.ndarray, off: np.ndarray, inside: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Maximal runs of bytes with `inside`, not across texts: starts, ends, words before each text."""
    n = len(raw)
    if not n:
        z = np.zeros(0, np.int64)
        return z, z, np.zeros(len(off), np.int64)
    first = inside.copy()
    first[1:] &= ~inside[:-1]
    last = inside.copy()
    last[:-1] &= ~inside[1:]
    at = off[:-1][(off[:-1] < n) & (off[:-1] < off[1:])]
    first[at] = inside[at]
    last[at[at > 0] - 1] = inside[at[at > 0] - 1]
    s, e = np.flatnonzero(first), np.flatnonzero(last) + 1
    return s, e, np.searchsorted(s, off)


def span_hashes(raw: np.ndarray, s: np.ndarray, e: np.ndarray) -> np.ndarray:
    """A 64-bit polynomial hash of the bytes of each span, by prefix sums, then mixed."""
    if not len(s):
        return np.zeros(0, np.uint64)
    n = len(raw)
    up = powers(ROLL, n + 1)
    total = np.zeros(n + 1, np.uint64)
    np.cumsum(BYTE_KEYS[raw] * up[:n], out=total[1:])
    h = (total[e] - total[s]) * powers(INV_ROLL, n + 1)[s]
    return mixed(h + (e - s).astype(np.uint64))


def window_hashes(words: np.ndarray, k: int) -> np.ndarray:
    """Rolling (Rabin-Karp) hash of every k consecutive values: result[i] covers i .. i+k-1."""
    n = len(words) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    total = np.zeros(len(words) + 1, np.uint64)
    np.cumsum(words * powers(ROLL, len(words)), out=total[1:])
    return mixed((total[k:] - total[:-k]) * powers(INV_ROLL, n))
