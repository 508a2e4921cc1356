"""Best-two-fit packing of documents into sequences of a fixed number of tokens.

Pieces of one length are alike for packing, so the driver packs a histogram of lengths,
whose size is bounded by the sequence length: it fills a bin greedily with the longest
pieces that fit, then replaces its smallest piece by the two unpacked pieces that fill the
widened gap best. The same bin is repeated for as long as its pieces last, so the number of
different bins is bounded too. Executors then number the pieces of each length and
look up which bin and place a number has.

Null text counts as empty; a document of no tokens still has its end mark. Rows of
the same doc_id are packed each by itself. An empty table gives no rows. Other columns of the input
are ignored.
"""

from __future__ import annotations

import zlib
from functools import lru_cache
from struct import pack as pack_ids

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from starfit.llm.common import KEPT, cut, id_and_text, single_threaded, slices, table
from starfit.llm.tokens import OTHER, WORD_PIECES, Cache, byte_letters

END_ID = 1


class WordEncoder:
    """Ids of a lower-casing BPE over words as little-endian 32-bit bytes, exactly the library's.
    Words are encoded by the library's model once and kept in a bounded dictionary."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        single_threaded()
        self.library = Tokenizer.from_file(path)
        self.model = self.library.model
        self.letters = {b: letter for letter, b in byte_letters().items()}
        self.known = Cache(self.by_model)

    def by_library(self, text: str) -> bytes:
        return np.array(self.library.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def by_model(self, piece: str) -> bytes:
        """Of one lower-case piece, which normaliser and pre-tokenizer leave as it is, but for the letters that stand for its bytes."""
        if not piece.isascii():  # letters of printable ASCII are its own
            piece = piece.encode().decode("latin-1").translate(self.letters)
        ids = [t.id for t in self.model.tokenize(piece)]
        return pack_ids(f"<{len(ids)}I", *ids)

    def ids(self, text: str) -> bytes:
        if OTHER.search(text) or "<|" in text:
            return self.by_library(text)
        return b"".join(map(self.known.__getitem__, WORD_PIECES.findall(text.lower())))


@lru_cache(maxsize=1)
def encoder_of(path: str) -> WordEncoder:
    """One encoder a Python worker, which its later tasks find with the words it knows."""
    return WordEncoder(path)


KEPT.append(encoder_of)


def pieces(docs: DataFrame, path: str, size: int = 4096, with_ids: bool = False) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 (and ids) of every document's pieces. A map, no shuffle."""
    rows = id_and_text(docs)
    names = ["doc_id", "piece", "start", "length", "ids_crc32"] + ["ids"] * with_ids
    kind = rows.schema["doc_id"].dataType.simpleString()

    def run(batches):
        encoder, end = encoder_of(path), np.array([END_ID], "<u4").tobytes()
        step = 4 * size
        for b in slices(batches):
            at, piece, start, length, crc, ids = [], [], [], [], [], []
            for i, text in enumerate(b.column(1).to_pylist()):
                whole = encoder.ids(text) + end
                for k in range(0, len(whole), step):
                    part = whole[k : k + step]
                    at.append(i)
                    piece.append(k // step)
                    start.append(k // 4)
                    length.append(len(part) // 4)
                    crc.append(zlib.crc32(part))
                    if with_ids:
                        ids.append(part)
            cols = [b.column(0).take(pa.array(at)), pa.array(piece, pa.int32()), *(pa.array(x, pa.int64()) for x in (start, length, crc))]
            yield pa.RecordBatch.from_arrays(cols + [pa.array(ids, pa.binary())] * with_ids, names)

    return rows.mapInArrow(run, f"doc_id {kind}, piece int, start long, length long, ids_crc32 long" + ", ids binary" * with_ids)


def pack_histogram(counts: np.ndarray, size: int) -> list[tuple[int, list[int]]]:
    """(repeats, lengths in a bin) of all bins. counts[n] is the number of pieces of length n."""
    left = counts.astype(np.int64).copy()
    lengths = np.arange(size + 1)
    bins: list[tuple[int, list[int]]] = []

    def longest(gap: int) -> int:
        have = np.flatnonzero(left[1 : gap + 1])
        return int(have[-1]) + 1 if len(have) else 0

    while (n := longest(size)) > 0:
        held, gap = [], size
        while n:
            k = int(min(gap // n, left[n]))
            left[n] -= k
            held += [n] * k
            gap -= n * k
            n = longest(gap) if gap else 0
        if gap and left.any():
            smallest = held[-1]
            room = gap + smallest
            # best[g]: the longest unpacked length of at most g
            best = np.maximum.accumulate(np.where(left > 0, lengths, 0)[: room + 1])
            first = np.flatnonzero(left[: room // 2 + 1])
            first = first[first > 0]
            if len(first):
                second = best[room - first]
                second = np.where((second == first) & (left[first] < 2), best[np.maximum(first - 1, 0)], second)
                total = np.where(second > 0, first + second, 0)
                k = int(np.argmax(total))
                if total[k] > smallest:
                    a, b = int(first[k]), int(second[k])
                    left[smallest] += 1
                    left[a] -= 1
                    left[b] -= 1
                    held[-1:] = [b, a]
        kinds, need = np.unique(held, return_counts=True)
        more = int(min(left[kinds] // need))
        left[kinds] -= more * need
        bins.append((more + 1, held))
    return bins


def places(bins: list[tuple[int, list[int]]]) -> dict[int, np.ndarray]:
    """For each length, in order of the pieces' numbers: first number, first sequence, offset,
    numbers in the stretch."""
    found: dict[int, list[list[int]]] = {}
    used: dict[int, int] = {}
    sequence = 0
    for repeats, held in bins:
        offset = 0
        for n in held:
            first = used.get(n, 0)
            found.setdefault(n, []).append([first, sequence, offset, repeats])
            used[n] = first + repeats
            offset += n
        sequence += repeats
    return {n: np.array(x, np.int64) for n, x in found.items()}


def pack(parts: DataFrame, size: int = 4096, salts: int | None = None) -> DataFrame:
    """Add sequence_id and offset to rows of doc_id, piece, length, ids_crc32 (parts is read twice,
    so give a table). Numbers within a length go by salt, so that a frequent length is dealt to many tasks."""
    spark = parts.sparkSession
    salts = salts or max(64, 8 * parts.rdd.getNumPartitions())
    salted = parts.withColumn("__salt", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(salts)).cast("int"))
    counts = salted.groupBy("length", "__salt").agg(F.count(F.lit(1)).alias("__n"))
    histogram = np.zeros(size + 1, np.int64)
    for r in counts.groupBy("length").agg(F.sum("__n").alias("n")).collect():  # at most `size` rows
        histogram[r["length"]] = r["n"]
    shared = spark.sparkContext.broadcast(places(pack_histogram(histogram, size)))
    before = Window.partitionBy("length").orderBy("__salt").rowsBetween(Window.unboundedPreceding, -1)
    begins = counts.select(F.col("length").alias("__l"), F.col("__salt").alias("__s"), F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__before"))
    numbered = salted.withColumn("__k", F.row_number().over(Window.partitionBy("length", "__salt").orderBy("doc_id", "piece", "ids_crc32")))
    numbered = numbered.join(begins, (F.col("length") == F.col("__l")) & (F.col("__salt") == F.col("__s")))
    ready = numbered.select(*parts.columns, (F.col("__before") + F.col("__k") - 1).alias("__number"))

    @F.pandas_udf("sequence_id long, offset long")
    def place(length: pd.Series, number: pd.Series) -> pd.DataFrame:
        n, r = length.to_numpy(), number.to_numpy()
        sequence, offset = np.zeros(len(n), np.int64), np.zeros(len(n), np.int64)
        order = np.argsort(n, kind="stable")
        for rows in np.split(order, np.flatnonzero(np.diff(n[order])) + 1) if len(n) else ():
            spot = shared.value[int(n[rows[0]])]
            k = np.searchsorted(spot[:, 0], r[rows], side="right") - 1
            sequence[rows] = spot[k, 1] + r[rows] - spot[k, 0]
            offset[rows] = spot[k, 2]
        return pd.DataFrame({"sequence_id": sequence, "offset": offset})

    return ready.withColumn("__p", place("length", "__number")).select(*parts.columns, "__p.sequence_id", "__p.offset")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    from starfit import _tokenizer_assets

    parts = cut(pieces(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json")))
    return pack(parts).select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")
