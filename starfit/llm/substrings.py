"""Substring dedup: every window of words that starts anywhere else too is removed.

1. Rows are taken in chunks of a few MB. A chunk's windows get Rabin-Karp hashes by prefix
   sums; a hash that repeats inside a chunk is sent once (marked by sending it twice), so
   a passage in every document costs a chunk, not a document, one entry.
2. Hashes go by value to buckets, packed (sorted, differences by byte planes), and are
   counted there; a bucket's size is set by the words of the whole input. A bucket tells
   each chunk which of its windows occur more than once.
3. A chunk's rows meet those positions; covered words merge into maximal intervals.

Chunks are numbered by partition and place, so the input has to be re-readable in the same
order, as a scan of files is; `cut` anything else first. Hashes have 64 bits: with W windows
about W^2 / 2^65 unequal windows are taken for equal (0.0006 at 1.5e8 windows).

Null text has no words; repeated rows are documents of their own, hence remove each other;
texts of fewer words than a window stay; an empty table gives no rows. Further columns of
the input are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from starfit.llm.common import WHITE, id_and_text, slices, span_hashes, table, text_buffer, window_hashes, word_spans

#: Characters of input for each bucket of hashes: some 4 million windows.
BUCKET_CHARS = 24_000_000


def packed(x: np.ndarray) -> bytes:
    """Whole numbers by byte planes, as few as the largest needs; planes of zeros vanish in compression."""
    width = max(1, (int(x.max()).bit_length() + 7) // 8) if len(x) else 1
    return x.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width].T.tobytes()


def unpacked(blob, n: int) -> np.ndarray:
    planes = np.frombuffer(blob, np.uint8).reshape(-1, n) if n else np.zeros((1, 0), np.uint8)
    out = np.zeros((n, 8), np.uint8)
    out[:, : len(planes)] = planes.T
    return out.view("<u8").reshape(-1)


def chunks(batches):
    """(number, rows) of each chunk of a task, the same in each pass over the same input."""
    part = TaskContext.get().partitionId() << 32
    for k, b in enumerate(slices(batches)):
        yield part + k, b


def windows_of(raw: np.ndarray, off: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash and first word (counted over the chunk) of every window that lies in one text."""
    s, e, first = word_spans(raw, off, ~WHITE[raw])
    h = window_hashes(span_hashes(raw, s, e), width)
    at = np.flatnonzero(np.arange(len(h)) + width <= np.repeat(first[1:], np.diff(first))[: len(h)])
    return h[at], at


HASH_COLUMNS = ["bucket", "chunk", "n", "low", "steps", "places", "n_known", "known"]
HASH_SCHEMA = "bucket int, chunk long, n int, low binary, steps binary, places binary, n_known int, known binary"


def hash_rows(width: int, buckets: int):
    def run(batches):
        for chunk, b in chunks(batches):
            h, at = windows_of(*text_buffer(b.column(1)), width)
            order = np.argsort(h, kind="stable")
            h, at = h[order], at[order]
            new = np.ones(len(h), bool)
            new[1:] = h[1:] != h[:-1]
            again = ~new
            more = np.zeros(len(h), bool)
            more[:-1] = again[1:]
            sure = at[again | (new & more)]  # repeated within the chunk
            second = again & np.concatenate([[False], new[:-1]]) if len(h) else again  # the second of equals stands for all others
            keep = new | second
            h, at = h[keep], at[keep]
            # only the buckets that the chunk has hashes of: the work is the chunk's, however many buckets there are
            present, edges = np.unique(((h >> np.uint64(32)) * np.uint64(buckets)) >> np.uint64(32), return_index=True)
            home, rows = chunk % buckets, []
            for k, lo, hi in zip(present.tolist(), edges.tolist(), [*edges[1:].tolist(), len(h)]):
                step = np.diff(h[lo:hi], prepend=h[lo : lo + 1])
                rows.append((k, chunk, hi - lo, h[lo : lo + 1].tobytes(), packed(step), packed(at[lo:hi]), 0, b""))
            if len(sure):
                known = np.diff(np.sort(sure), prepend=0)
                rows.append((home, chunk, 0, b"", b"", b"", len(known), packed(known)))
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), (pa.int32(), pa.int64(), pa.int32(), pa.binary(), pa.binary(), pa.binary(), pa.int32(), pa.binary()))], HASH_COLUMNS)

    return run


def count_bucket(rows: pa.Table) -> pa.Table:
    """Positions of windows whose hash occurs twice or more, by chunk."""
    n = rows.column("n").to_numpy()
    hashes, places = [], []
    for k, low, steps, at in zip(n.tolist(), *(rows.column(c).to_pylist() for c in ("low", "steps", "places"))):
        if k:
            hashes.append(np.cumsum(unpacked(steps, k)) + np.frombuffer(low, np.uint64)[0])
            places.append(unpacked(at, k))
    if hashes:
        h = np.concatenate(hashes)
        order = np.argsort(h, kind="stable")
        same = h[order][1:] == h[order][:-1]
        twice = np.zeros(len(h), bool)
        twice[order[1:][same]] = True
        twice[order[:-1][same]] = True
        twice = np.split(twice, np.cumsum(n[n > 0])[:-1])
    out, found, chunk = [], [], rows.column("chunk").to_pylist()
    k = 0
    for i, (size, n_known, known) in enumerate(zip(n.tolist(), rows.column("n_known").to_pylist(), rows.column("known").to_pylist())):
        at = np.zeros(0, np.uint64)
        if size:
            at = np.unique(places[k][twice[k]])
            k += 1
        if n_known:
            at = np.union1d(at, np.cumsum(unpacked(known, n_known)))
        if len(at):
            out.append(chunk[i])
            found.append(at.astype("<u4").tobytes())
    return pa.table({"chunk": pa.array(out, pa.int64()), "at": pa.array(found, pa.binary())})


def keyed(batches):
    """The rows again, with their chunk and place in it."""
    for chunk, b in chunks(batches):
        n = b.num_rows
        yield pa.RecordBatch.from_arrays([pa.array(np.full(n, chunk)), pa.array(np.arange(n, dtype=np.int32)), *b.columns], ["chunk", "place", "doc_id", "text"])


def cleaner(width: int):
    def clean(docs: pa.Table, found: pa.Table) -> pa.Table:
        """Drop the covered words of one chunk's texts."""
        docs = docs.sort_by("place")
        words = [t.encode().split() for t in docs.column("text").to_pylist()]
        first = np.concatenate([[0], np.cumsum([len(w) for w in words])]).astype(np.int64)
        edge = np.zeros(first[-1] + width + 1, np.int32)
        for blob in found.column("at").to_pylist():
            at = np.frombuffer(blob, "<u4").astype(np.int64)
            edge[at] += 1
            edge[at + width] -= 1  # a position is once in a blob, so both counts agree
        gone = np.cumsum(edge)[: first[-1]] > 0
        total = np.concatenate([[0], np.cumsum(gone)])
        removed = total[first[1:]] - total[first[:-1]]
        kept, spans = [], []
        for w, a, r in zip(words, first.tolist(), removed.tolist()):
            if r:
                own = gone[a : a + len(w)]
                turn = np.flatnonzero(np.diff(own, prepend=False, append=False)).reshape(-1, 2)
                spans.append([{"start": x, "end": y} for x, y in turn.tolist()])
                w = [x for x, out in zip(w, own.tolist()) if not out]
            else:
                spans.append([])
            kept.append(b" ".join(w).decode())
        return pa.table({
            "doc_id": docs.column("doc_id"), "n_words": pa.array(np.diff(first)), "n_removed": pa.array(removed.astype(np.int64)),
            "kept": pa.array(kept, pa.string()), "removed": pa.array(spans, pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))),
        })

    return clean


def remove_repeats(docs: DataFrame, width: int = 35) -> DataFrame:
    """doc_id, n_words, n_removed, the kept words joined by spaces, and the removed intervals of words."""
    rows = id_and_text(docs)
    size = rows.agg(F.sum(F.length("text"))).first()[0] or 0
    buckets = max(16, -(-size // BUCKET_CHARS))
    hashed = rows.mapInArrow(hash_rows(width, buckets), HASH_SCHEMA)
    found = hashed.groupBy("bucket").applyInArrow(count_bucket, "chunk long, at binary")
    kind = rows.schema["doc_id"].dataType.simpleString()
    texts = rows.mapInArrow(keyed, f"chunk long, place int, doc_id {kind}, text string")
    out = f"doc_id {kind}, n_words long, n_removed long, kept string, removed array<struct<start: long, end: long>>"
    return texts.groupBy("chunk").cogroup(found.groupBy("chunk")).applyInArrow(cleaner(width), out)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = remove_repeats(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))
