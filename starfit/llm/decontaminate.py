"""Benchmark decontamination: Wu-Manber search for many word sequences at once.

Texts are lower-cased (A-Z) and cut into words. Every benchmark window is a pattern over
words; patterns of one length form a group with a table of shifts: the block of the last
two words (one for one-word patterns) hashes to the distance by which a window ending
there can be moved on without missing a pattern. All texts of a slice are searched in
lockstep, as lanes that each move on by their own shifts, so blocks in between are never looked at. Where the shift is zero,
a bucket by the hash of the suffix block lists patterns; of those with the window's hash
the words' bytes are compared directly.

The benchmark is cut into stretches of words on the executors and searched for in blocks of at most about
`pattern_limit` bytes, of which the driver holds one at a time; a benchmark beyond it takes several passes, each written
to the shared folder before its block is released.

Null texts have no words; items without words have no window; an item listed twice counts
once; a null item_id counts as the empty string; repeated documents are judged each by itself; empty tables give empty
results. Further columns of the input are ignored by `scan` and passed on by `keep_clean`.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from starfit.llm.common import HASH_BYTES, LOWER, ROLL, cut, id_and_text, lean, mixed, slices, span_hashes, table, text_buffer, window_hashes, word_spans

#: Bytes of words: digits, letters (after lower-casing), and all of non-ASCII characters.
WORD = np.zeros(256, bool)
WORD[0x30:0x3A] = WORD[0x61:0x7B] = WORD[0x80:] = True
#: Words of a stretch of an item, and positions of a lane.
STRETCH, LANE = 4096, 128


def stretches(benchmark: DataFrame, width: int) -> DataFrame:
    """item, words (lower-cased, joined by spaces): every window lies in one stretch, which overlaps the next by width - 1 words."""
    rows = benchmark.select(F.coalesce(F.col("item_id").cast("string"), F.lit("")).alias("item"), F.coalesce("text", F.lit("")).alias("text"))

    def run(batches):
        for b in slices(batches):
            raw, off = text_buffer(b.column(1))
            raw = LOWER[raw]
            s, e, first = word_spans(raw, off, WORD[raw])
            at, words = [], []
            for i, (a, z) in enumerate(zip(first.tolist(), first[1:].tolist())):
                for k in range(a, z, STRETCH):
                    if k == a or z - k >= width:
                        at.append(i)
                        words.append(b" ".join(raw[s[j] : e[j]].tobytes() for j in range(k, min(z, k + STRETCH + width - 1))))
            yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(at, pa.int64())), pa.array(words, pa.binary())], ["item", "words"])

    return rows.mapInArrow(run, "item string, words binary").distinct()


class Group:
    """Patterns of one length: the shift table, the suffix buckets, and the patterns in the order of their hashes."""

    def __init__(self, length: int, start: np.ndarray, item: np.ndarray, h: np.ndarray):
        self.length, self.block = length, min(2, length)
        last = length - self.block
        #: At least eight slots for each block, so that most blocks of other texts keep the full shift.
        self.down = np.uint64(64 - min(24, max(12, int(8 * len(start) * (last + 1)).bit_length())))
        self.shift = np.full(1 << (64 - int(self.down)), last + 1, np.int64)
        for j in range(last + 1):  # later blocks lie nearer to the end: smaller shifts
            self.shift[(self.blocks(h, start + j) >> self.down).astype(np.int64)] = last - j
        self.suffixes = np.unique(self.blocks(h, start + last))
        whole = window_hashes(h, length)[start]
        order = np.argsort(whole, kind="stable")
        self.whole, self.start, self.item = whole[order], start[order], item[order]

    def blocks(self, h: np.ndarray, at: np.ndarray) -> np.ndarray:
        """Hash of the block that begins at each of these words."""
        return mixed(h[at] * ROLL + h[at + 1]) if self.block == 2 else mixed(h[at] * ROLL)

    def candidates(self, h: np.ndarray, first: np.ndarray) -> np.ndarray:
        """First words of the windows whose last block is a pattern's. Every lane moves on by the shift of its block."""
        last = self.length - self.block
        begin, end = first[:-1] + last, first[1:] - self.block + 1
        lanes = np.maximum(0, -(-(end - begin) // LANE))
        text = np.repeat(np.arange(len(begin)), lanes)
        now = begin[text] + LANE * (np.arange(len(text)) - np.repeat(np.cumsum(lanes) - lanes, lanes))
        stop, found = np.minimum(now + LANE, end[text]), []
        while len(now):
            own = self.blocks(h, now)
            by = self.shift[(own >> self.down).astype(np.int64)]
            zero = np.flatnonzero(by == 0)
            if len(zero):
                at = np.searchsorted(self.suffixes, own[zero])
                found.append(now[zero[self.suffixes[np.minimum(at, len(self.suffixes) - 1)] == own[zero]]])
            now = now + np.maximum(by, 1)
            going = now < stop
            now, stop = now[going], stop[going]
        return np.concatenate(found) - last if found else np.zeros(0, np.int64)


class Patterns:
    """All windows of a block of stretches."""

    def __init__(self, items: list[str], words: list[bytes], width: int):
        self.names = sorted(set(items))
        number = {x: k for k, x in enumerate(self.names)}
        item = np.array([number[x] for x in items], np.int64)
        self.raw = np.frombuffer(b" ".join(words), np.uint8)
        self.s, self.e, _ = word_spans(self.raw, np.array([0, len(self.raw)]), self.raw != 0x20)
        h = span_hashes(self.raw, self.s, self.e)
        size = np.array([w.count(b" ") + 1 for w in words], np.int64)
        first = np.concatenate([[0], np.cumsum(size)])[:-1]
        self.groups = []
        for length in np.unique(np.minimum(size, width)).tolist():
            own = np.flatnonzero(np.minimum(size, width) == length)
            count = size[own] - length + 1
            start = np.repeat(first[own], count) + np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)
            self.groups.append(Group(length, start, np.repeat(item[own], count), h))

    def words(self, start: int, length: int) -> bytes:
        return self.raw[self.s[start] : self.e[start + length - 1]].tobytes()

    def search(self, raw: np.ndarray, off: np.ndarray):
        """Words before each text, whether each word is hit, and the items of each text that has any."""
        raw = LOWER[raw]
        s, e, first = word_spans(raw, off, WORD[raw])
        hit = np.zeros(len(s) + 1, np.int32)
        items: dict[int, set[str]] = {}
        h = span_hashes(raw, s, e) if len(s) else s
        for g in self.groups if len(s) else ():
            begin = g.candidates(h, first)
            if not len(begin):
                continue
            whole = window_hashes(h, g.length)[begin]
            lo, hi = np.searchsorted(g.whole, whole), np.searchsorted(g.whole, whole, side="right")
            some = np.flatnonzero(lo < hi)
            doc = np.searchsorted(first, begin, side="right") - 1
            for b, a, z, d in zip(begin[some].tolist(), lo[some].tolist(), hi[some].tolist(), doc[some].tolist()):
                words = b" ".join(raw[s[i] : e[i]].tobytes() for i in range(b, b + g.length))
                same = [p for p in range(a, z) if self.words(g.start[p], g.length) == words]
                if same:
                    hit[b] += 1
                    hit[b + g.length] -= 1
                    items.setdefault(d, set()).update(self.names[g.item[p]] for p in same)
        return first, np.cumsum(hit[:-1]) > 0, items


class Block:
    """What is sent to the tasks: stretches; a worker makes the tables once."""

    def __init__(self, items: list[str], words: list[bytes], width: int):
        self.parts, self.made = (items, words, width), None

    def __getstate__(self):
        return {"parts": self.parts, "made": None}

    def patterns(self) -> Patterns:
        if self.made is None:
            self.made = Patterns(*self.parts)
        return self.made


def blocks(benchmark: DataFrame, width: int, limit: int) -> Iterator[tuple[Block, bool]]:
    """Blocks of the benchmark, and whether each is the last. A block holds about half of `limit` bytes if there are several,
    as stretches are dealt by hash; the driver has one at a time."""
    found = cut(stretches(benchmark, width))
    size = found.agg(F.sum(F.octet_length("words") + F.octet_length("item") + F.lit(64))).first()[0] or 0
    n = 1 if size <= limit else -(-2 * size // limit)
    for k in range(n):
        rows = found if n == 1 else found.where(F.pmod(F.xxhash64("item", "words"), F.lit(n)) == k)
        got = rows.toArrow()
        yield Block(got.column("item").to_pylist(), got.column("words").to_pylist(), width), k == n - 1


def passes(docs: DataFrame, benchmark: DataFrame, width: int, limit: int, one) -> DataFrame:
    """docs after one map a block. All but the last are written, so that a block can be released."""
    for block, last in blocks(benchmark, width, limit):
        shared = docs.sparkSession.sparkContext.broadcast(block)
        docs = one(docs, shared)
        if not last:
            docs = cut(docs)
            shared.unpersist()
    return docs


def scan(docs: DataFrame, benchmark: DataFrame, width: int = 10, pattern_limit: int = 32_000_000, keep: list[str] | None = None) -> DataFrame:
    """Each document's words, hit words and sorted items; `keep` names columns that are passed on.
    Between the passes of several blocks a row carries the words hit so far as bits."""
    keep = ["doc_id"] if keep is None else keep
    out = docs.select(*keep, F.coalesce("text", F.lit("")).alias("__text"), F.array().cast("array<string>").alias("items"), F.lit(b"").alias("__bits"))
    out = out.withColumns({"n_words": F.lit(0).cast("long"), "n_hit": F.lit(0).cast("long")})
    return passes(out, benchmark, width, pattern_limit, one_pass).drop("__text", "__bits")


def one_pass(docs: DataFrame, shared) -> DataFrame:
    names = docs.columns
    at = {c: names.index(c) for c in ("__text", "items", "__bits", "n_words", "n_hit")}

    def run(batches):
        patterns = shared.value.patterns()
        for b in slices(batches, "__text"):
            first, hit, items = patterns.search(*text_buffer(b.column(at["__text"])))
            cols = list(b.columns)
            bits = []
            for i, bit in enumerate(cols[at["__bits"]].to_pylist()):
                own = hit[first[i] : first[i + 1]]
                if bit:
                    own |= np.unpackbits(np.frombuffer(bit, np.uint8), count=len(own)).astype(bool)
                bits.append(np.packbits(own).tobytes() if own.any() else b"")
            covered = np.concatenate([[0], np.cumsum(hit)])
            cols[at["items"]] = pa.array([sorted(items.get(i, set()).union(x)) for i, x in enumerate(cols[at["items"]].to_pylist())], b.schema.field(at["items"]).type)
            cols[at["__bits"]] = pa.array(bits, b.schema.field(at["__bits"]).type)
            cols[at["n_words"]] = pa.array(np.diff(first).astype(np.int64))
            cols[at["n_hit"]] = pa.array((covered[first[1:]] - covered[first[:-1]]).astype(np.int64))
            yield pa.RecordBatch.from_arrays(cols, names)

    return docs.mapInArrow(run, docs.schema)


def keep_clean(docs: DataFrame, benchmark: DataFrame, width: int = 10, pattern_limit: int = 32_000_000) -> DataFrame:
    """The rows of docs (all columns, text unchanged) in which no window occurs; a pass a block of patterns."""
    at = docs.columns.index("text")

    def without(now: DataFrame, shared) -> DataFrame:
        def run(batches):
            patterns = shared.value.patterns()
            for b in slices(batches, limit=HASH_BYTES):
                _, _, items = patterns.search(*text_buffer(b.column(at)))
                yield b.take(pa.array([i for i in range(b.num_rows) if i not in items], pa.int64())) if items else b

        return now.mapInArrow(lean(run), now.schema)

    return passes(docs, benchmark, width, pattern_limit, without)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = id_and_text(table(spark, sf_dir, "documents"))
    found = scan(docs, table(spark, sf_dir, "benchmark"))
    return found.select(
        "doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"),
    )
