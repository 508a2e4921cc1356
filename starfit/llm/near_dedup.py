"""Near-duplicate groups by SimHash candidates and verified shingle similarity.

Documents are groups of near copies if the Jaccard similarity of their sets of five-word
shingles is 0.8 or more, directly or through others. At 0.8 two whole-text SimHashes
differ in some 10 of 64 bits, beyond what a pigeonhole probe can serve, so candidates
come from two kinds of SimHash:

* the whole text's, searched by `simhash.links` (two bits at most);
* those of `BANDS` random samples of `ROWS` shingles each (the shingles that are smallest under random
  permutations); of two texts of similarity s a sample agrees with chance s^ROWS, so at 0.8 all BANDS miss
  with a chance of 0.0002, and equal samples have equal SimHashes.

Buckets of up to `SMALL` texts give all pairs. In larger ones each text is paired at first with the
bucket's centre and its successor (in an order of the bucket's own, so that many buckets of the same texts give
different pairs). That joins most of them into one group; `rest` then compares every text outside its bucket's
leading group with all texts of the bucket that are not yet in a group with it, so no link of a
large bucket is lost. All pairs are verified by their whole shingle sets,
as sets of 64-bit hashes of the shingles.

Equal texts (lower-cased words) are grouped before anything else, by a 128-bit digest. Null text
counts as empty, and texts without words are copies of each other; of rows that are the
same in id and words one stays, the first in the order of their columns as JSON; an empty table gives an empty result; further columns are passed on.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from starfit.llm import simhash
from starfit.llm.common import BATCH_ROWS, HASH_BYTES, LOWER, WHITE, cut, lean, mixed, slices, span_hashes, text_buffer, window_hashes, word_spans

SHINGLE = 5
SIMILAR = 0.8
BANDS, ROWS = 12, 3
SMALL = 32
#: Bytes of shingle sets that a piece of a large bucket holds, about.
PIECE = 16_000_000
_keys = np.random.Generator(np.random.PCG64(99)).integers(1, 2**63, (BANDS * ROWS, 2), dtype=np.uint64)


def shingles(raw: np.ndarray, off: np.ndarray, k: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all shingles of each text, in order, and the number of shingles before each text.
    A text of fewer words is one shingle."""
    s, e, first = word_spans(raw, off, ~WHITE[raw])
    words = span_hashes(raw, s, e)
    size = np.diff(first)
    count = np.where(size >= k, size - k + 1, np.minimum(size, 1))
    before = np.concatenate([[0], np.cumsum(count)])
    doc = np.repeat(np.arange(len(size)), count)
    start = first[:-1][doc] + np.arange(len(doc)) - before[:-1][doc]
    out = np.zeros(len(doc), np.uint64)
    length = np.minimum(size[doc], k)
    for n in np.unique(length).tolist():
        at = np.flatnonzero(length == n)
        out[at] = window_hashes(words, n)[start[at]]
    return out, before


def digests(raw: np.ndarray, off: np.ndarray) -> list[bytes]:
    import xxhash

    low, off = raw.tobytes(), off.tolist()
    return [xxhash.xxh3_128_digest(b" ".join(low[s:e].split())) for s, e in zip(off, off[1:])]


def exact() -> Column:
    """A key of the text as it is; null counts as empty."""
    return F.sha2(F.coalesce("text", F.lit("")), 256)


def tagged(docs: DataFrame) -> DataFrame:
    """doc_id, key (`exact`), digest of the lower-cased words of each text. Texts are not sent back."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches):
        for b in slices(batches, limit=HASH_BYTES):
            raw, off = text_buffer(b.column(2))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(digests(LOWER[raw], off), pa.binary())], ["doc_id", "key", "digest"])

    return docs.select("doc_id", exact().alias("key"), "text").mapInArrow(lean(run), f"doc_id {kind}, key string, digest binary")


def sketches(docs: DataFrame) -> DataFrame:
    """doc_id, node (digest), SimHash of the whole text, and one of each band's sample."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches):
        for b in slices(batches, limit=HASH_BYTES):
            raw, off = text_buffer(b.column(1))
            raw = LOWER[raw]
            h, before = shingles(raw, off)
            n, full = len(off) - 1, np.flatnonzero(np.diff(before))
            fp = np.array([simhash.majority(h[s:e]) for s, e in zip(before, before[1:])], np.uint64)
            bands = np.zeros((n, BANDS), np.uint64)
            if len(full):
                least = [np.minimum.reduceat(mixed(h * a + c), before[:-1][full]) for a, c in _keys | np.uint64(1)]
                for i in range(BANDS):
                    # the SimHash of a sample of three: each bit as in two of them or more
                    x, y, z = least[i * ROWS : (i + 1) * ROWS]
                    bands[full, i] = (x & y) | (y & z) | (x & z)
            flat = pa.array(bands.view(np.int64).ravel())
            lists = pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32) * BANDS), flat)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(digests(raw, off), pa.binary()), pa.array(fp.view(np.int64)), lists], ["doc_id", "node", "fp", "bands"])

    return docs.mapInArrow(lean(run), f"doc_id {kind}, node binary, fp long, bands array<long>")


def candidates(nodes: DataFrame) -> tuple[DataFrame, DataFrame]:
    """a, b: distinct pairs of nodes worth comparing; and band, value, node of the large buckets, whose pairs
    are not all among them."""
    least = cut(nodes.groupBy("fp").agg(F.min("node").alias("head")))
    same = nodes.join(least, "fp").select(F.col("node").alias("a"), F.col("head").alias("b"))
    far = simhash.links(least.select("fp"))
    heads = lambda c: least.select(F.col("fp").alias(c), F.col("head").alias(f"n{c}"))
    near = far.join(heads("a"), "a").join(heads("b"), "b").select(F.col("na").alias("a"), F.col("nb").alias("b"))
    rows = nodes.select("node", F.posexplode("bands").alias("band", "value")).withColumn("o", F.xxhash64("node", "band"))
    # Sizes are written before they meet the rows, so that Spark can split the join at a bucket that holds many of them.
    sized = cut(rows.groupBy("band", "value").agg(F.count(F.lit(1)).alias("n"), F.min("o").alias("first")).where("n > 1"))
    rows = cut(rows.join(sized, ["band", "value"]))
    few = rows.where(F.col("n") <= SMALL)
    pairs = few.alias("x").join(few.alias("y"), ["band", "value"]).where("x.node < y.node").select(F.col("x.node").alias("a"), F.col("y.node").alias("b"))
    # A large bucket is cut by hashed node into pieces of about SMALL * 64 rows; in each, rows meet the bucket's centre (the
    # first in its order) and their successor.
    many = rows.where(F.col("n") > SMALL)
    centre = many.where("o = first").select("band", "value", F.col("node").alias("centre"))
    many = many.join(centre, ["band", "value"]).withColumn("piece", F.pmod(F.col("o"), F.ceil(F.col("n") / (SMALL * 64))))
    following = F.lead("node").over(Window.partitionBy("band", "value", "piece").orderBy("o", "node"))
    stars = many.withColumn("next", following).select("node", F.explode(F.array("centre", "next")).alias("b")).select(F.col("node").alias("a"), "b")
    every = same.union(near).union(pairs).union(stars).where("a <> b")
    every = every.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    return every, rows.where(F.col("n") > SMALL).select("band", "value", "node")


def shingle_sets(docs: DataFrame, nodes: DataFrame, pairs: DataFrame) -> DataFrame:
    """node, set: sorted distinct shingles of every node of the pairs, from the text of one document each."""
    asked = pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct()
    wanted = asked.join(nodes.select("node", F.col("id").alias("__id")), "node")
    texts = docs.join(wanted, F.col("doc_id").eqNullSafe(F.col("__id"))).select("node", "text")

    def sets(batches):
        for b in slices(batches, limit=HASH_BYTES):
            raw, off = text_buffer(b.column(1))
            raw = LOWER[raw]
            h, before = shingles(raw, off)
            real = digests(raw, off)  # a repeated id may have other texts too
            keep = [i for i, (d, x) in enumerate(zip(real, b.column(0).to_pylist())) if d == x]
            blobs = [np.unique(h[before[i] : before[i + 1]]).astype("<u8").tobytes() for i in keep]
            yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(keep, pa.int64())), pa.array(blobs, pa.binary())], ["node", "set"])

    return cut(texts.mapInArrow(lean(sets), "node binary, set binary").groupBy("node").agg(F.first("set").alias("set")), BATCH_ROWS)


def similar(known: DataFrame, pairs: DataFrame, least: float = SIMILAR) -> DataFrame:
    """The pairs whose shingle sets have the similarity."""
    both = pairs.join(known.select(F.col("node").alias("a"), F.col("set").alias("sa")), "a").join(known.select(F.col("node").alias("b"), F.col("set").alias("sb")), "b")

    def compare(batches):
        for b in batches:
            keep = []
            for i, (x, y) in enumerate(zip(b.column(2), b.column(3))):
                x, y = np.frombuffer(x.as_buffer(), "<u8"), np.frombuffer(y.as_buffer(), "<u8")
                common = len(np.intersect1d(x, y, assume_unique=True))
                if common >= least * (len(x) + len(y) - common):
                    keep.append(i)
            yield b.select(["a", "b"]).take(pa.array(keep, pa.int64()))

    return both.select("a", "b", "sa", "sb").mapInArrow(lean(compare), "a binary, b binary")


def rest(crowded: DataFrame, nodes: DataFrame, known: DataFrame, rooted: DataFrame, least: float = SIMILAR) -> DataFrame:
    """a, b: roots of groups that the first comparisons left apart and that a link within a large bucket joins.

    A bucket's leading group is the one of most members; every other member (a straggler) is compared with all
    members of other groups. A bucket is dealt in pieces of some `PIECE` bytes on both sides, and each pair of pieces
    is one task's group, so no task holds a bucket. A pair that shares several buckets is compared in the first."""
    at = crowded.join(rooted, "node", "left").withColumn("root", F.coalesce("root", "node"))
    at = at.join(known.select("node", (F.length("set") + 4096).alias("weight")), "node")
    by_root = at.groupBy("band", "value", "root").agg(F.count(F.lit(1)).alias("k"), F.sum("weight").alias("w"))
    buckets = by_root.groupBy("band", "value").agg(F.max_by("root", F.struct("k", "root")).alias("lead"), F.sum("w").alias("all"), F.max(F.struct("k", "root", "w"))["w"].alias("led"))
    pieces = lambda w: F.ceil(w / PIECE).cast("int")
    buckets = buckets.where("all > led").select("band", "value", "lead", pieces(F.col("all")).alias("wide"), pieces(F.col("all") - F.col("led")).alias("high"))
    full = cut(at.join(buckets, ["band", "value"]))
    if full.isEmpty():
        return full.select(F.col("root").alias("a"), F.col("lead").alias("b"))
    full = full.join(nodes.select("node", "bands"), "node").join(known, "node")
    deal = lambda n: F.pmod(F.xxhash64("node"), F.col(n)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    columns = ["band", "value", "node", "root", "lead", "bands", "set"]
    outside = full.where("root <> lead").select(*columns, deal("high").alias("j"), every("wide").alias("i"))
    outside = outside.toDF(*outside.columns)  # columns of its own, as both sides come from one table
    members = full.select(*columns, deal("wide").alias("i"), every("high").alias("j"))
    keys = ["band", "value", "i", "j"]

    def compare(left, right):
        joined: set = set()
        if left.num_rows and right.num_rows:
            band = left.column("band")[0].as_py()
            x_node, y_node = left.column("node").to_pylist(), right.column("node").to_pylist()
            number: dict = {}
            x_root, y_root = ([number.setdefault(r, len(number)) for r in t.column("root").to_pylist()] for t in (left, right))
            x_root, lead = np.array(x_root), number.get(left.column("lead")[0].as_py())
            roots = list(number)
            x_bands, y_bands = (np.array(t.column("bands").to_pylist(), np.int64)[:, :band] for t in (left, right))
            x_sets = [np.frombuffer(v.as_buffer(), "<u8") for v in left.column("set")]
            size = np.array([len(v) for v in x_sets])
            values, owner = np.concatenate(x_sets), np.repeat(np.arange(len(size)), size)
            order = np.argsort(values, kind="stable")
            values, owner = values[order], owner[order]
            for n, v in enumerate(right.column("set")):
                v = np.frombuffer(v.as_buffer(), "<u8")
                ask = (x_root != y_root[n]) & (np.minimum(size, len(v)) >= least * np.maximum(size, len(v)))
                ask &= ~(x_bands == y_bands[n]).any(axis=1)
                if y_root[n] != lead:  # both outside: once
                    ask &= np.array([m > y_node[n] for m in x_node])
                if not ask.any():
                    continue
                lo, hi = np.searchsorted(values, v), np.searchsorted(values, v, side="right")
                length = hi - lo
                hit = np.repeat(lo - np.cumsum(length) + length, length) + np.arange(length.sum())
                common = np.bincount(owner[hit], minlength=len(size))
                for m in np.flatnonzero(ask & (common >= least * (size + len(v) - common))):
                    joined.add((x_root[m], y_root[n]))
            joined = {(max(roots[p], roots[q]), min(roots[p], roots[q])) for p, q in joined}
        return pa.table({"a": pa.array([a for a, _ in joined], pa.binary()), "b": pa.array([b for _, b in joined], pa.binary())})

    return outside.groupBy(*keys).cogroup(members.groupBy(*keys)).applyInArrow(compare, "a binary, b binary")


def groups(docs: DataFrame, least: float = SIMILAR) -> DataFrame:
    """node (digest of the words), its smallest doc_id, and root: equal for all nodes of a group."""
    slim = docs.select("doc_id", "text")
    nodes = cut(sketches(slim).groupBy("node").agg(F.min("doc_id").alias("id"), F.first("fp").alias("fp"), F.first("bands").alias("bands")), BATCH_ROWS)
    pairs, crowded = candidates(nodes)
    pairs = cut(pairs)
    known = shingle_sets(slim, nodes, pairs)
    rooted = simhash.components(cut(similar(known, pairs, least), BATCH_ROWS))
    rooted = rooted.withColumnRenamed("node", "__node")
    named = nodes.join(rooted, F.col("node") == F.col("__node"), "left").select("node", "id", F.coalesce("root", "node").alias("root"))
    late = cut(rest(crowded, nodes, known, rooted.withColumnRenamed("__node", "node"), least))
    if late.isEmpty():
        return named
    over = simhash.components(late).toDF("__node", "__root")
    return named.join(over, F.col("root") == F.col("__node"), "left").select("node", "id", F.coalesce("__root", "root").alias("root"))


def keep_one(docs: DataFrame, least: float = SIMILAR) -> DataFrame:
    """docs with one row of each group, that of the smallest (doc_id, digest); all columns stay."""
    best = groups(docs, least).groupBy("root").agg(F.min(F.struct(F.col("id").isNull(), "id", "node")).alias("k"))
    best = best.select(F.col("k.id").alias("__id"), F.col("k.node").alias("__node"))
    # Texts are found again by their keys: whoever writes the result runs no Python.
    found = cut(tagged(docs), BATCH_ROWS).join(best, (F.col("digest") == F.col("__node")) & F.col("doc_id").eqNullSafe(F.col("__id")))
    found = found.select("__id", F.col("key").alias("__key"), F.col("digest").alias("__digest")).distinct()
    kept = docs.withColumn("__exact", exact()).join(found, (F.col("__exact") == F.col("__key")) & F.col("doc_id").eqNullSafe(F.col("__id")))
    # of rows that agree in id and words, the one whose columns come first as JSON
    order = F.to_json(F.struct(*[F.xxhash64("text").alias("text") if c == "text" else F.col(f"`{c}`") for c in docs.columns]))
    one = kept.groupBy("__digest", "doc_id").agg(F.min_by(F.struct(*[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(docs.columns)]), order).alias("__r"))
    return one.select(*[F.col(f"__r.c{i}").alias(c) for i, c in enumerate(docs.columns)])
