"""SimHash near-dedup by the generalised pigeonhole principle.

Fingerprints: the majority of each bit over the XXH64 values of all word shingles.
Search over distinct fingerprints (copies are grouped before):

* Bits are grouped by correlation, so that correlated bits share a partition and
  partitions are close to independent.
* With thresholds T_1 .. T_m of at least -1 that sum to d - m + 1, two fingerprints within d bits
  agree to T_i bits in some partition i. The sum is fixed; each fingerprint's own thresholds are
  found by dynamic programming on the number of candidates that its values would give, counted over
  all fingerprints: a frequent value gets -1 (never probed) where the others can carry its share.
* A probe asks for all values within T_i bits of the own one; the index side gives each
  fingerprint once a partition; candidates are verified by the bits that differ.

A value of a partition that is shared by many (near copies in masses) is not joined pair by
pair. Its members are linked exactly through midpoints instead: two fingerprints are within
two bits if and only if flipping at most one bit of each gives a common value, so members meet in one row
a flipped value, and links go to the smallest member. This needs d <= 2 and is linear in the members.

Components: links are contracted by alternating minimum-neighbour steps, each cut to the shared folder.

Null text counts as empty; texts without words have fingerprint zero and are linked like others; null
ids count as the smallest id of their group only if it has no other; repeated rows give
repeated results; an empty table gives no rows. Further columns of the input are ignored.
"""

from __future__ import annotations

from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from starfit.llm.common import LOWER, cut, id_and_text, slices, table, text_buffer

SEED = 42
BITS = 64


def shingle_hashes(text: bytes, k: int, digest) -> np.ndarray:
    """XXH64 of every run of k words (space-joined), repeats included."""
    words = text.split()
    if not words:
        return np.zeros(0, np.uint64)
    joined = b" ".join(words)
    size = np.fromiter(map(len, words), np.int64, len(words))
    start = np.zeros(len(words), np.int64)
    np.cumsum(size[:-1] + 1, out=start[1:])
    n = max(1, len(words) - k + 1)
    ends = (start + size)[-n:].tolist()
    return np.array([digest(joined[a:b], SEED) for a, b in zip(start[:n].tolist(), ends)], np.uint64)


def majority(h: np.ndarray) -> int:
    """A fingerprint: bit i is set if it is set in over half of h."""
    if not len(h):
        return 0
    ones = np.unpackbits(h.astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > len(h)).tobytes(), "big")


def fingerprints(docs: DataFrame, shingle: int = 3) -> DataFrame:
    """doc_id and fingerprint (long, two's complement) of every whole text."""
    rows = id_and_text(docs)

    def run(batches):
        import xxhash

        digest = xxhash.xxh64_intdigest
        for b in slices(batches):
            raw, off = text_buffer(b.column(1))
            raw, off = LOWER[raw].tobytes(), off.tolist()
            fp = np.array([majority(shingle_hashes(raw[s:e], shingle, digest)) for s, e in zip(off, off[1:])], np.uint64)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fp.view(np.int64))], ["doc_id", "fp"])

    return rows.mapInArrow(run, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, fp long")


def bit_partitions(distinct: DataFrame, m: int) -> list[list[int]]:
    """Bits in m groups of equal size, correlated ones together. The 64 x 64 sums of products
    are added up over all fingerprints, one small row a task."""

    def sums(batches):
        both, ones, n = np.zeros((BITS, BITS)), np.zeros(BITS), 0
        for b in batches:
            fp = b.column(0).to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64)
            x = np.unpackbits(fp.astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).astype(np.float32)[:, ::-1]
            both += x.T @ x
            ones += x.sum(axis=0)
            n += len(x)
        yield pa.RecordBatch.from_arrays([pa.array([n]), pa.array([ones.tolist()]), pa.array([both.ravel().tolist()])], ["n", "ones", "both"])

    partial = distinct.select("fp").mapInArrow(sums, "n long, ones array<double>, both array<double>")
    wide = partial.select("n", F.posexplode(F.concat("ones", "both")).alias("at", "x")).groupBy("at").agg(F.sum("x").alias("x"), F.sum("n").alias("n"))
    got = {r["at"]: (r["x"], r["n"]) for r in wide.collect()}  # 64 + 64 * 64 rows
    n = max(1, got.get(0, (0, 0))[1])
    flat = np.array([got.get(k, (0.0, 0))[0] for k in range(BITS + BITS * BITS)])
    mean = flat[:BITS] / n
    spread = flat[BITS:].reshape(BITS, BITS) / n - np.outer(mean, mean)
    scale = np.sqrt(np.clip(mean * (1 - mean), 1e-9, None))
    close = np.abs(spread / np.outer(scale, scale))
    sizes = [BITS // m + (k < BITS % m) for k in range(m)]
    left, groups = set(range(BITS)), []
    for size in sizes:
        seed = max(sorted(left), key=lambda b: sum(close[b, c] for c in left))
        group = [seed]
        left.discard(seed)
        while len(group) < size:
            nearest = max(sorted(left), key=lambda b: sum(close[b, c] for c in group))
            group.append(nearest)
            left.discard(nearest)
        groups.append(sorted(group))
    return groups


def project(fp, bits: list[int]):
    """The bits of a partition as one value, as a Spark expression."""
    out = F.lit(0).cast("long")
    for k, b in enumerate(bits):
        out = out.bitwiseOR(F.shiftleft(F.shiftrightunsigned(fp, b).bitwiseAND(F.lit(1).cast("long")), k))
    return out


def allocate(own: np.ndarray, sizes: list[int], total: int, d: int) -> np.ndarray:
    """Thresholds of each fingerprint (rows) and partition by dynamic programming.
    own[:, i] is how many fingerprints share its value in partition i. The cost of T bits is the probes and
    the candidates expected: the sharers of the own value, and the average load of each other value probed."""
    m, n = len(sizes), len(own)
    options = range(-1, d + 1)
    cost = np.zeros((m, d + 2, n))
    for i, width in enumerate(sizes):
        load = total / 2.0**width
        for t in options:
            probes = sum(comb(width, j) for j in range(t + 1))
            cost[i, t + 1] = 0 if t < 0 else 2 * probes + (own[:, i] - 1) + (probes - 1) * load
    goal = d + 1  # sum of (T_i + 1)
    best = np.full((goal + 1, n), np.inf)
    best[0] = 0
    picks = []
    for i in range(m):
        new, pick = np.full((goal + 1, n), np.inf), np.zeros((goal + 1, n), np.int8)
        for s in range(goal + 1):
            for u in range(s + 1):
                c = best[s - u] + cost[i, u]
                better = c < new[s]
                new[s] = np.where(better, c, new[s])
                pick[s] = np.where(better, u, pick[s])
        best = new
        picks.append(pick)
    out, s = np.zeros((n, m), np.int8), np.full(n, goal)
    for i in reversed(range(m)):
        u = picks[i][s, np.arange(n)]
        out[:, i] = u - 1
        s = s - u
    return out


def flips(width: int, most: int) -> list[int]:
    """All differences of at most `most` bits over `width` bits."""
    return [sum(1 << b for b in c) for j in range(most + 1) for c in combinations(range(width), j)]


def links(distinct: DataFrame, d: int = 2, m: int = 3, crowd: int = 64) -> DataFrame:
    """a, b (a > b): pairs of fingerprints within d bits; in crowds, enough of them to
    connect all that are. distinct is read several times, so give a table."""
    if d > 2:
        raise ValueError("crowds are linked through midpoints, which need d <= 2")
    groups = bit_partitions(distinct, m)
    sizes = [len(g) for g in groups]
    total = distinct.count()
    values = distinct.select("fp", F.explode(F.array(*[F.struct(F.lit(i).alias("part"), project(F.col("fp"), g).alias("value")) for i, g in enumerate(groups)])).alias("x")).select("fp", "x.*")
    shared = values.groupBy("part", "value").agg(F.count(F.lit(1)).alias("own"))
    known = cut(values.join(shared, ["part", "value"]))
    wide = known.groupBy("fp").agg(*[F.max(F.when(F.col("part") == i, F.struct("value", "own"))).alias(f"p{i}") for i in range(m)])
    wide = wide.select("fp", *[F.col(f"p{i}.{c}").alias(f"{c}{i}") for i in range(m) for c in ("value", "own")])
    tables = [[flips(w, t) if t >= 0 else [] for t in range(-1, d + 1)] for w in sizes]

    def probe(batches):
        steps = [[np.array(x, np.int64) for x in row] for row in tables]
        for b in batches:
            if not b.num_rows:
                continue
            get = lambda c: b.column(b.schema.get_field_index(c)).to_numpy(zero_copy_only=False)  # noqa: E731, B023
            fp = get("fp")
            t = allocate(np.stack([get(f"own{i}") for i in range(m)], axis=1), sizes, total, d)
            fps, parts, probes = [], [], []
            for i in range(m):
                value = get(f"value{i}")
                for u in range(d + 1):
                    rows = np.flatnonzero(t[:, i] == u)
                    step = steps[i][u + 1]
                    fps.append(np.repeat(fp[rows], len(step)))
                    probes.append((value[rows][:, None] ^ step[None, :]).ravel())
                    parts.append(np.full(len(rows) * len(step), i, np.int32))
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in (fps, parts, probes)], ["q", "part", "value"])

    asked = wide.mapInArrow(probe, "q long, part int, value long")
    light = known.where(F.col("own") <= crowd).select("part", "value", F.col("fp").alias("c"))
    near = F.bit_count(F.col("q").bitwiseXOR(F.col("c"))) <= d
    pairs = asked.join(light, ["part", "value"]).where((F.col("q") != F.col("c")) & near)
    pairs = pairs.select(F.greatest("q", "c").alias("a"), F.least("q", "c").alias("b"))
    # Crowded values: whoever probes one and all that have it meet at flipped values.
    crowded = known.where(F.col("own") > crowd)
    heads = crowded.select("part", "value").distinct()
    meet = asked.join(heads, ["part", "value"]).select(F.col("q").alias("fp")).union(crowded.select("fp")).distinct()
    flip = F.array(*[F.lit(x if x < 2**63 else x - 2**64).cast("long") for x in flips(BITS, 1)])
    spread = meet.select("fp", F.explode(flip).alias("x")).select("fp", F.col("fp").bitwiseXOR(F.col("x")).alias("mid"))
    least = spread.groupBy("mid").agg(F.min("fp").alias("b"), F.count(F.lit(1)).alias("n")).where("n > 1")
    stars = spread.join(least, "mid").where(F.col("fp") != F.col("b")).select(F.col("fp").alias("a"), "b")
    return pairs.union(stars).distinct()


def components(edges: DataFrame) -> DataFrame:
    """node, root (the smallest node reachable) for every node of edges (a, b), by alternating
    large-star and small-star steps; each round is cut, and rounds end when no link changes."""
    now = cut(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    mark = None
    while True:
        both = now.union(now.select("b", "a").toDF("a", "b"))
        low = both.groupBy("a").agg(F.min("b").alias("m")).withColumn("m", F.least("a", "m"))
        large = both.join(low, "a").where(F.col("b") > F.col("a")).select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        least = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(least, "a").select(F.explode(F.array(F.struct(F.col("a"), F.col("m").alias("b")), F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("e")).select("e.a", "e.b")
        now = cut(small.where(F.col("a") != F.col("b")).distinct())
        found = now.agg(F.count(F.lit(1)).alias("n"), F.bit_xor(F.xxhash64("a", "b")).alias("x"), F.sum(F.hash("a", "b").cast("long")).alias("s")).first()
        if mark == (found["n"], found["x"], found["s"]):
            return now.select(F.col("a").alias("node"), F.col("b").alias("root")).union(now.select("b", "b").distinct())
        mark = (found["n"], found["x"], found["s"])


def classes(prints: DataFrame, d: int = 2, m: int = 3, crowd: int = 64) -> DataFrame:
    """doc_id, fp and component_id of rows of doc_id and fp (read twice, so give a table)."""
    distinct = cut(prints.groupBy("fp").agg(F.min("doc_id").alias("first_id")))
    rooted = components(links(distinct.select("fp"), d, m, crowd))
    of = cut(distinct.join(rooted, F.col("fp") == F.col("node"), "left").select("fp", "first_id", F.coalesce("root", "fp").alias("root")))
    smallest = of.groupBy("root").agg(F.min("first_id").alias("component_id"))
    named = of.join(smallest, "root").select(F.col("fp").alias("__fp"), "component_id")
    return prints.join(named, F.col("fp") == F.col("__fp")).drop("__fp")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = classes(cut(fingerprints(table(spark, sf_dir, "documents"))))
    return out.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
