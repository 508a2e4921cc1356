"""Language identification: a bidirectional gated recurrent network over bytes, in numpy.

The network labels every byte of a text from a forward and a backward state; a document's
probabilities are the mean over its bytes. Texts are read whole, in lanes, so that lanes of many texts make one
matrix. A lane's states are carried in from `CONTEXT` bytes of the text before (or behind) it, not from the text's
very beginning: states of texts of up to CONTEXT + 1 bytes are exact, those of longer ones differ by what the network
still remembers after so many bytes, which a test bounds against a pass over whole texts. Learning is
backpropagation through time with Adam on windows of a bounded sample (`BOUND` documents, those whose
hashed id is smallest; a repeated id gives its least row, a null id none).

Null texts and texts without a letter are `und` with score 0; with nothing to learn from, every text is
`und`. Documents without a language are only predicted; repeated rows get the same result; empty tables
give no rows. Further columns of the input are ignored.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from starfit.llm.common import crc_mod, slices, table, text_buffer

#: Labelled documents that learning uses at most.
BOUND = 2000
HIDDEN = 8
#: Bytes of a window in learning.
WINDOW = 64
#: Bytes of a lane in prediction, and of the neighbouring text that its states have seen on either side.
LANE, CONTEXT = 192, 64
LETTER = re.compile("[A-Za-z]")


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 + 0.5 * np.tanh(0.5 * x)


class Direction:
    """One gated recurrent layer over bytes: input weights by byte, recurrent weights, their gradients."""

    def __init__(self, rng, hidden: int):
        self.k = hidden
        self.p = {
            "x": rng.normal(0, 0.3, (256, 3 * hidden)).astype(np.float32),
            "gates": rng.normal(0, 0.3, (hidden, 2 * hidden)).astype(np.float32),
            "new": rng.normal(0, 0.3, (hidden, hidden)).astype(np.float32),
        }

    def forward(self, x: np.ndarray) -> np.ndarray:
        """x: bytes [T, B]; states [T, B, H]. Keeps what `backward` needs."""
        k, (steps, b) = self.k, x.shape
        pre = self.p["x"][x]
        h = np.zeros((b, k), np.float32)
        self.seen = (x, [], [])
        out = np.empty((steps, b, k), np.float32)
        for t in range(steps):
            gates = sigmoid(pre[t, :, : 2 * k] + h @ self.p["gates"])
            z, r = gates[:, :k], gates[:, k:]
            m = h @ self.p["new"]
            n = np.tanh(pre[t, :, 2 * k :] + r * m)
            self.seen[1].append((h, z, r, m, n))
            h = n + z * (h - n)
            out[t] = h
        return out

    def backward(self, dout: np.ndarray) -> dict[str, np.ndarray]:
        k, (x, past, _) = self.k, self.seen
        steps, b = x.shape
        dpre = np.empty((steps, b, 3 * k), np.float32)
        dgates, dnew = np.zeros_like(self.p["gates"]), np.zeros_like(self.p["new"])
        dh = np.zeros((b, k), np.float32)
        for t in reversed(range(steps)):
            h, z, r, m, n = past[t]
            dh = dh + dout[t]
            dn = dh * (1 - z) * (1 - n * n)
            dm = dn * r
            dg = np.concatenate([dh * (h - n) * z * (1 - z), dn * m * r * (1 - r)], axis=1)
            dpre[t, :, : 2 * k], dpre[t, :, 2 * k :] = dg, dn
            dgates += h.T @ dg
            dnew += h.T @ dm
            dh = dh * z + dg @ self.p["gates"].T + dm @ self.p["new"].T
        flat, dx = x.ravel(), np.empty_like(self.p["x"])
        dflat = dpre.reshape(-1, 3 * k)
        for c in range(3 * k):
            dx[:, c] = np.bincount(flat, weights=dflat[:, c], minlength=256)
        return {"x": dx, "gates": dgates, "new": dnew}


class Network:
    def __init__(self, langs: list[str], hidden: int = HIDDEN, seed: int = 7):
        rng = np.random.default_rng(seed)
        self.langs = langs
        self.sides = [Direction(rng, hidden), Direction(rng, hidden)]
        self.out = {"w": rng.normal(0, 0.3, (2 * hidden, len(langs))).astype(np.float32), "b": np.zeros(len(langs), np.float32)}

    def loss(self, x: np.ndarray, y: np.ndarray) -> tuple[float, list[dict[str, np.ndarray]]]:
        """Mean cross-entropy over all positions of windows x [T, B] of classes y [B], and its gradients."""
        both = np.concatenate([self.sides[0].forward(x), self.sides[1].forward(x[::-1])[::-1]], axis=2)
        logits = both @ self.out["w"] + self.out["b"]
        logits -= logits.max(axis=2, keepdims=True)
        p = np.exp(logits)
        p /= p.sum(axis=2, keepdims=True)
        rows = np.arange(len(y))
        value = float(-np.log(np.maximum(p[:, rows, y], 1e-12)).mean())
        p[:, rows, y] -= 1
        d = (p / (x.shape[0] * x.shape[1])).astype(np.float32)
        k = self.sides[0].k
        dboth = d @ self.out["w"].T
        dout = {"w": both.reshape(-1, 2 * k).T @ d.reshape(-1, d.shape[2]), "b": d.sum(axis=(0, 1))}
        return value, [self.sides[0].backward(dboth[:, :, :k]), self.sides[1].backward(dboth[::-1, :, k:]), dout]

    def params(self) -> list[dict[str, np.ndarray]]:
        return [self.sides[0].p, self.sides[1].p, self.out]

    def fit(self, texts: list[bytes], classes: np.ndarray, steps: int = 300, batch: int = 128, rate: float = 0.02, seed: int = 11) -> list[float]:
        """Adam on random windows; each language is drawn equally often."""
        rng = np.random.default_rng(seed)
        by = [np.flatnonzero(classes == c) for c in range(len(self.langs))]
        size = [np.array([len(texts[i]) for i in own], float) for own in by]
        moments = [{k: (np.zeros_like(v), np.zeros_like(v)) for k, v in p.items()} for p in self.params()]
        losses = []
        for step in range(1, steps + 1):
            y = rng.integers(0, len(self.langs), batch)
            x = np.full((WINDOW, batch), 32, np.uint8)
            for j, c in enumerate(y.tolist()):
                text = texts[by[c][int(rng.choice(len(by[c]), p=size[c] / size[c].sum()))]]
                at = int(rng.integers(0, max(1, len(text) - WINDOW + 1)))
                part = np.frombuffer(text[at : at + WINDOW], np.uint8)
                x[: len(part), j] = part
            value, grads = self.loss(x, y)
            losses.append(value)
            lr = rate * min(1.0, 2.0 * (1 - step / (steps + 1)))
            for p, g, m in zip(self.params(), grads, moments):
                for k in p:
                    a, b = m[k]
                    a += 0.1 * (g[k] - a)
                    b += 0.001 * (g[k] * g[k] - b)
                    p[k] -= lr * (a / (1 - 0.9**step)) / (np.sqrt(b / (1 - 0.999**step)) + 1e-8)
        return losses

    def documents(self, raw: np.ndarray, off: np.ndarray, block: int = 2048) -> np.ndarray:
        """Mean probabilities [texts, langs] over every byte of every text; uniform for empty texts. Texts are read in
        lanes of LANE bytes; a lane's states start CONTEXT bytes before it (forward) and behind it (backward), or at the text's edge."""
        n, langs = len(off) - 1, len(self.langs)
        size = np.diff(off)
        count = -(-size // LANE)
        doc = np.repeat(np.arange(n), count)
        start = off[:-1][doc] + (np.arange(len(doc)) - np.repeat(np.cumsum(count) - count, count)) * LANE
        steps = CONTEXT + LANE + CONTEXT
        # bytes of the text that a lane with its context has: from, to
        low, high = np.maximum(0, off[:-1][doc] - start + CONTEXT), np.minimum(steps, off[1:][doc] - start + CONTEXT)
        order = np.argsort((low == 0) & (high == steps), kind="stable")  # whole lanes together, as they need no masks
        pooled = np.zeros((n, langs))
        padded = np.concatenate([np.full(CONTEXT, 32, np.uint8), raw, np.full(LANE + CONTEXT, 32, np.uint8)])
        k = self.sides[0].k
        for a in range(0, len(order), block):
            pick = order[a : a + block]
            x = padded[start[pick][None, :] + np.arange(steps)[:, None]]
            at = np.arange(steps)[:, None]
            mask = None if (low[pick] == 0).all() and (high[pick] == steps).all() else ((at >= low[pick]) & (at < high[pick])).astype(np.float32)
            logits = np.empty((LANE, len(pick), langs), np.float32)
            for side, way in ((0, range(CONTEXT + LANE)), (1, range(steps - 1, CONTEXT - 1, -1))):
                p = self.sides[side].p
                wx, gates = p["x"].copy(), 0.5 * p["gates"]
                wx[:, : 2 * k] *= 0.5  # the sigmoid is written with tanh of half its argument
                w = self.out["w"][side * k : (side + 1) * k]
                h = np.zeros((len(pick), k), np.float32)
                pre = np.empty((len(pick), 3 * k), np.float32)
                for t in way:
                    np.take(wx, x[t], axis=0, out=pre, mode="clip")
                    g = pre[:, : 2 * k] + h @ gates
                    np.tanh(g, out=g)
                    g *= 0.5
                    g += 0.5
                    m = h @ p["new"]
                    m *= g[:, k:]
                    m += pre[:, 2 * k :]
                    np.tanh(m, out=m)
                    h -= m
                    h *= g[:, :k]
                    h += m
                    if mask is not None:
                        h *= mask[t][:, None]  # outside the text the state stays zero
                    if CONTEXT <= t < CONTEXT + LANE:
                        if side:
                            logits[t - CONTEXT] += h @ w
                        else:
                            logits[t - CONTEXT] = h @ w + self.out["b"]
            logits -= logits.max(axis=2, keepdims=True)
            np.exp(logits, out=logits)
            logits /= logits.sum(axis=2, keepdims=True)
            if mask is not None:
                logits *= mask[CONTEXT : CONTEXT + LANE, :, None]
            total = logits.sum(axis=0)
            for c in range(langs):
                pooled[:, c] += np.bincount(doc[pick], weights=total[:, c], minlength=n)
        return np.where(size[:, None] > 0, pooled / np.maximum(size, 1)[:, None], 1 / max(1, langs))


def learn(docs: DataFrame, bound: int = BOUND, held: tuple[int, int] = (3, 1), steps: int = 300) -> Network | None:
    """A network from rows with a language whose crc32 modulo held[0] is not held[1]; None if there are none."""
    known = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & (F.length("text") > 0) & (crc_mod(F.col("doc_id"), held[0]) != held[1]))
    # Ids first, so that sorting moves no texts; a repeated id counts once.
    ids = known.where(F.col("doc_id").isNotNull()).select("doc_id").distinct().orderBy(F.xxhash64("doc_id"), "doc_id").limit(bound)
    ids = docs.sparkSession.createDataFrame([tuple(r) for r in ids.collect()], ids.schema)
    one = known.join(F.broadcast(ids), "doc_id").groupBy("doc_id").agg(F.min(F.struct("lang", "text")).alias("r"))
    got = sorted(one.select("doc_id", "r.lang", "r.text").collect(), key=lambda r: r["doc_id"])  # `bound` texts at most
    if not got:
        return None
    langs = sorted({r["lang"] for r in got})
    network = Network(langs)
    network.fit([r["text"].encode() for r in got], np.array([langs.index(r["lang"]) for r in got]), steps)
    return network


def predict(docs: DataFrame, network: Network | None) -> DataFrame:
    """doc_id, lang_pred and score of every whole text."""
    rows = docs.select("doc_id", "text")
    kind = rows.schema["doc_id"].dataType.simpleString()
    if network is None:
        return rows.select("doc_id", F.lit("und").alias("lang_pred"), F.lit(0.0).alias("score"))
    for side in network.sides:
        side.seen = None
    shared = docs.sparkSession.sparkContext.broadcast(network)  # some thousand weights

    def run(batches):
        net = shared.value
        for b in slices(batches):
            p = net.documents(*text_buffer(b.column(1)))
            best = p.argmax(axis=1)
            langs, score = [], p.max(axis=1)
            for i, text in enumerate(b.column(1).to_pylist()):
                letters = text and (LETTER.search(text) or any(map(str.isalpha, text)))
                langs.append(net.langs[best[i]] if letters else "und")
                score[i] = score[i] if letters else 0.0
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(langs, pa.string()), pa.array(np.clip(score, 0, 1))], ["doc_id", "lang_pred", "score"])

    return rows.mapInArrow(run, f"doc_id {kind}, lang_pred string, score double")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    out = predict(docs, learn(docs))
    return out.select("doc_id", (crc_mod(F.col("doc_id"), 3) == 1).alias("held_out"), "lang_pred", "score")
