"""Token counts by prefix dynamic programming, and fast exact encoding.

`PrefixCounter` gives the number of tokens of every prefix of a text. Inside a piece (what
the pre-tokenizer cuts) the last token of prefix i is the one token t = piece[j:i] that
may follow the last token of prefix j, i.e. merging their bytes gives back the same two;
so count[i] = count[j] + 1, without encoding any prefix anew. A text's counts add those of its
pieces; only the last piece (and white space before it) of a prefix is cut afresh.

Results per piece are kept in a bounded dictionary, since pieces repeat. Texts that hold a special token's
string are cut there first, as the library does. Pieces come from a regular expression; for texts with characters
beyond U+02FF or control characters, where versions of Unicode tables could differ, from the library's own
pre-tokenizer, which gives their places. Counting is the same for all of them; no text is encoded by the library.

Null text counts as empty (no tokens); rows are counted each by itself, repeated or not;
an empty table gives an empty result; other columns of the input are ignored.
"""

from __future__ import annotations

import json
import re
import unicodedata
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from starfit.llm.common import id_and_text, single_threaded, slices, table

#: Characters of the fast path: all below U+0300 but for control characters other than white space.
OTHER = re.compile("[^\x20-\x7e\t\n\x0b\x0c\r\xa0-˿]")


def _class(kind: str) -> str:
    """A character class of all letters (L) or numbers (N) below U+0300."""
    return "".join(re.escape(chr(c)) for c in range(0x300) if unicodedata.category(chr(c))[0] == kind)


L, N = _class("L"), _class("N")
SPACE = r"\t\n\x0b\x0c\r \xa0"
BYTE_PIECES = re.compile(rf"'s|'t|'re|'ve|'m|'ll|'d| ?[{L}]+| ?[{N}]+| ?[^{SPACE}{L}{N}]+|[{SPACE}]+(?![^{SPACE}])|[{SPACE}]+")
#: The characters of the Unicode property White_Space; contractions that a cut takes apart.
SPACE_RUN = re.compile("[\t\n\x0b\x0c\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000]+")
CONTRACTIONS = frozenset(["'re", "'ve", "'ll"])
WORD_PIECES = re.compile(rf"'s|'t|'re|'ve|'m|'ll|'d|[{L}]+|[{N}]|[^{SPACE}{L}{N}]+")


def byte_letters() -> dict[str, int]:
    """The printable letter that stands for each byte in byte-level vocabularies."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in shown]
    return {chr(b): b for b in shown} | {chr(256 + k): b for k, b in enumerate(hidden)}


class BytePairs:
    """Ranks of merges over byte strings."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        of = byte_letters()
        plain = lambda t: bytes(of[c] for c in t)
        special = {a["content"] for a in spec["added_tokens"]}
        self.specials = sorted(special)
        pairs = [m.split(" ") if isinstance(m, str) else m for m in spec["model"]["merges"]]
        self.rank = {(plain(a), plain(b)): k for k, (a, b) in enumerate(pairs)}
        vocabulary = {plain(t) for t in spec["model"]["vocab"] if t not in special}
        self.longest = max(map(len, vocabulary))
        self.vocabulary = vocabulary
        #: Each token's two parts and the rank of the merge that makes it.
        self.made = {a + b: (a, b, r) for (a, b), r in self.rank.items()}
        if len(self.made) != len(self.rank):
            raise ValueError("a token of this vocabulary is made by two merges; the chain check needs one")
        self.whole: dict[bytes, bool] = {}

    def merge(self, word: bytes) -> list[bytes]:
        parts = [word[i : i + 1] for i in range(len(word))]
        rank = self.rank
        while len(parts) > 1:
            best, at = min((rank.get(p, 1 << 60), k) for k, p in enumerate(zip(parts, parts[1:])))
            if best == 1 << 60:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return parts

    def may_follow(self, a: bytes, b: bytes) -> bool:
        """Whether merging the bytes of a + b leaves these two tokens. Going back in time, the
        tokens at the boundary are a's right parts and b's left parts; a merge across it happens
        if its rank comes before those of the merges that took both away (of equal ranks, the left one)."""
        rank, made = self.rank, self.made
        left_taken = right_taken = 1 << 60
        while True:
            r = rank.get((a, b))
            if r is not None and r < left_taken and r <= right_taken:
                return False
            x, y = made.get(a), made.get(b)
            if x is None and y is None:
                return True
            if y is None or (x is not None and x[2] > y[2]):
                a, left_taken = x[1], x[2]
            else:  # if one merge made both, it made the left one first
                b, right_taken = y[0], y[2]

    def is_whole(self, t: bytes) -> bool:
        known = self.whole.get(t)
        if known is None:
            known = self.whole[t] = t in self.vocabulary and self.merge(t) == [t]
            if len(self.whole) > 300_000:
                self.whole.clear()
        return known

    def prefixes(self, piece: bytes) -> list[int]:
        """Tokens of piece[:i] for i = 0 .. len(piece)."""
        n, last, count = len(piece), [b""], [0]
        vocabulary, longest = self.vocabulary, self.longest
        for i in range(1, n + 1):
            for j in range(i - 1, max(-1, i - longest - 1), -1):  # only one t fits; most are short
                t = piece[j:i]
                if t in vocabulary and (self.may_follow(last[j], t) if j else self.is_whole(t)):
                    last.append(t)
                    count.append(count[j] + 1)
                    break
        return count


class Cache(dict):
    """Piece -> value, kept for the first `limit` pieces and made anew beyond."""

    def __init__(self, make, limit: int = 400_000):
        super().__init__()
        self.make, self.limit = make, limit

    def __missing__(self, piece):
        value = self.make(piece)
        if len(self) < self.limit and len(piece) < 64:
            self[piece] = value
        return value


class PrefixCounter:
    def __init__(self, path: str):
        from tokenizers import Tokenizer

        single_threaded()
        self.library = Tokenizer.from_file(path)
        self.pairs = BytePairs(path)
        self.split = re.compile("(" + "|".join(map(re.escape, self.pairs.specials)) + ")").split if self.pairs.specials else lambda t: [t]
        self.totals = Cache(lambda p: self.pairs.prefixes(p.encode())[-1])

    def spans(self, text: str) -> list[tuple[int, int]]:
        """Where the pieces of a text without special strings begin and end."""
        if OTHER.search(text):
            return [at for _, at in self.library.pre_tokenizer.pre_tokenize_str(text)]
        return [m.span() for m in BYTE_PIECES.finditer(text)]

    def pieces(self, text: str) -> list[str]:
        return [text[s:e] for s, e in self.spans(text)] if OTHER.search(text) else BYTE_PIECES.findall(text)

    def total(self, text: str) -> int:
        """Tokens of the whole text."""
        at, n = self.totals.__getitem__, 0
        if "<|" not in text:
            return sum(map(at, self.pieces(text)))
        for k, part in enumerate(self.split(text)):
            n += 1 if k % 2 else sum(map(at, self.pieces(part)))
        return n

    def own_prefixes(self, body: str) -> np.ndarray:
        """Tokens of body[:i], body being one piece, for i = 1 .. len(body), over whole characters."""
        ends = np.cumsum([len(c.encode()) for c in body])
        return np.array(self.pairs.prefixes(body.encode()))[ends]

    def plain_prefixes(self, text: str) -> np.ndarray:
        """Of a text in which special strings, if any, are ordinary text. Where cutting a text makes other pieces than the whole has,
        which is in runs of white space and in contractions of three characters, those are counted as a cut makes them."""
        out = np.zeros(len(text) + 1, np.int64)
        before = 0
        for s, e in self.spans(text):
            body = text[s:e]
            own = self.own_prefixes(body)
            out[s + 1 : e + 1] = before + own
            if body in CONTRACTIONS:
                for i in range(s + 1, e):
                    out[i] = before + sum(map(self.totals.__getitem__, self.pieces(text[s:i])))
            before += int(own[-1])
        for m in SPACE_RUN.finditer(text):  # at the end of a text, a whole run is one piece
            out[m.start() + 1 : m.end() + 1] = out[m.start()] + self.own_prefixes(m[0])
        return out

    def prefixes(self, text: str) -> np.ndarray:
        """Tokens of text[:i] for i = 0 .. len(text), over whole characters, in one pass; a part before a special string takes two,
        as a prefix that ends inside the string has it as ordinary text."""
        out = np.zeros(len(text) + 1, np.int64)
        parts, at, before = self.split(text), 0, 0
        for k in range(0, len(parts), 2):
            own = self.plain_prefixes(parts[k])
            end = at + len(parts[k])
            out[at : end + 1] = before + own
            before += int(own[-1])
            if k + 1 < len(parts):
                name = parts[k + 1]
                out[end + 1 : end + len(name)] = before - own[-1] + self.plain_prefixes(parts[k] + name)[len(parts[k]) + 1 : -1]
                before, at = before + 1, end + len(name)
                out[at] = before
        return out

    def fit(self, text: str, budget: int) -> int:
        """Characters of the longest prefix of at most `budget` tokens."""
        return int(np.flatnonzero(self.prefixes(text) <= budget)[-1])


@lru_cache(maxsize=1)
def counter_of(path: str) -> PrefixCounter:
    """One counter a Python worker, which its later tasks find with the pieces it knows."""
    return PrefixCounter(path)


def count(docs: DataFrame, path: str, limit: int = 1024) -> DataFrame:
    """doc_id, UTF-8 bytes, tokens, and whether they are over the limit. A map over rows: no shuffle."""

    def run(batches):
        counter = counter_of(path)
        for b in slices(batches):
            texts = b.column(1).to_pylist()
            n = np.fromiter(map(counter.total, texts), np.int64, len(texts))
            size = np.fromiter((len(t.encode()) for t in texts), np.int64, len(texts))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(size), pa.array(n), pa.array(n > limit)], ["doc_id", "n_bytes", "n_tokens", "over_limit"])

    rows = id_and_text(docs)
    return rows.mapInArrow(run, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, n_bytes long, n_tokens long, over_limit boolean")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    from starfit import _tokenizer_assets

    return count(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))
