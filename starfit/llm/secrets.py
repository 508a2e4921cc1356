"""Secret scan with a trigram index.

Each rule's Boolean query over trigrams is derived from its regular expression (`regex_trigrams`). Texts are indexed block by
block: postings (trigram -> texts) for the trigrams that some query has, found by one pass
over the block's bytes in lower case. Postings are intersected and united as the query says,
and only the candidates are verified by the regular expression. Rules without a mandatory trigram scan
every text. An index over one block never leaves its task, so nothing is shuffled.

Null text counts as empty; rows are scanned each by itself, repeated or not; offsets are code
points, ends exclusive; an empty table gives an empty result. Further columns are ignored, except by `redact`,
which passes them on.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from starfit.llm.common import LOWER, id_and_text, lean, slices, table, text_buffer
from starfit.llm.regex_trigrams import derive


@dataclass(frozen=True)
class Rule:
    kind: str
    regex: str
    ignore_case: bool = False
    #: Group whose length counts, and the least length; shorter matches are dropped after matching.
    group: int = 0
    least: int = 0

    @property
    def flags(self) -> int:
        return re.ASCII | (re.IGNORECASE if self.ignore_case else 0)

    def trigrams(self) -> list[set[int]]:
        """The query: any of these sets, whose trigrams must all be in a text."""
        return derive(self.regex, self.flags)


#: Rules that the result of a scan must always have, in the order of ties.
BASE = (
    Rule("assign", r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", True, 2, 6),
    Rule("access", r"AKIA[A-Z0-9]+", False, 0, 20),
    Rule("hex", r"(?<![0-9a-f])[0-9a-f]{24,}", False, 0, 24),
)
#: After a key's header: all up to its END line; without one, the header fields and base64 lines that follow (line ends may be escaped).
KEY_BODY = (
    r"(?:(?:(?!-----BEGIN )[\s\S])*?-----END \1-----"
    r"|(?:(?:\s|\\[nr])+(?:Proc-Type: [^\n\\]*|DEK-Info: [^\n\\]*|[A-Za-z0-9+/=]{16,}))+(?:(?:\s|\\[nr])+[A-Za-z0-9+/]{1,15}={0,2}(?=\s*(?:\n|\Z)))?|)"
)
#: Further formats that are public knowledge.
MORE = (
    Rule("github", r"gh[pousr]_[A-Za-z0-9]{36,}"),
    Rule("slack", r"xox[abprs]-[A-Za-z0-9-]{10,}"),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]+"),
    Rule("pem", r"-----BEGIN ([A-Z ]*PRIVATE KEY)-----" + KEY_BODY),
    Rule("google", r"AIza[A-Za-z0-9_-]{35}"),
)
RULES = BASE + MORE


class Index:
    """Postings of the trigrams that queries name, over one block of texts."""

    def __init__(self, wanted: np.ndarray, raw: np.ndarray, off: np.ndarray):
        self.n = len(off) - 1
        low = LOWER[raw].astype(np.int32)
        three = (low[:-2] << 16) | (low[1:-1] << 8) | low[2:] if len(low) > 2 else low[:0]
        at = np.flatnonzero(wanted[three])
        doc = np.searchsorted(off, at, side="right") - 1
        inside = at + 3 <= off[doc + 1]
        pairs = np.unique(three[at[inside]].astype(np.int64) * self.n + doc[inside]) if len(at) else at
        keys, where = pairs // max(self.n, 1), pairs % max(self.n, 1)
        cuts = np.flatnonzero(np.diff(keys)) + 1
        self.postings = dict(zip(keys[np.r_[0, cuts]].tolist(), np.split(where, cuts))) if len(keys) else {}

    def candidates(self, query: list[set[int]]) -> np.ndarray:
        if not query or not all(query):
            return np.arange(self.n)
        none, found = np.zeros(0, np.int64), []
        for every in query:
            lists = sorted((self.postings.get(t, none) for t in every), key=len)
            both = lists[0]
            for other in lists[1:]:
                both = np.intersect1d(both, other, assume_unique=True)
            found.append(both)
        return np.unique(np.concatenate(found))


class Scanner:
    def __init__(self, rules: tuple[Rule, ...] = RULES):
        self.rules = [(r, re.compile(r.regex, r.flags), r.trigrams()) for r in rules]
        self.wanted = np.zeros(1 << 24, bool)
        for _, _, query in self.rules:
            self.wanted[[t for every in query for t in every]] = True

    def spans(self, column: pa.Array) -> list[list[tuple[int, int, str]]]:
        """(start, rank of the rule, kind, end) of each text's matches, in order."""
        index = Index(self.wanted, *text_buffer(column))
        texts, found = {}, [[] for _ in range(len(column))]
        for rank, (rule, regex, query) in enumerate(self.rules):
            for i in index.candidates(query).tolist():
                text = texts.get(i)
                if text is None:
                    text = texts[i] = column[i].as_py() or ""
                for m in regex.finditer(text):
                    if len(m.group(rule.group)) >= rule.least:
                        found[i].append((m.start(), rank, rule.kind, m.end()))
        return [sorted(x) for x in found]


SPANS = "array<struct<kind: string, start: long, end: long>>"
SPAN_TYPE = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))


def scan(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """doc_id and all spans, by start, then in the rules' order."""
    rows = id_and_text(docs)

    def run(batches):
        scanner = Scanner(rules)
        for b in slices(batches):
            found = [[{"kind": k, "start": s, "end": e} for s, _, k, e in x] for x in scanner.spans(b.column(1))]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(found, SPAN_TYPE)], ["doc_id", "spans"])

    return rows.mapInArrow(run, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, spans {SPANS}")


def redact(docs: DataFrame, rules: tuple[Rule, ...] = RULES, mask: str = "[secret]") -> DataFrame:
    """docs with every span in `text` replaced by the mask (overlapping spans by one); other columns and
    clean texts are unchanged."""
    names, at = docs.columns, docs.columns.index("text")

    def run(batches):
        scanner = Scanner(rules)
        for b in slices(batches):
            column = b.column(at)
            spans = scanner.spans(column.fill_null(""))
            if any(spans):
                texts = column.to_pylist()
                for i, x in enumerate(spans):
                    if x:
                        out, done = [], 0
                        for s, _, _, e in x:
                            if s >= done:
                                out += [texts[i][done:s], mask]
                            done = max(done, e)
                        texts[i] = "".join([*out, texts[i][done:]])
                b = b.set_column(at, names[at], pa.array(texts, column.type))
            yield b

    return docs.mapInArrow(lean(run), docs.schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = scan(table(spark, sf_dir, "documents"))
    base = F.filter("spans", lambda s: s["kind"].isin([r.kind for r in BASE]))
    joined = lambda x: F.array_join(F.transform(x, lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")
    number = lambda kind: F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long")
    return found.select("doc_id", *[number(r.kind).alias(f"n_{r.kind}") for r in BASE], F.sha2(joined(base), 256).alias("base_sha256"), joined("spans").alias("spans"))
