"""Quality rules with adaptive thresholds (DataFrame functions only).

Each document gets five counts. For every (lang, source) a mergeable quantile sketch of
each measure (counts of logarithmic buckets, so results are the same however rows are dealt) is
built over the documents that pass the fixed base rule. A
document is kept if the base rule passes and no measure lies beyond its group's fences,
which come from tail quantiles: most texts have rates of zero, so quartiles say nothing.
The merged sketches of a language only widen its groups' fences, the less the more rows a group has.
A fence holds as long as less than a tenth of its group is junk on that side.

Null text counts as empty; null lang or source is a group of its own; repeated rows
are judged each by itself; an empty table gives an empty result. Other columns of the
input are ignored.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from starfit.llm.common import cut, table

WHITE_RUN = r"[\x20\x09-\x0D]+"
WINDOW = 8
#: Events up to which a count says nothing of a text's rate: a text of n units whose rate is 3/n shows none in one case of twenty.
FEW = 3
#: Rates with an adaptive upper fence: count, units, and the counts one event makes (a repeated window and its copy are 16 words).
RATES = {"symbol_rate": ("n_symbols", "word_chars", 1), "dup_line_rate": ("n_dup_lines", "n_lines", 1), "repeat_rate": ("n_repeat_words", "n_words", 2 * WINDOW)}
#: Ratio of a bucket's edges: quantiles are right within 2 %. The bucket of zero, and the slack of comparisons with an edge.
GAMMA, ZERO, SLACK = 1.02, -(10**6), 1e-9
#: All that is sketched; the mean word length has a lower fence, too.
MEASURES = (*RATES, "word_length")


def measured(docs: DataFrame) -> DataFrame:
    """doc_id, lang, source and the five counts of every whole text."""
    text = F.coalesce(F.col("text"), F.lit(""))
    base = docs.select("doc_id", "lang", "source", text.alias("t"))
    words = F.filter(F.split("t", WHITE_RUN), lambda w: w != "")
    lines = F.filter(F.split("t", "\n"), lambda x: F.length(F.translate(x, " \t\n\x0b\x0c\r", "")) > 0)
    counted = base.select(
        "doc_id", "lang", "source",
        F.length(F.translate("t", " \t\n\x0b\x0c\r", "")).cast("long").alias("word_chars"),
        (F.length("t") - F.length(F.translate("t", "#*$%&|<>", ""))).cast("long").alias("n_symbols"),
        words.alias("words"), lines.alias("lines"),
    )
    hashed = counted.select(
        "doc_id", "lang", "source", "word_chars", "n_symbols",
        F.size("words").cast("long").alias("n_words"),
        F.size("lines").cast("long").alias("n_lines"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        F.when(
            F.size("words") > WINDOW,
            F.transform(F.sequence(F.lit(1), F.size("words") - (WINDOW - 1)), lambda i: F.xxhash64(F.slice("words", i, F.lit(WINDOW)))),
        ).otherwise(F.array().cast("array<long>")).alias("h"),
    )
    return hashed.select("doc_id", "lang", "source", "n_words", "n_lines", "word_chars", "n_symbols", "n_dup_lines", repeated_words("h").alias("n_repeat_words"))


def repeated_words(h: str):
    """Words covered by windows whose hash occurs twice or more in h (one hash a position).
    Most texts have none, which the size of the distinct set shows; only the others sort."""
    placed = F.array_sort(F.transform(h, lambda x, i: F.struct(x.alias("x"), i.alias("i"))))
    # Positions whose neighbour in hash order is equal.

    def equal_next(s):
        return F.filter(
            F.transform(F.sequence(F.lit(0), F.size(s) - 1), lambda k: F.when(
                ((k > 0) & (F.get(s, k - 1)["x"] == F.get(s, k)["x"])) | (F.get(s, k + 1)["x"] == F.get(s, k)["x"]), F.get(s, k)["i"])),
            lambda v: v.isNotNull(),
        )

    def covered(p):
        gaps = F.zip_with(F.slice(p, 2, F.greatest(F.size(p) - 1, F.lit(0))), F.slice(p, 1, F.greatest(F.size(p) - 1, F.lit(0))), lambda b, a: F.least(b - a, F.lit(WINDOW)))
        return F.aggregate(gaps, F.lit(0), lambda a, b: a + b) + F.lit(WINDOW)

    # transform over a one-element array binds a value once
    bound = F.transform(F.array(placed), lambda s: F.transform(F.array(F.sort_array(equal_next(s))), covered))
    return F.when(F.size(F.array_distinct(h)) < F.size(h), F.get(F.get(bound, F.lit(0)), F.lit(0))).otherwise(F.lit(0)).cast("long")


def bucket(value):
    """The number of a value's bucket: bucket b holds all in (GAMMA^(b-1), GAMMA^b]; zero has its own."""
    return F.when(value > 0, F.ceil(F.log(value) / F.lit(math.log(GAMMA)))).otherwise(F.lit(ZERO)).cast("int")


def sketches(rated: DataFrame) -> DataFrame:
    """lang, source, measure, bucket, n: a quantile sketch of each measure for every (lang, source), as counts of
    logarithmic buckets. Sketches merge by adding counts, in any order with the same result; counts are added
    before they are moved, so a hot source costs some hundred rows a task."""
    values = F.array(*[F.struct(F.lit(r).alias("measure"), bucket(F.col(r)).alias("bucket")) for r in MEASURES])
    long = rated.select("lang", "source", F.explode(values).alias("v")).select("lang", "source", "v.*")
    return long.groupBy("lang", "source", "measure", "bucket").agg(F.count(F.lit(1)).alias("n"))


def quantiles(sketch: DataFrame, keys: list[str]) -> DataFrame:
    """keys, measure, n, and the buckets of the 1st, 5th and 9th deciles (of the value whose rank is that share of n, rounded up)."""
    inside = Window.partitionBy(*keys, "measure")
    up_to = F.sum("n").over(inside.orderBy("bucket").rowsBetween(Window.unboundedPreceding, 0))
    placed = sketch.withColumns({"up_to": up_to, "all": F.sum("n").over(inside)})
    at = lambda d: F.min(F.when(F.col("up_to") * 10 >= F.col("all") * d, F.col("bucket")))
    return placed.groupBy(*keys, "measure").agg(F.max("all").alias("n"), *[at(d).alias(f"d{d}") for d in (1, 5, 9)])


def edge(b: str, upper: bool):
    """The upper or lower edge of a bucket."""
    return F.when(F.col(b) == ZERO, 0.0).otherwise(F.pow(F.lit(GAMMA), F.col(b) if upper else F.col(b) - 1))


def thresholds(own: DataFrame, reach: float = 2.0, least: int = 200) -> DataFrame:
    """Fences of each measure: the 9th decile and `reach` times its distance from the median,
    for the lower one the same with the 1st decile. Where the fence of the language's merged sketch is
    wider, a group of n rows is given the share least / (n + least) of the difference."""
    merged = own.groupBy("lang", "measure", "bucket").agg(F.sum("n").alias("n"))

    def fences(sketch: DataFrame, keys: list[str], suffix: str) -> DataFrame:
        q = quantiles(sketch, keys)
        high = edge("d9", True) + F.lit(reach) * (edge("d9", True) - edge("d5", True))
        low = edge("d1", False) + F.lit(reach) * (edge("d1", False) - edge("d5", False))
        return q.select(*keys, "measure", F.col("n").alias(f"n{suffix}"), high.alias(f"high{suffix}"), low.alias(f"low{suffix}"))

    its = fences(own, ["lang", "source"], "")
    wide = fences(merged, ["lang"], "_all").withColumnsRenamed({"lang": "all_lang", "measure": "all_measure"})
    both = its.join(wide, its["lang"].eqNullSafe(wide["all_lang"]) & (its["measure"] == wide["all_measure"]))
    share = F.lit(float(least)) / (F.col("n") + F.lit(least))
    high = F.col("high") + share * (F.greatest("high", "high_all") - F.col("high"))
    low = F.col("low") + share * (F.least("low", "low_all") - F.col("low"))
    of = lambda r, x: F.max(F.when(F.col("measure") == r, x))
    return both.groupBy("lang", "source").agg(*[of(r, high * (1 + SLACK)).alias(f"max_{r}") for r in MEASURES], of("word_length", low * (1 - SLACK)).alias("min_word_length"))


def rated(counts: DataFrame) -> DataFrame:
    per = lambda a, b: F.col(a) / F.greatest(F.col(b), F.lit(1))
    return counts.withColumns({r: per(c, n) for r, (c, n, _) in RATES.items()} | {"word_length": per("word_chars", "n_words")})


def inside():
    """No measure beyond its fence. Few events never condemn a text, nor does a mean word length
    within three standard errors (of a Poisson count of characters) of the fence."""
    ok = F.lit(True)
    for r, (c, _, event) in RATES.items():
        ok = ok & ((F.col(c) <= FEW * event) | (F.col(r) <= F.col(f"max_{r}")))
    slack = 3 * F.sqrt("word_chars") / F.greatest("n_words", F.lit(1))
    return ok & (F.col("word_length") - slack <= F.col("max_word_length")) & (F.col("word_length") + slack >= F.col("min_word_length"))


def judge(docs: DataFrame, reach: float = 2.0, least: int = 200) -> DataFrame:
    """Counts, base_failed and the verdict for every document. The counts are written once
    (a few longs a row); both the sketches and the joined filter read that table."""
    failed = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    rows = rated(cut(measured(docs))).withColumn("base_failed", failed)
    limits = thresholds(sketches(rows.where(~F.col("base_failed"))), reach, least).withColumnsRenamed({"lang": "g_lang", "source": "g_source"})
    joined = rows.join(limits, rows["lang"].eqNullSafe(limits["g_lang"]) & rows["source"].eqNullSafe(limits["g_source"]), "left")
    return joined.withColumn("kept", ~F.col("base_failed") & F.coalesce(inside(), F.lit(True)))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = judge(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")
