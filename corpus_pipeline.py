"""A corpus pipeline of five stages, each calling one of the operators.

Stages take (spark, docs, sf_dir) and return a DataFrame; `run` applies them to the
documents, writing what each stage keeps to the shared folder and reading it back. All stages but
the last return the columns of documents. Nulls, empty texts, repeated rows and further
columns are handled as the operators state; further columns are passed on until the last stage.
"""

from __future__ import annotations

from starfit import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from starfit.llm import decontaminate, near_dedup, packing, quality_model, secrets
from starfit.llm.common import BATCH_ROWS, cut, table


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier accepts."""
    return quality_model.keep_good(docs, table(spark, sf_dir, "labels"))


def dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies: the one of the smallest id."""
    return near_dedup.keep_one(docs)


def clean_of_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which no benchmark window occurs."""
    return decontaminate.keep_clean(docs, table(spark, sf_dir, "benchmark"))


def without_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document, secrets in its text masked; n_chars follows the text."""
    out = secrets.redact(docs)
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else out


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of all documents, packed into sequences of 4096."""
    parts = cut(packing.pieces(docs, _tokenizer_assets.path("word_bpe_49k.json"), with_ids=True), BATCH_ROWS)
    return packing.pack(parts).select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset", "ids")


STAGES = [
    ("quality_classifier", quality),
    ("simhash_near_dedup", dedup),
    ("benchmark_decontamination", clean_of_benchmark),
    ("secret_scan", without_secrets),
    ("best_fit_packing", pack),
]

#: Learned scores and token ids are beyond SQL; tests hold each stage against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        docs = cut(stage(spark, docs, sf_dir), BATCH_ROWS)
    return STAGES[-1][1](spark, docs, sf_dir)
