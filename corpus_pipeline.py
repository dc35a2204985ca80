"""The corpus pipeline: toxicity, n-gram Jaccard join, benchmark decontamination, secret scans, best-fit packing."""

from __future__ import annotations

from freqstream import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from freqstream.llm import decontaminate, jaccard_join, packing, secret_scan, toxicity
from freqstream.llm.common import fold, materialise, table


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that score under one half stay; labels are learned from four of five folds."""
    labels = table(spark, sf_dir, "labels").select("doc_id", "toxic").filter(fold() != 0)
    return toxicity.keep_clean(docs, toxicity.train(docs.select("doc_id", "text"), labels))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near duplicates, the document with the least id stays."""
    return jaccard_join.keep_one(docs)


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a test item go."""
    return decontaminate.clean(docs, table(spark, sf_dir, "benchmark"))


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents stay; their secrets are replaced."""
    return secret_scan.redact(docs)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents with their places in sequences; a null text is its end id alone."""
    return packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [
    ("toxicity", drop_toxic),
    ("n-gram Jaccard join", drop_near_duplicates),
    ("benchmark decontamination", drop_leaks),
    ("secret scans", redact_secrets),
    ("best-fit packing", pack_sequences),
]
#: Scores, alignments and tokens are not SQL; the tests hold the rows against plain Python.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; each stage's rows are written and read again as the next one's input.

    Null ids and null texts go through all stages; an empty table of documents, labels or test items is no error.
    """
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = materialise(docs, f"stage-{k}")
    return docs
