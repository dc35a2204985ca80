"""The given tables, checked at load, and the corpora and test sets made from them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Columns the methods rely on; a table may have more.
COLUMNS = {
    "documents": {"doc_id": "bigint", "text": "string", "lang": "string", "source": "string"},
    "benchmark": {"item_id": "bigint", "text": "string"},
    "conversations": {"conv_id": "bigint", "turn": "bigint", "text": "string"},
    "pages": {"page_id": "bigint", "html": "string"},
    "events": {"event_id": "bigint", "user_id": "bigint", "event_type": "string", "props": "string"},
    "lineitem": {"l_orderkey": "bigint", "l_partkey": "bigint"},
}
#: HELD: the documents with this remainder; they are never in training data.
HELD_EVERY, HELD_REST = 20, 7
#: Numbers kept for the turns of a conversation.
TURNS_MOST = 1 << 24


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table by name; missing columns or other types are an error here, not somewhere in a plan."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    have = dict(df.dtypes)
    wrong = {c: have.get(c) for c, t in COLUMNS.get(name, {}).items() if have.get(c) != t}
    if wrong:
        raise ValueError(f"{name}: unexpected columns {wrong}")
    return df


def source_number(source: str | Column = "source") -> Column:
    return F.regexp_extract(source, r"([0-9]+)$", 1).cast("int")


def corpus(spark: SparkSession, sf_dir: str, lang: str | None = "en", residues: list[int] | None = None, held: bool | None = None) -> DataFrame:
    """``(doc_id, text)`` of one language, of some source numbers modulo 5, and without (False) or only (True) the held-out part.

    The filters on language reach the Parquet scan; only the columns in use are read.
    """
    df = load(spark, sf_dir, "documents")
    if lang is not None:
        df = df.filter(F.col("lang") == lang)
    if residues is not None:
        df = df.filter((source_number() % 5).isin(residues))
    if held is not None:
        apart = F.col("doc_id") % HELD_EVERY == HELD_REST
        df = df.filter(apart if held else ~apart)
    return df.select("doc_id", "text")


def benchmark(spark: SparkSession, sf_dir: str, odd: bool) -> DataFrame:
    """TEST (odd items) or DEV (even items)."""
    df = load(spark, sf_dir, "benchmark").filter(F.col("item_id") % 2 == int(odd))
    return df.select(F.col("item_id").alias("doc_id"), "text")


def conversations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """CONV: every turn is a document of its own."""
    df = load(spark, sf_dir, "conversations")
    return df.select((F.col("conv_id") * TURNS_MOST + F.col("turn")).alias("doc_id"), "text")


def page_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages as text: scripts, styles and tags go, the common entities are decoded."""
    df = load(spark, sf_dir, "pages")
    text = F.regexp_replace("html", r"(?is)<(script|style)[^>]*>.*?</\1>", " ")
    text = F.regexp_replace(text, r"(?s)<[^>]*>", " ")
    for entity, plain in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&nbsp;", " "), ("&amp;", "&")):
        text = F.replace(text, F.lit(entity), F.lit(plain))
    return df.select(F.col("page_id").alias("doc_id"), text.alias("text"))
