"""Readers and writers of text, JSON and count files, and file streams."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from freqstream.operators import relational

COUNTS = "n int, ngram string, freq bigint, delta bigint"


def read_text(spark: SparkSession, path: str) -> DataFrame:
    """``(doc_id, text)`` of text files, a document a file, numbered from 0 in the order of their names."""
    found = spark.read.text(path, wholetext=True).select(F.input_file_name().alias("_name"), F.col("value").alias("text"))
    # Names alone are sorted; an order of all files needs one group.
    names = relational.numbered(found.select("_name", F.lit(0).alias("_all")), ["_all"], ["_name"], "doc_id")
    return found.join(names, "_name").select("doc_id", "text")


def read_json(spark: SparkSession, path: str, schema: str = "doc_id bigint, text string, lang string, source string") -> DataFrame:
    return spark.read.schema(schema).json(path)


def read_counts(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """A count set: Parquet, or tab-separated (also gzipped)."""
    if fmt == "parquet":
        return spark.read.parquet(path).select("n", "ngram", "freq", "delta")
    return spark.read.schema(COUNTS).option("sep", "\t").option("quote", "").csv(path)


def write_counts(counts: DataFrame, path: str, fmt: str = "parquet", mode: str = "errorifexists") -> None:
    """Write a count set: Parquet split by order and sorted inside a file, or gzipped tab-separated text."""
    whole = counts if "delta" in counts.columns else counts.withColumn("delta", F.lit(0).cast("long"))
    whole = whole.select("n", "ngram", "freq", "delta")
    if fmt == "parquet":
        whole.repartition("n", F.pmod(F.xxhash64("ngram"), F.lit(16))).sortWithinPartitions("n", "ngram").write.mode(mode).partitionBy("n").parquet(path)
    elif fmt == "tsv.gz":
        whole.write.mode(mode).option("sep", "\t").option("quote", "").option("compression", "gzip").csv(path)
    else:
        raise ValueError(f"unknown format {fmt}")


def publish(spark: SparkSession, models: dict[str, DataFrame]) -> None:
    """Counts and models as views under their names, for SQL."""
    for name, model in models.items():
        model.createOrReplaceTempView(name)


def stream(spark: SparkSession, sf_dir: str, name: str, max_files: int = 1) -> DataFrame:
    """A table as a file stream with the schema of what is there now."""
    path = f"{sf_dir}/{name}.parquet"
    schema = spark.read.parquet(path).schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", max_files).parquet(path)


def foreach_batch(df: DataFrame, fn: Callable[[DataFrame, int], None], checkpoint: str) -> StreamingQuery:
    """Feed every micro-batch of what is available now to ``fn``, which must be idempotent by batch id."""
    return df.writeStream.foreachBatch(fn).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
