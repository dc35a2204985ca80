"""True counts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def counts(stream: DataFrame) -> DataFrame:
    """``(n, ngram, freq)``: partial sums before the shuffle, then one on the n-gram."""
    return stream.groupBy("n", "ngram").agg(F.count(F.lit(1)).alias("freq"))
