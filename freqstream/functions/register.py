"""SQL functions."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from freqstream.operators.lossy import Counter


class NgramStream:
    """Table function: the n-grams of a text under the text contract, with their place."""

    def eval(self, text: str | None, n: int) -> Iterator[tuple[int, str]]:
        at = 0
        for line in (text or "").lower().split("\n"):
            words = [w for w in line.replace("\t", " ").replace("\r", " ").replace("\f", " ").split(" ") if w]
            for i in range(len(words) - n + 1):
                yield at, " ".join(words[i : i + n])
                at += 1


def lossy_count(items: pd.Series, width: pd.Series) -> str:
    """Grouped aggregate: the live tuples of a group's items, in the order given, as JSON of item to [freq, delta]."""
    counter = Counter(int(width.iloc[0])) if len(width) else Counter(1)
    for item in items:
        counter.add(item)
    return pd.Series({str(k): v for k, v in counter.table.items()}).sort_index().to_json()


def register(spark: SparkSession) -> None:
    """``ngrams(words, n)``, ``backoff_score(logs)``, ``lossy_count(item, width)`` and ``ngram_stream(text, n)``."""
    spark.sql("""CREATE OR REPLACE TEMPORARY FUNCTION ngrams(words ARRAY<STRING>, n INT) RETURNS ARRAY<STRING>
        RETURN CASE WHEN size(words) >= n AND n > 0 THEN transform(sequence(0, size(words) - n), i -> array_join(slice(words, i + 1, n), ' ')) ELSE array() END""")
    spark.sql("""CREATE OR REPLACE TEMPORARY FUNCTION backoff_score(logs ARRAY<DOUBLE>) RETURNS DOUBLE
        RETURN aggregate(logs, CAST(0 AS DOUBLE), (acc, x) -> acc / 2 + x)""")
    spark.udf.register("lossy_count", F.pandas_udf(lossy_count, "string", F.PandasUDFType.GROUPED_AGG))
    spark.udtf.register("ngram_stream", F.udtf(NgramStream, returnType="at bigint, ngram string"))
