"""Global stream positions without a global sort.

A document's place in the stream is the total of all documents before it: documents are dealt into buckets that cut
the range of ids evenly, bucket totals are added up (a row for each bucket), then documents inside their bucket. The
number of buckets is fixed, whether ids are dense or spread over all 64 bits. :func:`placed` gives every document its
place before n-grams are made, so that what travels is the text and never the n-grams.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from freqstream.sources import scratch

from . import corpus

#: Buckets that the range of ids is cut into.
BUCKETS = 4096


def lengths(totals: DataFrame, by: list[str]) -> DataFrame:
    """``(*by, total)``: a row for each stream."""
    return totals.groupBy(*by).agg(F.sum("total").alias("total"))


def offsets(totals: DataFrame, buckets: int = BUCKETS) -> DataFrame:
    """``(n, doc_id, before)`` from ``totals(n, doc_id, total)``."""
    # As doubles: steady in the id, and wide enough for any two ids.
    ends = totals.agg(F.min("doc_id").cast("double").alias("_lo"), F.max("doc_id").cast("double").alias("_hi"))
    step = F.floor((F.col("doc_id").cast("double") - F.col("_lo")) / F.greatest(F.lit(1.0), F.ceil((F.col("_hi") - F.col("_lo") + 1) / buckets)))
    dealt = totals.crossJoin(F.broadcast(ends)).withColumn("_bucket", step).drop("_lo", "_hi")
    sums = dealt.groupBy("n", "_bucket").agg(F.sum("total").alias("_sum"))
    earlier = Window.partitionBy("n").orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    bases = sums.select("n", "_bucket", F.coalesce(F.sum("_sum").over(earlier), F.lit(0)).alias("_base"))
    inside = Window.partitionBy("n", "_bucket").orderBy("doc_id").rowsBetween(Window.unboundedPreceding, -1)
    return dealt.withColumn("_in", F.coalesce(F.sum("total").over(inside), F.lit(0))).join(F.broadcast(bases), ["n", "_bucket"]).select("n", "doc_id", (F.col("_in") + F.col("_base")).alias("before"))


def placed(docs: DataFrame, orders: list[int], pooled: bool = False) -> DataFrame:
    """``(n, ngram, pos, length)``: the n-grams of ``docs(doc_id, text)`` with their place from 0 and the stream's length.

    Streams of one order each, ordered by document, then place; ``pooled`` makes all orders one stream, ordered by
    document, place, then order. Ids must be unique.
    """
    totals = scratch.written(corpus.gram_totals(docs, orders), "totals")
    if pooled:
        one = totals.groupBy("doc_id").agg(F.sum("total").alias("total")).withColumn("n", F.lit(0))
        where = offsets(one).select("doc_id", F.create_map("n", "before").alias("_before"))
        sizes = totals.groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct("n", "total"))).alias("_totals"))
        held = docs.join(where.join(sizes, "doc_id"), "doc_id")
        each = corpus.ngrams(held, orders, ["_before", "_totals"])
        # What comes first in the document: of every order the places before this one, and this place of lower orders.
        ahead = sum((F.least(F.col("_totals")[F.lit(m)], F.col("at") + F.when(F.lit(m) < F.col("n"), 1).otherwise(0)) for m in orders), F.lit(0).cast("long"))
        whole = totals.agg(F.sum("total").alias("length"))
        return each.withColumn("pos", F.col("_before")[F.lit(0)] + ahead).crossJoin(F.broadcast(whole)).select("n", "ngram", "pos", "length")
    where = offsets(totals).groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct("n", "before"))).alias("_before"))
    each = corpus.ngrams(docs.join(where, "doc_id"), orders, ["_before"])
    whole = lengths(totals, ["n"]).withColumnRenamed("total", "length")
    return each.withColumn("pos", F.col("_before")[F.col("n")] + F.col("at")).join(F.broadcast(whole), "n").select("n", "ngram", "pos", "length")


def assign(stream: DataFrame, buckets: int = BUCKETS) -> DataFrame:
    """``stream(n, ngram, doc_id, at)`` with ``pos`` (from 0) and ``length``, for item streams that are no documents."""
    totals = scratch.written(stream.groupBy("n", "doc_id").agg(F.count(F.lit(1)).alias("total")), "totals")
    whole = lengths(totals, ["n"]).withColumnRenamed("total", "length")
    found = stream.join(offsets(totals, buckets), ["n", "doc_id"]).join(F.broadcast(whole), "n")
    return found.withColumn("pos", F.col("before") + F.col("at")).drop("before")
