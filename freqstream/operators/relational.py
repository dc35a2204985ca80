"""Joins, ranks and set operations around the counting methods."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from freqstream.sources import scratch

#: Numbers up to which a side is broadcast, after a count: 16 MB.
BROADCAST_MOST = 2_000_000
#: Bits of a screen in each row that is broadcast, and in all: 8 MB.
SLOT_BITS, SCREEN_BITS = 1 << 16, 1 << 26


#: Bits of a row's place inside its partition in ``monotonically_increasing_id``.
PLACE_BITS = 33


def sorted_parts(df: DataFrame, by: list[Column | str], name: str) -> DataFrame:
    """``df`` written in ranges of ``by``, with ``_part`` (ascending with the order) and ``_at``, the place inside it.

    Ranges follow the data's quantiles, so neither a hot value nor odd keys gather rows in one task.
    """
    dealt = df.repartitionByRange(*by).sortWithinPartitions(*by).withColumn("_id", F.monotonically_increasing_id())
    kept = scratch.written(dealt, name)
    return kept.withColumn("_part", F.shiftright("_id", PLACE_BITS).cast("int")).withColumn("_at", F.col("_id").bitwiseAND((1 << PLACE_BITS) - 1)).drop("_id")


def numbered(df: DataFrame, keys: list[str], by: list[Column | str], out: str) -> DataFrame:
    """``df`` with its place from 0 in the order ``by`` inside ``keys``.

    Rows are sorted by ranges; a row for each key and range is added up, and only those are broadcast.
    """
    parts = sorted_parts(df, [*keys, *by], "numbered")
    sizes = parts.groupBy(*keys, "_part").agg(F.count(F.lit(1)).alias("_n"), F.min("_at").alias("_first"))
    before = Window.partitionBy(*keys).orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    bases = sizes.select(*(F.col(k).alias(f"_k{i}") for i, k in enumerate(keys)), F.col("_part").alias("_p"), (F.coalesce(F.sum("_n").over(before), F.lit(0)) - F.col("_first")).alias("_base"))
    same = reduce(lambda a, b: a & b, (F.col(k).eqNullSafe(F.col(f"_k{i}")) for i, k in enumerate(keys)), F.col("_part") == F.col("_p"))
    return parts.join(F.broadcast(bases), same).select(*df.columns, (F.col("_at") + F.col("_base")).alias(out))


def ranked(counts: DataFrame, keys: list[str], out: str = "rank", most: DataFrame | None = None) -> DataFrame:
    """Rank from 1 by (frequency down, n-gram up) inside ``keys`` without sorting a list in one task.

    With ``most(*keys, _most)`` only ranks up to ``_most`` are wanted: rows rarer than the frequency found there are
    left out before the sort. Frequencies are added up first, so the cut costs a row for each different one.
    """
    if most is not None:
        sizes = counts.groupBy(*keys, "freq").agg(F.count(F.lit(1)).alias("_n"))
        above = Window.partitionBy(*keys).orderBy(F.desc("freq")).rowsBetween(Window.unboundedPreceding, -1)
        wanted = sizes.withColumn("_above", F.coalesce(F.sum("_n").over(above), F.lit(0))).join(F.broadcast(most), keys).filter("_above < _most")
        least = wanted.groupBy(*keys).agg(F.min("freq").alias("_least"))
        counts = counts.join(F.broadcast(least), keys).filter("freq >= _least").drop("_least")
    return numbered(counts, keys, [F.desc("freq"), "ngram"], out).withColumn(out, F.col(out) + 1)


def screen_of(asked: DataFrame) -> tuple[int, DataFrame] | None:
    """The bits that :func:`screened` looks at: a number of slots, and ``(_s, _bits)`` with a row of words for each, written.

    They are set on the executors, about eight bits or more for each n-gram of ``asked(n, ngram)`` up to ``SCREEN_BITS`` in
    all. None if more than half of those would be asked for.
    """
    count = asked.count()
    if count > SCREEN_BITS // 2:
        return None
    slots = max(1, min(SCREEN_BITS, 1 << (8 * count).bit_length()) // SLOT_BITS)
    words = SLOT_BITS // 64
    place = asked.select(F.pmod(F.xxhash64("n", "ngram"), F.lit(slots * SLOT_BITS)).alias("_place"))
    one = place.select(F.expr("shiftright(_place, 6)").alias("_word"), F.expr("shiftleft(1L, cast(_place & 63 AS INT))").alias("_held"))
    none = asked.sparkSession.range(slots * words).select(F.col("id").alias("_word"), F.lit(0).cast("long").alias("_held"))
    held = one.unionByName(none).groupBy("_word").agg(F.bit_or("_held").alias("_held"))
    rows = held.groupBy(F.expr(f"cast(_word div {words} AS INT)").alias("_s")).agg(F.array_sort(F.collect_list(F.struct("_word", "_held"))).alias("_bits"))
    return slots, scratch.written(rows.select("_s", F.col("_bits._held").alias("_bits")), "screen")


def screened(df: DataFrame, asked: DataFrame, screen: tuple[int, DataFrame] | None = None) -> DataFrame:
    """``df(n, ngram, ...)`` without most rows whose n-gram is not in ``asked(n, ngram)``, before any shuffle.

    A bit for each n-gram goes to the executors, in few wide rows, so that the driver never holds a table of the n-grams;
    ``screen`` gives :func:`screen_of` ``asked`` where it serves more than once. Where that is none, a join decides. Others
    may stay, about one in eight at most up to ``SCREEN_BITS / 8`` n-grams, so that a join on the n-gram must follow.
    """
    screen = screen or screen_of(asked)
    key = F.xxhash64("n", "ngram")
    if screen is None:
        return df.withColumn("_asked", key).join(asked.select(key.alias("_asked")).distinct(), "_asked", "left_semi").drop("_asked")
    slots, bits = screen
    place = F.pmod(key, F.lit(slots * SLOT_BITS))
    held = df.withColumn("_place", place).withColumn("_slot", F.expr(f"cast(_place div {SLOT_BITS} AS INT)"))
    hit = F.expr(f"shiftright(_bits[cast(shiftright(_place, 6) % {SLOT_BITS // 64} AS INT)], cast(_place & 63 AS INT)) & 1") == 1
    return held.join(F.broadcast(bits), (F.col("_slot") == F.col("_s")) & hit, "left_semi").drop("_place", "_slot")


def top_k(df: DataFrame, k: int, by: list[Column], group: list[str] | None = None) -> DataFrame:
    """The first ``k`` rows, of the table or of every group."""
    if not group:
        return df.orderBy(*by).limit(k)
    return df.withColumn("_rank", F.row_number().over(Window.partitionBy(*group).orderBy(*by))).filter(F.col("_rank") <= k).drop("_rank")


def asof(left: DataFrame, right: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """``left`` with the last ``value`` of ``right`` at or before ``at`` of the same key: one shuffle, one ordered pass."""
    both = left.select(*left.columns, F.lit(None).cast(dict(right.dtypes)[value]).alias(value), F.lit(1).alias("_side")).unionByName(right.select(key, at, value, F.lit(0).alias("_side")), allowMissingColumns=True)
    seen = Window.partitionBy(key).orderBy(at, "_side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last(value, ignorenulls=True).over(seen)).filter("_side = 1").drop("_side")


def within(left: DataFrame, right: DataFrame, key: str, at: str, seconds: int) -> DataFrame:
    """Pairs of one key with ``right`` up to ``seconds`` after ``left``, found by joining on time buckets.

    The right side of every pair lies in the left one's bucket or the next, so no key's rows are all paired.
    """
    second = lambda c: F.unix_timestamp(F.col(c).cast("timestamp"))
    a = left.select(*(F.col(c).alias(f"l_{c}") for c in left.columns), F.explode(F.array(F.floor(second(at) / seconds), F.floor(second(at) / seconds) + 1)).alias("_bucket"))
    b = right.select(*(F.col(c).alias(f"r_{c}") for c in right.columns), F.floor(second(at) / seconds).alias("_bucket"))
    apart = second(f"r_{at}") - second(f"l_{at}")
    return a.join(b, (F.col(f"l_{key}") == F.col(f"r_{key}")) & (a["_bucket"] == b["_bucket"])).filter(apart.between(0, seconds)).drop("_bucket")


def counts_by(df: DataFrame, keys: list[str], mode: str, aggs: list[Column]) -> DataFrame:
    """Aggregates over ``keys`` by ``cube``, ``rollup`` or ``sets`` (every single key and the total)."""
    if mode == "cube":
        return df.cube(*keys).agg(*aggs)
    if mode == "rollup":
        return df.rollup(*keys).agg(*aggs)
    if mode == "sets":
        return df.groupingSets([[F.col(k)] for k in keys] + [[]], *keys).agg(*aggs)
    raise ValueError(f"unknown mode {mode}")


def vocabulary(a: DataFrame, b: DataFrame, op: str) -> DataFrame:
    """Set operation on the n-grams of two count sets."""
    left, right = a.select("n", "ngram"), b.select("n", "ngram")
    found = {"union": lambda: left.union(right).distinct(), "intersect": lambda: left.intersect(right), "except": lambda: left.exceptAll(right)}
    return found[op]()


def distinct_ngrams(stream: DataFrame, approximate: bool = False) -> DataFrame:
    """``(n, distinct)``: exact, or by a sketch of constant size."""
    count = F.approx_count_distinct("ngram") if approximate else F.count_distinct("ngram")
    return stream.groupBy("n").agg(count.alias("distinct"))
