"""Lines, words, n-grams and other item streams.

Text contract: lower case; lines end at a newline; words are cut at blanks, tabs, carriage returns and form feeds;
punctuation stays with its word. N-grams lie inside a line. A stream has the columns ``n``, ``ngram``, ``doc_id`` and
``at``, the place in the document's stream of that order; ``(doc_id, at)`` orders it.
"""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import relational

SPACE = r"[ \t\r\f]+"
#: Numbers kept for the lines of a document; ids may go up to 2**39.
LINES_MOST = 1 << 24


def words_of(line: Column) -> Column:
    return F.filter(F.split(line, SPACE), lambda w: w != "")


def lines(docs: DataFrame) -> DataFrame:
    """``(doc_id, line_no, words)``, lines without a word included; a null text has no line."""
    cut = docs.select("doc_id", F.posexplode(F.split(F.lower("text"), "\n")).alias("line_no", "line"))
    return cut.select("doc_id", "line_no", words_of(F.col("line")).alias("words"))


def sentences(docs: DataFrame) -> DataFrame:
    """``(sent_id, doc_id, words)``: the lines with a word under one number."""
    found = lines(docs).filter(F.size("words") > 0)
    return found.select((F.col("doc_id") * LINES_MOST + F.col("line_no")).alias("sent_id"), "doc_id", "words")


def grams(words: Column, n: int) -> Column:
    """Array of the n-grams of an array of words, joined by one blank."""
    if n == 1:
        return words
    runs = F.transform(F.sequence(F.lit(0), F.size(words) - n), lambda i: F.array_join(F.slice(words, i + 1, F.lit(n)), " "))
    return F.when(F.size(words) >= n, runs).otherwise(F.array().cast("array<string>"))


def ngrams(docs: DataFrame, orders: list[int], more: list[str] | None = None) -> DataFrame:
    """``(n, ngram, doc_id, at, *more)`` of all ``orders`` from one scan. Narrow: the place comes from the document itself."""
    kept = ["doc_id", *(more or [])]
    if not orders or min(orders) < 1:
        raise ValueError("orders must be positive")
    by_line = F.transform(F.split(F.lower("text"), "\n"), words_of)
    held = docs.select(*kept, by_line.alias("_lines"))

    def all_grams(n: int) -> Column:
        return F.flatten(F.transform("_lines", lambda words: grams(words, n)))

    streams = F.array(*(F.struct(F.lit(n).alias("n"), all_grams(n).alias("grams")) for n in orders))
    each = held.select(*kept, F.explode(streams).alias("_s")) if len(orders) > 1 else held.select(*kept, streams[0].alias("_s"))
    return each.select(F.col("_s.n").alias("n"), *kept, F.posexplode("_s.grams").alias("at", "ngram")).select("n", "ngram", "doc_id", F.col("at").cast("long").alias("at"), *(more or []))


def gram_totals(docs: DataFrame, orders: list[int]) -> DataFrame:
    """``(n, doc_id, total)``: length of each document's stream, from sizes alone."""
    sizes = F.transform(F.split(F.lower("text"), "\n"), lambda line: F.size(words_of(line)))
    held = docs.filter("text is not null").select("doc_id", sizes.alias("_sizes"))
    total = lambda n: F.aggregate("_sizes", F.lit(0).cast("long"), lambda acc, s: acc + F.greatest(F.lit(0), s - n + 1))
    return held.select("doc_id", F.explode(F.array(*(F.struct(F.lit(n).alias("n"), total(n).alias("total")) for n in orders))).alias("_t")).select("_t.n", "doc_id", "_t.total")


def skip_ngrams(docs: DataFrame, n: int, skip: int) -> DataFrame:
    """N-grams that may pass over up to ``skip`` words in all, in any of their gaps. Narrow.

    Ordered by line, then by the first word's place, then by the places of the others.
    """
    if n < 1 or skip < 0:
        raise ValueError("n must be positive and skip not negative")
    shapes = [(0, *rest) for rest in combinations(range(1, n + skip), n - 1)]

    def from_place(words: Column, i: Column) -> Column:
        fits = [F.when(F.size(words) > i + shape[-1], F.array_join(F.array(*(F.get(words, i + k) for k in shape)), " ")) for shape in shapes]
        return F.filter(F.array(*fits), lambda g: g.isNotNull())

    def of_line(words: Column) -> Column:
        runs = F.flatten(F.transform(F.sequence(F.lit(0), F.size(words) - 1), lambda i: from_place(words, i)))
        return F.when(F.size(words) > 0, runs).otherwise(F.array().cast("array<string>"))

    by_line = F.transform(F.split(F.lower("text"), "\n"), words_of)
    each = F.flatten(F.transform(by_line, of_line))
    return docs.select(F.lit(n).alias("n"), "doc_id", F.posexplode(each).alias("at", "ngram")).select("n", "ngram", "doc_id", F.col("at").cast("long").alias("at"))


def class_ngrams(docs: DataFrame, classes: DataFrame, n: int) -> DataFrame:
    """N-grams over word classes: ``classes(word, class)`` replaces words; others keep their own name."""
    each = lines(docs).select("doc_id", "line_no", F.posexplode("words").alias("_k", "word"))
    named = each.join(classes.select("word", F.col("class").alias("_class")), "word", "left")
    whole = named.groupBy("doc_id", "line_no").agg(F.array_sort(F.collect_list(F.struct("_k", F.coalesce("_class", "word").alias("w")))).alias("_w"))
    runs = whole.select("doc_id", "line_no", F.posexplode(grams(F.transform("_w", lambda x: x["w"]), n)).alias("_k", "ngram"))
    place = F.row_number().over(Window.partitionBy("doc_id").orderBy("line_no", "_k")) - 1
    return runs.select(F.lit(n).alias("n"), "ngram", "doc_id", place.cast("long").alias("at"))


def items(df: DataFrame, key: Column, major: str, minor: str, n: int = 1) -> DataFrame:
    """Any table as a stream: ``key`` as the item, ordered by ``major``, then ``minor`` inside it."""
    place = F.row_number().over(Window.partitionBy(major).orderBy(minor, key)) - 1
    return df.select(F.lit(n).alias("n"), key.cast("string").alias("ngram"), F.col(major).cast("long").alias("doc_id"), place.cast("long").alias("at"))


def pairs(df: DataFrame, basket: str, item: str) -> DataFrame:
    """Associations: the unordered pairs of different items of a basket, as a stream ordered by basket, then pair.

    The pairs are the stream's items, so a basket gives as many as it has pairs; baskets must be small.
    """
    held = df.groupBy(basket).agg(F.array_sort(F.collect_set(item)).alias("_items"))
    each = F.flatten(F.transform("_items", lambda a: F.transform(F.filter("_items", lambda b: b > a), lambda b: F.concat_ws(" ", a, b))))
    return held.select(F.lit(2).alias("n"), F.col(basket).cast("long").alias("doc_id"), F.posexplode(each).alias("at", "ngram")).select("n", "ngram", "doc_id", F.col("at").cast("long").alias("at"))


#: Events of one cell while n-grams are made.
CELL = 8192


def event_ngrams(events: DataFrame, n: int) -> DataFrame:
    """N-grams of event types in each user's order of time; the user is the document.

    Events are numbered in ranges of (user, time), then cut into cells of consecutive numbers that overlap by the
    n-gram's length, so that a hot user is spread over many tasks.
    """
    held = relational.numbered(events.select("user_id", "ts", "event_id", "event_type").withColumn("_all", F.lit(0)), ["_all"], ["user_id", "ts", "event_id"], "_no")
    firsts = held.groupBy("user_id").agg(F.min("_no").alias("_first"))
    cell = F.floor(F.col("_no") / CELL)
    # The first rows of a cell belong to the one before, too.
    cells = F.when((F.col("_no") % CELL < n - 1) & (cell > 0), F.array(cell, cell - 1)).otherwise(F.array(cell))
    order = Window.partitionBy("_cell").orderBy("_no")
    ahead = [F.lead(F.struct("user_id", "event_type"), k).over(order).alias(f"_e{k}") for k in range(1, n)]
    run = held.withColumn("_cell", F.explode(cells)).select("*", *ahead).filter(F.floor(F.col("_no") / CELL) == F.col("_cell"))
    for k in range(1, n):
        run = run.filter(F.col(f"_e{k}.user_id").eqNullSafe(F.col("user_id")) & F.col(f"_e{k}").isNotNull())
    gram = F.concat_ws(" ", "event_type", *(F.col(f"_e{k}.event_type") for k in range(1, n)))
    return run.select("user_id", "_no", gram.alias("ngram")).join(firsts, "user_id").select(F.lit(n).alias("n"), "ngram", F.col("user_id").alias("doc_id"), (F.col("_no") - F.col("_first")).alias("at"))
