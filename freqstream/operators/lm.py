"""Language-model scores from counts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import corpus


def split_gram(counts: DataFrame) -> DataFrame:
    """With ``context`` (all words but the last) and ``word``."""
    return counts.withColumn("context", F.expr("CASE WHEN n > 1 THEN substring_index(ngram, ' ', n - 1) ELSE '' END")).withColumn("word", F.substring_index("ngram", " ", -1))


def relfreq(counts: DataFrame, n: int, denominator: str = "prefix", clip: bool = False) -> DataFrame:
    """``(context, word, p)``: an n-gram's count over its context's.

    ``prefix`` divides by the context's own count; a context that is not in the counts gives a null. ``sum`` divides
    by the added counts of its continuations, which leaves out line ends. With approximate counts the first may exceed 1;
    ``clip`` cuts it there.
    """
    top = split_gram(counts.filter(F.col("n") == n))
    if denominator == "sum" or n == 1:
        totals = top.groupBy("context").agg(F.sum("freq").alias("_below"))
    else:
        totals = counts.filter(F.col("n") == n - 1).select(F.col("ngram").alias("context"), F.col("freq").alias("_below"))
    p = F.col("freq") / F.col("_below")
    return top.join(totals, "context", "left").select("context", "word", (F.least(p, F.lit(1.0)) if clip else p).alias("p"))


def largest(counts: DataFrame, order: int, z: str) -> DataFrame:
    """One row ``(_z1, ..., _zN)``: the largest count of all orders in use, or of each (1 where an order has none)."""
    if z not in ("global", "per_order"):
        raise ValueError(f"unknown scale {z}")
    of = lambda k: F.max("freq") if z == "global" else F.max(F.when(F.col("n") == k, F.col("freq")))
    return counts.filter(F.col("n") <= order).agg(*(F.coalesce(of(k), F.lit(1)).alias(f"_z{k}") for k in range(1, order + 1)))


def suffixes(tokens: DataFrame, order: int) -> DataFrame:
    """``(sent_id, at, n, ngram)``: for every word of ``tokens(sent_id, words)`` the runs of up to ``order`` words that end there."""
    each = tokens.select("sent_id", "words", F.posexplode("words").alias("at", "_w")).drop("_w")
    runs = F.transform(F.sequence(F.lit(1), F.least(F.lit(order), F.col("at") + 1)), lambda j: F.struct(j.alias("n"), F.array_join(F.slice("words", F.col("at") + 2 - j, j), " ").alias("ngram")))
    return each.select("sent_id", "at", F.explode(runs).alias("_s")).select("sent_id", "at", "_s.n", "_s.ngram")


def stream_feature(tokens: DataFrame, counts: DataFrame, order: int, backoff: float = 0.5, z: str = "global", zero: str = "stop", oov: float = 1.0, scale: DataFrame | None = None) -> DataFrame:
    """``(sent_id, at, matched, score)``: the backed-off log-count of every word in its history.

    The score begins with the last word's ``log(C / Z)``; each longer run that is found multiplies what there is by
    ``backoff`` and adds its own. It ends at the first run with no count: ``stop`` keeps the score there, ``halve``
    goes on multiplying for the runs that are missing, ``floor`` lets them count ``oov``. An unseen word scores
    ``log(oov / Z)``. All terms are at most 0, so under ``stop`` an unseen longer run can rank above a rare seen one.

    Level by level: after its first miss a place asks with a key of its own that no count has, so that it drops out of
    the higher orders without meeting others. ``scale`` gives :func:`largest` where ``counts`` is only a part of a model.
    """
    if zero not in ("stop", "halve", "floor"):
        raise ValueError(f"unknown zero policy {zero}")
    used = counts.filter(F.col("n") <= order).select("n", "ngram", "freq")
    runs = F.transform(F.sequence(F.lit(1), F.least(F.lit(order), F.col("at") + 1)), lambda j: F.array_join(F.slice("words", F.col("at") + 2 - j, j), " "))
    place = tokens.select("sent_id", "words", F.posexplode("words").alias("at", "_w")).select("sent_id", "at", runs.alias("_r"))
    for k in range(1, order + 1):
        run = F.get("_r", F.lit(k - 1))
        alone = F.concat_ws(" ", F.lit(""), "sent_id", "at")
        asked = F.coalesce(run if k == 1 else F.when(F.col(f"_f{k - 1}").isNotNull(), run), alone)
        level = used.filter(F.col("n") == k).select(F.col("ngram").alias("_key"), F.col("freq").alias(f"_f{k}"))
        place = place.withColumn("_key", asked).join(level, "_key", "left").drop("_key")
    place = place.crossJoin(F.broadcast(largest(used, order, z) if scale is None else scale))
    matched = sum((F.col(f"_f{k}").isNotNull().cast("int") for k in range(1, order + 1)), F.lit(0))
    place = place.select("*", matched.alias("matched"), F.size("_r").alias("_size"))
    shrink = lambda steps: F.pow(F.lit(backoff), steps.cast("double"))
    term = lambda k, c: F.log(c / F.col(f"_z{k}"))
    seen = sum((F.when(F.col(f"_f{k}").isNotNull(), shrink(F.col("matched") - k) * term(k, F.col(f"_f{k}"))).otherwise(0.0) for k in range(1, order + 1)), F.lit(0.0))
    score = F.when(F.col("matched") == 0, term(1, F.lit(float(oov)))).otherwise(seen)
    if zero != "stop":
        score = score * shrink(F.col("_size") - F.greatest(F.col("matched"), F.lit(1)))
    if zero == "floor":
        for k in range(2, order + 1):
            score = score + F.when(F.col(f"_f{k}").isNull() & (F.col("_size") >= k), shrink(F.col("_size") - k) * term(k, F.lit(float(oov)))).otherwise(0.0)
    return place.select("sent_id", "at", "matched", score.alias("score"))


def sentence_feature(scores: DataFrame) -> DataFrame:
    """``(sent_id, score)``: added over the places of a sentence."""
    return scores.groupBy("sent_id").agg(F.sum("score").alias("score"))


def asked_runs(tokens: DataFrame, order: int) -> DataFrame:
    """``(n, ngram)``: the different runs of up to ``order`` words in ``tokens(sent_id, words)``."""
    return suffixes(tokens, order).select("n", "ngram").distinct()


def backoff_scores(tokens: DataFrame, models: DataFrame, order: int, unk: float = -20.0) -> DataFrame:
    """``(model, sent_id, at, logp)`` by backoff models ``(model, n, ngram, logp, logbow)``, all in one join.

    A word scores by the longest run that is known, plus the weights of the longer contexts above it. A run is looked
    up once: it gives the score of its own place, and as a context the weight at the next. Words outside a model
    score its ``<unk>``, or ``unk`` where it has none, below the weights of all their contexts.
    """
    names = models.select("model").distinct()
    sizes = tokens.select("sent_id", F.size("words").alias("_size"))
    found = suffixes(tokens, order).join(models.filter(F.col("n") <= order).select("model", "n", "ngram", "logp", "logbow"), ["n", "ngram"])
    as_run = F.struct(F.col("at"), F.struct("n", "logp").alias("run"), F.lit(None).cast("struct<n:int,w:double>").alias("context"))
    as_context = F.struct((F.col("at") + 1).alias("at"), F.lit(None).cast("struct<n:int,logp:double>").alias("run"), F.struct(F.col("n").cast("int").alias("n"), F.col("logbow").alias("w")).alias("context"))
    given = F.when((F.col("n") < order) & (F.col("logbow") != 0), F.array(as_run.cast("struct<at:int,run:struct<n:int,logp:double>,context:struct<n:int,w:double>>"), as_context)).otherwise(F.array(as_run.cast("struct<at:int,run:struct<n:int,logp:double>,context:struct<n:int,w:double>>")))
    each = found.select("model", "sent_id", F.explode(given).alias("_g")).select("model", "sent_id", "_g.*")
    places = tokens.select("sent_id", F.explode(F.sequence(F.lit(0), F.size("words") - 1)).alias("at")).crossJoin(F.broadcast(names))
    nothing = places.select("model", "sent_id", "at", F.lit(None).cast("struct<n:int,logp:double>").alias("run"), F.lit(None).cast("struct<n:int,w:double>").alias("context"))
    best = each.unionByName(nothing).groupBy("model", "sent_id", "at").agg(F.max("run").alias("_b"), F.collect_list("context").alias("_c"))
    above = F.aggregate(F.filter("_c", lambda x: x["n"] >= F.coalesce(F.col("_b.n"), F.lit(0))), F.lit(0.0), lambda acc, x: acc + x["w"])
    unknown = models.filter("ngram = '<unk>'").select(F.col("model").alias("_m"), F.col("logp").alias("_unk"))
    scored = best.join(sizes, "sent_id").filter("at < _size").join(F.broadcast(unknown), F.col("model") == F.col("_m"), "left")
    return scored.select("model", "sent_id", "at", (F.coalesce("_b.logp", "_unk", F.lit(unk)) + above).alias("logp"))


def backoff_logp(tokens: DataFrame, model: DataFrame, order: int, unk: float = -20.0) -> DataFrame:
    """``(sent_id, at, logp)`` by one backoff model ``(n, ngram, logp, logbow)``; see :func:`backoff_scores`."""
    return backoff_scores(tokens, model.withColumn("model", F.lit("")), order, unk).drop("model")


def tokens(docs: DataFrame) -> DataFrame:
    """``(sent_id, words)`` of documents."""
    return corpus.sentences(docs).select("sent_id", "words")
