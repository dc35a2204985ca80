"""Accuracy and cost measures."""

from __future__ import annotations

import math
import zlib
from collections import Counter
from collections.abc import Iterator
from functools import reduce

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from freqstream.sources import scratch

from . import corpus, relational


# Stream counts against true counts ------------------------------------------------------------------------------------


def sizes(counts: DataFrame, keys: list[str]) -> DataFrame:
    """``(*keys, produced)``: model size."""
    return counts.groupBy(*keys).agg(F.count(F.lit(1)).alias("produced"))


def compare(stream: DataFrame, true: DataFrame, ks: DataFrame, keys: list[str], scope: str = "list") -> DataFrame:
    """``(*keys, k, overlap, accuracy, rho, mse)`` of the top ``k`` lists for every ``k`` of ``ks(*keys, k)``.

    Both lists are ordered by (count down, n-gram up). ``scope="list"`` takes rank differences in the two lists while
    the formula's size is the overlap, and so may fall below -1; ``scope="overlap"`` ranks the common items alone.
    Ranks are made once, whatever the number of ``k``. Fewer than two common items have no rho, none has no error.
    """
    if scope not in ("list", "overlap"):
        raise ValueError(f"unknown rank scope {scope}")
    mine = relational.ranked(stream.select(*keys, "ngram", "freq"), keys, "rank_s")
    most = ks.groupBy("n").agg(F.max("k").alias("_most"))
    theirs = relational.ranked(true.select("n", "ngram", "freq"), ["n"], "rank_t", most).withColumnRenamed("freq", "true")
    distinct = true.groupBy("n").agg(F.count(F.lit(1)).alias("_distinct"))
    both = mine.join(theirs, ["n", "ngram"]).join(F.broadcast(ks), keys).filter(F.greatest("rank_s", "rank_t") <= F.col("k"))
    if scope == "overlap":
        both = both.withColumnsRenamed({"rank_s": "_rs", "rank_t": "_rt"})
        for old, new in (("_rs", "rank_s"), ("_rt", "rank_t")):
            both = relational.numbered(both, [*keys, "k"], [old], new)
    d = (F.col("rank_s") - F.col("rank_t")).cast("double")
    found = both.groupBy(*keys, "k").agg(F.count(F.lit(1)).alias("overlap"), F.sum(d * d).alias("_d2"), F.avg(F.pow((F.col("true") - F.col("freq")).cast("double"), 2)).alias("mse"))
    whole = ks.join(found, [*keys, "k"], "left").join(F.broadcast(distinct), "n").fillna(0, ["overlap"])
    m = F.col("overlap").cast("double")
    rho = F.when(m >= 2, 1 - 6 * F.col("_d2") / (m * (m * m - 1)))
    return whole.select(*keys, "k", "overlap", (m / F.least("k", "_distinct")).alias("accuracy"), rho.alias("rho"), "mse")


def recall(test: DataFrame, counts: DataFrame, settings: DataFrame, by: str = "token") -> DataFrame:
    """``(*settings, total, found, recall)``: share of the test stream's n-grams in the count set, by occurrence or by type.

    ``settings`` lists the columns that tell models apart, ``n`` among them, so that one that finds nothing is listed
    with 0. Test occurrences are added up first.
    """
    keys = settings.columns
    seen = test.groupBy("n", "ngram").agg(F.count(F.lit(1)).alias("_occ")).withColumn("_occ", F.col("_occ") if by == "token" else F.lit(1).cast("long"))
    totals = seen.groupBy("n").agg(F.sum("_occ").alias("total"))
    found = counts.select(*keys, "ngram").join(seen, ["n", "ngram"]).groupBy(*keys).agg(F.sum("_occ").alias("found"))
    return recall_of(settings, found, totals)


def recall_of(settings: DataFrame, found: DataFrame, totals: DataFrame) -> DataFrame:
    """:func:`recall` from ``found(*settings, found)`` and ``totals(n, total)``, already added up."""
    keys = settings.columns
    return settings.join(found, keys, "left").join(totals, "n").select(*keys, "total", F.coalesce("found", F.lit(0)).alias("found"), (F.coalesce("found", F.lit(0)) / F.col("total")).alias("recall"))


#: Text of one part of a count file before it is compressed.
PART_BYTES = 32 << 20


def packed(lines: DataFrame) -> DataFrame:
    """``(_key, _bytes)``: compressed sizes of the runs of one key in ``lines(_key, _line)``, in the order they lie in. Narrow."""

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        current, packer, total = None, None, 0
        for part in parts:
            for key, lines in part.groupby("_key", sort=False, dropna=False)["_line"]:
                if key != current:
                    if packer is not None:
                        yield pd.DataFrame({"_key": [current], "_bytes": [total + len(packer.flush())]})
                    current, packer, total = key, zlib.compressobj(9, zlib.DEFLATED, 31), 0
                total += len(packer.compress("".join(lines).encode()))
        if packer is not None:
            yield pd.DataFrame({"_key": [current], "_bytes": [total + len(packer.flush())]})

    return lines.mapInPandas(run, "_key string, _bytes long")


def gzip_bytes(counts: DataFrame, keys: list[str], columns: list[str] | None = None) -> DataFrame:
    """``(*keys, gzip_bytes)``: size of the sorted, compressed count files, made in parts and never held whole.

    A line holds ``columns`` (n-gram and count, if not given). Parts are ranges of about ``PART_BYTES`` of the sorted
    lines, so that a frequent beginning does not make one part larger than others.
    """
    columns = columns or ["ngram", "freq"]
    line = F.concat(F.concat_ws("\t", *(F.col(c).cast("string") for c in columns)), F.lit("\n"))
    named = scratch.written(counts.select(F.to_json(F.struct(*keys)).alias("_key"), line.alias("_line")), "lines")
    size = named.agg(F.sum(F.octet_length("_line"))).head()[0] or 0
    sizes = packed(named.repartitionByRange(max(1, -(-size // PART_BYTES)), "_key", "_line").sortWithinPartitions("_key", "_line"))
    types = dict(counts.dtypes)
    schema = ", ".join(f"{k} {types[k]}" for k in keys)
    return sizes.select(F.from_json("_key", schema).alias("_k"), "_bytes").select("_k.*", "_bytes").groupBy(*keys).agg(F.sum("_bytes").alias("gzip_bytes"))


def words(docs: DataFrame) -> DataFrame:
    """One row ``(words)``."""
    return corpus.lines(docs).agg(F.sum(F.size("words").cast("long")).alias("words"))


def space_bound(trace: DataFrame, lengths: DataFrame) -> DataFrame:
    """``(n, width, length, peak, bound)``: the most tuples alive at once, and the published bound (1/eps) log(eps N).

    ``trace`` is a space trace, ``lengths(n, length, width)`` a row for each stream. The bound holds up to a constant.
    """
    peak = trace.groupBy("n").agg(F.max("live_before").alias("peak"))
    bound = F.col("width") * F.greatest(F.lit(1.0), F.log(F.col("length") / F.col("width")))
    return peak.join(F.broadcast(lengths), "n").select("n", "width", "length", "peak", bound.alias("bound"))


def memory_model(trace: DataFrame, model: DataFrame, row_bytes: int = 64) -> DataFrame:
    """``(n, peak_tuples, model_rows, bytes)``: the most tuples alive at once and the kept model, at ``row_bytes`` plus text."""
    peak = trace.groupBy("n").agg(F.max("live_before").alias("peak_tuples"))
    kept = model.groupBy("n").agg(F.count(F.lit(1)).alias("model_rows"), F.sum(F.octet_length("ngram") + row_bytes).alias("_model"), F.avg(F.octet_length("ngram") + row_bytes).alias("_row"))
    return peak.join(kept, "n").select("n", "peak_tuples", "model_rows", (F.col("_model") + F.col("peak_tuples") * F.col("_row")).cast("long").alias("bytes"))


def savings(table: DataFrame, keys: list[str], size: str, value: str, base: Column) -> DataFrame:
    """``(*keys, setting columns, size_ratio, loss)`` against the row of each key where ``base`` holds."""
    reference = table.filter(base).select(*keys, F.col(size).alias("_size"), F.col(value).alias("_value"))
    return table.join(F.broadcast(reference), keys).withColumn("size_ratio", F.col("_size") / F.col(size)).withColumn("loss", F.col("_value") - F.col(value)).drop("_size", "_value")


def perplexity(lm: DataFrame, test: DataFrame, oov: str = "skip") -> DataFrame:
    """``(ppl, scored, oov)`` of a unigram model ``lm(ngram, logp)`` on the test stream; ``unk`` scores unseen words by ``<unk>``."""
    seen = test.filter("n = 1").groupBy("ngram").agg(F.count(F.lit(1)).alias("_occ"))
    known = seen.join(lm.select("ngram", "logp"), "ngram", "left")
    if oov == "unk":
        unk = lm.filter("ngram = '<unk>'").select(F.col("logp").alias("_unk"))
        known = known.crossJoin(F.broadcast(unk)).withColumn("_p", F.coalesce("logp", "_unk"))
    else:
        known = known.withColumn("_p", F.col("logp"))
    scored = F.sum(F.when(F.col("_p").isNotNull(), F.col("_occ")))
    return known.agg(F.exp(-F.sum(F.col("_p") * F.col("_occ")) / scored).alias("ppl"), scored.alias("scored"), F.sum(F.when(F.col("logp").isNull(), F.col("_occ")).otherwise(0)).alias("oov"))


# Translation scores: hyps(model, sent_id, hyp, ref) with arrays of words ----------------------------------------------

BLEU_ORDER, NIST_ORDER = 4, 5


def overlaps(hyps: DataFrame, order: int) -> DataFrame:
    """``(model, sent_id, n, ngram, h, r)``: how often hypothesis and reference have each n-gram of the hypothesis."""
    side = lambda c, h, r: hyps.select("model", "sent_id", F.explode(F.array(*(F.struct(F.lit(n).alias("n"), corpus.grams(F.col(c), n).alias("g")) for n in range(1, order + 1)))).alias("_s")).select("model", "sent_id", F.col("_s.n").alias("n"), F.explode("_s.g").alias("ngram"), F.lit(h).alias("h"), F.lit(r).alias("r"))
    return side("hyp", 1, 0).union(side("ref", 0, 1)).groupBy("model", "sent_id", "n", "ngram").agg(F.sum("h").alias("h"), F.sum("r").alias("r")).filter("h > 0")


def bleu_statistics(hyps: DataFrame) -> DataFrame:
    """``(model, sent_id, m1..m4, t1..t4, c, r)``: clipped matches, totals and lengths; they add up over sentences."""
    of = lambda n, value: F.sum(F.when(F.col("n") == n, value).otherwise(0))
    stats = overlaps(hyps, BLEU_ORDER).groupBy("model", "sent_id").agg(*(of(n, F.least("h", "r")).alias(f"m{n}") for n in range(1, 5)), *(of(n, F.col("h")).alias(f"t{n}") for n in range(1, 5)))
    lengths = hyps.select("model", "sent_id", F.size("hyp").cast("long").alias("c"), F.size("ref").cast("long").alias("r"))
    return lengths.join(stats, ["model", "sent_id"], "left").fillna(0)


def bleu_of(m: list[Column], t: list[Column], c: Column, r: Column) -> Column:
    """Corpus BLEU from added statistics; a zero precision gives 0."""
    logs = sum((F.log(a / b) for a, b in zip(m, t)), F.lit(0.0))
    brevity = F.when(c > r, 1.0).otherwise(F.exp(1 - r / c))
    return F.when(F.least(*m) > 0, brevity * F.exp(logs / BLEU_ORDER)).otherwise(0.0)


def _bleu_column() -> Column:
    return bleu_of([F.col(f"m{n}") for n in range(1, 5)], [F.col(f"t{n}") for n in range(1, 5)], F.col("c"), F.col("r"))


def bleu(hyps: DataFrame) -> DataFrame:
    """``(model, bleu)``, corpus level, four orders, from 0 to 1."""
    return bleu_statistics(hyps).groupBy("model").agg(*(F.sum(x).alias(x) for x in [*(f"{a}{n}" for a in "mt" for n in range(1, 5)), "c", "r"])).select("model", _bleu_column().alias("bleu"))


def information(hyps: DataFrame) -> DataFrame:
    """``(model, n, ngram, info)``: the references' n-grams, up to five words, with their information in bits."""
    refs = hyps.select("model", "sent_id", "ref")
    each = refs.select("model", F.explode(F.array(*(F.struct(F.lit(n).alias("n"), corpus.grams(F.col("ref"), n).alias("g")) for n in range(1, NIST_ORDER + 1)))).alias("_s")).select("model", F.col("_s.n").alias("n"), F.explode("_s.g").alias("ngram"))
    counts = each.groupBy("model", "n", "ngram").agg(F.count(F.lit(1)).alias("_c"))
    prefix = F.expr("substring_index(ngram, ' ', n - 1)")
    whole = counts.filter("n = 1").groupBy("model").agg(F.sum("_c").alias("_whole"))
    above = counts.select("model", (F.col("n") + 1).alias("n"), F.col("ngram").alias("_prefix"), F.col("_c").alias("_above"))
    return counts.withColumn("_prefix", prefix).join(above, ["model", "n", "_prefix"], "left").join(F.broadcast(whole), "model").select("model", "n", "ngram", F.log2(F.when(F.col("n") == 1, F.col("_whole")).otherwise(F.col("_above")) / F.col("_c")).alias("info"))


def nist_factor(c: Column, r: Column) -> Column:
    """The length factor: one half at two thirds of the references' length."""
    beta = math.log(0.5) / math.log(1.5) ** 2
    return F.exp(beta * F.pow(F.log(F.least(c / r, F.lit(1.0))), 2))


#: N-grams of references that one pass shuffles.
PASS_ROWS = 8_000_000


def reference_sets(hyps: DataFrame) -> dict[str, str]:
    """For each model the first one with the same references, by two hashes of all its sentences and their number."""
    of = lambda seed: F.bit_xor(F.xxhash64(F.lit(seed), "sent_id", "ref"))
    first: dict[tuple, str] = {}
    rows = scratch.written(hyps.groupBy("model").agg(F.count(F.lit(1)).alias("_n"), of(1).alias("_a"), of(2).alias("_b")), "sets").collect()
    return {r["model"]: first.setdefault((r["_n"], r["_a"], r["_b"]), r["model"]) for r in sorted(rows, key=lambda r: r["model"])}


def informed(hyps: DataFrame) -> DataFrame:
    """``hyps`` with ``_i``: ``(n, k, info)`` of the reference's different n-grams, ``k`` their place, as :func:`information` has it.

    References that models share are read once. Passes take the n-grams whose prefix has some hash, so that only a
    pass's share of them is shuffled at once; what is kept of a pass are numbers, an array for each sentence.
    ``(model, sent_id)`` must be unique.
    """
    orders = range(1, NIST_ORDER + 1)
    sets = reference_sets(hyps)
    if not sets:
        return hyps.withColumn("_i", F.lit(None).cast("array<struct<n:int,k:int,info:double>>"))
    named = F.broadcast(hyps.sparkSession.createDataFrame(list(sets.items()), "model string, _set string"))
    refs = hyps.filter(F.col("model").isin(sorted(set(sets.values())))).withColumnRenamed("model", "_set")
    whole = scratch.written(refs.groupBy("_set").agg(F.sum(F.size("ref")).cast("long").alias("_whole")), "whole")
    passes = max(1, -(-NIST_ORDER * (whole.agg(F.sum("_whole")).head()[0] or 0) // PASS_ROWS))
    grams = lambda make: refs.select("_set", "sent_id", F.explode(F.array(*(F.struct(F.lit(n).alias("n"), make(corpus.grams(F.col("ref"), n)).alias("g")) for n in orders))).alias("_s")).select("_set", "sent_id", F.col("_s.n").alias("n"), F.posexplode("_s.g").alias("k", "ngram"))
    prefix = F.expr("substring_index(ngram, ' ', n - 1)")
    parts = []
    for k in range(passes):
        mine = lambda gram, k=k: F.pmod(F.xxhash64(gram), F.lit(passes)) == k
        # Words have the empty prefix, which is no n-gram: they are dealt by themselves.
        dealt = F.when(F.col("n") == 1, mine("ngram")).otherwise(mine(prefix))
        counts = lambda df: df.groupBy("_set", "n", "ngram").agg(F.count(F.lit(1)).alias("_c"))
        each, distinct = grams(lambda g: g), grams(F.array_distinct)
        above = counts(each.filter((F.col("n") < NIST_ORDER) & mine("ngram"))).select("_set", (F.col("n") + 1).alias("n"), F.col("ngram").alias("_prefix"), F.col("_c").alias("_above"))
        own = counts(each.filter(dealt)).withColumn("_prefix", prefix).join(above, ["_set", "n", "_prefix"], "left").join(F.broadcast(whole), "_set")
        info = own.select("_set", "n", "ngram", F.log2(F.when(F.col("n") == 1, F.col("_whole")).otherwise(F.col("_above")) / F.col("_c")).alias("info"))
        found = distinct.filter(dealt).join(info, ["_set", "n", "ngram"]).groupBy("_set", "sent_id").agg(F.collect_list(F.struct("n", "k", "info")).alias("_i"))
        parts.append(scratch.written(found, f"informed-{k}"))
    known = reduce(DataFrame.unionByName, parts).groupBy("_set", "sent_id").agg(F.flatten(F.collect_list("_i")).alias("_i"))
    return hyps.join(named, "model").join(known, ["_set", "sent_id"], "left").select("model", "sent_id", "hyp", "ref", "_i")


def nist(hyps: DataFrame) -> DataFrame:
    """``(model, nist)``: matches weighted by their information in the references, five orders."""
    return scores(statistics(hyps)).select("model", "nist")


def matched(hyp: list[str], ref: list[str], info: dict[tuple[int, int], float]) -> list[float]:
    """Clipped matches, totals and informed matches of every order; ``info`` goes by order and place in the reference."""
    m, t, i = [], [], []
    for n in range(1, NIST_ORDER + 1):
        h, r = (Counter(" ".join(side[k : k + n]) for k in range(len(side) - n + 1)) for side in (hyp, ref))
        both = [min(h[g], c) for g, c in r.items()]
        m.append(sum(both))
        t.append(h.total())
        i.append(sum(c * info[n, k] for k, c in enumerate(both) if c))
    return m + t + i


def aligned(hyp: list[str], ref: list[str]) -> tuple[int, int]:
    """Exact matches and chunks: every hypothesis word takes the free equal reference word that continues the chunk, else the first."""
    places: dict[str, list[int]] = {}
    for i, w in enumerate(ref):
        places.setdefault(w, []).append(i)
    matches = chunks = 0
    last, joined = -2, False
    for w in hyp:
        free = places.get(w)
        if not free:
            joined = False
            continue
        at = last + 1 if joined and last + 1 in free else free[0]
        free.remove(at)
        matches += 1
        chunks += not (joined and at == last + 1)
        last, joined = at, True
    return matches, chunks


def meteor_sentences(hyps: DataFrame) -> DataFrame:
    """``(model, sent_id, matches, chunks, c, r)`` by the exact-match stage; narrow."""

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in parts:
            found = [aligned(list(h), list(r)) for h, r in zip(part["hyp"], part["ref"])]
            yield pd.DataFrame({"model": part["model"], "sent_id": part["sent_id"], "matches": [m for m, _ in found], "chunks": [c for _, c in found], "c": part["hyp"].map(len), "r": part["ref"].map(len)})

    return hyps.select("model", "sent_id", "hyp", "ref").mapInPandas(run, "model string, sent_id long, matches long, chunks long, c long, r long")


def meteor_of(matches: Column, chunks: Column, c: Column, r: Column) -> Column:
    """Recall-weighted mean and chunk penalty from added matches and chunks."""
    p, q = matches / c, matches / r
    return F.when(matches > 0, 10 * p * q / (q + 9 * p) * (1 - 0.5 * F.pow(chunks / matches, 3))).otherwise(0.0)


def meteor(hyps: DataFrame) -> DataFrame:
    """``(model, meteor)``, corpus level."""
    s = meteor_sentences(hyps).groupBy("model").agg(*(F.sum(x).alias(x) for x in ("matches", "chunks", "c", "r")))
    return s.select("model", meteor_of(F.col("matches"), F.col("chunks"), F.col("c"), F.col("r")).alias("meteor"))


STATISTICS = [f"{a}{n}" for a in "mti" for n in range(1, NIST_ORDER + 1)] + ["matches", "chunks", "c", "r"]
SCORES = ("bleu", "nist", "meteor")


def statistics(hyps: DataFrame) -> DataFrame:
    """``(model, sent_id, *STATISTICS)``: what all three scores need of a sentence; they add up over sentences.

    Information is of the whole reference set, whatever sentences are drawn. Each row is counted by itself.
    """

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in parts:
            rows = []
            for h, r, ns, ks, infos in zip(part["hyp"], part["ref"], part["n"], part["k"], part["info"]):
                h, r = list(h), list(r)
                info = {} if ns is None else dict(zip(zip(ns.tolist(), ks.tolist()), infos.tolist()))
                rows.append([*matched(h, r, info), *aligned(h, r), len(h), len(r)])
            yield pd.concat([part[["model", "sent_id"]].reset_index(drop=True), pd.DataFrame(rows, columns=STATISTICS)], axis=1)

    types = ", ".join(f"{x} {'double' if x[0] == 'i' else 'long'}" for x in STATISTICS)
    return informed(hyps).select("model", "sent_id", "hyp", "ref", "_i.n", "_i.k", "_i.info").mapInPandas(run, f"model string, sent_id long, {types}")


def score_columns() -> list[Column]:
    """The three scores from added statistics; an order without hypothesis n-grams adds nothing to NIST."""
    terms = sum((F.when(F.col(f"t{n}") > 0, F.col(f"i{n}") / F.col(f"t{n}")).otherwise(0.0) for n in range(1, NIST_ORDER + 1)), F.lit(0.0))
    return [_bleu_column().alias("bleu"), (terms * nist_factor(F.col("c"), F.col("r"))).alias("nist"), meteor_of(F.col("matches"), F.col("chunks"), F.col("c"), F.col("r")).alias("meteor")]


def scores(stats: DataFrame) -> DataFrame:
    """``(model, bleu, nist, meteor)`` from :func:`statistics`."""
    return stats.groupBy("model").agg(*(F.sum(x).alias(x) for x in STATISTICS)).select("model", *score_columns())


#: Cumulative Poisson(1) probabilities: weights 0 to 6 of a resampled sentence.
POISSON = (0.36787944, 0.73575888, 0.91969860, 0.98101184, 0.99634015, 0.99940582, 0.99991676)


def bootstrap(stats: DataFrame, replicates: int = 1000, seed: int = 42, base: str | None = None) -> DataFrame:
    """``(model, measure, score, low, high, half_width, wins)``: 95 % intervals of the three scores over resampled sentences.

    ``stats`` comes from :func:`statistics`. A sentence's weight in a replicate is a Poisson number drawn from a hash, so
    replicates need no second pass, do not depend on partitions, and are the same sentences for every model: ``wins``
    is the share of them in which the model is above ``base`` (null without one). Sums are added up before the shuffle.
    """
    stats = scratch.written(stats, "statistics")
    u = F.pmod(F.xxhash64("sent_id", "_b", F.lit(seed)), F.lit(1 << 30)) / float(1 << 30)
    weight = sum((F.when(u >= t, 1).otherwise(0) for t in POISSON), F.lit(0))
    drawn = stats.withColumn("_b", F.explode(F.sequence(F.lit(1), F.lit(replicates)))).withColumn("_w", weight).filter("_w > 0")
    sums = drawn.groupBy("model", "_b").agg(*(F.sum(F.col(x) * F.col("_w")).alias(x) for x in STATISTICS))
    long = lambda df, keys: df.select(*keys, F.explode(F.array(*(F.struct(F.lit(x).alias("measure"), F.col(x).alias("_s")) for x in SCORES))).alias("_x")).select(*keys, "_x.*")
    each = scratch.written(long(sums.select("model", "_b", *score_columns()), ["model", "_b"]), "replicates")
    other = each.filter(F.col("model") == F.lit(base)).select("_b", "measure", F.col("_s").alias("_base"))
    paired = each.join(F.broadcast(other), ["_b", "measure"], "left")
    ends = paired.groupBy("model", "measure").agg(F.percentile("_s", 0.025).alias("low"), F.percentile("_s", 0.975).alias("high"), F.avg((F.col("_s") > F.col("_base")).cast("double")).alias("wins"))
    whole = long(scores(stats), ["model"]).withColumnRenamed("_s", "score")
    return whole.join(ends, ["model", "measure"]).select("model", "measure", "score", "low", "high", ((F.col("high") - F.col("low")) / 2).alias("half_width"), "wins")
