"""The experiments, re-expressed on the given tables."""

from __future__ import annotations

import math
from collections.abc import Iterable
from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from freqstream.operators import baselines, corpus, exact, keyed, lm, lossy, metrics, positions, relational
from freqstream.sources import scratch, tables

#: Epochs of a stream that stand for the error rates in use, from coarse to fine.
EPOCHS = (55, 22, 8, 2)
FINE = (8, 2)
SHARES = {"five": (0.025, 0.125, 0.25, 0.5, 1.0), "seven": (0.04, 0.08, 0.2, 0.4, 1.0)}
CUTOFFS = (2, 3, 5, 10, 100, 200)
ENTROPY = (1e-10, 5e-10, 1e-9, 5e-9, 1e-8, 5e-7, 1e-6, 1e-5, 1e-4)
SMALL = [0]


def english(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tables.corpus(spark, sf_dir)


def small(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The smaller corpus: one source in five."""
    return tables.corpus(spark, sf_dir, residues=SMALL)


def test_sets(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    return {"held": tables.corpus(spark, sf_dir, held=True), "test": tables.benchmark(spark, sf_dir, odd=True), "conv": tables.conversations(spark, sf_dir)}


def folds(docs: DataFrame, orders: Iterable[int], epochs: Iterable[int], asked: DataFrame | None = None) -> DataFrame:
    """:func:`lossy.folded` of the documents' n-grams, written once; only those that can be in ``asked(n, ngram)``, if given.

    An item's fate depends on its own places, so that others need not be counted.
    """
    stream = positions.placed(docs, list(orders))
    if asked is not None:
        stream = relational.screened(stream, asked)
    return scratch.written(lossy.folded(stream, list(epochs)), "folds", ["n"])


def true_counts(folded: DataFrame) -> DataFrame:
    return folded.select("n", "ngram", F.col("s").alias("freq"))


def epsilon_sweep(docs: DataFrame, order: int, epochs: Iterable[int] = EPOCHS, scope: str = "list") -> DataFrame:
    """``(epochs, width, n, produced, accuracy, rho, mse)``: quality and size by error rate, all of what is produced."""
    found = folds(docs, [order], epochs)
    approx = lossy.alive(found)
    keys = ["epochs", "width", "n"]
    produced = metrics.sizes(approx, keys).withColumnRenamed("produced", "k")
    return metrics.compare(approx, true_counts(found), produced, keys, scope).select(*keys, F.col("k").alias("produced"), "accuracy", "rho", "mse")


def top_k_sweep(docs: DataFrame, order: int, epochs: int, shares: Iterable[float]) -> DataFrame:
    """``(n, k, accuracy, rho, mse)``: quality by the length of the top list at one error rate."""
    found = folds(docs, [order], [epochs])
    approx = lossy.alive(found)
    keys = ["epochs", "width", "n"]
    produced = metrics.sizes(approx, keys)
    thousandths = F.explode(F.array(*(F.lit(round(s * 1000)) for s in shares)))
    ks = produced.withColumn("_s", thousandths).withColumn("k", F.greatest(F.lit(1), F.expr("produced * _s div 1000"))).select(*keys, "k").distinct()
    return metrics.compare(approx, true_counts(found), ks, keys).select("n", "k", "accuracy", "rho", "mse")


def coverage(spark: SparkSession, sf_dir: str, test: str, orders: tuple[int, ...] = (1, 2, 3, 5, 7), epochs: tuple[int, ...] = EPOCHS) -> DataFrame:
    """``(n, epochs, total, found, recall)`` on a test set; 0 epochs stands for the exact counts.

    Only the test set's n-grams are counted, as numbers; others are dropped in the scan's tasks. A pass counts one slice of
    them and is added up to a row for each setting.
    """
    asked = keyed.counted(test_sets(spark, sf_dir)[test], list(orders))
    texts, lengths = keyed.placed(tables.corpus(spark, sf_dir, held=False), list(orders))
    parts, count = [], keyed.passes(lengths)
    for k in range(count):
        mine = keyed.in_part(asked, (k, count))
        parts.append(scratch.written(lossy.found_keys(texts, lengths, list(epochs), mine, (k, count), keyed.screen_of(mine)), "found"))
    settings = spark.createDataFrame([(n, e) for n in orders for e in (0, *epochs)], "n int, epochs int")
    found = reduce(DataFrame.unionByName, parts).groupBy("n", "epochs").agg(F.sum("found").alias("found"))
    return metrics.recall_of(settings, found, asked.groupBy("n").agg(F.sum("occ").alias("total")))


#: Text of the n-grams of a stream, before they are counted, that a pass of :func:`count_file_sizes` shuffles, and that
#: one part of a file is made of.
PASS_BYTES, SPAN_BYTES = 2 << 30, 16 << 20
#: N-grams, about, that are looked at to find where the sorted n-grams are cut; all of them are counted.
CUTS_FROM = 20_000


def span_cuts(some: DataFrame, length: int) -> list[str]:
    """N-grams that cut a sorted stream of ``length`` n-grams into spans of about ``SPAN_BYTES``, by ``some(ngram)`` of them."""
    seen = sorted(r["ngram"] for r in some.select("ngram").collect())
    if not seen:
        return []
    sizes = np.cumsum([len(g.encode()) for g in seen]) * (length / len(seen))
    spans = math.ceil(sizes[-1] / SPAN_BYTES)
    return list(dict.fromkeys(seen[int(np.searchsorted(sizes, sizes[-1] * k / spans))] for k in range(1, spans)))


def span_of(gram: Column, cuts: list[str], first: int = 0) -> Column:
    """How many of the sorted ``cuts`` are at or before the n-gram, and ``first``; found by halves."""
    if not cuts:
        return F.lit(first)
    k = len(cuts) // 2
    return F.when(gram < cuts[k], span_of(gram, cuts[:k], first)).otherwise(span_of(gram, cuts[k + 1 :], first + k + 1))


def count_file_sizes(spark: SparkSession, sf_dir: str, orders: tuple[int, ...] = (1, 2, 3, 5, 7), epochs: tuple[int, ...] = EPOCHS) -> DataFrame:
    """``(n, epochs, gzip_bytes)`` of the count files behind :func:`coverage`; 0 epochs stands for the exact counts.

    A pass takes a range of the sorted n-grams of one order, counts them and compresses the lines of every file, so that
    only a pass's n-grams are on disk at once. A file is made in spans of the sorted n-grams, as by :func:`metrics.gzip_bytes`.
    """
    texts, lengths = keyed.placed(tables.corpus(spark, sf_dir, held=False), list(orders))
    whole = F.array(F.struct(F.lit(0).alias("epochs"), (F.col("length") + 1).alias("width"), F.lit(0).cast("long").alias("m"), F.lit(1).cast("long").alias("arg")))
    line, parts, together = F.concat("ngram", F.lit("\t"), F.col("freq").cast("string"), F.lit("\n")), [], max(1, PASS_BYTES // SPAN_BYTES)
    for n in orders:
        grams = lambda docs, n=n: corpus.ngrams(docs.withColumn("doc_id", F.lit(0)), [n], [f"_b{n}"]).select("n", "ngram", (F.col(f"_b{n}") + F.col("at")).alias("pos"))
        stream = grams(texts).withColumn("length", F.lit(lengths[n]).cast("long"))
        # Some n-grams of some texts tell where to cut.
        seen = grams(texts.filter(F.pmod(F.xxhash64("text"), F.lit(max(1, lengths[n] // (20 * CUTS_FROM)))) == 0))
        cuts = span_cuts(seen.filter(F.pmod(F.xxhash64("pos"), F.lit(max(1, min(20, lengths[n] // CUTS_FROM)))) == 0), lengths[n])
        for at in range(0, len(cuts) + 1, together):
            mine = stream if at == 0 else stream.filter(F.col("ngram") >= cuts[at - 1])
            mine = mine if at + together > len(cuts) else mine.filter(F.col("ngram") < cuts[at + together - 1])
            mine = mine.withColumn("_span", span_of(F.col("ngram"), cuts[at : at + together - 1]))
            # Words are added up before they travel; longer n-grams travel once, to where they are counted and sorted.
            found = lossy.folded(mine if n == 1 else mine.repartition("_span"), list(epochs), ("_span",))
            live = lossy.alive(found.withColumn("tops", F.concat("tops", whole)), item=("_span", "ngram"))
            lines = live.select("_span", F.concat_ws(" ", "epochs", "_span").alias("_key"), line.alias("_line"))
            lines = (lines.repartition("_span") if n == 1 else lines).sortWithinPartitions("_key", "_line").select("_key", "_line")
            size = metrics.packed(lines).groupBy(F.substring_index("_key", " ", 1).cast("int").alias("epochs")).agg(F.sum("_bytes").alias("_bytes"))
            parts.append(scratch.written(size.select(F.lit(n).alias("n"), "epochs", "_bytes"), "sizes"))
    return reduce(DataFrame.unionByName, parts).groupBy("n", "epochs").agg(F.sum("_bytes").alias("gzip_bytes"))


def coverage_savings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``(n, epochs, gzip_bytes, recall, size_ratio, loss)``: bytes saved and recall lost against the exact counts."""
    both = coverage(spark, sf_dir, "held").join(count_file_sizes(spark, sf_dir), ["n", "epochs"])
    return metrics.savings(both, ["n"], "gzip_bytes", "recall", F.col("epochs") == 0).select("n", "epochs", "gzip_bytes", "recall", "size_ratio", "loss")


def feature_counts(train: DataFrame, asked: DataFrame, order: int, epochs: int) -> tuple[DataFrame, DataFrame]:
    """Stream counts that answer for ``asked(n, ngram)``, and :func:`lm.largest` of the whole model (one scale for all orders).

    All words are counted beside what is asked. If the most frequent word's kept count is its true count, no kept
    count of any order is larger, as none exceeds the true count of a word in it; else all n-grams are counted.
    """
    orders = list(range(1, order + 1))
    words = folds(train, [1], [epochs])
    found = words.unionByName(folds(train, orders[1:], [epochs], asked)) if order > 1 else words
    kept = lossy.alive(found)
    top, true = kept.filter("n = 1").agg(F.max("freq")).head()[0], found.filter("n = 1").agg(F.max("s")).head()[0]
    if top is None or top < true:
        kept = lossy.alive(folds(train, orders, [epochs]))
    return kept.select("n", "ngram", "freq"), lm.largest(kept, order, "global")


def at_least(values: DataFrame, name: str, out: str, thresholds: Iterable[float], value: str, keys: list[str]) -> DataFrame:
    """``(out, *keys, name)``: how many rows reach each threshold, from one aggregate; those with none are not listed."""
    listed = list(thresholds)
    counted = values.groupBy(*keys).agg(*(F.count_if(F.col(value) >= t).alias(f"_{i}") for i, t in enumerate(listed)))
    each = F.explode(F.array(*(F.struct(F.lit(t).alias(out), F.col(f"_{i}").alias(name)) for i, t in enumerate(listed))))
    return counted.select(*keys, each.alias("_x")).select(f"_x.{out}", *keys, f"_x.{name}").filter(F.col(name) > 0)


def cutoff_sweep(docs: DataFrame, orders: tuple[int, ...] = (1, 2, 3, 4, 5)) -> DataFrame:
    """``(threshold, n, produced)``: model sizes by count cutoff; threshold 1 is the exact model. One aggregate serves all."""
    return at_least(exact.counts(corpus.ngrams(docs, list(orders))), "produced", "threshold", (1, *CUTOFFS), "freq", ["n"])


def entropy_sweep(docs: DataFrame, order: int = 3, epsilons: Iterable[float] = ENTROPY) -> DataFrame:
    """``(epsilon, produced)``: n-grams kept by entropy pruning; threshold 0 is the unpruned model. Losses are found once."""
    model = baselines.kneser_ney(exact.counts(corpus.ngrams(docs, list(range(1, order + 1)))), order)
    return at_least(baselines.entropy_losses(model, order, written=True), "produced", "epsilon", (0.0, *epsilons), "loss", [])


def corpora(spark: SparkSession, sf_dir: str) -> DataFrame:
    """English documents with ``corpus``, the source number modulo 5."""
    docs = tables.load(spark, sf_dir, "documents").filter("lang = 'en'")
    return docs.select("doc_id", "text", F.concat(F.lit("C"), (tables.source_number() % 5).cast("string")).alias("corpus"))


def corpus_statistics(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``(corpus, words, ppl, scored, oov)``: size and unigram perplexity on the development set, all corpora in one plan."""
    docs = corpora(spark, sf_dir)
    words = docs.select("corpus", F.explode(F.flatten(F.transform(F.split(F.lower("text"), "\n"), corpus.words_of))).alias("ngram")).groupBy("corpus", "ngram").agg(F.count(F.lit(1)).alias("a"))
    c = words.groupBy("corpus").agg(F.sum("a").alias("total"), (F.count(F.lit(1)) + 1).alias("v"), *(F.count_if(F.col("a") == k).cast("double").alias(f"c{k}") for k in range(1, 5)))
    y = F.col("c1") / (F.col("c1") + 2 * F.col("c2"))
    d = {k: k - (k + 1) * y * F.col(f"c{k + 1}") / F.col(f"c{k}") for k in (1, 2, 3)}
    both = words.join(F.broadcast(c), "corpus")
    taken = F.least(F.when(F.col("a") == 1, d[1]).when(F.col("a") == 2, d[2]).otherwise(d[3]), F.col("a").cast("double"))
    both = both.withColumn("_d", taken)
    gamma = both.groupBy("corpus").agg((F.sum("_d") / F.first("total")).alias("gamma"))
    model = both.join(F.broadcast(gamma), "corpus").select("corpus", "ngram", F.log((F.col("a") - F.col("_d")) / F.col("total") + F.col("gamma") / F.col("v")).alias("logp"))
    dev = corpus.ngrams(tables.benchmark(spark, sf_dir, odd=False), [1]).groupBy("ngram").agg(F.count(F.lit(1)).alias("_occ"))
    names = c.select("corpus", F.col("total").alias("words"))
    seen = names.crossJoin(dev).join(model, ["corpus", "ngram"], "left")
    scored = F.sum(F.when(F.col("logp").isNotNull(), F.col("_occ")).otherwise(0))
    return seen.groupBy("corpus", "words").agg(F.exp(-F.sum(F.col("logp") * F.col("_occ")) / scored).alias("ppl"), scored.alias("scored"), (F.sum("_occ") - scored).alias("oov"))


def corpus_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``(corpus, gzip_bytes)`` of the text itself."""
    return metrics.gzip_bytes(corpora(spark, sf_dir), ["corpus"], ["text"])


def supplier_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Order lines as a stream of a hundred supplier groups, whose shares lie on both sides of one in a hundred."""
    line = tables.load(spark, sf_dir, "lineitem")
    return corpus.items(line, F.pmod("l_suppkey", F.lit(100)), "l_orderkey", "l_linenumber")


def worked_example(stream: DataFrame, width: int = 1000, support: float = 0.01) -> DataFrame:
    """``(rule, violations)`` on a stream of one order, for s = 1 % and an error rate of 0.1 % unless others are given."""
    return lossy.guarantees(lossy.replay(stream, width=width, support=support), exact.counts(stream), width, stream.count(), support)


# Translation stand-in: re-ranking of noisy candidates ------------------------------------------------------------------

CANDIDATES = 8
EXACT_MODELS = {"3-gram small": (3, "small"), "5-gram small": (5, "small"), "3-gram big": (3, "big"), "5-gram big": (5, "big")}
STREAM_MODELS = {f"stream {n} (E={e})": (n, e) for n in (4, 5, 7, 9) for e in FINE}


def edited(lines: DataFrame, words: str, seed: Column, kind: Column, out: str) -> DataFrame:
    """``lines`` with ``out``: one edit of the array ``words`` at a place from ``seed``: swap, drop, double, or copy from half a line away.

    Every edit replaces the place and the one behind it by up to three words between what is before and after.
    """
    placed = lines.withColumn("_size", F.size(words)).withColumn("_at", F.pmod(seed, F.col("_size")).cast("int")).withColumn("_kind", kind.cast("int"))
    word = lambda i: F.get(words, i)
    here, following = word(F.col("_at")), word(F.col("_at") + 1)
    other = word(F.pmod(F.col("_at") + F.floor(F.col("_size") / 2), F.col("_size")).cast("int"))
    first = F.when(F.col("_kind") == 0, following).when(F.col("_kind") == 2, here).when(F.col("_kind") == 3, other)
    second = F.when(F.col("_kind").isin(0, 2), here)
    third = F.when(F.col("_kind") != 0, following)
    named = placed.withColumn("_new", F.array_compact(F.array(first, second, third)))
    return named.withColumn(out, F.concat(F.slice(words, F.lit(1), F.col("_at")), F.col("_new"), F.slice(words, F.col("_at") + 3, F.col("_size")))).drop("_size", "_at", "_kind", "_new")


def mixed(sentence: Column, k: Column, j: int) -> Column:
    """A number that follows from a sentence, a candidate and a step, spread by modular products; plain SQL can make it, too."""
    return F.pmod(F.pmod(F.pmod(sentence, F.lit(1_000_003)) * 7919 + k * 104_729 + j * 611_953, F.lit(1_000_033)) * 48_271, F.lit(2_147_483_647))


def candidates(lines: DataFrame, count: int = CANDIDATES, truth: bool = False) -> DataFrame:
    """``(sent_id, cand_id, hyp, ref)``: noisy versions of lines of three words or more, the same on any partitioning.

    Candidates have one edit, and two from the fifth on, of kinds and at places drawn from the sentence and the
    candidate; ``truth`` adds the line itself as candidate 0.
    """
    long = lines.filter(F.size("words") >= 3)
    each = long.withColumn("cand_id", F.explode(F.sequence(F.lit(0 if truth else 1), F.lit(count))))
    k, draw = F.col("cand_id"), lambda j: mixed(F.col("sent_id"), F.col("cand_id"), j)
    two = edited(edited(each, "words", draw(1), draw(2) % 4, "_h"), "_h", draw(3), draw(4) % 4, "_h2")
    hyp = F.when(k == 0, F.col("words")).when(k > 4, F.col("_h2")).otherwise(F.col("_h"))
    return two.select("sent_id", "cand_id", hyp.alias("hyp"), F.col("words").alias("ref")).filter(F.size("hyp") > 0)


def noisy_hypotheses(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``(model, sent_id, hyp, ref)``: each candidate number as a model of its own, over the held-out lines."""
    lines = corpus.sentences(tables.corpus(spark, sf_dir, held=True))
    return candidates(lines).select(F.concat(F.lit("edit"), F.col("cand_id").cast("string")).alias("model"), "sent_id", "hyp", "ref")


def candidate_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``(key, dev, sent_id, cand_id, hyp, ref)``: candidates of the development and the test lines, written once.

    ``sent_id`` is unique over both, ``key`` over all candidates.
    """
    part = lambda docs, dev: candidates(corpus.sentences(docs)).withColumn("sent_id", F.col("sent_id") * 2 + dev).withColumn("dev", F.lit(bool(dev)))
    both = part(tables.benchmark(spark, sf_dir, odd=False), 1).unionByName(part(tables.corpus(spark, sf_dir, held=True), 0))
    return scratch.written(both.select((F.col("sent_id") * 16 + F.col("cand_id")).alias("key"), "dev", "sent_id", "cand_id", "hyp", "ref"), "candidates")


def tuned(x: np.ndarray, stats: np.ndarray, groups: np.ndarray, rounds: int = 3, steps: tuple[float, ...] = (0.0, 0.05, 0.1, 0.25, 0.5, 1.0, 2.0, 4.0)) -> list[float]:
    """Weights of the columns of ``x`` by line search, one after the other, for the corpus BLEU of the best candidates.

    ``stats`` has matches, totals and the two lengths of a candidate, ``groups`` its sentence; rows are sorted by it.
    Each column alone and all together begin a search.
    """
    begins = np.flatnonzero(np.concatenate([[True], groups[1:] != groups[:-1]]))
    sentence = np.cumsum(np.concatenate([[False], groups[1:] != groups[:-1]]))

    def value(w: np.ndarray) -> float:
        score = x @ w
        best = np.maximum.reduceat(score, begins)
        hits = np.flatnonzero(score >= best[sentence])
        _, first = np.unique(sentence[hits], return_index=True)
        t = stats[hits[first]].sum(0)
        if t[:4].min() <= 0:
            return 0.0
        return float(min(1.0, np.exp(1 - t[9] / t[8])) * np.exp(np.log(t[:4] / t[4:8]).mean()))

    found = []
    for begin in (np.ones(x.shape[1]), *np.eye(x.shape[1])):
        w = begin.copy()
        for _ in range(rounds):
            for i in range(len(w)):
                tried = [np.concatenate([w[:i], [step], w[i + 1 :]]) for step in steps]
                w = max(tried, key=lambda v: (value(v), -float(v.sum())))
        found.append((value(w), w.tolist()))
    return max(found, key=lambda f: f[0])[1]


def _tie() -> Column:
    return F.xxhash64("key")


def reranked(cands: DataFrame, features: DataFrame) -> DataFrame:
    """``(model, sent_id, hyp, ref)``: each model's best test candidates by ``features(model, key, x1, x2)`` and the length.

    Weights are tuned for each model on the development candidates, a set of fixed size that comes to the driver; ties
    are drawn by hash, so that no kind of edit comes first.
    """
    spark = cands.sparkSession
    dev = cands.filter("dev")
    stats = metrics.bleu_statistics(dev.select(F.col("key").cast("string").alias("model"), "sent_id", "hyp", "ref")).withColumn("key", F.col("model").cast("long")).drop("model", "sent_id")
    rows = {r["key"]: r for r in dev.select("key", "sent_id", F.size("hyp").alias("size"), _tie().alias("tie")).join(stats, "key").collect()}
    by: dict[str, list] = {}
    for r in features.join(F.broadcast(dev.select("key")), "key", "left_semi").collect():
        by.setdefault(r["model"], []).append(r)
    weights = []
    for name, found in by.items():
        found.sort(key=lambda r: (rows[r["key"]]["sent_id"], rows[r["key"]]["tie"]))
        x = np.array([[r["x1"], r["x2"], rows[r["key"]]["size"]] for r in found])
        s = np.array([[rows[r["key"]][c] for c in (*(f"{a}{n}" for a in "mt" for n in range(1, 5)), "c", "r")] for r in found], float)
        weights.append((name, *tuned(x, s, np.array([rows[r["key"]]["sent_id"] for r in found]))))
    if not weights:
        weights = [(r["model"], 1.0, 1.0, 0.0) for r in features.select("model").distinct().collect()]
    best = Window.partitionBy("model", "sent_id").orderBy(F.desc("_t"), _tie())
    scored = features.join(F.broadcast(spark.createDataFrame(weights, "model string, _w1 double, _w2 double, _w3 double")), "model").join(cands.filter("not dev"), "key")
    total = F.col("x1") * F.col("_w1") + F.col("x2") * F.col("_w2") + F.size("hyp") * F.col("_w3")
    return scored.withColumn("_t", total).withColumn("_r", F.row_number().over(best)).filter("_r = 1").select("model", "sent_id", "hyp", "ref")


#: Bytes of a row beside its text, for the memory that a model takes.
ROW_BYTES = 64


def _size(model: DataFrame, name: Column) -> DataFrame:
    return model.groupBy(name.alias("model")).agg(F.count(F.lit(1)).alias("rows"), F.sum(F.octet_length("ngram") + ROW_BYTES).alias("bytes"))


#: Longest n-grams of each corpus in the models of :func:`translation`.
LONGEST = {"small": 5, "big": 9}


class Bench:
    """The translation stand-in: candidates, the corpora's counts, and models scored on the candidates, each made once."""

    def __init__(self, spark: SparkSession, sf_dir: str, orders: dict[str, int] | None = None, stream: bool = True) -> None:
        """``orders``: the longest n-grams of each corpus that models have; without ``stream`` all models are exact."""
        self.spark, self.cands = spark, candidate_sets(spark, sf_dir)
        self.orders, self.stream = orders or LONGEST, stream
        self.tokens = self.cands.select(F.col("key").alias("sent_id"), F.col("hyp").alias("words"))
        self.docs = {"small": tables.corpus(spark, sf_dir, residues=SMALL, held=False), "big": tables.corpus(spark, sf_dir, held=False)}
        self.asked = scratch.written(lm.asked_runs(self.tokens, max(self.orders.values())), "asked")
        self.screen = relational.screen_of(self.asked)
        self._folds: dict[str, DataFrame] = {}
        self._models: dict[tuple[int, str], DataFrame] = {}

    def folds(self, which: str) -> DataFrame:
        """All n-grams' folds at the two finest rates: exact and stream counts of every order come from them."""
        if which not in self._folds:
            self._folds[which] = folds(self.docs[which], range(1, self.orders[which] + 1), FINE)
        return self._folds[which]

    def counts(self, which: str) -> DataFrame:
        """All n-grams' true counts; where no stream model is made, n-grams need no places for them."""
        if self.stream:
            return true_counts(self.folds(which))
        if which not in self._folds:
            self._folds[which] = scratch.written(exact.counts(corpus.ngrams(self.docs[which], list(range(1, self.orders[which] + 1)))), "counts", ["n"])
        return self._folds[which].select("n", "ngram", "freq")

    def exact(self, order: int, which: str) -> DataFrame:
        if (order, which) not in self._models:
            self._models[order, which] = baselines.kneser_ney(self.counts(which).filter(F.col("n") <= order), order, written=True)
        return self._models[order, which]

    def part(self, model: DataFrame, name: str) -> DataFrame:
        """What the candidates can ask of a backoff model."""
        known = model.filter("ngram = '<unk>'").unionByName(relational.screened(model.filter("ngram != '<unk>'"), self.asked, self.screen))
        return known.select(F.lit(name).alias("model"), "n", "ngram", "logp", "logbow")

    def logp(self, models: DataFrame, order: int = 5) -> DataFrame:
        """``(model, key, score)``: the candidates' log probabilities by ``models(model, n, ngram, logp, logbow)``."""
        return lm.backoff_scores(self.tokens, models, order).groupBy("model", F.col("sent_id").alias("key")).agg(F.sum("logp").alias("score"))

    def base(self) -> DataFrame:
        """``(key, x1)``: the small trigram model's scores, which stream models stand beside."""
        if not hasattr(self, "_base"):
            self._base = scratch.written(self.logp(self.part(self.exact(3, "small"), ""), 3).select("key", F.col("score").alias("x1")), "base")
        return self._base

    def exact_models(self) -> tuple[DataFrame, DataFrame]:
        """Features and sizes of the exact models."""
        parts = [self.part(self.exact(order, which), name) for name, (order, which) in EXACT_MODELS.items()]
        sizes = [_size(self.exact(order, which), F.lit(name)) for name, (order, which) in EXACT_MODELS.items()]
        scores = self.logp(reduce(DataFrame.unionByName, parts))
        return scores.select("model", "key", F.col("score").alias("x1"), F.lit(0.0).alias("x2")), reduce(DataFrame.unionByName, sizes)

    def stream_models(self, which: dict[str, tuple[int, int]]) -> tuple[DataFrame, DataFrame]:
        """Features and sizes of the small trigram model with the backed-off log-count of stream counts beside it."""
        kept = scratch.written(lossy.alive(self.folds("big")).select("epochs", "n", "ngram", "freq"), "kept", ["epochs", "n"])
        some = scratch.written(relational.screened(kept, self.asked, self.screen), "asked-counts", ["epochs", "n"])
        features, sizes = [], []
        for name, (order, epochs) in which.items():
            model = kept.filter((F.col("epochs") == epochs) & (F.col("n") <= order))
            scores = lm.sentence_feature(lm.stream_feature(self.tokens, some.filter(F.col("epochs") == epochs), order, scale=lm.largest(model, order, "global")))
            # Written each by itself, as a plan with the joins of all models' levels fills the driver.
            features.append(scratch.written(scores.select(F.lit(name).alias("model"), F.col("sent_id").alias("key"), F.col("score").alias("x2")), "feature"))
            sizes.append(_size(model.select("n", "ngram").unionByName(self.exact(3, "small").select("n", "ngram")), F.lit(name)))
        return reduce(DataFrame.unionByName, features).join(self.base(), "key").select("model", "key", "x1", "x2"), reduce(DataFrame.unionByName, sizes)

    def probability_models(self, which: dict[str, tuple[int, int]]) -> tuple[DataFrame, DataFrame]:
        """As :meth:`stream_models`, with the same counts turned into smoothed probabilities."""
        parts, sizes = [], []
        for name, (order, epochs) in which.items():
            counts = lossy.alive(self.folds("big").filter(F.col("n") <= order)).filter(F.col("epochs") == epochs)
            model = baselines.kneser_ney(counts, order)
            parts.append(self.part(model, name))
            sizes.append(_size(model.select("n", "ngram").unionByName(self.exact(3, "small").select("n", "ngram")), F.lit(name)))
        scores = self.logp(reduce(DataFrame.unionByName, parts)).withColumnRenamed("score", "x2")
        return scores.join(self.base(), "key").select("model", "key", "x1", "x2"), reduce(DataFrame.unionByName, sizes)

    def pruned_models(self, cutoffs: Iterable[int] = (), epsilons: Iterable[float] = ()) -> tuple[DataFrame, DataFrame]:
        """Features and sizes of the exact 5-gram model of the big corpus under count cutoffs or entropy thresholds.

        One table holds all settings. Only contexts that the candidates ask for need weights, and all that their sums
        take is kept.
        """
        model, settings = self.exact(5, "big"), [(f"cutoff {t}", float(t)) for t in cutoffs] or [(f"entropy {e:g}", e) for e in epsilons]
        if cutoffs:
            counts = self.counts("big").filter("n <= 5").withColumnRenamed("freq", "strength")
            judged = model.join(counts, ["n", "ngram"], "left").withColumn("strength", F.coalesce(F.col("strength").cast("double"), F.lit(float("inf"))))
        else:
            judged = baselines.entropy_losses(model, 5, written=True).withColumnRenamed("loss", "strength")
        judged = scratch.written(judged, "judged", ["n"])
        each = F.broadcast(self.spark.createDataFrame(settings, "model string, _least double"))
        sizes = _size(judged.select("ngram", "strength").join(each, F.col("strength") >= F.col("_least")), F.col("model"))
        contexts = self.asked.select((F.col("n") + 1).alias("n"), F.col("ngram"))
        wanted = relational.screened(judged.filter("n > 1").withColumnsRenamed({"ngram": "_whole", "context": "ngram"}), contexts).withColumnsRenamed({"ngram": "context", "_whole": "ngram"})
        some = judged.filter("n = 1").unionByName(wanted.select(*judged.columns)).join(each, F.col("strength") >= F.col("_least"))
        made = baselines.with_backoff(some.select("model", "n", "context", "word", "ngram", "logp", F.lit(0.0).alias("logbow")), 5, ["model"])
        scores = self.logp(made.select("model", "n", "ngram", "logp", "logbow"))
        return scores.select("model", "key", F.col("score").alias("x1"), F.lit(0.0).alias("x2")), sizes

    def hypotheses(self, *families: tuple[DataFrame, DataFrame]) -> tuple[DataFrame, DataFrame]:
        """``(model, sent_id, hyp, ref)`` and ``(model, rows, bytes)`` of the given families of models."""
        features = scratch.written(reduce(DataFrame.unionByName, [f for f, _ in families]), "features")
        return scratch.written(reranked(self.cands, features), "hypotheses"), reduce(DataFrame.unionByName, [s for _, s in families])

    def scores(self, *families: tuple[DataFrame, DataFrame]) -> DataFrame:
        """``(model, bleu, nist, meteor, rows, bytes)``."""
        hyps, sizes = self.hypotheses(*families)
        return metrics.scores(metrics.statistics(hyps)).join(F.broadcast(sizes), "model")


def translation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``(model, bleu, nist, meteor, rows, bytes)``: candidates re-ranked with the four exact and the eight stream models.

    Exact models score by Kneser-Ney; stream models add the backed-off log-count feature to the small trigram model,
    whose size counts with theirs. Re-ranking stands in for decoding, so results show trends only.
    """
    bench = Bench(spark, sf_dir)
    return bench.scores(bench.exact_models(), bench.stream_models(STREAM_MODELS))


def translation_intervals(spark: SparkSession, sf_dir: str, replicates: int = 1000) -> DataFrame:
    """:func:`metrics.bootstrap` of all models of :func:`translation`, against the exact 5-gram model of the big corpus."""
    bench = Bench(spark, sf_dir)
    hyps, _ = bench.hypotheses(bench.exact_models(), bench.stream_models(STREAM_MODELS))
    return metrics.bootstrap(metrics.statistics(hyps), replicates, base="5-gram big")


def counts_or_probabilities(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same stream counts used directly, and turned into probabilities, as the feature beside the small model."""
    bench, models = Bench(spark, sf_dir, {"small": 3, "big": 5}), {k: v for k, v in STREAM_MODELS.items() if v[0] <= 5}
    return bench.scores(bench.stream_models(models), bench.probability_models({f"{k} as probabilities": v for k, v in models.items()}))


def cutoff_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``(model, bleu, nist, meteor, rows, bytes)`` of the exact 5-gram model (threshold 1) and its count cutoffs."""
    bench = Bench(spark, sf_dir, {"big": 5}, stream=False)
    return bench.scores(bench.pruned_models(cutoffs=(1, *CUTOFFS)))


def entropy_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``(model, bleu, nist, meteor, rows, bytes)`` of the exact 5-gram model (threshold 0) and its entropy-pruned forms."""
    bench = Bench(spark, sf_dir, {"big": 5}, stream=False)
    return bench.scores(bench.pruned_models(epsilons=(0.0, *ENTROPY)))


# Comparisons of ways to count -----------------------------------------------------------------------------------------


def shard_grid(docs: DataFrame, order: int, epochs: int, shards: Iterable[int] = (1, 2, 4, 8, 16)) -> DataFrame:
    """``(shards, produced, worst, added)``: tuples kept, the worst undercount and the sum of all, by the number of shards.

    N-grams are counted as numbers, for all numbers of shards at once; a pass takes a slice of them.
    """
    listed = list(shards)
    texts, lengths = keyed.placed(docs, [order])
    gap, parts, count = F.col("true") - F.col("freq"), [], keyed.passes(lengths, screened=False)
    for k in range(count if lengths[order] else 0):
        found = lossy.sharded_keys(texts, order, lengths[order], listed, epochs, (k, count))
        parts.append(scratch.written(found.groupBy("shards").agg(F.count(F.lit(1)).alias("produced"), F.max(gap).alias("worst"), F.sum(gap).alias("added")), "grid"))
    every = docs.sparkSession.createDataFrame([(p,) for p in listed], "shards int")
    none = every.limit(0).select("shards", *(F.lit(0).cast("long").alias(c) for c in ("produced", "worst", "added")))
    whole = reduce(DataFrame.unionByName, parts, none).groupBy("shards").agg(F.sum("produced").alias("produced"), F.max("worst").alias("worst"), F.sum("added").alias("added"))
    return every.join(whole, "shards", "left").fillna(0, ["produced"])


def summary_errors(docs: DataFrame, order: int = 1, capacity: int = 500, top: int = 100) -> DataFrame:
    """``(summary, items, found, mean_error, worst_error)`` of stream counts and other summaries on the ``top`` true items.

    ``items`` is what a summary holds. The stream's epochs are as many as the others' capacity; an item that is not found
    counts as 0.
    """
    stream = corpus.ngrams(docs, [order])
    counted = folds(docs, [order], [capacity])
    true = scratch.written(relational.top_k(true_counts(counted), top, [F.desc("freq"), F.col("ngram")]).select("ngram", F.col("freq").alias("true")), "top")
    width, depth = 4 * capacity, 4
    sketch = baselines.count_min(true_counts(counted), width, depth)
    made = {
        "stream counts": lossy.alive(counted).select("ngram", F.col("freq").alias("estimate")),
        "frequent items": baselines.frequent_items(stream, capacity).withColumnRenamed("low", "estimate"),
        "top sketch": baselines.approx_top(stream, top, 8 * capacity),
        "count-min": baselines.count_min_estimate(sketch, true, width, depth),
    }
    rows = []
    for name, found in made.items():
        found = scratch.written(found, "summary")
        held = F.lit(width * depth).cast("long") if name == "count-min" else F.lit(found.count()).cast("long")
        error = F.abs(F.col("true") - F.coalesce("estimate", F.lit(0))).cast("double")
        rows.append(true.join(found, "ngram", "left").agg(F.count("estimate").alias("found"), F.avg(error).alias("mean_error"), F.max(error).alias("worst_error")).select(F.lit(name).alias("summary"), held.alias("items"), "found", "mean_error", "worst_error"))
    return reduce(DataFrame.unionByName, rows)


# Other items -----------------------------------------------------------------------------------------------------------


def part_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    line = tables.load(spark, sf_dir, "lineitem")
    return corpus.items(line, F.col("l_partkey"), "l_orderkey", "l_linenumber")


def part_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return corpus.pairs(tables.load(spark, sf_dir, "lineitem"), "l_orderkey", "l_partkey")


def event_trigrams(spark: SparkSession, sf_dir: str) -> DataFrame:
    return corpus.event_ngrams(tables.load(spark, sf_dir, "events"), 3)


def incremental(spark: SparkSession, stream: DataFrame, width: int, batches: int) -> DataFrame:
    """``(ngram, freq, delta)``: a stream of one order counted in ``batches`` contiguous batches."""
    placed = scratch.written(stream if "pos" in stream.columns else positions.assign(stream), "placed")
    length = placed.count()
    state = spark.createDataFrame([], "ngram string, freq bigint, delta bigint")
    for b in range(batches):
        lo, hi = b * length // batches, (b + 1) * length // batches
        part = placed.filter(F.col("pos").between(lo, hi - 1)).select("ngram", (F.col("pos") - lo).alias("pos"))
        state = scratch.written(lossy.advance(state, part, width, lo), "state")
    return state
