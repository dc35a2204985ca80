"""Every registered query of the counting engine, with its SQL where there is one."""

from __future__ import annotations

import math
from collections.abc import Callable
from functools import partial, reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from freqstream.operators import baselines, corpus, exact, lm, lossy, metrics, positions, relational
from freqstream.sources import scratch, tables
from freqstream.streaming import counting

from . import oracles as sql
from . import workloads as work

Query = Callable[[SparkSession, str], DataFrame]


def rounded(df: DataFrame, places: int = 6) -> DataFrame:
    """Fractions to fixed places, so that sums made in another order compare equal."""
    return df.select(*(F.round(c, places).alias(c) if t == "double" else F.col(c) for c, t in df.dtypes))


def exact_counts(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    return exact.counts(corpus.ngrams(work.english(spark, sf_dir), [n]))


def placed(spark: SparkSession, sf_dir: str, orders: list[int]) -> DataFrame:
    return positions.placed(work.english(spark, sf_dir), orders)


def replayed(spark: SparkSession, sf_dir: str, n: int, **how: object) -> DataFrame:
    return lossy.replay(placed(spark, sf_dir, [n]), **how)


def pooled(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lossy.replay(positions.placed(work.english(spark, sf_dir), [1, 2, 3, 4, 5], pooled=True), epochs=8)


def sharded(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lossy.sharded(work.english(spark, sf_dir), 5, shards=4, epochs=55)


def sharded_local(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lossy.sharded_local(corpus.ngrams(work.english(spark, sf_dir), [3]), width=2_000)


def incremental(spark: SparkSession, sf_dir: str) -> DataFrame:
    stream = placed(spark, sf_dir, [5])
    length = stream.select("length").head()
    width = max(1, (length[0] if length else 0) // 55)
    return work.incremental(spark, stream, width, 4).select(F.lit(5).alias("n"), "ngram", "freq", "delta")


def trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lossy.space_trace(placed(spark, sf_dir, [5]), epochs=22)


def space_bound(spark: SparkSession, sf_dir: str) -> DataFrame:
    totals = corpus.gram_totals(work.english(spark, sf_dir), [5])
    lengths = totals.groupBy("n").agg(F.sum("total").alias("length")).withColumn("width", F.greatest(F.lit(1), F.expr("length div 22")))
    return rounded(metrics.space_bound(trace(spark, sf_dir), lengths), 4)


def memory(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.memory_model(trace(spark, sf_dir), replayed(spark, sf_dir, 5, epochs=22))


def guarantees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The promises on unigrams: support 1 %, error rate 0.1 %."""
    return work.worked_example(placed(spark, sf_dir, [1]))


def worked_example(spark: SparkSession, sf_dir: str) -> DataFrame:
    return work.worked_example(work.supplier_groups(spark, sf_dir))


def relfreq_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(lm.relfreq(lossy.replay(placed(spark, sf_dir, [2, 3]), epochs=8), 3))


def relfreq_exact(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = scratch.written(exact.counts(corpus.ngrams(work.english(spark, sf_dir), [1, 2])), "counts", ["n"])
    return rounded(lm.relfreq(counts, 2))


def feature(spark: SparkSession, sf_dir: str, zero: str) -> DataFrame:
    tokens = lm.tokens(tables.corpus(spark, sf_dir, held=True))
    counts, scale = work.feature_counts(tables.corpus(spark, sf_dir, held=False), lm.asked_runs(tokens, 5), 5, 8)
    return lm.stream_feature(tokens, counts, 5, zero=zero, scale=scale)


def sentence_feature(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(lm.sentence_feature(feature(spark, sf_dir, "stop")), 5)


def kn(spark: SparkSession, sf_dir: str, order: int = 3, of: Callable[[SparkSession, str], DataFrame] = work.small) -> DataFrame:
    return baselines.kneser_ney(exact.counts(corpus.ngrams(of(spark, sf_dir), list(range(1, order + 1)))), order)


def kn_from_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Approximate counts turned into smoothed probabilities."""
    counts = lossy.sweep(placed(spark, sf_dir, [1, 2, 3]), [2])
    return rounded(baselines.kneser_ney(counts, 3).select("n", "ngram", "logp", "logbow"))


def kn_discounts(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = exact.counts(corpus.ngrams(work.english(spark, sf_dir), [1, 2, 3]))
    return rounded(baselines.discounts(baselines.adjusted(counts, 3)))


def kn_unigram_ppl(spark: SparkSession, sf_dir: str) -> DataFrame:
    model = baselines.kneser_ney(exact.counts(corpus.ngrams(work.english(spark, sf_dir), [1])), 1)
    return rounded(metrics.perplexity(model, corpus.ngrams(tables.benchmark(spark, sf_dir, odd=False), [1])), 4)


def entropy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All English documents and orders 1 to 5, as for the cutoffs."""
    return work.entropy_sweep(work.english(spark, sf_dir), 5)


def meteor(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(metrics.meteor(work.noisy_hypotheses(spark, sf_dir)))


def bootstrap(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All candidate models and scores, a thousand replicates, paired with the first."""
    return rounded(metrics.bootstrap(metrics.statistics(work.noisy_hypotheses(spark, sf_dir)), base="edit1"))


def translation_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    """BLEU and NIST of the candidate models from the statistics that the intervals resample."""
    return rounded(metrics.scores(metrics.statistics(work.noisy_hypotheses(spark, sf_dir))).select("model", "bleu", "nist"))


def part_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lossy.replay(work.part_stream(spark, sf_dir), epochs=8)


def part_associations(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lossy.replay(work.part_pairs(spark, sf_dir), epochs=2)


def event_trigrams(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lossy.replay(work.event_trigrams(spark, sf_dir), epochs=22)


def page_bigrams(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lossy.replay(positions.placed(tables.page_text(spark, sf_dir), [2]), epochs=8)


def skip_bigrams(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lossy.replay(corpus.skip_ngrams(work.english(spark, sf_dir), 2, 2), epochs=8)


def class_trigrams(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words outside the thousand most frequent become their first two letters' class."""
    docs = work.english(spark, sf_dir)
    words = exact.counts(corpus.ngrams(docs, [1]))
    rare = relational.ranked(words, ["n"]).filter("rank > 1000").select(F.col("ngram").alias("word"), F.concat(F.lit("<"), F.substring("ngram", 1, 2), F.lit(">")).alias("class"))
    return lossy.replay(corpus.class_ngrams(docs, rare, 3), epochs=8)


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return counting.timed(tables.load(spark, sf_dir, "events"))


def daily_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = counting.windowed(events(spark, sf_dir), "tumbling", "1 day", "event_type")
    return found.select(F.date_format("start", "yyyy-MM-dd").alias("day"), "event_type", "count")


def sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = counting.windowed(events(spark, sf_dir), "session", "6 hours", "user_id")
    return found.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.max("count").alias("longest"))


def interval_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    held = events(spark, sf_dir).select("event_id", "user_id", "ts", "event_type")
    pairs = relational.within(held, held, "user_id", "ts", 3600).filter("l_event_id != r_event_id")
    return pairs.groupBy(F.col("l_event_type").alias("first"), F.col("r_event_type").alias("second")).agg(F.count(F.lit(1)).alias("pairs"))


def asof_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For every event, the value of the user's last event with an even id up to then."""
    held = events(spark, sf_dir)
    left = held.filter("event_id % 2 = 1").select("event_id", "user_id", "ts")
    right = held.filter("event_id % 2 = 0").groupBy("user_id", "ts").agg(F.max("event_id").alias("last_even"))
    return relational.asof(left, right, "user_id", "ts", "last_even").select("event_id", "last_even")


def json_props(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Keys of the events' properties."""
    keys = F.explode(F.json_object_keys("props")).alias("key")
    return tables.load(spark, sf_dir, "events").select("event_type", keys).groupBy("event_type", "key").agg(F.count(F.lit(1)).alias("events"))


def rollup_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = tables.load(spark, sf_dir, "documents")
    sized = corpus.gram_totals(docs.select("doc_id", "text"), [1, 3, 5]).join(docs.select("doc_id", "lang", "source"), "doc_id")
    return relational.counts_by(sized, ["lang", "source", "n"], "rollup", [F.sum("total").alias("ngrams"), F.count(F.lit(1)).alias("documents")])


def vocabulary(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = (exact.counts(corpus.ngrams(tables.corpus(spark, sf_dir, residues=[r]), [2])) for r in (0, 1))
    parts = [relational.vocabulary(a, b, op).agg(F.count(F.lit(1)).alias("ngrams")).select(F.lit(op).alias("op"), "ngrams") for op in ("union", "intersect", "except")]
    return parts[0].union(parts[1]).union(parts[2])


def distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    return relational.distinct_ngrams(corpus.ngrams(work.english(spark, sf_dir), [1, 2, 3]))


def heavy_order_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ten most frequent parts of every region's orders: a star of joins below a grouped top list."""
    t = {name: tables.load(spark, sf_dir, name) for name in ("lineitem", "orders", "customer", "nation", "region")}
    star = t["lineitem"].join(t["orders"], F.col("l_orderkey") == F.col("o_orderkey")).join(t["customer"], F.col("o_custkey") == F.col("c_custkey")).join(t["nation"], F.col("c_nationkey") == F.col("n_nationkey")).join(t["region"], F.col("n_regionkey") == F.col("r_regionkey"))
    counts = star.groupBy("r_name", "l_partkey").agg(F.count(F.lit(1)).alias("freq"))
    return relational.top_k(counts, 10, [F.desc("freq"), F.col("l_partkey")], ["r_name"])


def top_unigrams(spark: SparkSession, sf_dir: str) -> DataFrame:
    return relational.top_k(exact_counts(spark, sf_dir, 1), 100, [F.desc("freq"), F.col("ngram")]).select("ngram", "freq")


def misra_gries(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.frequent_items(corpus.ngrams(work.english(spark, sf_dir), [1]), 500)


def freq_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = corpus.ngrams(work.english(spark, sf_dir), [1]).stat.freqItems(["ngram"], 0.005)
    return found.select(F.explode("ngram_freqItems").alias("ngram"))


def approx_top(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.approx_top(corpus.ngrams(work.english(spark, sf_dir), [3]), 100)


#: Stated error rate of the summaries: false hits, and over-counts above ten times the mean count.
RATE = 0.01


def _asked(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, int]:
    """Trigram counts; all of them and those of the test sets, absent ones with 0; and how many are different."""
    counts = exact_counts(spark, sf_dir, 3)
    others = [corpus.ngrams(docs, [3]).select("ngram") for docs in work.test_sets(spark, sf_dir).values()]
    every = counts.select("ngram", "freq").unionByName(reduce(DataFrame.unionByName, others).withColumn("freq", F.lit(0).cast("long")))
    return counts, every.groupBy("ngram").agg(F.max("freq").alias("freq")), max(1, counts.count())


def _rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``(ngram, freq)``: a row for each trigram of the corpus with 1, and of the test sets with 0."""
    others = [corpus.ngrams(docs, [3]).select("ngram") for docs in work.test_sets(spark, sf_dir).values()]
    each = corpus.ngrams(work.english(spark, sf_dir), [3]).select("ngram", F.lit(1).cast("long").alias("freq"))
    return each.unionByName(reduce(DataFrame.unionByName, others).withColumn("freq", F.lit(0).cast("long")))


def count_min(spark: SparkSession, sf_dir: str) -> DataFrame:
    different = scratch.written(exact_counts(spark, sf_dir, 3).agg(F.count(F.lit(1))), "different").head()[0]
    width, depth = math.ceil(math.e * max(1, different) / 10), math.ceil(-math.log(RATE))
    return baselines.count_min_answers(_rows(spark, sf_dir), width, depth)


def bloom(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every n-gram enters once for each level of its count, and the bits are for so many entries."""
    level = F.floor(F.log2("freq")) + 1
    entries, top = scratch.written(exact_counts(spark, sf_dir, 3).agg(F.sum(level).alias("entries"), F.max(level).alias("top")), "entries").head()
    hashes = math.ceil(-math.log2(RATE))
    bits = math.ceil(max(1, entries or 0) * hashes / math.log(2))
    return baselines.bloom_answers(_rows(spark, sf_dir), bits, hashes, levels=int(top or 0) + 1)


def fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts, asked, different = _asked(spark, sf_dir)
    bits = math.ceil(math.log2(different / RATE))
    return baselines.fingerprint_estimate(baselines.fingerprint_lm(counts, bits), asked, bits).join(asked, "ngram")


def quantised(spark: SparkSession, sf_dir: str) -> DataFrame:
    coded = baselines.quantise(kn(spark, sf_dir, of=work.english), 4)
    return rounded(coded.groupBy("n", "code").agg(F.count(F.lit(1)).alias("entries"), F.avg(F.abs(F.col("logp") - F.col("value"))).alias("error")))


def top_5gram_lists(spark: SparkSession, sf_dir: str) -> DataFrame:
    return work.top_k_sweep(work.english(spark, sf_dir), 5, 8, work.SHARES["five"])


def _catalogue() -> dict[str, tuple[Query, str | None]]:
    q: dict[str, tuple[Query, str | None]] = {}
    for n in (1, 2, 3, 5, 7, 9):
        q[f"ngram_exact_{n}"] = (partial(exact_counts, n=n), sql.exact(n))
    for n in (1, 2, 3, 4, 5, 7, 9):
        for e in (55, 8, 2):
            q[f"stream_counts_n{n}_e{e}"] = (partial(replayed, n=n, epochs=e), sql.stream_counts(n, e))
    q["stream_counts_clean"] = (partial(replayed, n=5, epochs=8, tail="clean"), sql.stream_counts(5, 8, "clean"))
    q["stream_counts_support"] = (partial(replayed, n=1, epochs=1000, support=0.005), sql.stream_counts(1, 1000, support=(1, 200)))
    q["stream_pooled"] = (pooled, sql.pooled([1, 2, 3, 4, 5], 8))
    q["stream_sharded_p4"] = (sharded, sql.sharded(5, 55, 4))
    q["stream_sharded_local"] = (sharded_local, None)
    q["stream_incremental_b4"] = (incremental, sql.stream_counts(5, 55))
    q["space_trace"] = (trace, sql.space_trace(5, 22))
    q["memory_model"] = (memory, None)
    q["space_bound"] = (space_bound, sql.space_bound(5, 22))
    q["guarantees"] = (guarantees, sql.guarantees(f"SELECT ngram, doc_id AS major, row_number() OVER (PARTITION BY doc_id ORDER BY line_no, start) AS minor FROM ng", sql.grams(sql.EN, [1])))
    q["worked_example"] = (worked_example, sql.guarantees(sql.SUPPLIERS))
    for name, docs, of in (("5gram", sql.EN, work.english), ("7gram", sql.EN_SMALL, work.small), ("9gram", sql.EN_SMALL, work.small)):
        n = int(name[0])
        q[f"eps_sweep_{name}"] = (lambda spark, d, n=n, of=of: rounded(work.epsilon_sweep(of(spark, d), n)), sql.epsilon_sweep(docs, n))
        e, shares = (8, "five") if n == 5 else (4, "seven")
        q[f"topk_{name}"] = (lambda spark, d, n=n, of=of, e=e, shares=shares: rounded(work.top_k_sweep(of(spark, d), n, e, work.SHARES[shares])), sql.top_k_sweep(docs, n, e, shares))
    q["eps_sweep_5gram_overlap"] = (lambda spark, d: rounded(work.epsilon_sweep(work.english(spark, d), 5, scope="overlap")), sql.epsilon_sweep(sql.EN, 5, "overlap"))
    for test in sql.TESTS:
        q[f"coverage_{test}"] = (lambda spark, d, test=test: rounded(work.coverage(spark, d, test)), sql.coverage(test))
    q["count_file_sizes"] = (work.count_file_sizes, None)
    q["coverage_savings"] = (lambda spark, d: rounded(work.coverage_savings(spark, d)), None)
    for zero in ("stop", "halve", "floor"):
        q[f"stream_feature_{zero}"] = (lambda spark, d, zero=zero: rounded(feature(spark, d, zero)), sql.stream_feature(5, 8, zero))
    q["sentence_feature"] = (sentence_feature, sql.stream_feature(5, 8, "stop", sentence=True))
    q["relfreq_exact"] = (relfreq_exact, sql.relfreq(2, None))
    q["relfreq_stream"] = (relfreq_stream, sql.relfreq(3, 8))
    q["cutoff_sweep"] = (lambda spark, d: work.cutoff_sweep(work.english(spark, d)), sql.cutoff_sweep())
    q["corpus_stats"] = (lambda spark, d: rounded(work.corpus_statistics(spark, d), 4), sql.corpus_statistics())
    q["corpus_bytes"] = (work.corpus_bytes, None)
    q["kn_discounts"] = (kn_discounts, sql.kn_discounts())
    q["kn_unigram_ppl"] = (kn_unigram_ppl, sql.kn_unigram_ppl())
    q["kn_trigram"] = (lambda spark, d: rounded(kn(spark, d).select("n", "ngram", "logp", "logbow")), sql.kn_trigram())
    q["kn_from_stream"] = (kn_from_stream, sql.kn_trigram(2))
    q["entropy_sweep"] = (entropy, None)
    q["bleu"] = (lambda spark, d: rounded(metrics.bleu(work.noisy_hypotheses(spark, d))), sql.bleu())
    q["nist"] = (lambda spark, d: rounded(metrics.nist(work.noisy_hypotheses(spark, d))), sql.nist())
    q["meteor"] = (meteor, None)  # alignments: held against plain Python in the tests
    q["translation_scores"] = (translation_scores, sql.bleu_and_nist())
    q["bootstrap"] = (bootstrap, None)
    for name, run in (("rerank", work.translation), ("rerank_intervals", work.translation_intervals), ("counts_or_probabilities", work.counts_or_probabilities), ("cutoff_scores", work.cutoff_scores), ("entropy_scores", work.entropy_scores)):
        q[name] = (lambda spark, d, run=run: rounded(run(spark, d)), None)
    q["shard_grid"] = (lambda spark, d: work.shard_grid(work.english(spark, d), 5, 55), sql.shard_grid(5, 55))
    q["summary_errors"] = (lambda spark, d: rounded(work.summary_errors(work.english(spark, d))), None)
    q["part_heavy_hitters"] = (part_items, sql.items(sql.PARTS, 1, 8))
    q["part_pair_associations"] = (part_associations, sql.items(sql.PAIRS, 2, 2))
    q["event_trigrams"] = (event_trigrams, sql.items(sql.TRIGRAMS, 3, 22))
    q["page_bigrams"] = (page_bigrams, sql.page_bigrams(8))
    q["skip_bigrams"] = (skip_bigrams, sql.skip_bigrams(2, 8))
    q["class_trigrams"] = (class_trigrams, sql.class_trigrams(1000, 8))
    q["events_daily_windows"] = (daily_events, "SELECT strftime(ts, '%Y-%m-%d') AS day, event_type, count(*) AS count FROM events GROUP BY ALL")
    q["session_windows"] = (sessions, "WITH a AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS cut FROM events), b AS (SELECT user_id, sum(cut) OVER (PARTITION BY user_id ORDER BY ts) AS s FROM a), c AS (SELECT user_id, s, count(*) AS n FROM b GROUP BY ALL) SELECT user_id, count(*) AS sessions, max(n) AS longest FROM c GROUP BY user_id")
    q["interval_events"] = (interval_events, "SELECT a.event_type AS first, b.event_type AS second, count(*) AS pairs FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id <> b.event_id AND date_diff('second', date_trunc('second', a.ts), date_trunc('second', b.ts)) BETWEEN 0 AND 3600 GROUP BY ALL")
    q["asof_events"] = (asof_events, "SELECT a.event_id, (SELECT arg_max(b.event_id, (b.ts, b.event_id)) FROM events b WHERE b.user_id = a.user_id AND b.event_id % 2 = 0 AND b.ts <= a.ts) AS last_even FROM events a WHERE a.event_id % 2 = 1")
    q["json_props"] = (json_props, "SELECT event_type, key, count(*) AS events FROM (SELECT event_type, unnest(json_keys(props)) AS key FROM events) GROUP BY ALL")
    sized = f"WITH {sql.lines('SELECT doc_id, text FROM documents')}, sz AS (SELECT doc_id, n, sum(greatest(0, len(w) - n + 1)) AS total FROM toks, (VALUES (1), (3), (5)) AS o(n) GROUP BY ALL)"
    q["rollup_lang_source_n"] = (rollup_counts, f"{sized} SELECT lang, source, n, CAST(sum(total) AS BIGINT) AS ngrams, count(*) AS documents FROM sz JOIN documents USING (doc_id) GROUP BY ROLLUP (lang, source, n)")
    two = ", ".join(f"{p} AS (SELECT DISTINCT ngram FROM {p}ng)" for p in ("a", "b"))
    sides = ", ".join(sql.grams(f"{sql.EN} AND {sql.SOURCE} % 5 = {r}", [2], p) for r, p in ((0, "a"), (1, "b")))
    q["setops_vocab"] = (vocabulary, f"WITH {sides}, {two} SELECT 'union' AS op, count(*) AS ngrams FROM (SELECT * FROM a UNION SELECT * FROM b) UNION ALL SELECT 'intersect', count(*) FROM (SELECT * FROM a INTERSECT SELECT * FROM b) UNION ALL SELECT 'except', count(*) FROM (SELECT * FROM a EXCEPT ALL SELECT * FROM b)")
    q["distinct_ngrams"] = (distinct, f"WITH {sql.grams(sql.EN, [1, 2, 3])} SELECT n, count(DISTINCT ngram) AS \"distinct\" FROM ng GROUP BY n")
    q["top_unigrams"] = (top_unigrams, f"WITH {sql.grams(sql.EN, [1])} SELECT ngram, count(*) AS freq FROM ng GROUP BY ngram ORDER BY freq DESC, ngram LIMIT 100")
    q["region_top_parts"] = (heavy_order_parts, "SELECT r_name, l_partkey, freq FROM (SELECT *, row_number() OVER (PARTITION BY r_name ORDER BY freq DESC, l_partkey) AS k FROM (SELECT r_name, l_partkey, count(*) AS freq FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name, l_partkey)) WHERE k <= 10")
    q["misra_gries"] = (misra_gries, None)
    q["freq_items"] = (freq_items, None)
    q["approx_top"] = (approx_top, None)
    q["count_min"] = (count_min, None)
    q["bloom"] = (bloom, None)
    q["fingerprint"] = (fingerprint, None)
    q["quantised"] = (quantised, None)
    return q


def queries() -> dict[str, Query]:
    return {name: query for name, (query, _) in _catalogue().items()}


def oracle_sql() -> dict[str, str]:
    return {name: text for name, (_, text) in _catalogue().items() if text is not None}
