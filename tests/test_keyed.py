"""N-grams as numbers against n-grams as texts."""

import pytest
from pyspark.sql import functions as F

from freqstream.operators import corpus, exact, keyed, lossy, metrics, positions, relational
from freqstream.plans import workloads
from freqstream.sources import tables

ODD = ["The cat  SAT\ton\r\n\nthe\fcat sat", None, "", " \n ", "one", "ÄÖ ß x \U0001f600 ÄÖ\nthe cat", "cat", "the", "İ İ K", "a a a a a a a a"]


def odd_docs(spark):
    return spark.createDataFrame([(i, t) for i, t in enumerate(ODD)], "doc_id long, text string")


@pytest.mark.parametrize("chunk", [1, 1 << 22])
def test_numbers_count_as_texts(spark, monkeypatch, chunk):
    monkeypatch.setattr(keyed, "CHUNK", chunk)
    orders = [1, 2, 3, 7]
    got = keyed.counted(odd_docs(spark), orders).groupBy("n", "occ").count()
    want = exact.counts(corpus.ngrams(odd_docs(spark), orders)).groupBy("n", F.col("freq").alias("occ")).count()
    assert got.count() > 0 and got.exceptAll(want).count() == want.exceptAll(got).count() == 0


@pytest.mark.parametrize("most", [0, 2_000_000])
def test_passes_fold_as_texts(spark, sf_dir, monkeypatch, most):
    """every n-gram lies in one pass, and its fold is that of its text; a screen drops none that are asked."""
    monkeypatch.setattr(relational, "BROADCAST_MOST", most)
    docs, epochs = tables.corpus(spark, sf_dir, held=False), [20, 3]
    texts, lengths = keyed.placed(docs, [1, 3])
    screen = keyed.screen_of(keyed.counted(docs, [1, 3]))
    got = [lossy.folded_keys(texts, lengths, epochs, (k, 3), screen).select("n", "length", "s", "tops") for k in range(3)]
    whole = lossy.folded(positions.placed(docs, [1, 3]), epochs).select("n", "length", "s", "tops")
    assert min(g.count() for g in got) > 0
    both = got[0].unionByName(got[1]).unionByName(got[2])
    assert both.exceptAll(whole).count() == whole.exceptAll(both).count() == 0


@pytest.mark.parametrize("test", ["held", "conv"])
def test_coverage_in_passes(spark, sf_dir, monkeypatch, test):
    """the shares of the test set that are found do not change with the number of passes."""
    monkeypatch.setattr(keyed, "PASS_ROWS", 40_000)
    docs = tables.corpus(spark, sf_dir, held=False)
    found = lossy.folded(positions.placed(docs, [1, 5]), [8, 2])
    every = lossy.alive(found).select("n", "epochs", "ngram").unionByName(found.select("n", F.lit(0).alias("epochs"), "ngram"))
    settings = spark.createDataFrame([(n, e) for n in (1, 5) for e in (0, 8, 2)], "n int, epochs int")
    asked = corpus.ngrams(workloads.test_sets(spark, sf_dir)[test], [1, 5])
    want = metrics.recall(asked, every, settings).collect()
    assert keyed.passes(keyed.placed(docs, [1, 5])[1]) > 1
    assert sorted(workloads.coverage(spark, sf_dir, test, (1, 5), (8, 2)).collect()) == sorted(want)


def test_coverage_travels_packed(spark, sf_dir, monkeypatch):
    """n-grams travel as arrays in one shuffle, in a bounded number of passes, and nothing changes with how much is held."""
    assert keyed.passes({1: 10**12, 5: 10**12}) == keyed.MOST_PASSES
    want = sorted(workloads.coverage(spark, sf_dir, "conv", (1, 3), (8, 2)).collect())
    monkeypatch.setattr(keyed, "HOLD_BYTES", 1)
    monkeypatch.setattr(keyed, "slots_of", lambda spark: 3)
    assert sorted(workloads.coverage(spark, sf_dir, "conv", (1, 3), (8, 2)).collect()) == want
    texts, lengths = keyed.placed(tables.corpus(spark, sf_dir, held=False), [3])
    plan = lossy.found_keys(texts, lengths, [8], keyed.counted(odd_docs(spark), [3]))._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Repartition") == 1 and "Window" not in plan


def test_shard_grid_in_passes(spark, sf_dir, monkeypatch):
    """F8: all numbers of shards from one count give what counting in shards gives, whatever the passes."""
    monkeypatch.setattr(keyed, "WHOLE_ROWS", 20_000)
    docs = tables.corpus(spark, sf_dir)
    true = exact.counts(corpus.ngrams(docs, [5])).select("ngram", F.col("freq").alias("true"))
    got = {r["shards"]: (r["produced"], r["worst"], r["added"]) for r in workloads.shard_grid(docs, 5, 55, (1, 3, 8)).collect()}
    for p in (1, 3, 8):
        gap = F.col("true") - F.col("freq")
        assert got[p] == tuple(lossy.sharded(docs, 5, p, epochs=55).join(true, "ngram").agg(F.count("*"), F.max(gap), F.sum(gap)).head())
    none = workloads.shard_grid(docs.limit(0), 5, 55, (1, 2)).collect()
    assert [(r["produced"], r["worst"], r["added"]) for r in none] == [(0, None, None)] * 2
