"""Stream counting against a sequential table, and its promises."""

import random
import re

import pytest
from pyspark.sql import functions as F

from freqstream.operators import corpus, exact, lossy, positions, relational
from freqstream.plans import workloads

HAND = "a a b c a d d b c a".split()


def table(items, width, tail="literal"):
    """The sequential algorithm as it is described, step by step."""
    live, epochs = {}, 0
    for i, item in enumerate(items):
        epoch = i // width + 1
        if item in live:
            live[item][0] += 1
        else:
            live[item] = [1, epoch - 1]
        if (i + 1) % width == 0:
            epochs = epoch
            live = {k: v for k, v in live.items() if sum(v) > epoch}
    if tail == "clean" and len(items) % width:
        live = {k: v for k, v in live.items() if sum(v) > epochs + 1}
    return {k: tuple(v) for k, v in live.items()}


def stream_of(spark, items, docs=3):
    size = -(-len(items) // docs) if items else 1
    rows = [(1, x, i // size, i % size) for i, x in enumerate(items)]
    return spark.createDataFrame(rows, "n int, ngram string, doc_id bigint, at bigint")


def docs_of(spark, items, docs=3):
    """The items as the words of documents, ids far apart; some documents hold none."""
    size = -(-len(items) // docs) if items else 1
    rows = [(i * 10**12 + 7, " ".join(items[i * size : (i + 1) * size])) for i in range(docs)]
    return spark.createDataFrame([*rows, (10**12, ""), (10**12 + 1, None)], "doc_id bigint, text string")


def as_dict(df):
    return {r["ngram"]: (r["freq"], r["delta"]) for r in df.collect()}


def test_hand_example(spark):
    stream = stream_of(spark, HAND)
    assert as_dict(lossy.replay(stream, width=4)) == {"a": (4, 0), "c": (1, 2), "d": (2, 1)}
    assert as_dict(lossy.replay(stream, width=4, tail="clean")) == {"a": (4, 0)}


@pytest.mark.parametrize("seed", range(4))
def test_replay_shards_and_batches(spark, seed):
    r = random.Random(seed)
    items = [f"i{min(int(r.expovariate(0.25)), 30)}" for _ in range(r.randint(50, 250))]
    width = r.randint(2, 30)
    stream = stream_of(spark, items, 5).repartition(3)
    want = table(items, width)
    assert as_dict(lossy.replay(stream, width=width)) == want
    assert as_dict(lossy.replay(stream, width=width, tail="clean")) == table(items, width, "clean")
    docs = docs_of(spark, items, 5)
    assert as_dict(lossy.replay(positions.placed(docs.repartition(3), [1]), width=width)) == want
    assert as_dict(lossy.sharded(docs, 1, 1, width=width)) == want
    assert as_dict(workloads.incremental(spark, stream, width, 4)) == want
    true = {x: items.count(x) for x in set(items)}
    for df in (lossy.sharded(docs, 1, 3, width=width), lossy.sharded_local(stream, width)):
        merged = as_dict(df)
        for item, n in true.items():
            if n > len(items) // width:
                assert item in merged
        for item, (freq, delta) in merged.items():
            assert 0 <= true[item] - freq <= delta <= len(items) // width


def test_limits(spark):
    stream = stream_of(spark, HAND)
    assert as_dict(lossy.replay(stream, width=100)) == {r["ngram"]: (r["freq"], 0) for r in exact.counts(stream).collect()}
    assert as_dict(lossy.replay(stream, width=1)) == {}
    assert as_dict(lossy.replay(stream_of(spark, []), width=5)) == {}
    assert lossy.width_of(1e-3) == 1000
    for wrong in ({"width": 0}, {"epsilon": 2.0}, {"width": 3, "epochs": 2}, {"epsilon": 0.1, "support": 0.05}, {"width": 4, "tail": "none"}):
        with pytest.raises(ValueError):
            lossy.replay(stream, **wrong).collect()


def test_worked_example(spark, sf_dir):
    groups = workloads.supplier_groups(spark, sf_dir)
    for width, support in ((1000, 0.01), (50, 0.03), (10, 0.2)):
        assert [r["violations"] for r in workloads.worked_example(groups, width, support).collect()] == [0, 0, 0]
    # Counts that break every promise are reported.
    true = exact.counts(groups)
    wrong = true.limit(3).select("ngram", (F.col("freq") + 1).alias("freq"), F.lit(0).cast("long").alias("delta"))
    lost, _, above = (r["violations"] for r in lossy.guarantees(wrong, true, 1000, groups.count(), 0.001).collect())
    assert above == 3 and lost == true.count() - 3


def test_sweep_equals_replays(spark, sf_dir):
    stream = positions.placed(workloads.english(spark, sf_dir), [1, 3])
    folds = lossy.folded(stream, [20, 7, 3])
    assert folds.select("n", "ngram", "s").exceptAll(exact.counts(corpus.ngrams(workloads.english(spark, sf_dir), [1, 3]))).count() == 0
    found = lossy.alive(folds, "clean").persist()
    for e in (20, 7, 3):
        one = lossy.replay(stream, epochs=e, tail="clean")
        mine = found.filter(F.col("epochs") == e).select(*one.columns)
        assert mine.count() == one.count() > 0 and mine.exceptAll(one).count() == 0
    found.unpersist()


def test_pooled_orders_by_place_then_order(spark):
    docs = docs_of(spark, HAND, 2)
    got = sorted((r["pos"], r["n"], r["ngram"]) for r in positions.placed(docs, [1, 2], pooled=True).collect())
    want = []
    for half in (HAND[:5], HAND[5:]):
        want += [(n, " ".join(half[i : i + n])) for i in range(5) for n in (1, 2) if i + n <= 5]
    assert got == [(k, n, g) for k, (n, g) in enumerate(want)]


def test_space_trace(spark):
    rows = {r["epoch"]: (r["live_before"], r["live_after"]) for r in lossy.space_trace(stream_of(spark, HAND), width=4).collect()}
    assert rows == {1: (3, 1), 2: (3, 2)}


def test_text_contract(spark):
    docs = spark.createDataFrame([(1, "A b  c\n\nd\tE"), (2, None), (3, "x"), (4, "")], "doc_id bigint, text string")
    got = sorted((r["doc_id"], r["at"], r["ngram"]) for r in corpus.ngrams(docs, [2]).collect())
    assert got == [(1, 0, "a b"), (1, 1, "b c"), (1, 2, "d e")]
    totals = {(r["n"], r["doc_id"]): r["total"] for r in corpus.gram_totals(docs, [1, 2]).collect()}
    assert totals[(1, 1)] == 5 and totals[(2, 1)] == 3 and totals[(2, 3)] == 0


def test_positions_do_not_depend_on_partitions(spark, sf_dir):
    docs = workloads.english(spark, sf_dir)
    few = positions.placed(docs, [5])
    many = positions.assign(corpus.ngrams(docs, [5]).repartition(7), buckets=3)
    total = few.agg(F.count(F.lit(1)), F.sum("pos"), F.max("pos"), F.count_distinct("pos")).head()
    assert total == many.agg(F.count(F.lit(1)), F.sum("pos"), F.max("pos"), F.count_distinct("pos")).head()
    assert total[0] == total[3] == 47_824 and total[2] == 47_823
    assert few.select("pos", "ngram").exceptAll(many.select("pos", "ngram")).count() == 0


def test_what_is_shuffled(spark, sf_dir):
    """N-grams are shuffled twice, by item and epoch as partial sums and by item; positions move texts, not n-grams."""
    stream = positions.placed(workloads.english(spark, sf_dir), [5])
    plan = lossy.replay(stream, epochs=8)._jdf.queryExecution().executedPlan().toString()
    assert len(re.findall(r"Exchange hashpartitioning\([^)]*ngram#", plan)) == 2
    assert "ArrowEvalPython" not in plan and "PythonUDF" not in plan and "MapInArrow" not in plan


def test_ranks_and_numbers(spark):
    r = random.Random(5)
    rows = [(r.choice("ab"), f"g{i}", r.choice([1, 1, 1, 2, 5])) for i in range(500)]
    df = spark.createDataFrame(rows, "k string, ngram string, freq long").repartition(6)
    for most in (None, 20):
        cut = None if most is None else spark.createDataFrame([("a", most), ("b", most)], "k string, _most long")
        got = {(x["k"], x["ngram"]): x["rank"] for x in relational.ranked(df, ["k"], most=cut).collect()}
        for k in "ab":
            want = [g for _, g in sorted((-f, g) for kk, g, f in rows if kk == k)]
            for i, g in enumerate(want[: most or len(want)]):
                assert got[k, g] == i + 1


def test_skip_ngrams(spark):
    docs = spark.createDataFrame([(1, "a b c d\nx y"), (2, None), (3, "")], "doc_id bigint, text string")
    rows = lambda n, k: [r["ngram"] for r in corpus.skip_ngrams(docs, n, k).orderBy("doc_id", "at").collect()]
    assert rows(2, 1) == ["a b", "a c", "b c", "b d", "c d", "x y"]
    assert rows(3, 1) == ["a b c", "a b d", "a c d", "b c d"]
    assert rows(2, 0) == [r["ngram"] for r in corpus.ngrams(docs, [2]).orderBy("doc_id", "at").collect()]
    assert rows(1, 3) == list("abcdxy")


def test_event_ngrams_across_cells(spark, monkeypatch):
    monkeypatch.setattr(corpus, "CELL", 5)
    r = random.Random(2)
    rows = [(i, 1 if i % 3 else r.randint(2, 6), r.randint(0, 40), r.choice("xyz")) for i in range(120)]
    events = spark.createDataFrame(rows, "event_id long, user_id long, ts long, event_type string")
    got = sorted((x["doc_id"], x["at"], x["ngram"]) for x in corpus.event_ngrams(events, 3).collect())
    want = []
    for user in range(1, 7):
        types = [t for _, _, t in sorted((ts, i, t) for i, u, ts, t in rows if u == user)]
        want += [(user, k, " ".join(types[k : k + 3])) for k in range(len(types) - 2)]
    assert got == want
