"""Measures, language models and baselines on small cases with known results."""

import math

import pytest
from pyspark.sql import functions as F

from freqstream.operators import baselines, corpus, exact, lm, lossy, metrics, relational
from freqstream.plans import registry, workloads
from freqstream.sources import scratch, tables


def counts_of(spark, pairs):
    return spark.createDataFrame([(1, k, v) for k, v in pairs], "n int, ngram string, freq bigint")


def compared(spark, mine, theirs, k, scope="list"):
    ks = spark.createDataFrame([(1, k)], "n int, k bigint")
    return metrics.compare(counts_of(spark, mine), counts_of(spark, theirs), ks, ["n"], scope).head()


def test_compare_lists(spark):
    same = compared(spark, [("a", 3), ("b", 2), ("c", 1)], [("a", 3), ("b", 2), ("c", 1)], 3)
    assert (same["accuracy"], same["rho"], same["mse"]) == (1.0, 1.0, 0.0)
    back = compared(spark, [("a", 1), ("b", 2), ("c", 3)], [("a", 3), ("b", 2), ("c", 1)], 3)
    assert back["rho"] == -1.0
    # Two common items far apart in one list: below -1 by list ranks, not in the overlap.
    mine = [("x", 9), ("a", 8), ("y", 7), ("z", 6), ("b", 5)]
    theirs = [("b", 9), ("q", 8), ("r", 7), ("s", 6), ("a", 5)]
    assert compared(spark, mine, theirs, 5)["rho"] < -1
    assert compared(spark, mine, theirs, 5, "overlap")["rho"] == -1.0
    none = compared(spark, [("a", 1)], [("b", 1)], 1)
    assert none["accuracy"] == 0 and none["rho"] is None and none["mse"] is None


def test_stream_feature_by_hand(spark):
    counts = spark.createDataFrame([(1, "w", 8), (2, "v w", 4)], "n int, ngram string, freq bigint")
    tokens = spark.createDataFrame([(1, ["u", "v", "w"])], "sent_id bigint, words array<string>")
    last = lambda zero: lm.stream_feature(tokens, counts, 3, zero=zero).filter("at = 2").head()["score"]
    assert last("stop") == pytest.approx(math.log(0.5))
    assert last("halve") == pytest.approx(math.log(0.5) / 2)
    assert last("floor") == pytest.approx(math.log(0.5) / 2 + math.log(1 / 8))
    assert lm.stream_feature(tokens, counts, 3).filter("at = 0").head()["score"] == pytest.approx(math.log(1 / 8))


def test_unseen_extension_can_outrank_a_rare_one(spark):
    rows = [(1, "w", 8), (1, "x", 8), (2, "v w", 1)]
    counts = spark.createDataFrame(rows, "n int, ngram string, freq bigint")
    tokens = spark.createDataFrame([(1, ["v", "w"]), (2, ["v", "x"])], "sent_id bigint, words array<string>")
    got = {r["sent_id"]: r["score"] for r in lm.stream_feature(tokens, counts, 2).filter("at = 1").collect()}
    assert got[2] > got[1]


@pytest.fixture(scope="module")
def trigrams(spark, sf_dir):
    model = baselines.kneser_ney(exact.counts(corpus.ngrams(workloads.small(spark, sf_dir), [1, 2, 3])), 3).persist()
    yield model
    model.unpersist()


def test_kneser_ney_sums_to_one(trigrams):
    one = trigrams.filter("n = 1").agg(F.sum(F.exp("logp"))).head()[0]
    assert one == pytest.approx(1.0)
    # Explicit shares and the backed-off rest of a context: sum p + gamma (1 - sum of lower p) = 1.
    low = trigrams.filter("n = 1").select(F.col("word"), F.exp("logp").alias("low"))
    sums = trigrams.filter("n = 2").join(low, "word").groupBy("context").agg(F.sum(F.exp("logp")).alias("p"), F.sum("low").alias("low"))
    bow = trigrams.filter("n = 1").select(F.col("ngram").alias("context"), F.exp("logbow").alias("g"))
    worst = sums.join(bow, "context").agg(F.max(F.abs(F.col("p") + F.col("g") * (1 - F.col("low")) - 1))).head()[0]
    assert worst < 1e-9


def nodes(df):
    return df._jdf.queryExecution().analyzed().toString().count("\n")


def test_entropy_pruning(trigrams):
    judged = baselines.entropy_losses(trigrams, 3)
    sizes = [judged.filter(F.col("loss") >= e).count() for e in (0.0, 1e-6, 1e-4)]
    assert sizes[0] == trigrams.count() >= sizes[1] > sizes[2]
    kept = judged.filter("loss >= 1e-4")
    orphans = kept.filter("n = 3").join(kept.filter("n = 2").select(F.col("ngram").alias("context")), "context", "left_anti")
    assert orphans.count() == 0
    # Plans do not grow with the order.
    assert nodes(trigrams) < 20 and nodes(judged) < 40


def by_hand(model, words):
    """Backed-off probability of the last word."""
    while True:
        found = model.get(" ".join(words))
        if found:
            return math.exp(found[0])
        if len(words) == 1:
            return 1e-12
        weight = model.get(" ".join(words[:-1]), (0, 0.0))[1]
        return math.exp(weight) * by_hand(model, words[1:])


@pytest.mark.parametrize("cut", ["entropy", "count"])
def test_pruned_models_sum_to_one(spark, sf_dir, trigrams, cut):
    """Explicit and backed-off shares of every context add up, also where a suffix was pruned below a kept n-gram."""
    if cut == "entropy":
        pruned = baselines.entropy_prune(trigrams, 1e-5, 3)
    else:
        pruned = baselines.cutoff_prune(trigrams, exact.counts(corpus.ngrams(workloads.small(spark, sf_dir), [1, 2, 3])), 2, 3)
    rows = pruned.collect()
    assert 0 < len(rows) < trigrams.count()
    model = {r["ngram"]: (r["logp"], r["logbow"]) for r in rows}
    words = [r["ngram"] for r in rows if r["n"] == 1]
    assert math.fsum(math.exp(model[w][0]) for w in words) == pytest.approx(1.0)
    contexts = sorted({r["context"] for r in rows if r["n"] > 1})
    for context in [c for c in contexts if " " not in c][:3] + [c for c in contexts if " " in c][:3]:
        total = math.fsum(by_hand(model, [*context.split(" "), w]) for w in words)
        assert total == pytest.approx(1.0, abs=1e-6)


def test_backoff_scores_by_hand(spark, sf_dir, trigrams):
    """Many models in one join score as one after the other does by hand, unknown words included."""
    model = {r["ngram"]: (r["logp"], r["logbow"]) for r in trigrams.collect()}
    texts = [r["words"] for r in corpus.sentences(tables.corpus(spark, sf_dir, held=True)).limit(8).collect()]
    texts.append(["neverseen", *texts[0][:4], "neverseen"])
    tokens = spark.createDataFrame(list(enumerate(texts)), "sent_id bigint, words array<string>")
    got = {(r["sent_id"], r["at"]): r["logp"] for r in lm.backoff_logp(tokens, trigrams, 3).collect()}
    assert len(got) == sum(map(len, texts))

    def want(words):
        known = [w if w in model else "<unk>" for w in words]
        weight, at = 0.0, words[-3:]
        while len(at) > 1 and " ".join(at) not in model:
            weight += model.get(" ".join(at[:-1]), (0, 0.0))[1]
            at = at[1:]
        return weight + (model[" ".join(at)][0] if " ".join(at) in model else model[known[-1]][0])

    for (s, i), value in got.items():
        assert value == pytest.approx(want(texts[s][: i + 1]))


def test_translation_scores(spark):
    hyps = spark.createDataFrame([("same", 1, list("abcdef"), list("abcdef")), ("none", 1, list("uvwxyz"), list("abcdef")), ("swap", 1, list("bacdef"), list("abcdef"))], "model string, sent_id bigint, hyp array<string>, ref array<string>")
    bleu = {r["model"]: r["bleu"] for r in metrics.bleu(hyps).collect()}
    assert bleu["same"] == 1.0 and bleu["none"] == 0.0 and 0 < bleu["swap"] < 1
    assert bleu["swap"] == pytest.approx((1 * 3 / 5 * 2 / 4 * 1 / 3) ** 0.25)
    meteor = {r["model"]: r["meteor"] for r in metrics.meteor(hyps).collect()}
    assert meteor["same"] == pytest.approx(1 - 0.5 / 216) and meteor["none"] == 0.0
    nist = {r["model"]: r["nist"] for r in metrics.nist(hyps).collect()}
    assert nist["same"] == pytest.approx(math.log2(6)) and nist["none"] == 0.0
    assert metrics.aligned(list("abab"), list("abab")) == (4, 1)
    assert metrics.aligned(list("ba"), list("ab")) == (2, 2)


def test_bootstrap_holds_the_scores(spark, sf_dir):
    hyps = workloads.noisy_hypotheses(spark, sf_dir).filter("model in ('edit1', 'edit6')")
    stats = metrics.statistics(hyps)
    whole = {r["model"]: r for r in metrics.scores(stats).collect()}
    for name, score in (("bleu", metrics.bleu), ("nist", metrics.nist), ("meteor", metrics.meteor)):
        assert {m: round(r[name], 9) for m, r in whole.items()} == {r["model"]: round(r[name], 9) for r in score(hyps).collect()}
    rows = metrics.bootstrap(stats, 60, base="edit6").collect()
    assert {(r["model"], r["measure"]) for r in rows} == {(m, s) for m in whole for s in metrics.SCORES}
    for r in rows:
        assert r["low"] <= r["score"] <= r["high"] and r["half_width"] > 0
        # One edit is nearer than two in every replicate; a model is never above itself.
        assert r["wins"] == (1.0 if r["model"] == "edit1" and r["measure"] == "bleu" else r["wins"]) and (r["model"] != "edit6" or r["wins"] == 0)


def test_gzip_bytes(spark, sf_dir, monkeypatch):
    import gzip

    counts = exact.counts(corpus.ngrams(workloads.small(spark, sf_dir), [1, 2]))
    for n in (1, 2):
        lines = sorted(f"{r['ngram']}\t{r['freq']}\n" for r in counts.filter(F.col("n") == n).collect())
        whole = len(gzip.compress("".join(lines).encode(), 9))
        got = metrics.gzip_bytes(counts, ["n"]).filter(F.col("n") == n).head()["gzip_bytes"]
        assert abs(got - whole) <= 0.02 * whole
    monkeypatch.setattr(metrics, "PART_BYTES", 1 << 16)
    assert metrics.gzip_bytes(counts, ["n"]).agg(F.sum("gzip_bytes")).head()[0] > 0


def test_count_files_in_passes(spark, sf_dir, monkeypatch):
    """files made in passes over ranges of n-grams have the lines, and about the size, of files made whole."""
    docs, orders, epochs = workloads.tables.corpus(spark, sf_dir, held=False), (1, 3), (8, 2)
    found = workloads.folds(docs, orders, epochs)
    rows = lossy.alive(found).select("n", "epochs", "ngram", "freq").unionByName(workloads.true_counts(found).select("n", F.lit(0).alias("epochs"), "ngram", "freq"))
    want = {(r["n"], r["epochs"]): r["gzip_bytes"] for r in metrics.gzip_bytes(rows, ["n", "epochs"]).collect()}
    files = {}
    for r in rows.collect():
        files.setdefault((r["n"], r["epochs"]), []).append(f"{r['ngram']}\t{r['freq']}\n")
    got = {(r["n"], r["epochs"]): r["gzip_bytes"] for r in workloads.count_file_sizes(spark, sf_dir, orders, epochs).collect()}
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) <= 0.02 * want[k] for k in want)
    # Many passes and spans: with the compressor left out, sizes are those of the lines.
    monkeypatch.setattr(workloads, "SPAN_BYTES", 1 << 16)
    monkeypatch.setattr(workloads, "PASS_BYTES", 1 << 18)
    monkeypatch.setattr(metrics, "packed", lambda lines: lines.select("_key", F.octet_length("_line").cast("long").alias("_bytes")))
    got = {(r["n"], r["epochs"]): r["gzip_bytes"] for r in workloads.count_file_sizes(spark, sf_dir, orders, epochs).collect()}
    assert got == {k: sum(len(x.encode()) for x in lines) for k, lines in files.items()}


def test_reranking_runs_all_models(spark, sf_dir, monkeypatch):
    """Four exact and eight stream models, every one on every test line; the trend of the larger corpus is not asserted here."""
    bench = workloads.Bench(spark, sf_dir)
    hyps, sizes = bench.hypotheses(bench.exact_models(), bench.stream_models(workloads.STREAM_MODELS), bench.pruned_models(cutoffs=(1, 5)), bench.pruned_models(epsilons=(0.0, 1e-4)))
    lines = bench.cands.filter("not dev").select("sent_id").distinct().count()
    assert {r["count"] for r in hyps.groupBy("model").count().collect()} == {lines}
    by = {r["model"]: r["rows"] for r in sizes.collect()}
    assert len(by) == 16 and by["5-gram big"] > by["3-gram big"] > by["3-gram small"]
    assert by["stream 9 (E=2)"] > by["stream 4 (E=2)"] > by["3-gram small"] and by["stream 4 (E=2)"] > by["stream 4 (E=8)"]
    assert by["cutoff 1"] == by["entropy 0"] == by["5-gram big"] > by["cutoff 5"] and by["entropy 0"] > by["entropy 0.0001"]
    # What the exact model keeps whole scores as the exact model does.
    scores = {r["model"]: r["bleu"] for r in metrics.bleu(hyps).collect()}
    assert scores["cutoff 1"] == pytest.approx(scores["5-gram big"], abs=0.01)


def test_model_tables_go(spark, sf_dir, monkeypatch):
    """a model's written tables hold n-grams once, and those that only lead to the losses go."""
    docs, kept, gone = workloads.small(spark, sf_dir).limit(20), {}, []
    written, dropped = scratch.written, scratch.dropped

    def writes(df, name="step", by=None):
        kept[name] = set(df.columns)
        return written(df, name, by)

    monkeypatch.setattr(scratch, "written", writes)
    monkeypatch.setattr(scratch, "dropped", lambda df: (gone.append(df._written_at.rsplit("/", 1)[1].rsplit("-", 1)[0]), dropped(df)))
    rows = {r["epsilon"]: r["produced"] for r in workloads.entropy_sweep(docs, 3, [1e-6]).collect()}
    counts = exact.counts(corpus.ngrams(docs, [1, 2, 3]))
    assert rows[0.0] == baselines.adjusted(counts, 3).count() + 1 > rows[1e-6] > 0
    assert not any(c & {"word", "_s"} for c in kept.values())
    assert sorted(gone) == sorted(["counts", "adjusted", "weights", "order-1", "order-2", "order-3", "lower-3", "lower-2"])


def test_bench_counts_what_its_models_have(spark, sf_dir):
    """longer n-grams than a query's models have are neither asked nor counted, and exact counts take no places."""
    bench = workloads.Bench(spark, sf_dir, {"big": 3}, stream=False)
    assert bench.asked.agg(F.max("n")).head()[0] == 3
    want = exact.counts(corpus.ngrams(tables.corpus(spark, sf_dir, held=False), [1, 2, 3]))
    got = bench.counts("big")
    assert got.count() == want.count() and got.exceptAll(want).count() == 0 and "tops" not in bench._folds["big"].columns


def test_screen_travels_as_bits(spark, monkeypatch):
    """the screen is a few wide rows, not one for each n-gram; all that is asked stays, and beyond its bits a join decides."""
    grams = lambda count: spark.range(count).select((F.col("id") % 5 + 1).cast("int").alias("n"), F.concat(F.lit("w "), F.col("id").cast("string")).alias("ngram"))
    slots, bits = relational.screen_of(grams(100_000))
    assert bits.count() == slots == 16 and {r["size"] for r in bits.select(F.size("_bits").alias("size")).collect()} == {relational.SLOT_BITS // 64}
    for most in (relational.SCREEN_BITS, relational.SLOT_BITS):
        monkeypatch.setattr(relational, "SCREEN_BITS", most)
        for count in (0, 1, 100_000):
            asked = grams(count)
            found = relational.screened(grams(150_000), asked)
            assert found.columns == ["n", "ngram"] and found.join(asked, ["n", "ngram"]).count() == count
            assert found.count() - count <= 50_000 // 6
    assert relational.screen_of(grams(100_000)) is None and found.count() == 100_000


def test_stream_features_are_planned_alone(spark, sf_dir):
    """F3, F7, F8: the plan of all stream models' features holds no model's joins by level."""
    bench = workloads.Bench(spark, sf_dir, {"small": 3, "big": 3})
    features, _ = bench.stream_models({"a": (3, 8), "b": (3, 2)})
    assert features._jdf.queryExecution().analyzed().toString().count("Join") == 1
    assert {r["count"] for r in features.groupBy("model").count().collect()} == {bench.cands.count()}


def test_heap_is_given_back(spark, monkeypatch):
    """F3, F4, F6, F7, F8: a written step collects the driver's garbage when its heap has grown, and only then."""
    beans = spark.sparkContext._jvm.java.lang.management.ManagementFactory.getGarbageCollectorMXBeans()
    full = lambda: sum(b.getCollectionCount() for b in beans if "Old" in b.getName() or "MarkSweep" in b.getName())
    monkeypatch.setattr(scratch, "HEAP_SHARE", 2.0)
    before = full()
    assert scratch.written(spark.range(3)).count() == 3 and full() == before
    monkeypatch.setattr(scratch, "HEAP_SHARE", 0.0)
    assert scratch.written(spark.range(3)).count() == 3 and full() > before


def test_sketches_keep_their_bounds(spark, sf_dir):
    counts = exact.counts(corpus.ngrams(workloads.small(spark, sf_dir), [1])).persist()
    total = counts.agg(F.sum("freq")).head()[0]
    true = {r["ngram"]: r["freq"] for r in counts.collect()}
    cm = baselines.count_min_estimate(baselines.count_min(counts, 500, 4), counts, 500, 4).collect()
    assert all(r["estimate"] >= true[r["ngram"]] for r in cm)
    mg = baselines.frequent_items(corpus.ngrams(workloads.small(spark, sf_dir), [1]).repartition(3), 50).collect()
    low = {r["ngram"]: r["low"] for r in mg}
    assert len(low) <= 50
    assert all(true[k] - total / 51 <= low.get(k, 0) <= true[k] for k in true)
    bloom = baselines.bloom_estimate(baselines.bloom_lm(counts, 1 << 18, 4), counts, 1 << 18, 4).collect()
    assert all(r["estimate"] * 2 > true[r["ngram"]] for r in bloom)
    prints = baselines.fingerprint_estimate(baselines.fingerprint_lm(counts, 30), counts, 30).collect()
    assert all(r["estimate"] == true[r["ngram"]] for r in prints)


def test_models_of_the_whole_corpus(spark, sf_dir, monkeypatch):
    """What the model queries read: all English documents, and orders 1 to 5 for the entropy sweep."""
    english = workloads.english(spark, sf_dir)
    monkeypatch.setattr(workloads, "entropy_sweep", lambda docs, order=3: (docs, order))
    docs, order = registry.entropy(spark, sf_dir)
    assert order == 5 and docs.count() == english.count()
    monkeypatch.setattr(lossy, "replay", lambda stream, **_: stream)
    assert registry.skip_bigrams(spark, sf_dir).count() == corpus.skip_ngrams(english, 2, 2).count()
    assert registry.class_trigrams(spark, sf_dir).count() == corpus.ngrams(english, [3]).count()
    monkeypatch.setattr(baselines, "kneser_ney", lambda counts, order: counts.withColumns({"logp": F.lit(0.0), "value": F.lit(0.0), "code": F.lit(0)}))
    monkeypatch.setattr(baselines, "quantise", lambda model, bits: model)
    assert registry.quantised(spark, sf_dir).agg(F.sum("entries")).head()[0] == exact.counts(corpus.ngrams(english, [1, 2, 3])).count()


def test_summaries_answer_for_rare_and_absent(spark, sf_dir):
    """All counted trigrams and absent ones are asked, and errors stay near the stated rate."""
    asked = exact.counts(corpus.ngrams(workloads.english(spark, sf_dir), [3])).count()
    for query in (registry.count_min, registry.bloom, registry.fingerprint):
        rows = query(spark, sf_dir).select("ngram", "freq", "estimate").collect()
        assert sum(r["freq"] > 0 for r in rows) == asked and len({r["ngram"] for r in rows}) == len(rows)
        absent = [r for r in rows if r["freq"] == 0]
        assert absent
        if query is not registry.count_min:
            assert sum(r["estimate"] > 0 for r in absent) <= 0.02 * len(absent) + 2


def test_trends(spark):
    """Finer error rates keep more and err less; recall falls with the order and rises with finer rates."""
    sf = "/root/testdata/sf0.01"
    rows = {r["epochs"]: r for r in workloads.epsilon_sweep(tables.corpus(spark, sf), 5).collect()}
    assert [rows[e]["produced"] for e in workloads.EPOCHS] == [136, 291, 810, 9233]
    assert [round(rows[e]["accuracy"], 4) for e in workloads.EPOCHS] == [0.4265, 0.5464, 0.6704, 0.6785]
    assert [round(rows[e]["rho"], 4) for e in workloads.EPOCHS] == [-2.3675, 0.0025, -0.0382, -0.0659]
    mse = [rows[e]["mse"] for e in workloads.EPOCHS]
    assert mse == sorted(mse, reverse=True)
    got = {(r["n"], r["epochs"]): round(r["recall"], 4) for r in workloads.coverage(spark, sf, "held", (1, 5)).collect()}
    assert got[(1, 0)] == 0.8907 and got[(5, 0)] == 0.2922 and got[(5, 2)] == 0.0323 and got[(1, 55)] == 0.5001


def test_summaries_by_block(spark, sf_dir, monkeypatch):
    """Blocks made and asked alone answer as the whole tables of bits and cells; no bit travels in the query's plan."""
    rows = registry._rows(spark, sf_dir)
    asked = rows.groupBy("ngram").agg(F.sum("freq").alias("freq")).persist()
    counts, bits, width = asked.filter("freq > 0"), 1 << 19, 150_000
    held = {r["ngram"]: (r["level"], r["estimate"]) for r in baselines.bloom_estimate(baselines.bloom_lm(counts, bits, 5), asked, bits, 5, levels=12).collect()}
    monkeypatch.setattr(baselines, "TOGETHER", 3000)
    found = baselines.bloom_answers(rows, bits, 5, levels=12)
    assert {r["ngram"]: (r["level"], r["estimate"]) for r in found.collect()} == held
    assert found._jdf.queryExecution().optimizedPlan().toString().count("Repartition") == 1
    cells = {r["ngram"]: r["estimate"] for r in baselines.count_min_estimate(baselines.count_min(counts, width, 4), asked, width, 4).collect()}
    assert {r["ngram"]: r["estimate"] for r in baselines.count_min_answers(rows, width, 4).collect()} == cells
    asked.unpersist()


def test_matches_are_counted_in_the_row(spark, monkeypatch):
    """No n-gram is left in the last plan, information comes in passes over shared references; by hand in plain Python."""
    rows = [("a", 1, "x y x z", "x y z x"), ("a", 2, "q", "w e"), ("b", 1, "x z", "x y z x"), ("b", 2, "w e", "w e"), ("c", 1, "x", "z x")]
    hyps = spark.createDataFrame([(m, s, h.split(), r.split()) for m, s, h, r in rows], "model string, sent_id long, hyp array<string>, ref array<string>")
    plan = metrics.statistics(hyps)._jdf.queryExecution().executedPlan().toString()
    assert "Generate" not in plan and "ngram" not in plan
    assert metrics.reference_sets(hyps) == {"a": "a", "b": "a", "c": "c"}
    monkeypatch.setattr(metrics, "PASS_ROWS", 25)
    grams = lambda line, n: [tuple(line.split()[i : i + n]) for i in range(len(line.split()) - n + 1)]
    found = {(r["model"], r["sent_id"]): r for r in metrics.statistics(hyps).collect()}
    assert len(found) == len(rows)
    for m, s, h, r in rows:
        refs = [x for o, _, _, x in rows if o == m]
        for n in range(1, 6):
            both = {g: min(grams(h, n).count(g), grams(r, n).count(g)) for g in grams(h, n)}
            times = lambda g: sum(grams(x, len(g)).count(g) for x in refs)
            above = lambda g: times(g[:-1]) if len(g) > 1 else sum(len(x.split()) for x in refs)
            info = sum(c * math.log2(above(g) / times(g)) for g, c in both.items() if c)
            row = found[m, s]
            assert (row[f"m{n}"], row[f"t{n}"]) == (sum(both.values()), len(grams(h, n))) and math.isclose(row[f"i{n}"], info, abs_tol=1e-9)
