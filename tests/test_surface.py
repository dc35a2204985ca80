"""Registered queries against DuckDB, streaming, files and SQL functions."""

import math
import time

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__
from freqstream.functions.register import register
from freqstream.operators import corpus, exact, lossy, positions
from freqstream.plans import registry, workloads
from freqstream.sources import files
from freqstream.streaming import counting

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
CHECKED = ["guarantees", "worked_example", "space_bound", "shard_grid", "skip_bigrams", "class_trigrams", "page_bigrams", "kn_from_stream", "translation_scores", "stream_feature_floor", "topk_9gram", "ngram_exact_3", "stream_counts_n5_e8", "stream_sharded_p4", "stream_pooled", "space_trace", "eps_sweep_5gram", "coverage_held", "stream_feature_halve", "relfreq_stream", "cutoff_sweep", "kn_discounts", "corpus_stats", "part_pair_associations", "event_trigrams", "session_windows", "rollup_lang_source_n", "region_top_parts"]


def plain(v):
    return None if isinstance(v, float) and math.isnan(v) else round(v, 6) + 0.0 if isinstance(v, float) else v


@pytest.fixture(scope="module")
def duck(sf_dir):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", CHECKED)
def test_query_equals_sql(spark, sf_dir, duck, name):
    df = registry.queries()[name](spark, sf_dir)
    cols = sorted(df.columns)
    want = duck.sql(registry.oracle_sql()[name])
    assert sorted(want.columns) == cols
    at = [want.columns.index(c) for c in cols]
    theirs = sorted((tuple(plain(row[i]) for i in at) for row in want.fetchall()), key=repr)
    assert sorted((tuple(plain(r[c]) for c in cols) for r in df.collect()), key=repr) == theirs


def test_entry(spark):
    df = __spark_entry__.entry(spark)
    assert df.columns == ["n", "ngram", "freq", "delta"] and df.count() > 0
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_streamed_batches_equal_one_pass(spark, sf_dir, tmp_path):
    stream = corpus.ngrams(workloads.english(spark, sf_dir), [3]).persist()
    counter = counting.BatchCounter(spark, str(tmp_path), 500)
    bounds = [0, 60, 61, 140, 1 << 40]
    for b, (lo, hi) in enumerate(zip(bounds, bounds[1:])):
        counter.add(stream.filter(F.col("doc_id").between(lo, hi - 1)), b)
    counter.add(stream.filter(F.col("doc_id").between(140, 1 << 40)), 3)  # a batch that is run again
    whole = lossy.replay(stream, width=500).select("ngram", "freq", "delta")
    got = counter.result(3)
    assert got.exceptAll(whole).count() == 0 and whole.exceptAll(got).count() == 0


def test_keyed_state(spark, tmp_path):
    items = [f"i{(i * i) % 23}" for i in range(400)]
    spark.createDataFrame([(x,) for x in items], "ngram string").coalesce(1).write.parquet(str(tmp_path / "in"))
    source = spark.readStream.schema("ngram string").parquet(str(tmp_path / "in"))
    query = counting.run_to_memory(counting.stream(source, 20, 3), "keyed", str(tmp_path / "cp"), "update")
    query.awaitTermination(120)
    held = {r["ngram"]: (r["freq"], r["delta"]) for r in spark.table("keyed").collect() if r["freq"]}
    for x in set(items):
        if x in held:
            assert 0 <= items.count(x) - held[x][0] <= held[x][1]
        else:
            assert items.count(x) <= len(items) // 20


def streamed(spark, tmp_path, parts, schema="key string, at string"):
    """A file stream that gives ``parts`` in order, a part a micro-batch."""
    for i, part in enumerate(parts):
        spark.createDataFrame(part, schema).selectExpr("key", "cast(at as timestamp) ts").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        time.sleep(1.1 if i + 1 < len(parts) else 0)  # files are read in the order of their times
    return spark.readStream.schema("key string, ts timestamp").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))


def test_late_events_are_dropped(spark, tmp_path):
    first = [("a", "2024-01-01 00:00:10"), ("a", "2024-01-01 05:00:00")]
    late = [("a", "2024-01-01 00:00:20"), ("b", "2024-01-01 04:30:00"), ("b", "2024-01-01 09:00:00")]
    # Rows are late by the watermark that the batch before began with.
    source = streamed(spark, tmp_path, [first, [("b", "2024-01-01 05:10:00")], late, [("c", "2024-01-01 15:00:00")], [("c", "2024-01-01 15:00:00")]])
    counted = counting.windowed(source, "tumbling", "1 hour", "key", delay="2 hours")
    query = counting.run_to_memory(counted, "late", str(tmp_path / "cp"))
    query.awaitTermination(120)
    got = {(r["key"], r["start"].hour): r["count"] for r in spark.table("late").collect()}
    # The third batch's first event lies before the watermark of 3 o'clock; its second one does not.
    assert got == {("a", 0): 1, ("a", 5): 1, ("b", 4): 1, ("b", 5): 1, ("b", 9): 1}


def test_sliding_windows_and_duplicates(spark, tmp_path):
    rows = [("a", "2024-01-01 00:10:00"), ("a", "2024-01-01 00:50:00"), ("a", "2024-01-01 00:50:00")]
    events = spark.createDataFrame(rows, "key string, at string").selectExpr("key", "cast(at as timestamp) ts")
    slid = counting.windowed(events, "sliding", "1 hour", "key", step="30 minutes")
    assert sorted(r["count"] for r in slid.collect()) == [1, 2, 3]
    source = streamed(spark, tmp_path, [rows])
    query = counting.run_to_memory(counting.dedupe(source, ["key", "ts"], "1 hour"), "once", str(tmp_path / "cp"))
    query.awaitTermination(120)
    assert spark.table("once").count() == 2


@pytest.mark.parametrize("fmt", ["parquet", "tsv.gz"])
def test_count_files(spark, sf_dir, tmp_path, fmt):
    counts = exact.counts(corpus.ngrams(workloads.english(spark, sf_dir), [1, 2]))
    path = str(tmp_path / "counts")
    files.write_counts(counts, path, fmt)
    again = files.read_counts(spark, path, fmt).select("n", "ngram", "freq")
    assert again.count() == counts.count() and again.exceptAll(counts).count() == 0


def test_text_and_json_files(spark, tmp_path):
    (tmp_path / "t").mkdir()
    for i, text in enumerate(["one two\nthree", "four five", ""]):
        (tmp_path / "t" / f"f{i}.txt").write_text(text)
    docs = files.read_text(spark, str(tmp_path / "t"))
    assert {r["doc_id"] for r in docs.collect()} == set(range(docs.count())) and docs.filter("text = 'four five'").count() == 1
    assert {r["ngram"] for r in corpus.ngrams(docs, [2]).collect()} == {"one two", "four five"}
    (tmp_path / "d.json").write_text('{"doc_id": 3, "text": "a b", "lang": "en"}\n')
    assert [tuple(r) for r in files.read_json(spark, str(tmp_path / "d.json")).collect()] == [(3, "a b", "en", None)]


def test_models_as_views(spark, sf_dir):
    counts = exact.counts(corpus.ngrams(workloads.english(spark, sf_dir), [1]))
    files.publish(spark, {"true_counts": counts, "kept_counts": lossy.sweep(positions.placed(workloads.english(spark, sf_dir), [1]), [8])})
    row = spark.sql("SELECT count(*) n, min(t.freq - k.freq) low, max(t.freq - k.freq - k.delta) high FROM kept_counts k JOIN true_counts t USING (n, ngram)").head()
    assert row["n"] == 1000 and row["low"] >= 0 and row["high"] <= 0


def test_sql_functions(spark):
    register(spark)
    assert spark.sql("SELECT ngrams(array('a', 'b', 'c'), 2) x, ngrams(array('a'), 2) y").head() == (["a b", "b c"], [])
    assert spark.sql("SELECT backoff_score(array(-1.0D, -2.0D, -4.0D)) x").head()[0] == -5.25
    assert [tuple(r) for r in spark.sql("SELECT * FROM ngram_stream('A b\nc d e', 2)").collect()] == [(0, "a b"), (1, "c d"), (2, "d e")]
    spark.createDataFrame([(x,) for x in "aabcad"], "x string").coalesce(1).createOrReplaceTempView("letters")
    assert spark.sql("SELECT lossy_count(x, 4) y FROM letters").head()[0] == '{"a":[3,0],"d":[1,1]}'
