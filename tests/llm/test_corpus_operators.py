"""Joins, search, repeats, sharding and the pipeline against brute force."""

import hashlib
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from freqstream.llm import exact_topk, jaccard_join, queries, secret_scan, sharding, substring_dedup
from freqstream.llm.common import components, ranked
from freqstream.llm.word_hash import shingle_set

SCHEMA = "doc_id bigint, text string, rep string, comp int, n string, shard string"


def docs_of(spark, texts):
    rows = [(i, t, None, None, "x", None) for i, t in enumerate(texts)]
    return spark.createDataFrame([*rows, (None, "no id", None, 1, None, "s")], SCHEMA)


def near_texts():
    r = np.random.default_rng(1)
    base = [f"w{x}" for x in r.integers(0, 5000, 120)]
    out = []
    for k in range(40):
        copy = list(base)
        for at in r.integers(0, 120, k % 5):
            copy[at] = f"new{k}"
        out.append(" ".join(copy))
    return [*out, None, "", "  ", "one two", "one two", "Solo!", *(" ".join(f"u{x}" for x in r.integers(0, 10**6, 60)) for _ in range(20))]


def brute(texts):
    sets = {d: set(shingle_set(t).tolist()) for d, t in texts.items()}
    near = {d: [e for e in sets if e != d and sets[d] and sets[e] and len(sets[d] & sets[e]) * 10 >= 8 * len(sets[d] | sets[e])] for d in sets}
    label = {d: d for d in sets}
    changed = True
    while changed:
        changed = False
        for d in sets:
            least = min([label[d], *(label[e] for e in near[d])])
            changed |= least < label[d]
            label[d] = least
    return {d: (label[d], len(near[d])) for d in sets}


@pytest.mark.parametrize("block", [4, 1024])
def test_jaccard_classes(spark, monkeypatch, block):
    monkeypatch.setattr(jaccard_join, "BLOCK_LEAST", min(block, 64))
    monkeypatch.setattr(jaccard_join, "BLOCK_MOST", block)
    texts = near_texts()
    docs = docs_of(spark, texts)
    got = {r["doc_id"]: (r["class_id"], r["n_links"]) for r in jaccard_join.classes(docs).collect()}
    assert got == brute(dict(enumerate(texts)))
    if block == 4:
        return
    kept = jaccard_join.keep_one(docs.union(docs.filter("doc_id = 45")))
    assert kept.columns == docs.columns
    assert sorted((r["doc_id"] for r in kept.collect() if r["doc_id"] is not None)) == sorted({c for c, _ in got.values()})
    assert kept.filter("doc_id is null").count() == 1
    assert jaccard_join.classes(docs.limit(0)).count() == 0


def test_walks_stop_where_the_recall_is_reached():
    least = jaccard_join.matched_depth()
    assert 1 < least < jaccard_join.DEPTH
    assert jaccard_join.recall(0.8, least) >= jaccard_join.TARGET > jaccard_join.recall(0.8, least + 1)
    assert jaccard_join.matched_depth(threshold=0.5) < least
    # Sizes whose nearest similarities lie above the threshold stop at longer prefixes; sizes without a partner take no part.
    for size in range(1, 60):
        near = [s / (size + o - s) for o in range(1, 90) for s in range(1, min(size, o) + 1) if 10 * s >= 8 * (size + o - s) and s < size + o - s]
        got = jaccard_join.least_similarity(size)
        assert (got is None) == (not near) and (not near or got == pytest.approx(min(near)))
        assert jaccard_join.matched_depth(size) == (jaccard_join.DEPTH + 1 if not near else max([1] + [d for d in range(1, 13) if jaccard_join.recall(min(near), d) >= 0.995]))
    assert jaccard_join.matched_depth(7) > least


def test_walk_by_definition():
    """A row is tied to the first row of the widest node that some row in it walks up to."""
    r = np.random.default_rng(8)
    for _ in range(30):
        labels = r.integers(0, 3, (40, 7)).astype(np.uint8)
        labels[:, 0] = r.integers(0, 2, 40)
        labels = labels[np.lexsort(labels.T[::-1])]
        stops = r.integers(2, 8, 40)
        got = jaccard_join.walk(labels, stops, 2)
        for i in range(40):
            want = i
            for level in range(2, 7):
                node = [j for j in range(40) if (labels[j, : level + 1] == labels[i, : level + 1]).all()]
                edge = level == 2 and (0 in node or 39 in node)
                if edge or min(stops[j] for j in node) <= level:
                    want = node[0]
                    break
            assert got[i] == want


def test_repeated_ids_hold_texts_of_their_own(spark, monkeypatch):
    monkeypatch.setattr(jaccard_join, "CHUNK", 7)
    base = " ".join(f"w{i}" for i in range(60))
    other = " ".join(f"v{i}" for i in range(60))
    rows = [(1, other), (1, base), (2, base + " more"), (3, other + " more"), (4, base), (4, base), (5, None), (5, ""), (6, "solo words here")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = sorted((r["doc_id"], r["class_id"], r["n_links"]) for r in jaccard_join.classes(docs).collect())
    assert got == sorted([(1, 1, 1), (1, 1, 3), (2, 1, 3), (3, 1, 1), (4, 1, 3), (4, 1, 3), (5, 5, 0), (5, 5, 0), (6, 6, 0)])
    kept = sorted((r["doc_id"], r["text"] or "") for r in jaccard_join.keep_one(docs).collect())
    assert kept == sorted([(1, base), (1, other), (5, ""), (5, ""), (6, "solo words here")])


def test_join_of_given_documents(spark):
    """No link of the given tables is lost: all pairs by their definition, and the recall of the forest."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    sets = {r["doc_id"]: shingle_set(r["text"]) for r in docs.collect()}
    places = {}
    for d, s in sets.items():
        for h in s.tolist():
            places.setdefault(h, []).append(d)
    shared = Counter((a, b) for held in places.values() for i, a in enumerate(held) for b in held[i + 1 :])
    want = Counter()
    for (a, b), n in shared.items():
        if n * 10 >= 8 * (len(sets[a]) + len(sets[b]) - n):
            want.update((a, b))
    got = {r["doc_id"]: r["n_links"] for r in jaccard_join.classes(docs).collect()}
    found, true = sum(got.values()), sum(want.values())
    print(f"links found {found} of {true}")
    assert set(got) == set(sets) and all(got[d] <= want[d] for d in got) and found >= 0.99 * true


def test_long_texts_meet_in_small_blocks(spark, monkeypatch):
    monkeypatch.setattr(jaccard_join, "BLOCK_SHINGLES", 2000)
    r = np.random.default_rng(3)
    base = [f"w{x}" for x in r.integers(0, 10**6, 900)]
    texts = []
    for k in range(12):
        copy = list(base)
        for at in r.integers(0, 900, k):
            copy[at] = f"new{k}"
        texts.append(" ".join(copy))
    got = {x["doc_id"]: (x["class_id"], x["n_links"]) for x in jaccard_join.classes(docs_of(spark, texts)).collect()}
    assert got == brute(dict(enumerate(texts)))


def test_shared_counts():
    r = np.random.default_rng(2)
    sets = [np.unique(r.integers(0, 60, r.integers(1, 40)).astype(np.uint64)) for _ in range(25)]
    want = [[len(np.intersect1d(a, b)) if i != j else 0 for j, b in enumerate(sets)] for i, a in enumerate(sets)]
    got = jaccard_join.shared_counts(sets)
    np.fill_diagonal(got, 0)
    assert got.tolist() == want


def test_components(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(1, 40)] + [(100, 101), (101, 102), (100, 102)], "a bigint, b bigint")
    got = {r["node"]: r["component"] for r in components(edges).collect()}
    assert got == {i: 1 for i in range(1, 41)} | {100: 100, 101: 100, 102: 100}
    assert components(edges.limit(0)).count() == 0


def test_ranked(spark):
    df = spark.range(500).select(F.col("id"), (F.col("id") % 3).alias("g"))
    rows = ranked(df, ["g"], [F.col("id")], F.pmod(F.xxhash64("id"), F.lit(7))).collect()
    for g in range(3):
        assert sorted(r["rank"] for r in rows if r["g"] == g) == list(range(sum(r["g"] == g for r in rows)))


def repeats_by_force(texts, window=20):
    seen, out = set(), {}
    for d in sorted(texts):
        words = (texts[d] or "").encode().split()
        gone = [False] * len(words)
        for i in range(len(words) - window + 1):
            key = tuple(words[i : i + window])
            if key in seen:
                gone[i : i + window] = [True] * window
            seen.add(key)
        out[d] = (len(words), sum(gone), hashlib.sha256(b" ".join(w for w, g in zip(words, gone) if not g)).hexdigest())
    return out


def passages():
    r = np.random.default_rng(4)
    line = " ".join(f"p{i}" for i in range(55))
    texts = [None, "", "short text", line, line, " ".join(["same"] * 70), "x y z " * 30]
    for k in range(40):
        words = [f"v{x}" for x in r.integers(0, 40, 90)]
        texts.append(" ".join([*words[: k * 2], line if k % 2 else "", *words[k * 2 :]]))
    return texts


@pytest.mark.parametrize("collide", [False, True])
def test_repeated_passages(spark, monkeypatch, collide):
    texts = dict(enumerate(passages()))
    if collide:
        # All windows get one of two hashes: equality must come from the words.
        real = substring_dedup._poly
        monkeypatch.setattr(substring_dedup, "_poly", lambda words, size: real(words, size) % np.uint64(2) if size == 20 else real(words, size))
        words = substring_dedup._Words([(t or "").encode() for t in texts.values()])
        starts = words.starts(20)
        owner = np.searchsorted(words.begins, starts, side="right") - 1
        gone = substring_dedup._later(words, starts, substring_dedup._poly(words.hashes, 20)[starts], owner, starts - words.begins[owner], 20)
        seen, want = set(), []
        for s in starts:
            key = tuple(words.words[s : s + 20])
            want.append(key in seen)
            seen.add(key)
        assert gone.tolist() == want
        return
    docs = docs_of(spark, list(texts.values()))
    rows = substring_dedup.digest(substring_dedup.dedup(docs.repartition(3))).collect()
    assert {r["doc_id"]: (r["n_words"], r["n_removed"], r["kept_sha256"]) for r in rows if r["doc_id"] is not None} == repeats_by_force(texts)
    assert [r["n_removed"] for r in rows if r["doc_id"] is None] == [0]
    twice = substring_dedup.dedup(docs.union(docs.filter("doc_id = 3"))).filter("doc_id = 3").collect()
    assert [r["n_removed"] for r in twice] == [0, 0]
    assert substring_dedup.dedup(docs.limit(0)).count() == 0


@pytest.mark.parametrize("seen", [3, 1 << 16])
def test_hot_windows_are_sent_once_a_task(spark, monkeypatch, seen):
    """Common passages in many batches of a task, later places first; what is remembered changes no result."""
    monkeypatch.setattr(substring_dedup, "BYTES", 500)
    monkeypatch.setattr(substring_dedup, "SEEN", seen)
    r = np.random.default_rng(11)
    common = [" ".join(f"c{k}_{x}" for x in range(30)) for k in range(3)]
    texts = {i: " ".join([*(f"w{x}" for x in r.integers(0, 10**6, 15)), common[i % 3], *(f"w{x}" for x in r.integers(0, 10**6, 15))]) for i in range(60)}
    docs = spark.createDataFrame([(i, t) for i, t in texts.items()], "doc_id bigint, text string").orderBy(F.desc("doc_id")).coalesce(1)
    rows = substring_dedup.digest(substring_dedup.dedup(docs)).collect()
    assert {x["doc_id"]: (x["n_words"], x["n_removed"], x["kept_sha256"]) for x in rows} == repeats_by_force(texts)
    hot = substring_dedup.hot_runs(docs)
    assert len(hot) == 3 * 27
    packed = substring_dedup._super_kmers(docs, 1, hot, 20, 4).filter("packed is not null").collect()
    sent = sum(int(n) for row in packed for n in np.frombuffer(row["n"], np.int64))
    every = sum(len(t.split()) - 19 for t in texts.values())
    again = 57 * 11  # windows inside a passage, but for its first sending
    assert sent == every - again if seen > 33 else every - again < sent <= every


def test_frequent_numbers():
    r = np.random.default_rng(12)
    frequent = substring_dedup._Frequent(50)
    items = np.concatenate([np.repeat(np.arange(10, dtype=np.uint64), 300), r.integers(100, 10**9, 3000).astype(np.uint64)])
    r.shuffle(items)
    for part in np.array_split(items, 12):
        frequent.add(part)
        assert len(frequent.items) <= 50 and (np.diff(frequent.items.astype(np.int64)) > 0).all()
    counts = dict(zip(frequent.items.tolist(), frequent.counts.tolist()))
    assert frequent.total == 6000
    assert all(counts[k] <= 300 <= counts[k] + frequent.missed for k in range(10))
    assert frequent.missed <= 6000 / 51


def test_hot_share_follows_the_corpus():
    sizes = [0, 1 << 30, 1 << 36, 1 << 40, 100 << 40]
    shares = [substring_dedup.hot_share(n) for n in sizes]
    assert shares == sorted(shares) and shares[0] == substring_dedup.HOT_LEAST and shares[-1] == substring_dedup.HOT_MOST
    # Between the bounds no run below the share draws more than RUN_BYTES.
    assert (1 << 36) / shares[2] * 36 <= substring_dedup.RUN_BYTES


def top_by_force(vectors, k=10):
    good = {i: np.floor(1024 * np.array(v, float)).astype(int) for i, v in vectors if i is not None and v is not None and all(x is not None and np.isfinite(x) for x in v)}
    out = set()
    for q in good:
        if q % 100 == 0:
            best = sorted((-int(good[q] @ v), i) for i, v in good.items() if i != q and len(v) == len(good[q]))[:k]
            out |= {(q, r, i, -s) for r, (s, i) in enumerate(best, 1)}
    return out


def test_exact_top_k(spark, sf_dir):
    r = np.random.default_rng(6)
    vectors = [(i, [float(x) for x in r.normal(0, 0.2, 8)]) for i in range(350)]
    vectors += [(400, [0.0] * 8), (401, None), (500, [float("nan")] * 8), (402, [None] * 8), (None, [1.0] * 8), (600, [1.0, 2.0]), (601, [float("inf")] * 8), (700, []), (403, vectors[3][1]), (404, vectors[3][1])]
    df = spark.createDataFrame([(i, v, 0, 0) for i, v in [*vectors, vectors[3]]], "vec_id bigint, embedding array<double>, label int, rank int")
    assert {tuple(x) for x in exact_topk.top_k(df).collect()} == top_by_force(vectors)
    assert exact_topk.top_k(df.limit(0)).count() == 0
    given = [(x["vec_id"], x["embedding"]) for x in spark.read.parquet(f"{sf_dir}/embeddings.parquet").collect()]
    assert {tuple(x) for x in queries.op4_exact_topk(spark, sf_dir).collect()} == top_by_force(given)


def test_large_parts_stay_exact():
    r = np.random.default_rng(7)
    rows = r.integers(-(1 << 40), 1 << 40, (30, 4))
    table = exact_topk.to_pivots(rows.astype(float), exact_topk.choose_pivots(rows, 4))
    found = exact_topk.search(rows[:1], np.array([0]), table[:, :1], rows, np.arange(30), table, 5)
    want = sorted((-sum(int(a) * int(b) for a, b in zip(rows[0], v)), i) for i, v in enumerate(rows.tolist()) if i)[:5]
    assert [(-s, v) for _, v, s in found] == want


def test_blocks_are_bounded_and_skipped(spark, monkeypatch):
    """Many small blocks give the same answers, and scores known beforehand leave most vectors unread."""
    monkeypatch.setattr(exact_topk, "CANDIDATE_BLOCK", 32)
    monkeypatch.setattr(exact_topk, "QUERY_BLOCK", 2)
    r = np.random.default_rng(9)
    centres = r.normal(0, 1, (6, 8))
    vectors = [(i, [float(x) for x in centres[i % 6] + r.normal(0, 0.05, 8)]) for i in range(900)]
    df = spark.createDataFrame(vectors, "vec_id bigint, embedding array<double>")
    assert {tuple(x) for x in exact_topk.top_k(df).collect()} == top_by_force(vectors)
    rows = np.floor(1024 * np.array([v for _, v in vectors])).astype(np.int64)
    pivots = exact_topk.choose_pivots(rows, 16)
    table = exact_topk.to_pivots(rows.astype(float), pivots)
    for block in (np.arange(5, 900, 6), np.arange(0, 900, 7)):
        bound = exact_topk.block_bounds(table[:, :50], (rows[:50].astype(float) ** 2).sum(1), table[:, block].min(1), table[:, block].max(1), float((rows[block].astype(float) ** 2).sum(1).max()))
        assert (bound >= (rows[:50] @ rows[block].T).max(1)).all()


def test_sharding(spark):
    texts = [None, "", *(["hot"] * 300), *(f"pair {i // 2}" for i in range(200)), *(f"solo {i}" for i in range(400))]
    docs = docs_of(spark, texts)
    rows = sharding.shard(docs.union(docs.filter("doc_id = 2"))).collect()
    assert len(rows) == len(texts) + 2
    counts = Counter(r["shard"] for r in rows)
    assert max(counts.values()) - min(counts.values()) <= 1 and set(counts) == set(range(16))
    for s in counts:
        assert sorted(r["slot"] for r in rows if r["shard"] == s) == list(range(counts[s]))
    for r in rows:
        text = (texts[r["doc_id"]] if r["doc_id"] is not None else "no id") or ""
        assert (r["size"], r["text_crc32"], r["law"], r["grown_shard"]) == (len(text.encode()) + 1, zlib.crc32(text.encode()), "rows", None)
    pairs = Counter()
    for i in range(302, 502, 2):
        a, b = ({r["shard"] for r in rows if r["doc_id"] == x} for x in (i, i + 1))
        pairs[a == b] += 1
    assert pairs[True] >= 90
    state = sharding.propagate(sharding.measured(docs))
    first = state.withColumn("shard", F.col("first"))
    assert sharding.cut_edges(state).head()["cut"] < sharding.cut_edges(first).head()["cut"]
    assert sharding.shard(docs.limit(0)).count() == 0


@pytest.mark.parametrize("hot, pairs, solo", [(1600, 1400, 400), (0, 2200, 400)])
def test_sharding_joins_what_fits(spark, hot, pairs, solo):
    """Pairs meet beside a group too large for any room left, and in shards that are nearly full of linked documents."""
    texts = [*(["hot"] * hot), *(f"pair {i // 2}" for i in range(2 * pairs)), *(f"solo {i}" for i in range(solo))]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    where = {r["doc_id"]: r["shard"] for r in sharding.shard(docs).collect()}
    counts = Counter(where.values())
    assert len(where) == len(texts) and max(counts.values()) - min(counts.values()) <= 1
    assert sum(where[i] != where[i + 1] for i in range(hot, hot + 2 * pairs, 2)) <= 0.01 * pairs


def test_accepted_moves():
    # A full pair of shards swaps; a mover too large for the room is passed over; nothing moves into a shard over its limit.
    assert sharding.accept([(0, 1, 1, 3), (1, 0, 1, 3)], [10, 10], 10) == [True, True]
    assert sharding.accept([(2, 1, 5, 9), (0, 1, 1, 2), (2, 1, 1, 2)], [10, 8, 12], 10).count(True) == 1
    assert sharding.accept([(2, 1, 5, 9), (0, 1, 1, 2), (2, 1, 1, 2)], [10, 8, 12], 10)[0] is False
    r = np.random.default_rng(2)
    for _ in range(50):
        loads = r.integers(0, 60, 5).tolist()
        movers = [(int(a), int((a + b) % 5), int(g), int(n)) for a, b, g, n in zip(r.integers(0, 5, 40), r.integers(1, 5, 40), r.integers(0, 3, 40), r.integers(1, 9, 40))]
        ok, after = sharding.accept(movers, loads, 40), list(loads)
        for (source, to, _, n), yes in zip(movers, ok):
            after[source] -= n * yes
            after[to] += n * yes
        assert all(x <= max(40, y) for x, y in zip(after, loads))
        assert not any(not yes and after[to] + n <= max(40, loads[to]) for (_, to, g, n), yes in zip(movers, ok) if g == 0)


def test_pipeline(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    kept, inputs = docs, []
    for name, stage in corpus_pipeline.STAGES[:-1]:
        inputs.append(kept)
        kept = stage(spark, kept, sf_dir).persist()
        assert kept.columns == docs.columns, name
        assert kept.select("doc_id").exceptAll(inputs[-1].select("doc_id")).count() == 0
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").filter("toxic = 0")
    clean = inputs[0].join(labels, "doc_id", "left_semi").count()
    assert inputs[1].join(labels, "doc_id", "left_semi").count() >= 0.95 * clean
    near = brute({r["doc_id"]: r["text"] for r in inputs[1].collect()})
    assert {r["doc_id"] for r in inputs[2].collect()} == {c for c, _ in near.values()}
    items = [r["text"] for r in spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect()]
    assert not any(b in r["text"] for r in inputs[3].collect() for b in items)
    assert kept.count() == inputs[3].count()
    packed = corpus_pipeline.STAGES[-1][1](spark, kept, sf_dir)
    assert {r["doc_id"] for r in packed.select("doc_id").distinct().collect()} == {r["doc_id"] for r in kept.collect()}
    assert corpus_pipeline.run(spark, sf_dir).count() == packed.count()


def test_pipeline_on_odd_tables(spark, tmp_path):
    """Nulls in every column, empty and long texts, repeated rows and ids, other columns, and empty tables."""
    long = "x " * 30000
    rows = [(1, "a b c d e f", "en", None, 11, "z"), (1, "a b c d e f", "en", None, 11, "z"), (2, "a b c d e f", None, "s", None, None), (3, None, None, None, None, None), (3, "other text of this id", "en", "s", 1, "q"), (None, "no id", "en", "s", 5, "q"), (4, "", "en", "s", 0, ""), (5, long, "en", "s", 60000, "q"), (6, "token = abcdef12345", "en", "s", 1, "q"), (7, "the item is held here word for word indeed", "en", "s", 1, "q")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, node string")
    bench = spark.createDataFrame([(1, "item is held here word for word"), (None, None)], "item_id long, text string")
    labels = spark.createDataFrame([(1, None, 0), (None, 1, 1)], "doc_id long, quality int, toxic int")
    for name, df in (("documents", docs), ("benchmark", bench), ("labels", labels)):
        df.write.parquet(str(tmp_path / "some" / f"{name}.parquet"))
        df.limit(0).write.parquet(str(tmp_path / "none" / f"{name}.parquet"))
    found = Counter(r["doc_id"] for r in corpus_pipeline.run(spark, str(tmp_path / "some")).filter("piece = 0").collect())
    assert found == {1: 1, 3: 2, None: 1, 4: 1, 5: 1, 6: 1}
    assert corpus_pipeline.run(spark, str(tmp_path / "none")).count() == 0
    assert secret_scan.redact(docs.limit(0)).count() == 0
    redacted = {(r["doc_id"], r["text"], r["n_chars"]) for r in secret_scan.redact(docs).collect()}
    assert (6, "[secret]", 8) in redacted and (3, None, None) in redacted and (4, "", 0) in redacted
