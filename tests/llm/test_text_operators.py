"""Language identification, decontamination, secret scans, toxicity, tokens and packing against plain code."""

import bisect
import hashlib
import math
import zlib
from collections import Counter

import numpy as np
from freqstream import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from freqstream.llm import decontaminate, language_id, packing, queries, secret_scan, token_counts, toxicity, word_hash
from freqstream.llm.common import enter, fold

PATH = _tokenizer_assets.path("word_bpe_49k.json")
ODD = [None, "", " \n\t", "a", "It's 12 o'clock!! don't", "ÀÉñß ªº²½ µ", "日本語 テキスト", "x y\x1cz\x85w\xa0v", "<|endoftext|> and <|ENDOFTEXT|> q<|startoftext|>r", "İstanbul ΣΑΣ é", "word " * 3000, "z" * 9000]
SCHEMA = "doc_id bigint, text string, score string, rank int, sequence_id string, length string, text_key string"


def odd_docs(spark, extra=()):
    """Nulls in every column, repeated rows, long and empty texts, and other columns with names of our own."""
    rows = [(i, t, None, None, "s", None, "k") for i, t in enumerate([*ODD, *extra])]
    return spark.createDataFrame([*rows, rows[4], rows[4], (None, "no id here", "x", 1, None, "y", None)], SCHEMA)


def test_tokens_equal_the_library(spark):
    library = Tokenizer.from_file(PATH)
    docs = odd_docs(spark)
    want = sorted(((r["doc_id"], len((r["text"] or "").encode()), len(library.encode(r["text"] or "", add_special_tokens=False).ids)) for r in docs.collect()), key=repr)
    got = token_counts.count_tokens(docs, PATH).collect()
    assert sorted(((r["doc_id"], r["n_bytes"], r["n_tokens"]) for r in got), key=repr) == want
    assert all(r["over_limit"] == (r["n_tokens"] > 2048) for r in got)
    assert token_counts.count_tokens(docs.limit(0), PATH).count() == 0


def test_tokens_of_given_texts(spark, sf_dir):
    library = Tokenizer.from_file(PATH)
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text").collect()
    for r in docs[:120]:
        ids = library.encode(r["text"], add_special_tokens=False).ids
        assert token_counts.packed_ids(r["text"], PATH) == np.array(ids, "<u4").tobytes()


def test_all_vocabulary_is_whole():
    whole, ranked = token_counts.proof(PATH)
    assert ranked and len(whole) == 49_406


def check_packing(rows, ids, capacity=2048):
    places = {}
    for r in rows:
        places.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for parts in places.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= capacity
    want = Counter((d, k, b, len(x[b : b + capacity]), zlib.crc32(np.array(x[b : b + capacity], "<u4").tobytes())) for d, x in ids for k, b in enumerate(range(0, len(x), capacity)))
    assert Counter((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in rows) == want
    return len(places)


def test_packing(spark):
    library = Tokenizer.from_file(PATH)
    docs = odd_docs(spark, [f"w{i} " * (i * 7 % 900 + 1) for i in range(60)])
    ids = [(r["doc_id"], library.encode(r["text"] or "", add_special_tokens=False).ids + [0]) for r in docs.collect()]
    used = check_packing(packing.pack(docs, PATH).collect(), ids)
    least = -(-sum(len(x) for _, x in ids) // 2048)
    assert used <= math.ceil(least * 1.05) + 1
    assert packing.pack(docs.limit(0), PATH).count() == 0


def best_fit(lengths, capacity):
    """Sequences of plain best fit, longest first."""
    rooms, made = [], 0
    for n in sorted((n for n, c in lengths.items() for _ in range(c)), reverse=True):
        at = bisect.bisect_left(rooms, n)
        made += at == len(rooms)
        bisect.insort(rooms, (rooms.pop(at) if at < len(rooms) else capacity) - n)
    return made


@pytest.mark.parametrize("groups", [8, 100])
@pytest.mark.parametrize("seed", range(4))
def test_plans_place_every_piece_once(seed, groups):
    r = np.random.default_rng(seed)
    lengths = {int(n): int(c) for n, c in zip(r.integers(1, 101, 40), r.integers(1, 60, 40))}
    seen, room = Counter(), Counter()
    for run in packing.plan(lengths, 100, groups=groups):
        assert 1 <= run.per
        for rank in range(run.lo, run.hi):
            step = rank - run.lo
            seen[(run.length, rank)] += 1
            sequence, offset = run.first + step // run.per, run.offset + step % run.per * run.length
            for place in range(offset, offset + run.length):
                room[(sequence, place)] += 1
                assert place < 100
    assert max(room.values()) == 1
    assert seen == Counter({(n, i): 1 for n, c in lengths.items() for i in range(c)})
    assert len({s for s, _ in room}) <= best_fit(lengths, 100) * (1.2 if groups == 8 else 1.04)


def test_configurations_are_optimal():
    """Against the linear programme's value from all configurations, by its definition."""
    assert packing.optimised([7, 3], [10, 10], 10) == [([1, 1], 10)]
    for seed in range(8):
        r = np.random.default_rng(seed)
        sizes = sorted({int(x) for x in r.integers(34, 80, 6)}, reverse=True)
        counts = [int(x) for x in r.integers(200, 400, len(sizes))]
        chosen = packing.optimised(sizes, counts, 100)
        placed = np.zeros(len(sizes), int)
        for taken, times in chosen:
            assert sum(t * n for t, n in zip(taken, sizes)) <= 100 and times > 0
            placed += np.array(taken) * times
        left = np.array(counts) - placed
        assert (left >= 0).all() and left.sum() <= 3 * len(sizes)
        # Two fit at most: the best is as many pairs as a greedy matching from the longest finds.
        stock, least = sorted(n for n, c in zip(sizes, counts) for _ in range(c)), 0
        while stock:
            longest = stock.pop()
            at = bisect.bisect_right(stock, 100 - longest)
            if at:
                stock.pop(at - 1)
            least += 1
        assert least - len(sizes) <= sum(t for _, t in chosen) + left.sum() <= least + 3 * len(sizes)


def test_few_groups_are_near_the_least(spark):
    """The given documents in 128 sizes, against the least that their tokens need."""
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet")
    lengths = Counter(r["length"] for r in packing.pieces(docs, PATH).select("length").collect())
    made = max(r.first - (-(r.hi - r.lo) // r.per) for r in packing.plan(dict(lengths)))
    least = -(-sum(n * c for n, c in lengths.items()) // 2048)
    print(f"sequences {made}, at least {least}")
    assert made <= 1.002 * least


def test_language_profiles(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang")
    rows = queries.op1_language_id(spark, sf_dir).join(docs.select("doc_id", "lang"), "doc_id").collect()
    held = [r for r in rows if r["held_out"]]
    assert len(rows) == docs.count() and sum(r["lang"] == r["lang_pred"] for r in held) / len(held) > 0.95
    assert all(0 <= r["score"] <= 1 for r in rows)
    assert {r["doc_id"] for r in held} == {r["doc_id"] for r in rows if zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0}
    profiles = language_id.train(docs.filter(fold() != 0))
    odd = language_id.predict(odd_docs(spark), profiles).collect()
    assert {r["lang_pred"] for r in odd if r["doc_id"] in (0, 1, 2)} == {"und"} and len(odd) == len(ODD) + 3
    nothing = language_id.predict(odd_docs(spark), profiles.limit(0)).collect()
    assert {(r["lang_pred"], r["score"]) for r in nothing} == {("und", 0.0)}


def test_gram_counts_by_hand(monkeypatch):
    def slow(text):
        found = Counter()
        for word in "".join(c if c.isalpha() else " " for c in text.lower()).split():
            padded = f" {word} "
            found.update(padded[i : i + n] for n in (1, 2, 3) for i in range(len(padded) - n + 1))
        del found[" "]
        return sorted(found.values())

    text = "Ab, abc-ÄÖ x! " * 40
    assert sorted(language_id.gram_counts(text)[1].tolist()) == slow(text)
    monkeypatch.setattr(language_id, "PART", 16)
    assert sorted(language_id.gram_counts(text)[1].tolist()) == slow(text)


@pytest.mark.parametrize("copies", [[], ["exact"], ["exact", "exact", "half"]])
def test_edited_copies_are_aligned(spark, copies):
    """An edited copy keeps a few of its item's seeds only, and in a corpus of its own those are not the rare ones."""
    item = [f"w{i}" for i in range(40)]
    bench = spark.createDataFrame([(7, " ".join(item))], "item_id bigint, text string")
    beside = [" ".join(item if c == "exact" else item[:20]) for c in copies]
    for every, score in ((4, 0.6375), (5, 0.7125)):
        edited = [f"new{i}" if i % every == every - 1 else w for i, w in enumerate(item)]
        assert naive_alignment(item, edited) / 40 == score
        texts = [" ".join(["before", "it", *edited, "after"]), *beside]
        docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
        got = {r["doc_id"]: r["score"] for r in decontaminate.contaminated(docs, bench).collect()}
        assert got == pytest.approx({0: score} | {i + 1: 1.0 for i, c in enumerate(copies) if c == "exact"})
        assert decontaminate.clean(docs, bench).count() == len(texts) - len(got)


def test_secret_spans(spark):
    key = "AKIA" + "Q" * 16
    texts = [f"my Password: hunter22 and token=short1", "api-key", f"x {key} y", "h " + "0a1b2c3d" * 3 + " t", "token = 'abc' secret:abcdef", None, "Kelvin toKen=abcdef", "s=qW3zR8tY1uI5oP9aS2dF7gH4"]
    found = [secret_scan.spans(t) for t in texts]
    assert [",".join(map(str, b)) for b, _ in found] == ["assign:3:21,assign:26:38", "", "access:2:22", "hex:2:26", "assign:14:27", "", "", ""]
    assert [str(s).split(":")[0] for s in found[7][1]] == ["entropy"]
    rows = secret_scan.scan(odd_docs(spark, texts)).collect()
    assert len(rows) == len(ODD) + len(texts) + 3
    by = {r["doc_id"]: r for r in rows}
    first = by[len(ODD)]
    assert first["n_assign"] == 2 and first["base_sha256"] == hashlib.sha256(b"assign:3:21,assign:26:38").hexdigest()
    assert by[0]["base_sha256"] == hashlib.sha256(b"").hexdigest() and by[0]["spans"] == ""
    assert secret_scan.redacted(texts[2]) == "x [secret] y" and secret_scan.redacted(None) is None
    # Words and numbers are no candidates.
    letters = "qWzRtYuIoPaSdFgHjKlZxCvB"
    assert [str(x) for x in secret_scan.entropy_spans(f"key {letters} end")] == [f"entropy:4:{4 + len(letters)}"]
    assert secret_scan.entropy_spans("usr/local/lib/python/site-packages/Some_Module/HTMLParserFactoryBuilder ======== " + "-_" * 15 + " thequickbrownfoxjumpsoverlazydogs") == []
    assert secret_scan.entropy_spans("internationalisation_of_everything 12345678901234567890123 " + "ab" * 30) == []


@pytest.mark.parametrize("before", ["", "id=", "k=", "/", "path/to/", "-", "_"])
@pytest.mark.parametrize("alphabet, sizes", [("0123456789ABCDEF", (20, 32, 64)), ("0123456789abcdef", (20, 23)), ("abcdefghijklmnopqrstuvwxyz0123456789", (20, 24, 32))])
def test_random_tokens_are_found_whole(before, alphabet, sizes):
    """What stands before a token does not hide it, and no part of it is left."""
    r = np.random.default_rng(len(before))
    for n in sizes:
        whole = 0
        for _ in range(100):
            lead, token = f"see {before}", "".join(r.choice(list(alphabet), n))
            whole += any(x.start <= len(lead) and x.end >= len(lead) + n for x in secret_scan.spans(f"{lead}{token} end")[1])
        assert whole >= 97


def test_window_entropy_by_definition():
    text = "a8f3kk29dnc7s61bbz0qq4"
    for i, bits in enumerate(secret_scan.entropies(text, 8)):
        n = Counter(text[i : i + 8])
        assert bits == pytest.approx(-sum(c / 8 * math.log2(c / 8) for c in n.values()))


def test_maximal_segments():
    def slow(scores):
        """Maximal segments by their recursive definition."""
        out, todo = [], [(0, len(scores))]
        while todo:
            lo, hi = todo.pop()
            best = max(((sum(scores[i:j]), -(j - i), i, j) for i in range(lo, hi) for j in range(i + 1, hi + 1)), default=(0, 0, 0, 0))
            if best[0] > 0:
                out.append((best[2], best[3]))
                todo += [(lo, best[2]), (best[3], hi)]
        return sorted(out)

    r = np.random.default_rng(3)
    for _ in range(60):
        scores = r.normal(-0.2, 1, 14)
        assert sorted((a, b) for a, b, _ in toxicity.segments(scores)) == slow(scores.tolist())


def test_toxicity(spark, sf_dir):
    rows = queries.op6_toxicity(spark, "/root/testdata/sf0.1").collect()
    labels = {r["doc_id"]: r["toxic"] for r in spark.read.parquet("/root/testdata/sf0.1/labels.parquet").collect()}
    held = [(r["score"], labels[r["doc_id"]]) for r in rows if r["held_out"] and r["doc_id"] in labels]
    wins = [(a > b) + (a == b) / 2 for a, x in held if x for b, y in held if not y]
    print(f"held-out ranking {sum(wins) / len(wins):.4f}")  # reported as it falls; no choice depends on it
    assert sum(wins) / len(wins) > 0.8
    assert all(0 <= r["score"] <= 1 and r["predicted"] == (r["score"] >= 0.5) for r in rows)
    docs = odd_docs(spark)
    none = toxicity.train(docs, spark.createDataFrame([], "doc_id bigint, toxic int"))
    assert {r["predicted"] for r in toxicity.score(docs, none).collect()} == {0}
    assert toxicity.keep_clean(docs, none).count() == docs.count()


def test_all_pairs_of_given_tables(spark, sf_dir):
    """Every document aligned with every test item: the same pairs and scores, but for copies without an unbroken seed."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").collect()
    rows = [(r["item_id"], r["text"]) for r in spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect()]
    items = decontaminate.prepare(rows)
    found = {(r["doc_id"], r["item_id"]): r["score"] for r in queries.op2_benchmark_decontamination(spark, sf_dir).collect()}
    want, unseeded = {}, set()
    for d in docs:
        words = decontaminate.numbers(d["text"], items.vocabulary)
        runs = {tuple(words[i : i + 3]) for i in range(len(words) - 2)}
        for i, item in enumerate(items.words):
            if np.isin(item, words).sum() < 0.55 * len(item):
                continue
            score = decontaminate.align(item, words)[0] / len(item)
            if score >= 0.55:
                want[d["doc_id"], items.ids[i]] = score
                if not any(tuple(item[k : k + 3]) in runs for k in range(len(item) - 2)):
                    unseeded.add((d["doc_id"], items.ids[i]))
    assert set(want) - unseeded <= set(found) <= set(want) and len(unseeded) <= 0.05 * len(want)
    assert all(found[k] == pytest.approx(want[k]) for k in found)


def test_toxic_model_by_hand(spark):
    """Odds, the score distribution's root, the law of clean texts, evidence and scores against plain code."""
    r = np.random.default_rng(12)
    texts, toxic = [], []
    for k in range(240):
        bad = k % 3 == 0
        words = [f"w{x}" for x in r.integers(0, 30, 25)]
        if bad:
            words[5:8] = [f"bad{x}" for x in r.integers(0, 3, 3)]
        elif k % 7 == 0:
            words[2] = "bad1"
        texts.append(" ".join(words))
        toxic.append(int(bad))
    rows = [(t, y, k % 4 == 0) for k, (t, y) in enumerate(zip(texts, toxic))]
    df = spark.createDataFrame(rows, "text string, toxic int, inner boolean").repartition(3)
    limits = (1.0, 0.1)
    words = toxicity.word_scores(toxicity.word_counts(df), limits)
    counts = (Counter(), Counter())
    for t, y in zip(texts, toxic):
        counts[y].update(set(t.split()))
    n = (toxic.count(0), toxic.count(1))
    want = {}
    for w in counts[0].keys() | counts[1].keys():
        c, y = counts[0][w], counts[1][w]
        a = (c + y) / sum(n) * 500
        delta = math.log((y + a) / (n[1] + 500 - y - a)) - math.log((c + a) / (n[0] + 500 - c - a))
        z = delta / math.sqrt(1 / (y + a) + 1 / (c + a))
        if 4 <= c + y < 0.9 * sum(n) and abs(z) >= limits[0] and abs(delta) >= limits[1]:
            want[w] = delta
    assert words == pytest.approx(want) and any(w.startswith("bad") for w in words)
    model, _ = toxicity._fitted(df, words)
    of = lambda t: [words.get(w, -0.3) for w in t.split()]
    clean = [of(t) for t, y in zip(texts, toxic) if not y]
    every = [s for scores in clean for s in scores]
    assert sum(math.exp(model.scale * s) for s in every) / len(every) == pytest.approx(1.0, abs=1e-6)

    def best(scores):
        return max((sum(scores[i:j]) for i in range(len(scores)) for j in range(i + 1, len(scores) + 1)), default=0)

    x = [model.scale * best(scores) - math.log(len(scores) + 1) for scores in clean if max(scores) > 0]
    assert model.spread == pytest.approx(max(0.2, np.std(x, ddof=1) * math.sqrt(6) / math.pi))
    assert model.location == pytest.approx(np.mean(x) - 0.5772156649 * model.spread)
    assert toxicity.p_value(model.location, model) == pytest.approx(1 - math.exp(-1))
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    got = {q["doc_id"]: q["score"] for q in toxicity.score(docs, model).collect()}
    for i, t in enumerate(texts):
        scores = of(t)
        if max(scores) <= 0:
            assert got[i] == pytest.approx(1 / (1 + math.exp(-(model.slope * -math.log(26) + model.offset))))
    wins = [got[i] > got[j] for i in range(240) for j in range(240) if toxic[i] and not toxic[j]]
    assert sum(wins) / len(wins) > 0.95


def test_limits_come_from_the_inner_fold(spark, monkeypatch):
    assert toxicity.ranked_above([(1, 0, 2), (2, 2, 0), (3, 1, 1)]) == (2 * 2 + 2.5) / 9
    assert toxicity.ranked_above([(1, 3, 0)]) == 0.5
    asked = []
    monkeypatch.setattr(toxicity, "word_scores", lambda counts, limits: {"x": limits[0] + limits[1]})
    monkeypatch.setattr(toxicity, "_fitted", lambda texts, words, inner=False: (asked.append((words["x"], inner)), -abs(words["x"] - 5.1)))
    texts = spark.createDataFrame([("a", 1, True), ("b", 0, False)], "text string, toxic int, inner boolean")
    assert toxicity.chosen_limits(texts) == (4.0, 1.0)
    assert len(asked) == len(toxicity.LIMITS) and all(inner for _, inner in asked)


def naive_alignment(item, text):
    h = [[0.0] * (len(text) + 1) for _ in range(len(item) + 1)]
    for i, a in enumerate(item):
        for j, b in enumerate(text):
            h[i + 1][j + 1] = max(0.0, h[i][j] + (1.0 if a == b else -0.5), h[i][j + 1] - 0.5, h[i + 1][j] - 0.5)
    return max(max(row) for row in h)


def test_alignment():
    r = np.random.default_rng(5)
    for _ in range(40):
        item, text = r.integers(1, 5, r.integers(1, 12)), r.integers(0, 5, r.integers(1, 25))
        assert decontaminate.align(item, text)[0] == pytest.approx(naive_alignment(item.tolist(), text.tolist()))


def test_decontamination(spark, sf_dir):
    words = [f"word{i}" for i in range(40)]
    edited = [("new" if i % 6 == 3 else w) for i, w in enumerate(words)]
    dropped = [w for i, w in enumerate(words) if i % 7 != 2]
    texts = ["lead in " + " ".join(words) + " lead out", "x y " + " ".join(edited), " ".join(dropped).upper(), " ".join(words[:12]), "of the and to " * 40]
    docs = odd_docs(spark, texts)
    bench = spark.createDataFrame([(7, " ".join(words)), (8, None), (9, "too\tshort"), (12, ""), (None, "a b c d e"), (10, "of the and to it was"), (11, " ".join(words))], "item_id bigint, text string")
    got = {(r["doc_id"], r["item_id"]) for r in decontaminate.contaminated(docs, bench).collect()}
    n = len(ODD)
    assert got >= {(n + i, item) for i in range(3) for item in (7, 11)} and not any(d == n + 3 for d, _ in got)
    blocks = {(r["doc_id"], r["item_id"]) for r in decontaminate.contaminated(docs, bench, block=1).collect()}
    assert {x for x in blocks if x[1] == 7} == {x for x in got if x[1] == 7}
    clean = decontaminate.clean(docs, bench)
    assert clean.columns == docs.columns
    assert {r["doc_id"] for r in docs.collect()} - {r["doc_id"] for r in clean.collect()} == {d for d, _ in got}
    assert decontaminate.contaminated(docs, bench.limit(0)).count() == 0
    # Items shorter than a seed are found where all their words stand in a row.
    short = spark.createDataFrame([(1, "Rare-Word"), (2, "the"), (3, "it was")], "item_id bigint, text string")
    few = spark.createDataFrame([(1, "a rare word here"), (2, "a word rare"), (3, "So it, was."), (4, "nothing")], "doc_id bigint, text string")
    assert {(r["doc_id"], r["item_id"], r["score"], r["start"], r["end"]) for r in decontaminate.contaminated(few, short).collect()} == {(1, 1, 1.0, 1, 3), (3, 3, 1.0, 1, 3)}
    given = spark.read.parquet(f"{sf_dir}/documents.parquet").collect()
    items = spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect()
    verbatim = {(d["doc_id"], b["item_id"]) for d in given for b in items if b["text"] in d["text"]}
    found = {(r["doc_id"], r["item_id"]) for r in queries.op2_benchmark_decontamination(spark, sf_dir).collect()}
    assert verbatim <= found and len(found) <= len(verbatim) + 2


def test_a_worker_keeps_one_kernels_memory(spark):
    enter("shingles")
    word_hash.shingle_set("some words of a text that is hashed")
    enter("shingles")
    assert word_hash.WORDS
    enter("tokens")
    assert not word_hash.WORDS
    ids = token_counts.packed_ids("some words", PATH)
    enter("tokens")
    assert token_counts._worker.cache_info().currsize
    enter("toxicity")
    assert not token_counts._worker.cache_info().currsize
    assert token_counts.packed_ids("some words", PATH) == ids
    # Kernels that follow each other in one worker leave the same results.
    docs = spark.createDataFrame([(i, f"word{i} and more") for i in range(20)], "doc_id long, text string").coalesce(1)
    before = sorted(token_counts.count_tokens(docs, PATH).collect())
    secret_scan.scan(docs).collect()
    assert sorted(token_counts.count_tokens(docs, PATH).collect()) == before
