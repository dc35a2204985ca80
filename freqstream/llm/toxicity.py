"""Toxic passages by maximum-scoring segments.

Every word scores its log-odds of toxic against other texts under a Dirichlet prior drawn from all texts; words
without a significant score take that of their beginning, and else a small negative one. One linear scan finds all
maximal segments (Ruzzo and Tompa). A segment's score is normalised by the extreme-value parameter of the score
distribution and the text's length, and its chance among clean texts follows from a Gumbel law fitted to their best
segments; the significant ones of a text are added up, and a logistic curve turns the sum into a probability.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import enter, fold, materialise, slices

#: Bound of the labelled sample, and of the words with a score of their own. Both are parameters of the model.
SAMPLE, VOCABULARY = 40_000, 50_000
PRIOR, LEAST_TEXTS, OTHER = 500.0, 4, -0.3
#: Evidence and log-odds that a word needs for a score of its own; under them it takes the score of all other words, so
#: that long clean texts do not add up. Chosen by ranking one training fold with a model of the others (:func:`chosen_limits`).
LIMITS = ((3.0, 1.0), (3.0, 1.5), (4.0, 1.0), (4.0, 1.5), (5.0, 1.0), (5.0, 1.5))
#: The training fold that ranks; the held-out fold 0 takes no part in any choice.
INNER = 1
#: Letters of a word's beginning that score for it.
STEM = 5
PUNCTUATION = re.compile(r"[\W_]+")
CACHE = 150_000


class Model(NamedTuple):
    words: dict[str, float]
    other: float
    scale: float  # the score distribution's lambda
    location: float  # of the Gumbel law of clean texts' best normalised segments
    spread: float
    slope: float
    offset: float


def plain(chunk: str) -> str:
    return PUNCTUATION.sub("", chunk.lower())


def features(chunk: str) -> list[str]:
    """The word of a white-space-free chunk, and its beginning if it is longer."""
    word = plain(chunk)
    return ([word, word[:STEM] + "*"] if len(word) > STEM else [word]) if word else []


def segments(scores: np.ndarray) -> list[tuple[int, int, float]]:
    """All maximal scoring segments ``(start, end, score)`` in linear time.

    Only positive scores can begin a segment, so runs between them are passed over by their sums.
    """
    total = np.concatenate([[0.0], np.cumsum(scores)])
    # start, end, sum before, sum after, and the place of the nearest one below with a lesser sum before
    stack: list[tuple[int, int, float, float, int]] = []
    for i in np.flatnonzero(scores > 0):
        start, end, left, right = int(i), int(i) + 1, float(total[i]), float(total[i + 1])
        j = len(stack) - 1
        while True:
            while j >= 0 and stack[j][2] >= left:
                j = stack[j][4]
            if j < 0 or stack[j][3] >= right:
                break
            start, left = stack[j][0], stack[j][2]
            del stack[j:]
            j -= 1
        stack.append((start, end, left, right, j))
    return [(a, b, hi - lo) for a, b, lo, hi, _ in stack]


class _Scores(dict):
    def __init__(self, words: dict[str, float], other: float) -> None:
        self.words, self.other = words, other

    def __missing__(self, chunk: str) -> float:
        if len(self) >= CACHE:
            self.clear()
        score = self[chunk] = next((self.words[f] for f in features(chunk) if f in self.words), self.other)
        return score


def scored(chunks: list[str], scores: dict[str, float]) -> list[tuple[int, int, float]]:
    return segments(np.fromiter(map(scores.__getitem__, chunks), np.float64, len(chunks)))


def normalised(found: list[tuple[int, int, float]], length: int, scale: float) -> np.ndarray:
    return np.array([scale * s for _, _, s in found]) - math.log(length + 1)


def p_value(x: float, model: Model) -> float:
    """Chance that a clean text's best segment reaches ``x``."""
    z = (x - model.location) / model.spread
    return -math.expm1(-math.exp(-z)) if z > -30 else 1.0


def evidence(found: list[tuple[int, int, float]], length: int, model: Model, most: float = 0.05) -> tuple[float, int]:
    """Added normalised scores of the significant segments (the best one's if none is), and their number."""
    if not found:
        return -math.log(length + 1), 0
    x = normalised(found, length, model.scale)
    good = x[[p_value(v, model) <= most for v in x]]
    return (float(x.max()), 0) if not len(good) else (float(good.max() + np.log1p(np.maximum(0, good)).sum() - math.log1p(max(0.0, good.max()))), len(good))


def probability(x: float, model: Model) -> float:
    z = model.slope * x + model.offset
    return 1 / (1 + math.exp(-z)) if z > -700 else 0.0


def _logistic(x: np.ndarray, hits: np.ndarray, misses: np.ndarray) -> tuple[float, float]:
    """Slope (not negative) and offset on binned counts, with a weak pull to 0: Newton steps, halved until the loss falls."""
    w = np.zeros(2)
    a = np.stack([x, np.ones_like(x)], 1)
    n = hits + misses

    def loss(v: np.ndarray) -> float:
        z = a @ v
        return float((n * np.logaddexp(0, z) - hits * z).sum() + 5e-3 * (v @ v))

    for _ in range(200):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -500, 500)))
        gradient = a.T @ (hits - n * p) - 1e-2 * w
        curve = (a * (n * p * (1 - p))[:, None]).T @ a + 1e-2 * np.eye(2)
        step = np.linalg.solve(curve, gradient)
        now, size = loss(w), 1.0
        while size > 1e-9 and loss(w + size * step) > now:
            size /= 2
        w = w + size * step
        if np.abs(size * step).max() < 1e-9:
            break
    return max(0.0, float(w[0])), float(w[1])


def sample_labels(docs: DataFrame, labels: DataFrame, most: int = SAMPLE) -> DataFrame:
    """``(doc_id, toxic)``: at most ``most`` labelled texts in hash order, a row for each different text.

    A document with several labels, and a text with several documents, is toxic if one of them is.
    """
    known = labels.filter("doc_id is not null and toxic is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max(F.col("toxic").cast("int")).alias("toxic"))
    some = F.broadcast(known.orderBy(F.xxhash64("doc_id", F.lit(11)), "doc_id").limit(most))
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("text_key")).join(some, "doc_id")
    return texts.groupBy("text_key").agg(F.min("doc_id").alias("doc_id"), F.max("toxic").alias("toxic")).select("doc_id", "toxic")


def word_counts(texts: DataFrame) -> DataFrame:
    """``(word, clean, toxic)``: how many of ``texts(text, toxic)`` hold each word or beginning; the empty word counts them all."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enter("toxicity")
        held = (Counter(), Counter())

        def flush() -> pa.RecordBatch:
            words = list(held[0].keys() | held[1].keys())
            out = pa.RecordBatch.from_pydict({"word": pa.array(words, pa.string()), "clean": pa.array([held[0][w] for w in words], pa.int64()), "toxic": pa.array([held[1][w] for w in words], pa.int64())})
            held[0].clear()
            held[1].clear()
            return out

        for batch in slices(batches):
            for text, toxic in zip(batch.column("text").to_pylist(), batch.column("toxic").to_pylist()):
                held[toxic > 0].update({f for c in set((text or "").split()) for f in features(c)})
            held[0][""] += sum(t <= 0 for t in batch.column("toxic").to_pylist())
            held[1][""] += sum(t > 0 for t in batch.column("toxic").to_pylist())
            if len(held[0]) + len(held[1]) > CACHE:
                yield flush()
        yield flush()

    return texts.select("text", "toxic").mapInArrow(run, "word string, clean long, toxic long").groupBy("word").agg(F.sum("clean").alias("clean"), F.sum("toxic").alias("toxic"))


def word_scores(counts: DataFrame, limits: tuple[float, float], most: int = VOCABULARY) -> dict[str, float]:
    """Log-odds, under a Dirichlet prior from all texts, of the words of :func:`word_counts` over the limits, at most ``most``."""
    totals = counts.filter("word = ''").head()
    n_clean, n_toxic = (totals["clean"], totals["toxic"]) if totals else (0, 0)
    if not n_clean or not n_toxic:
        return {}
    least_z, least_odds = limits
    prior = (F.col("clean") + F.col("toxic")) / F.lit(float(n_clean + n_toxic)) * PRIOR
    odds = lambda y, n: F.log((y + prior) / (n + PRIOR - y - prior))
    delta = odds(F.col("toxic"), F.lit(n_toxic)) - odds(F.col("clean"), F.lit(n_clean))
    z = delta / F.sqrt(1 / (F.col("toxic") + prior) + 1 / (F.col("clean") + prior))
    # The prior needs counts well under the totals; a word in nearly every text says nothing.
    kept = counts.filter(f"word != '' and clean + toxic >= {LEAST_TEXTS} and clean + toxic < {0.9 * (n_clean + n_toxic)}").select("word", delta.alias("delta"), z.alias("z")).filter((F.abs("z") >= least_z) & (F.abs("delta") >= least_odds))
    return {r["word"]: r["delta"] for r in kept.orderBy(F.desc(F.abs("z")), "word").limit(most).collect()}  # bounded by `most`


def _lambda(values: Counter, total: int, other: float) -> float:
    """The positive root of sum p exp(lambda s) = 1 over the clean texts' score distribution."""
    scores = np.array([*values, other])
    shares = np.array([*values.values(), max(0, total - sum(values.values()))], np.float64) / max(1, total)
    mean = float(shares @ scores)
    if mean >= 0 or not (scores > 0).any():
        return 1.0
    lo, hi = 0.0, 1.0
    with np.errstate(over="ignore"):
        while shares @ np.exp(hi * scores) < 1 and hi < 64:
            hi *= 2
        for _ in range(60):
            mid = (lo + hi) / 2
            lo, hi = (mid, hi) if shares @ np.exp(mid * scores) < 1 else (lo, mid)
    return hi


def _fitted(texts: DataFrame, words: dict[str, float], inner: bool = False) -> tuple[Model, float]:
    """The model of ``texts(text, toxic, inner)`` with given word scores, and how well it ranks what it did not see.

    With ``inner`` it learns from the other rows only and ranks those marked ``inner``: the chance that a toxic one is
    above a clean one, one half if there is none of either.
    """
    other = OTHER

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # A text's row: its length, its segments' scores, and the scores of the words that have one.
        enter("toxicity")
        memory = _Scores(words, other)
        for batch in slices(batches):
            rows = []
            for text in batch.column("text").to_pylist():
                chunks = (text or "").split()
                rows.append((len(chunks), [s for _, _, s in scored(chunks, memory)], [s for c in chunks if (s := memory[c]) != other]))
            yield pa.RecordBatch.from_pydict({"toxic": batch.column("toxic"), "inner": batch.column("inner"), "length": pa.array([r[0] for r in rows], pa.int64()), "segments": pa.array([r[1] for r in rows], pa.list_(pa.float64())), "scores": pa.array([r[2] for r in rows], pa.list_(pa.float64()))})

    measured = materialise(texts.select("text", "toxic", "inner").mapInArrow(run, "toxic int, inner boolean, length long, segments array<double>, scores array<double>"), "measured")
    seen = measured.filter("not inner") if inner else measured
    clean = seen.filter("toxic <= 0")
    total = clean.agg(F.sum("length")).head()[0] or 0
    values = Counter({r["s"]: r["n"] for r in clean.select(F.explode("scores").alias("s")).groupBy("s").agg(F.count(F.lit(1)).alias("n")).collect()})  # at most VOCABULARY rows
    scale = _lambda(values, total, other)
    best = F.array_max("segments") * scale - F.log(F.col("length") + 1)
    law = clean.filter(F.size("segments") > 0).agg(F.avg(best).alias("mean"), F.stddev(best).alias("sd")).head()
    spread = max(0.2, (law["sd"] or 0.0) * math.sqrt(6) / math.pi)
    location = (law["mean"] if law["mean"] is not None else 0.0) - 0.5772156649 * spread
    draft = Model(words, other, scale, location, spread, 1.0, 0.0)
    light = draft._replace(words={})  # the vocabulary is not needed to weigh segments

    def weigh(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = [evidence([(0, 0, s) for s in found], n, light)[0] for n, found in zip(batch.column("length").to_pylist(), batch.column("segments").to_pylist())]
            yield pa.RecordBatch.from_pydict({"toxic": batch.column("toxic"), "inner": batch.column("inner"), "bin": pa.array([round(min(max(v, -20.0), 60.0) * 4) for v in x], pa.int64())})

    weighed = measured.select("toxic", "inner", "length", "segments").mapInArrow(weigh, "toxic int, inner boolean, bin long")
    bins = weighed.groupBy("inner", "bin").agg(F.sum(F.expr("int(toxic > 0)")).alias("hits"), F.sum(F.expr("int(toxic <= 0)")).alias("misses")).collect()  # at most 642 rows
    learned: dict[int, list[int]] = {}
    for r in bins:
        if not (inner and r["inner"]):
            held = learned.setdefault(r["bin"], [0, 0])
            held[0], held[1] = held[0] + r["hits"], held[1] + r["misses"]
    ranking = ranked_above([(r["bin"], r["hits"], r["misses"]) for r in bins if r["inner"]])
    if not learned:
        return draft._replace(slope=0.0, offset=-1000.0), ranking
    x = np.array(sorted(learned), np.float64)
    hits, misses = (np.array([learned[int(b)][k] for b in x], np.float64) for k in (0, 1))
    slope, offset = _logistic(x / 4, hits, misses)
    return draft._replace(slope=slope, offset=offset), ranking


def ranked_above(bins: list[tuple[int, int, int]]) -> float:
    """Chance that a hit lies in a higher bin than a miss, one half of ties; one half without hits or misses."""
    below = wins = hits = 0.0
    for _, h, m in sorted(bins):
        wins += h * (below + m / 2)
        hits += h
        below += m
    return wins / (hits * below) if hits and below else 0.5


def chosen_limits(texts: DataFrame) -> tuple[float, float]:
    """The ``LIMITS`` whose model of the outer training folds ranks the inner one best; ties to the stricter.

    Where the inner fold or the others lack one of the labels nothing can be told, and the strictest hold.
    """
    counts = materialise(word_counts(texts.filter("not inner")), "inner-counts")
    found = []
    for limits in LIMITS:
        words = word_scores(counts, limits)
        found.append((_fitted(texts, words, inner=True)[1] if words else 0.5, limits))
    return max(found)[1]


def train(docs: DataFrame, labels: DataFrame, most: int = SAMPLE) -> Model:
    """The model learned from ``labels(doc_id, toxic)`` of documents in ``docs(doc_id, text)``.

    The limits of what counts as evidence come from an inner split of the same labels. Rows of documents that repeat a
    labelled id all teach. Without labels of both kinds every text gets the share of toxic ones (0 without labels).
    """
    chosen = F.broadcast(sample_labels(docs, labels, most))
    known = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(chosen, "doc_id")
    texts = materialise(known.select("text", "toxic", (fold() == INNER).alias("inner")), "labelled")  # at most `most` texts
    return _fitted(texts, word_scores(materialise(word_counts(texts), "counts"), chosen_limits(texts)))[0]


def score(docs: DataFrame, model: Model) -> DataFrame:
    """``(doc_id, score, predicted, n_segments)`` for every text of ``docs(doc_id, text)``.

    A null text counts as empty. Null and repeated ids give a row each; other columns are ignored.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enter("toxicity")
        memory = _Scores(model.words, model.other)
        for batch in slices(batches):
            scores, numbers = [], []
            for text in batch.column("text").to_pylist():
                chunks = (text or "").split()
                x, n = evidence(scored(chunks, memory), len(chunks), model)
                scores.append(probability(min(max(x, -20.0), 60.0), model))
                numbers.append(n)
            yield pa.RecordBatch.from_pydict({"doc_id": batch.column("doc_id"), "score": pa.array(scores, pa.float64()), "predicted": pa.array([int(s >= 0.5) for s in scores], pa.int32()), "n_segments": pa.array(numbers, pa.int64())})

    return docs.selectExpr("cast(doc_id as long) doc_id", "text").mapInArrow(run, "doc_id long, score double, predicted int, n_segments long")


def keep_clean(docs: DataFrame, model: Model, most: float = 0.5) -> DataFrame:
    """``docs`` without the rows whose text scores ``most`` or more; narrow, all columns stay."""

    @F.pandas_udf("boolean")
    def toxic(parts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        enter("toxicity")
        memory = _Scores(model.words, model.other)
        for texts in parts:
            found = []
            for text in texts:
                chunks = (text or "").split()
                x, _ = evidence(scored(chunks, memory), len(chunks), model)
                found.append(probability(min(max(x, -20.0), 60.0), model) >= most)
            yield pd.Series(found, dtype=bool)

    return docs.filter(~toxic("text"))
