"""Language identification by rank-order profiles.

A profile lists the most frequent character n-grams (one to three letters, words padded with a blank) from the most
frequent down. A text is compared with each language by the out-of-place distance: for each n-gram of the text's
own profile the difference of its ranks, or the profile's length where the language lacks it.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import slices

PROFILE = 400
#: The profiles go to every executor: languages x PROFILE rows. Labels over this number are no languages.
LANGUAGES_MOST = 10_000
#: Letters are numbers below this base, so that three fit in 63 bits beside the order.
BASE = 0x110000
#: Characters counted at a time; a longer text is counted in parts and the counts are summed.
PART = 1 << 20
UNKNOWN = "und"


@lru_cache(maxsize=1)
def _is_letter() -> np.ndarray:
    return np.fromiter((chr(c).isalpha() for c in range(BASE)), bool, BASE)


def _grams(letters: np.ndarray) -> np.ndarray:
    """Codes of all n-grams; ``letters`` has 0 for a word's edge, never two in a row, and begins and ends with one."""
    a, b, c = letters[:-2], letters[1:-1], letters[2:]
    square = BASE * BASE
    one = b[b > 0]
    two = (letters[:-1] * BASE + letters[1:]) + square * BASE
    three = (a * square + b * BASE + c + 2 * square * BASE)[b > 0]
    return np.concatenate([one, two, three])


def gram_counts(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Codes, in order, and counts of the text's n-grams; empty if it has no letter."""
    codes = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.int64)
    letters = np.where(_is_letter()[codes], codes, 0)
    letters = np.concatenate([[0], letters, [0]])
    edge = letters == 0
    letters = letters[~(edge & np.concatenate([[False], edge[:-1]]))]
    if len(letters) < 3:
        return np.empty(0, np.int64), np.empty(0, np.int64)
    if len(letters) <= PART:
        return np.unique(_grams(letters), return_counts=True)
    # Parts meet at edges between words, each with the edge on both sides; a single huge word is one part.
    edges = np.flatnonzero(letters == 0)
    cuts = [0]
    while cuts[-1] < len(letters) - 1:
        far = edges[np.searchsorted(edges, cuts[-1] + PART, side="right") - 1]
        cuts.append(int(far) if far > cuts[-1] else int(edges[np.searchsorted(edges, cuts[-1], side="right")]))
    return _summed([np.unique(_grams(letters[i : j + 1]), return_counts=True) for i, j in zip(cuts, cuts[1:])])


def _summed(parts: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    codes, where = np.unique(np.concatenate([c for c, _ in parts]), return_inverse=True)
    return codes, np.bincount(where, np.concatenate([n for _, n in parts]), len(codes)).astype(np.int64)


def top(codes: np.ndarray, counts: np.ndarray, size: int) -> np.ndarray:
    """The most frequent codes, ties to the smaller code."""
    return codes[np.lexsort((codes, -counts))[:size]]


def train(docs: DataFrame, size: int = PROFILE) -> DataFrame:
    """``(lang, code, rank)`` from ``docs(text, lang)``; rows without text or language teach nothing."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 512):
            by: dict[str, list] = {}
            for text, lang in zip(batch.column("text").to_pylist(), batch.column("lang").to_pylist()):
                by.setdefault(lang, []).append(gram_counts(text))
            for lang, parts in by.items():
                codes, counts = _summed(parts)
                yield pa.RecordBatch.from_pydict({"lang": pa.array([lang] * len(codes), pa.string()), "code": pa.array(codes), "n": pa.array(counts)})

    known = docs.select("text", "lang").filter("text is not null and lang is not null")
    counted = known.mapInArrow(run, "lang string, code long, n long").groupBy("lang", "code").agg(F.sum("n").alias("n"))
    best = Window.partitionBy("lang").orderBy(F.desc("n"), "code")
    return counted.withColumn("rank", F.row_number().over(best) - 1).filter(F.col("rank") < size).select("lang", "code", "rank")


def distances(codes: np.ndarray, counts: np.ndarray, profiles: dict[str, tuple[np.ndarray, np.ndarray]], size: int = PROFILE) -> dict[str, float]:
    """Out-of-place distance to every profile, as a share of the largest possible."""
    own = top(codes, counts, size)
    ranks = np.arange(len(own))
    out = {}
    for lang, (known, places) in profiles.items():
        at = np.minimum(np.searchsorted(known, own), len(known) - 1)
        apart = np.where(known[at] == own, np.abs(places[at] - ranks), size)
        out[lang] = float(apart.sum()) / (len(own) * size)
    return out


def predict(docs: DataFrame, profiles: DataFrame, size: int = PROFILE) -> DataFrame:
    """``(doc_id, lang_pred, score)`` for every text of ``docs(doc_id, text)``.

    The score is one less the distance to the nearest profile; ties go to the first language in order of name. A text
    that is null or without a letter gives ``und`` and 0, as any does when nothing was learned. Null and repeated ids
    give a row each; other columns are ignored.
    """
    if profiles.select("lang").distinct().limit(LANGUAGES_MOST + 1).count() > LANGUAGES_MOST:
        raise ValueError(f"more than {LANGUAGES_MOST} languages")
    learned: dict[str, list[tuple[int, int]]] = {}
    for r in profiles.collect():  # bounded: LANGUAGES_MOST x size
        learned.setdefault(r["lang"], []).append((r["code"], r["rank"]))
    known = {}
    for lang in sorted(learned):
        pairs = np.array(sorted(learned[lang]), np.int64)
        known[lang] = (pairs[:, 0], pairs[:, 1])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            langs, scores = [], []
            for text in batch.column("text").to_pylist():
                codes, counts = gram_counts(text or "")
                if not len(codes) or not known:
                    langs.append(UNKNOWN)
                    scores.append(0.0)
                    continue
                far = distances(codes, counts, known, size)
                lang = min(far, key=far.__getitem__)
                langs.append(lang)
                scores.append(1 - far[lang])
            yield pa.RecordBatch.from_pydict({"doc_id": batch.column("doc_id"), "lang_pred": pa.array(langs, pa.string()), "score": pa.array(scores, pa.float64())})

    return docs.selectExpr("cast(doc_id as long) doc_id", "text").mapInArrow(run, "doc_id long, lang_pred string, score double")
