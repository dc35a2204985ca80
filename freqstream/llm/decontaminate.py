"""Benchmark decontamination: n-gram seeds, then Smith-Waterman alignment.

Every run of three words of a test item is a seed, however often the corpus holds it: an edited copy keeps only some of
its item's seeds, and which ones cannot be told beforehand. A seed found in a text opens a window around its diagonal,
in which the item is aligned by words with penalties for replaced, missing and added ones; the score is a share of the
item's words. Common phrases open windows, too; a window that lacks too many of the item's words is not aligned. An item
shorter than a seed is a seed as a whole: it is found where all its words stand in a row.

Test items go to the executors in blocks of bounded size; the corpus is read once and never shuffled.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator
from itertools import repeat
from typing import NamedTuple

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import enter, slices
from .word_hash import mixed

SEED = 3
MATCH, REPLACED, GAP = 1.0, -0.5, 0.5
THRESHOLD = 0.55
#: Test items broadcast at a time.
BLOCK = 20_000
#: Alignments a worker remembers.
CACHE = 30_000
WORD = re.compile(r"\w+")


class Items(NamedTuple):
    ids: list[int]
    words: list[np.ndarray]
    vocabulary: dict[str, int]
    seeds: np.ndarray  # sorted codes, one for each place in an item
    item: np.ndarray
    place: np.ndarray
    short: dict[int, dict[int, list[int]]]  # by length: code to the items that are this run


def numbers(text: str | None, vocabulary: dict[str, int]) -> np.ndarray:
    """Vocabulary numbers of a text's words; 0 for other words. The vocabulary is small, so lookups stay in cache."""
    return np.fromiter(map(vocabulary.get, WORD.findall((text or "").lower()), repeat(0)), np.int64)


def _codes(words: np.ndarray, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """A code of every run of ``seed`` words, and whether all are vocabulary words.

    Codes are of 64 bits whatever the vocabulary's size; two runs with one code open a window in vain, and none is lost.
    """
    n = max(0, len(words) - seed + 1)
    code, known = np.zeros(n, np.uint64), np.ones(n, bool)
    for k in range(seed if n else 0):
        code = mixed(code * np.uint64(0x9E3779B97F4A7C15) + words[k : n + k].astype(np.uint64))
        known &= words[k : n + k] > 0
    return code.view(np.int64), known


def prepare(rows: list[tuple[int, str | None]]) -> Items:
    """The block's vocabulary, items and seeds; items without a word are left out."""
    vocabulary: dict[str, int] = {}
    ids, words = [], []
    for item_id, text in rows:
        found = WORD.findall((text or "").lower())
        if found:
            ids.append(item_id)
            words.append(np.array([vocabulary.setdefault(w, len(vocabulary) + 1) for w in found], np.int64))
    short: dict[int, dict[int, list[int]]] = {}
    for i, w in enumerate(words):
        if len(w) < SEED:
            short.setdefault(len(w), {}).setdefault(int(_codes(w, len(w))[0][0]), []).append(i)
    codes = [_codes(w, SEED)[0] for w in words]
    seeds = np.concatenate(codes) if codes else np.zeros(0, np.int64)
    item = np.repeat(np.arange(len(words)), [len(c) for c in codes])
    place = np.concatenate([np.arange(len(c)) for c in codes]) if codes else np.zeros(0, np.int64)
    order = np.argsort(seeds, kind="stable")
    return Items(ids, words, vocabulary, seeds[order], item[order], place[order], short)


def align(item: np.ndarray, text: np.ndarray) -> tuple[float, int]:
    """Best local alignment: score, and the end of it in ``text``. Rows are vectors; gaps run along by a running maximum."""
    slope = GAP * np.arange(len(text) + 1)
    above = np.zeros(len(text) + 1)
    best, end = 0.0, 0
    for word in item:
        step = np.where(text == word, MATCH, REPLACED)
        row = np.zeros(len(text) + 1)
        np.maximum(above[:-1] + step, above[1:] - GAP, out=row[1:])
        np.maximum(row, 0, out=row)
        row = np.maximum.accumulate(row + slope) - slope
        at = int(row.argmax())
        if row[at] > best:
            best, end = float(row[at]), at
        above = row
    return best, end


class Hit(NamedTuple):
    item_id: int
    score: float
    start: int
    end: int


def matcher(items: Items, threshold: float = THRESHOLD) -> Callable[[str | None], list[Hit]]:
    """A function from a text to its items: score and place (in words) of the best alignment of each."""
    sets = [np.unique(w) for w in items.words]
    memory: dict[tuple[int, bytes], tuple[float, int, int]] = {}

    def score(i: int, part: np.ndarray) -> tuple[float, int, int]:
        key = (i, part.tobytes())
        found = memory.get(key)
        if found is None:
            item = items.words[i]
            found = (0.0, 0, 0)
            # No alignment scores more than the item's words that occur in the window.
            if np.isin(item, part).sum() >= threshold * len(item):
                value, end = align(item, part)
                if value >= threshold * len(item):
                    _, length = align(item[::-1], part[:end][::-1])
                    found = (value / len(item), end - length, end)
            if len(memory) >= CACHE:
                memory.clear()
            memory[key] = found
        return found

    def match(text: str | None) -> list[Hit]:
        if not text:
            return []
        words = numbers(text, items.vocabulary)
        hits = []
        for length, runs in items.short.items():
            codes, whole = _codes(words, length)
            first: dict[int, int] = {}
            for at in np.flatnonzero(whole).tolist():
                for i in runs.get(int(codes[at]), ()):
                    if i not in first and (words[at : at + length] == items.words[i]).all():
                        first[i] = at
            hits += [Hit(items.ids[i], 1.0, at, at + length) for i, at in sorted(first.items())]
        codes, whole = _codes(words, SEED)
        known = np.flatnonzero(whole)
        lo, hi = (np.searchsorted(items.seeds, codes[known], side=s) for s in ("left", "right"))
        some = hi > lo
        if not some.any():
            return hits
        known, lo, hi = known[some], lo[some], hi[some]
        n = hi - lo
        at = np.repeat(known, n)
        entry = np.arange(n.sum()) + np.repeat(lo - np.concatenate([[0], np.cumsum(n)[:-1]]), n)
        item, origin = items.item[entry], at - items.place[entry]
        for i in np.unique(item):
            length = len(items.words[i])
            slack = max(4, length // 2)
            best = (0.0, 0, 0)
            reach = -1
            spans: list[list[int]] = []
            for o in np.unique(origin[item == i]).tolist():
                a, b = max(0, o - slack), min(len(words), o + length + slack)
                if spans and a <= reach:
                    spans[-1][1] = b
                else:
                    spans.append([a, b])
                reach = b
            for a, b in spans:
                # Words outside the item's own are alike to it: fewer different windows to remember.
                part = words[a:b]
                value, s, e = score(int(i), np.where(np.isin(part, sets[i]), part, 0))
                best = max(best, (value, a + s, a + e))
            if best[0] >= threshold:
                hits.append(Hit(items.ids[i], *best))
        return hits

    return match


def _blocks(benchmark: DataFrame, size: int) -> Iterator[list[tuple[int, str]]]:
    """The test items in blocks of about ``size``, dealt by hash, one at a time on the driver."""
    rows = benchmark.select(F.col("item_id").cast("long").alias("item_id"), "text").filter("item_id is not null and text is not null")
    blocks = max(1, -(-rows.count() // size))
    for b in range(blocks):
        part = rows if blocks == 1 else rows.filter(F.pmod(F.xxhash64("item_id"), F.lit(blocks)) == b)
        yield [(r["item_id"], r["text"]) for r in part.orderBy("item_id", "text").collect()]


def _prepared(benchmark: DataFrame, size: int) -> list[Items]:
    return [items for block in _blocks(benchmark, size) for items in [prepare(block)] if items.ids]


def contaminated(docs: DataFrame, benchmark: DataFrame, threshold: float = THRESHOLD, block: int = BLOCK) -> DataFrame:
    """``(doc_id, item_id, score, start, end)``: each text's test items with their best alignment, in words.

    The score is the alignment's share of a full match, from ``threshold`` to 1. Null texts hold nothing; items
    that are null or without a word are left out, and those of fewer than three words are found whole only; rows that
    repeat an id each give their own; other columns are ignored.
    """
    out = None
    texts = docs.selectExpr("cast(doc_id as long) doc_id", "text")
    schema = "doc_id long, item_id long, score double, start long, end long"
    for items in _prepared(benchmark, block):

        def run(batches: Iterator[pa.RecordBatch], items: Items = items) -> Iterator[pa.RecordBatch]:
            enter("items")
            match = matcher(items, threshold)
            for batch in slices(batches):
                ids = batch.column("doc_id").to_pylist()
                rows = [(d, *h) for d, t in zip(ids, batch.column("text").to_pylist()) for h in match(t)]
                columns = ("doc_id", "item_id", "score", "start", "end")
                yield pa.RecordBatch.from_pydict({c: pa.array([r[i] for r in rows], pa.float64() if c == "score" else pa.int64()) for i, c in enumerate(columns)})

        part = texts.mapInArrow(run, schema)
        out = part if out is None else out.unionByName(part)
    return docs.sparkSession.createDataFrame([], schema) if out is None else out


def _holds(items: Items, threshold: float) -> Callable[[str], Column]:
    """A column function: whether a text holds one of the items."""

    @F.pandas_udf("boolean")
    def holds(parts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        enter("items")
        match = matcher(items, threshold)
        for texts in parts:
            yield pd.Series([bool(match(t)) for t in texts], dtype=bool)

    return holds


def clean(docs: DataFrame, benchmark: DataFrame, threshold: float = THRESHOLD, block: int = BLOCK) -> DataFrame:
    """``docs`` without the rows whose text holds a test item; narrow, all columns stay."""
    for items in _prepared(benchmark, block):
        docs = docs.filter(~_holds(items, threshold)("text"))
    return docs
