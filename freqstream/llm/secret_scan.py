"""Secret scans: three base patterns, and sliding-window Shannon entropy over candidate strings.

A candidate is a maximal run of one character class: hexadecimal, letters of one case and digits, letters and digits,
or those with the base-64 signs. A sign only ends a candidate of the first three, so what follows ``id=`` or ``/`` is
judged as what it is. The entropy in a window of fixed length is kept by incremental counts: a step changes two
characters' counts, and with them the sum of ``n log n``. Windows over the class's threshold join to one span, also
across classes. Allow-listed candidates (words, numbers, placeholders, ordered alphabets) give none, and a span inside
a base span adds nothing.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections.abc import Iterator
from typing import NamedTuple

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import enter, slices

#: The base patterns, in the order that breaks ties.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]+")
KINDS = ("assign", "access", "hex", "entropy")
ASSIGN_LEAST, ACCESS_LEAST, HEX_LEAST = 6, 20, 24
#: Words of the assign pattern as they must appear in a lower-case text; a text without any has no such match.
HINTS = ("passw", "secret", "token", "api")

WINDOW = 20


class CharClass(NamedTuple):
    name: str
    runs: re.Pattern[str]
    threshold: float  # bits a character


#: A window of 20 random characters of 16, 36 or 62 falls below the first three thresholds about once in a thousand times.
CLASSES = (
    CharClass("hexadecimal", re.compile(rf"[0-9A-Fa-f]{{{WINDOW},}}"), 2.7),
    CharClass("one case", re.compile(rf"(?<![A-Za-z0-9])(?:[a-z0-9]{{{WINDOW},}}|[A-Z0-9]{{{WINDOW},}})(?![A-Za-z0-9])"), 3.2),
    CharClass("alphanumeric", re.compile(rf"[A-Za-z0-9]{{{WINDOW},}}"), 3.45),
    CharClass("base-64", re.compile(rf"[A-Za-z0-9+/=_-]{{{WINDOW},}}"), 3.8),
)
#: A word as people write them: one case, or runs of three small letters and more with a few capitals before each.
#: Runs are possessive, so that no string is tried in more than a few ways.
WRITTEN = r"(?:[a-z]++|[A-Z]++|(?:[A-Z]{0,5}+[a-z]{3,}+)++[A-Z]{0,5}+|[0-9]{1,4}+)(?![A-Za-z0-9])"
#: Candidates that are no secrets: numbers, words joined by separators, separators, repetitions and placeholders.
ALLOWED = re.compile(rf"[0-9]+|[-_/+=]*+(?:{WRITTEN}(?:[-_/+=]++{WRITTEN})*+)?[-_/+=]*+|(.{{1,4}}?)\1{{4,}}.{{0,3}}|.*(?:EXAMPLE|example|placeholder|PLACEHOLDER|x{{6,}}|X{{6,}}|abcdefgh|ABCDEFGH|0123456789).*")


class Span(NamedTuple):
    start: int
    kind: int
    end: int

    def __str__(self) -> str:
        return f"{KINDS[self.kind]}:{self.start}:{self.end}"


def base_spans(text: str) -> list[Span]:
    """The matches of the three patterns, leftmost and non-overlapping in each; too short ones are dropped."""
    found = []
    lower = text.lower()
    # A character may change its length in lower case, but never becomes or stops being a hint's ASCII letter alone.
    if any(h in lower for h in HINTS):
        found += [Span(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= ASSIGN_LEAST]
    if "AKIA" in text:
        found += [Span(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= ACCESS_LEAST]
    found += [Span(m.start(), 2, m.end()) for m in LONG_HEX.finditer(text)]
    return sorted(found)


#: A maximal run that is long enough: the greedy match takes the whole run.
LONG_HEX = re.compile(rf"[0-9a-f]{{{HEX_LEAST},}}")


def entropies(candidate: str, window: int = WINDOW) -> Iterator[float]:
    """Shannon entropy of every window, from left to right, by incremental counts."""
    counts: dict[str, int] = {}
    term = [0.0] + [n * math.log2(n) for n in range(1, window + 1)]
    total = 0.0

    def change(c: str, by: int) -> None:
        nonlocal total
        n = counts.get(c, 0)
        total += term[n + by] - term[n]
        counts[c] = n + by

    for i, c in enumerate(candidate):
        if i >= window:
            change(candidate[i - window], -1)
        change(c, 1)
        if i >= window - 1:
            yield math.log2(window) - total / window


def entropy_spans(text: str) -> list[Span]:
    """Unions of the windows over their class's threshold; spans of several classes that overlap are one."""
    found: list[Span] = []
    # Runs of the last class hold those of the others.
    for cls, m in ((cls, m) for whole in CLASSES[-1].runs.finditer(text) for cls in CLASSES for m in cls.runs.finditer(text, *whole.span())):
        if ALLOWED.fullmatch(m[0]):
            continue
        begin = end = -1
        for i, bits in enumerate(entropies(m[0])):
            if bits < cls.threshold:
                continue
            if begin >= 0 and i <= end:
                end = i + WINDOW
                continue
            if begin >= 0:
                found.append(Span(m.start() + begin, 3, m.start() + end))
            begin, end = i, i + WINDOW
        if begin >= 0:
            found.append(Span(m.start() + begin, 3, m.start() + end))
    joined: list[Span] = []
    for span in sorted(found):
        if joined and span.start < joined[-1].end:
            joined[-1] = Span(joined[-1].start, 3, max(joined[-1].end, span.end))
        else:
            joined.append(span)
    return joined


def spans(text: str | None) -> tuple[list[Span], list[Span]]:
    """Base spans, and all spans; by start, then kind."""
    if not text:
        return [], []
    base = base_spans(text)
    more = [e for e in entropy_spans(text) if not any(b.start <= e.start and e.end <= b.end for b in base)]
    return base, sorted(base + more)


def scan(docs: DataFrame) -> DataFrame:
    """``(doc_id, n_assign, n_access, n_hex, base_sha256, spans)`` for every text of ``docs(doc_id, text)``.

    Narrow: nothing is shuffled, and a long text is scanned in linear time. A null text counts as empty: no span and
    the digest of the empty string. Null and repeated ids give a row each; other columns are ignored.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enter("secrets")
        for batch in slices(batches):
            rows = [spans(text) for text in batch.column("text").to_pylist()]
            out = {"doc_id": batch.column("doc_id")}
            for k, kind in enumerate(KINDS[:3]):
                out[f"n_{kind}"] = pa.array([sum(s.kind == k for s in base) for base, _ in rows], pa.int64())
            out["base_sha256"] = pa.array([hashlib.sha256(",".join(map(str, base)).encode()).hexdigest() for base, _ in rows])
            out["spans"] = pa.array([",".join(map(str, every)) for _, every in rows])
            yield pa.RecordBatch.from_pydict(out)

    return docs.selectExpr("cast(doc_id as long) doc_id", "text").mapInArrow(run, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")


def redacted(text: str | None, mark: str = "[secret]") -> str | None:
    """The text with every span replaced by ``mark``; overlapping spans become one."""
    if not text:
        return text
    out, at = [], 0
    for s in spans(text)[1]:
        if s.end <= at:
            continue
        if s.start >= at:
            out += [text[at : s.start], mark]
        at = s.end
    return "".join([*out, text[at:]]) if out else text


def redact(docs: DataFrame, mark: str = "[secret]") -> DataFrame:
    """``docs`` with the secrets of ``text`` replaced and ``n_chars`` counted again where the text changed."""

    @F.pandas_udf("string")
    def clean(texts: pd.Series) -> pd.Series:
        enter("secrets")
        return texts.map(lambda t: redacted(t, mark))

    changed = docs.withColumn("text", clean("text"))
    return changed.withColumn("n_chars", F.char_length("text").cast("long")) if "n_chars" in docs.columns else changed
