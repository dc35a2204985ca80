"""Repeated passages by super-k-mer partitioning.

A window is a run of words of one document. Its minimiser is the least hash among its short word runs, and consecutive
windows with one minimiser travel together, as one packed string of words, to the minimiser's bucket. There the
strings are cut into windows again and sorted by hash; runs of equal hashes are compared word by word, so equality is
exact. Every window but the first of its kind marks its words.

Skew: short runs that would draw much text into one bucket rank behind all others, so that a passage which many
documents share does not draw what surrounds it. A window seen twice in a batch is settled there, and one of hot runs
alone is held back by its task: a bucket gets a common passage once a task however many copies exist.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator
from itertools import compress, count

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import byte_slices, materialise
from .word_hash import mixed

WINDOW, SHORT = 20, 4
#: Text handled at a time, packed text aimed at for a bucket, and the most that one run should draw into its bucket.
BYTES, BUCKET_BYTES, RUN_BYTES = 4 << 20, 8 << 20, 64 << 20
#: A run is hot from a share of 1 / ``hot_share`` on. The number follows the corpus between these; the upper one bounds
#: the hashes that are broadcast (16 MB).
HOT_LEAST, HOT_MOST = 1 << 14, 1 << 20
#: Packed text for a byte of input, about: (windows of a super-k-mer + WINDOW) / windows.
SPREAD = 3
#: Of zstd.
LEVEL = 5
#: Windows of hot runs that a task holds back, to send each but once; more than that are sent between its batches.
SEEN = 1 << 16
_ODD = np.uint64(0x9E3779B97F4A7C15)


def _poly(words: np.ndarray, size: int) -> np.ndarray:
    """Hash of every run of ``size`` words."""
    n = len(words) - size + 1
    h = np.zeros(max(0, n), np.uint64)
    if n > 0:
        for k in range(size):
            h = h * _ODD + words[k : n + k]
    return mixed(h)


class _Words:
    """The words of some texts in a row: exact numbers for equal words, hashes, and each text's place."""

    def __init__(self, texts: list[bytes]) -> None:
        self.lists = [t.split() for t in texts]
        self.sizes = np.array([len(w) for w in self.lists], np.int64)
        self.begins = np.concatenate([[0], np.cumsum(self.sizes)])
        self.words = [w for ws in self.lists for w in ws]
        numbers: dict[bytes, int] = defaultdict(count().__next__)
        self.ids = np.fromiter(map(numbers.__getitem__, self.words), np.int64, len(self.words))
        self.hashes = np.fromiter(map(xxhash.xxh64_intdigest, numbers), np.uint64, len(numbers))[self.ids] if numbers else np.zeros(0, np.uint64)

    def starts(self, size: int) -> np.ndarray:
        """Places where a run of ``size`` words of one text begins."""
        lengths = np.maximum(0, self.sizes - size + 1)
        if not lengths.sum():
            return np.zeros(0, np.int64)
        return np.arange(lengths.sum()) + np.repeat(self.begins[:-1] - np.concatenate([[0], np.cumsum(lengths)[:-1]]), lengths)


def _later(words: _Words, starts: np.ndarray, hashes: np.ndarray, doc: np.ndarray, at: np.ndarray, size: int) -> np.ndarray:
    """Which of the windows (in any order) have an equal one at an earlier ``(doc, at)``; equality is by words."""
    order = np.lexsort((at, doc, hashes))
    sorted_hashes = hashes[order]
    new = np.concatenate([[True], sorted_hashes[1:] != sorted_hashes[:-1]])
    run = np.cumsum(new) - 1
    heads = np.flatnonzero(new)
    out = np.zeros(len(starts), bool)
    rest = np.flatnonzero(~new)
    if not len(rest):
        return out
    offsets = np.arange(size)
    step = 1 << 16  # windows compared at a time
    differ = []
    for i in range(0, len(rest), step):
        part = rest[i : i + step]
        mine, first = order[part], order[heads[run[part]]]
        same = (words.ids[starts[mine][:, None] + offsets] == words.ids[starts[first][:, None] + offsets]).all(1)
        after = (doc[mine] != doc[first]) | (at[mine] != at[first])
        out[mine[same & after]] = True
        differ.append(run[part[~same]])
    # Different windows of one hash: those runs are sorted by their words.
    for r in np.unique(np.concatenate(differ)):
        members = order[heads[r] : heads[r + 1] if r + 1 < len(heads) else len(order)]
        out[members] = False
        seen: dict[bytes, tuple[int, int]] = {}
        for m in members:
            key = words.ids[starts[m] : starts[m] + size].tobytes()
            place = (int(doc[m]), int(at[m]))
            out[m] = seen.setdefault(key, place) != place
    return out


def hot_share(size: int, window: int = WINDOW, short: int = SHORT) -> int:
    """The number whose inverse is the share of a hot run, in ``size`` bytes of text.

    A run draws at most the windows that hold it into its bucket, 2 * window - short words for each occurrence.
    """
    return min(HOT_MOST, max(HOT_LEAST, -(-size * (2 * window - short) // RUN_BYTES)))


class _Frequent:
    """Counts of the most frequent numbers, in bounded memory: too low by at most ``missed``."""

    def __init__(self, most: int) -> None:
        self.most, self.total, self.missed = most, 0, 0
        self.items, self.counts = np.zeros(0, np.uint64), np.zeros(0, np.int64)

    def add(self, items: np.ndarray) -> None:
        self.total += len(items)
        found, n = np.unique(items, return_counts=True)
        at = np.searchsorted(self.items, found)
        known = self.items[np.minimum(at, len(self.items) - 1)] == found if len(self.items) else np.zeros(len(found), bool)
        self.counts[at[known]] += n[known]
        places = at[~known]
        self.items, self.counts = np.insert(self.items, places, found[~known]), np.insert(self.counts, places, n[~known])
        if len(self.items) > self.most:
            less = int(np.partition(self.counts, -self.most - 1)[-self.most - 1])
            left = self.counts > less
            self.items, self.counts = self.items[left], self.counts[left] - less
            self.missed += less


def hot_runs(docs: DataFrame, short: int = SHORT, hot: int = HOT_LEAST) -> np.ndarray:
    """Hashes, in order, of word runs that hold a share of about 1 / ``hot`` of all runs; at most 2 * ``hot``.

    A run of that share holds it in some task; tasks report runs of half the share, so that few rows travel. A run
    counted too low or left out costs balance alone.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        frequent = _Frequent(4 * hot)
        for batch in byte_slices(batches, "text", BYTES):
            words = _Words(batch.column("text").cast(pa.binary()).to_pylist())
            if len(words.words) >= short:
                frequent.add(_poly(words.hashes, short)[words.starts(short)])
        keep = (frequent.counts > 1) & (frequent.counts + frequent.missed >= frequent.total / (2 * hot))
        runs, n = frequent.items[keep].view(np.int64).tolist(), frequent.counts[keep].tolist()
        yield pa.RecordBatch.from_pydict({"run": pa.array([*runs, None], pa.int64()), "n": pa.array([*n, frequent.total], pa.int64())})

    counts = materialise(docs.select("text").mapInArrow(run, "run long, n long").groupBy("run").agg(F.sum("n").alias("n")), "runs")
    total = counts.filter("run is null").agg(F.max("n")).head()[0] or 0
    # Counts are not too high, so that no more than 2 * hot of them reach this.
    found = counts.filter(F.col("run").isNotNull() & (F.col("n") >= F.lit(total / (2 * hot)))).select("run").toArrow()
    return np.sort(found.column("run").to_numpy().astype(np.int64).view(np.uint64))


def _minimisers(words: _Words, short: int, window: int, hot: np.ndarray) -> np.ndarray:
    """The minimiser of the window at every place (places across two texts hold nothing of use); the highest bit marks hot ones."""
    runs = _poly(words.hashes, short)
    rank = runs >> np.uint64(1)
    if len(hot):
        at = np.minimum(np.searchsorted(hot, runs), len(hot) - 1)
        rank |= (hot[at] == runs).astype(np.uint64) << np.uint64(63)
    width, span = 1, window - short + 1
    while width < span:
        step = min(width, span - width)
        rank = np.minimum(rank[: len(rank) - step], rank[step:])
        width += step
    return rank


def _pack(parts: list[bytes]) -> bytes:
    return zstandard.compress(b"\n".join(parts), LEVEL)


class _Rows:
    """Rows for the buckets, as they are made: the places of strings, and the strings packed (null: settled)."""

    def __init__(self) -> None:
        self.columns: dict[str, list] = {c: [] for c in ("bucket", "doc", "at", "n", "packed")}

    def put(self, bucket: int, doc: np.ndarray, at: np.ndarray, n: np.ndarray, strings: list[bytes] | None) -> None:
        places = (np.asarray(v, np.int64).tobytes() for v in (doc, at, n))
        for column, value in zip(self.columns.values(), (bucket, *places, None if strings is None else _pack(strings))):
            column.append(value)

    def batch(self) -> pa.RecordBatch:
        return pa.RecordBatch.from_pydict({c: pa.array(v, pa.int64() if c == "bucket" else pa.binary()) for c, v in self.columns.items()})


class _Held:
    """Windows of hot runs alone, with the earliest place seen: a task sends each but once, whatever the order."""

    def __init__(self, most: int) -> None:
        self.most = most
        self.places: dict[bytes, tuple[int, int, int]] = {}

    def later(self, window: bytes, doc: int, at: int, bucket: int) -> tuple[int, int] | None:
        """Hold the earlier of this place and the one held; the later one, if they differ, is settled."""
        before = self.places.get(window)
        if before is None or (doc, at) < before[:2]:
            self.places[window] = (doc, at, bucket)
            return before and before[:2]
        return None if before[:2] == (doc, at) else (doc, at)

    def full(self) -> bool:
        return len(self.places) >= self.most

    def send(self) -> pa.RecordBatch:
        by: dict[int, list[bytes]] = defaultdict(list)
        for window, place in self.places.items():
            by[place[2]].append(window)
        rows = _Rows()
        for bucket, windows in by.items():
            doc, at, _ = np.array([self.places[w] for w in windows], np.int64).T
            rows.put(bucket, doc, at, np.ones(len(windows)), windows)
        self.places = {}
        return rows.batch()


def _super_kmers(docs: DataFrame, buckets: int, hot: np.ndarray, window: int, short: int) -> DataFrame:
    """Rows for the buckets: packed super-k-mers with their places, and (null text) settled windows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = _Held(SEEN)
        for batch in byte_slices(batches, "text", BYTES):
            ids = batch.column("doc_id").to_numpy()
            words = _Words(batch.column("text").cast(pa.binary()).to_pylist())
            starts = words.starts(window)
            if not len(starts):
                continue
            owner = np.searchsorted(words.begins, starts, side="right") - 1
            doc, at = ids[owner], starts - words.begins[owner]
            hashes = _poly(words.hashes, window)[starts]
            gone = _later(words, starts, hashes, doc, at, window)
            least = _minimisers(words, short, window, hot)[starts]
            bucket = (mixed(least) % np.uint64(buckets)).astype(np.int64)
            rows = _Rows()
            kept_back = ~gone & (least >> np.uint64(63) == 1)
            settled = []
            for i in np.flatnonzero(kept_back).tolist():
                later = held.later(b" ".join(words.words[starts[i] : starts[i] + window]), int(doc[i]), int(at[i]), int(bucket[i]))
                if later:
                    settled.append(later)
            breaks = np.concatenate([[True], (starts[1:] != starts[:-1] + 1) | (owner[1:] != owner[:-1]) | (least[1:] != least[:-1]) | (gone[1:] != gone[:-1]) | (kept_back[1:] != kept_back[:-1])])
            first = np.flatnonzero(breaks)
            n = np.diff(np.concatenate([first, [len(starts)]]))
            # Settled windows only need their places, in whichever bucket.
            anywhere = int(starts[0] + ids[0]) % buckets
            if gone.any():
                which = gone[first]
                rows.put(anywhere, doc[first[which]], at[first[which]], n[which], None)
            if settled:
                rows.put(anywhere, *np.array(settled, np.int64).T, np.ones(len(settled)), None)
            fresh = np.flatnonzero(~gone[first] & ~kept_back[first])
            fresh = fresh[np.argsort(bucket[first[fresh]], kind="stable")]
            for group in np.split(fresh, np.flatnonzero(np.diff(bucket[first[fresh]])) + 1):
                if len(group):
                    begin = first[group]
                    strings = [b" ".join(words.words[s : s + k + window - 1]) for s, k in zip(starts[begin].tolist(), n[group].tolist())]
                    rows.put(int(bucket[begin[0]]), doc[begin], at[begin], n[group], strings)
            yield rows.batch()
            if held.full():
                yield held.send()
        yield held.send()

    return docs.mapInArrow(run, "bucket long, doc binary, at binary, n binary, packed binary")


def _count_buckets(packed: DataFrame, window: int) -> DataFrame:
    """``(doc_id, at, n)``: runs of ``n`` consecutive windows from ``at`` on that have an earlier equal."""

    def rows(doc: np.ndarray, at: np.ndarray, n: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_pydict({"doc_id": pa.array(doc), "at": pa.array(at), "n": pa.array(n)})

    def bucket(held: list[tuple[bytes, bytes, bytes, bytes]]) -> pa.RecordBatch:
        doc, at, n = (np.frombuffer(b"".join(h[i] for h in held), np.int64) for i in range(3))
        words = _Words([s for h in held for s in zstandard.decompress(h[3]).split(b"\n")])
        starts = words.starts(window)
        which = np.repeat(np.arange(len(n)), n)
        inside = np.arange(len(which)) - np.repeat(np.cumsum(n) - n, n)
        gone = _later(words, starts, _poly(words.hashes, window)[starts], doc[which], at[which] + inside, window)
        breaks = np.concatenate([[True], (which[1:] != which[:-1]) | (gone[1:] != gone[:-1])])
        first = np.flatnonzero(breaks)
        length = np.diff(np.concatenate([first, [len(gone)]]))
        some = gone[first]
        first, length = first[some], length[some]
        return rows(doc[which[first]], (at[which] + inside)[first], length)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[bytes, bytes, bytes, bytes]] = []
        current = None
        for batch in batches:
            for row in batch.to_pylist():
                if row["packed"] is None:
                    yield rows(*(np.frombuffer(row[c], np.int64) for c in ("doc", "at", "n")))
                    continue
                if held and row["bucket"] != current:
                    yield bucket(held)
                    held = []
                current = row["bucket"]
                held.append((row["doc"], row["at"], row["n"], row["packed"]))
        if held:
            yield bucket(held)

    return packed.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(run, "doc_id long, at long, n long")


def repeats(docs: DataFrame, window: int = WINDOW, short: int = SHORT) -> DataFrame:
    """``(doc_id, at, n)``: runs of windows with an equal window at an earlier document or place."""
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").filter("doc_id is not null and text is not null")
    size = texts.agg(F.sum(F.octet_length("text"))).head()[0] or 0
    hot = hot_runs(texts, short, hot_share(size, window, short))
    partitions = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions", "200"))
    buckets = max(4 * partitions, -(-size * SPREAD // BUCKET_BYTES))
    return _count_buckets(_super_kmers(texts, buckets, hot, window, short), window)


def kept_words(text: bytes, runs: list[tuple[int, int]], window: int = WINDOW) -> tuple[int, int, bytes]:
    """Words, removed words, and what is left, joined by one space."""
    words = text.split()
    if not runs:
        return len(words), 0, b" ".join(words)
    step = np.zeros(len(words) + 1, np.int64)
    for at, n in runs:
        if at < len(words):
            step[at] += 1
            step[min(len(words), at + n + window - 1)] -= 1
    stays = np.cumsum(step[:-1]) == 0
    return len(words), int((~stays).sum()), b" ".join(compress(words, stays))


def dedup(docs: DataFrame, window: int = WINDOW, short: int = SHORT) -> DataFrame:
    """``(doc_id, n_words, n_removed, kept)`` of every text of ``docs(doc_id, text)``, ``kept`` as UTF-8 bytes.

    A null text has no words, and a text under one window loses none. Rows that repeat an id are one document: equal
    places are not earlier than each other, and what is found for the id holds for each. A null id takes no part and
    loses nothing. Other columns are ignored; an empty table gives an empty result.
    """
    found = repeats(docs, window, short).groupBy("doc_id").agg(F.collect_list(F.struct("at", "n")).alias("runs"))
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in byte_slices(batches, "text", BYTES):
            texts = batch.column("text").cast(pa.binary()).to_pylist()
            rows = [kept_words(t or b"", [(r["at"], r["n"]) for r in runs or ()], window) for t, runs in zip(texts, batch.column("runs").to_pylist())]
            yield pa.RecordBatch.from_pydict({"doc_id": batch.column("doc_id"), "n_words": pa.array([r[0] for r in rows], pa.int64()), "n_removed": pa.array([r[1] for r in rows], pa.int64()), "kept": pa.array([r[2] for r in rows], pa.binary())})

    return texts.join(found, "doc_id", "left").select("doc_id", "text", "runs").mapInArrow(run, "doc_id long, n_words long, n_removed long, kept binary")


def digest(kept: DataFrame) -> DataFrame:
    """``dedup``'s rows with the kept words' SHA-256 in place of the words."""
    return kept.select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))
