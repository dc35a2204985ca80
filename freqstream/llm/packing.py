"""Best-fit packing by linear grouping.

Documents are cut into pieces of at most the capacity. Large lengths are rounded up inside groups of equal
cardinality, so that few sizes remain; how often each configuration of these sizes is used is a linear programme, solved
by column generation: a knapsack over the sizes' prices finds each configuration worth having. Whole multiples are
kept, actual pieces replace the rounded ones, longest first, and what is left is grouped and solved anew until it is
as few as the groups; those go by the fullest configuration of their own lengths. Small pieces then go by best fit,
longest first, into the least space that takes them.

The plan needs only the number of pieces of each length, at most ``capacity`` figures however large the corpus is.
It is a list of runs: pieces of one length with ranks ``lo`` to ``hi`` go, ``per`` to a sequence, to sequences counted
from ``first``. Ranks are given in a distributed way, so no length is gathered in one task.
"""

from __future__ import annotations

import zlib
from collections import defaultdict
from collections.abc import Iterator
from itertools import groupby
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import token_counts
from .common import enter, materialise, ranked, slices

CAPACITY = 2048
#: Lengths over the capacity divided by this are large; their sizes are so few in a sequence that groups are, too.
SMALL_SHARE = 3
GROUPS = 128
#: The programme ends when its value is proven to lie within this share of the best.
NEAR = 1e-4
#: Rows of one length that share a cell while ranks are given.
CELL = 512


class Run(NamedTuple):
    length: int
    lo: int
    hi: int
    first: int
    per: int
    offset: int


class Bins(NamedTuple):
    """``count`` equal sequences from ``first`` on with ``used`` places taken."""

    first: int
    count: int
    used: int


def _groups(lengths: dict[int, int], groups: int) -> list[tuple[int, list[tuple[int, int]]]]:
    """Groups of equal cardinality over the lengths, longest first: (rounded size, [(length, count)])."""
    total, out, current, held = sum(lengths.values()), [], [], 0
    share = -(-total // groups) if total else 1
    for length in sorted(lengths, reverse=True):
        left = lengths[length]
        while left:
            take = min(left, share - held)
            current.append((length, take))
            held, left = held + take, left - take
            if held == share:
                out.append(current)
                current, held = [], 0
    if current:
        out.append(current)
    # Neighbours with one rounded size are one size.
    return [(size, [x for part in parts for x in part]) for size, parts in groupby(out, key=lambda part: part[0][0])]


def _best_configuration(sizes: np.ndarray, prices: np.ndarray, capacity: int) -> tuple[float, np.ndarray]:
    """The configuration of at most ``capacity`` with the highest price, by adding one size at a time."""
    most = capacity // int(sizes.min())
    room = np.arange(capacity + 1)[:, None] - sizes[None, :]
    value, picked = np.zeros(capacity + 1), []
    for _ in range(most):
        tried = np.where(room >= 0, value[np.maximum(room, 0)] + prices[None, :], -np.inf)
        pick = tried.argmax(1)
        best = tried[np.arange(capacity + 1), pick]
        gains = best > value + 1e-12
        picked.append(np.where(gains, pick, -1))
        if not gains.any():
            break
        value = np.where(gains, best, value)
    taken, at = np.zeros(len(sizes), np.int64), capacity
    for pick in reversed(picked):
        if pick[at] >= 0:
            taken[pick[at]] += 1
            at -= int(sizes[pick[at]])
    return float(value[capacity]), taken


def _pivoted(inverse: np.ndarray, change: np.ndarray, out: int) -> np.ndarray:
    """The inverse after column ``out`` of its matrix was replaced by one that it maps to ``change``."""
    row = inverse[out] / change[out]
    after = inverse - change[:, None] * row[None, :]
    after[out] = row
    return after


def _inverted(matrix: np.ndarray) -> np.ndarray:
    """Gauss and Jordan's elimination, without the threads of a linear algebra library on the driver."""
    n = len(matrix)
    both = np.concatenate([matrix, np.eye(n)], 1)
    for k in range(n):
        at = k + int(np.abs(both[k:, k]).argmax())
        both[[k, at]] = both[[at, k]]
        both[k] /= both[k, k]
        others = both[:, k].copy()
        others[k] = 0
        both -= others[:, None] * both[k][None, :]
    return both[:, n:]


def optimised(sizes: list[int], counts: list[int], capacity: int) -> list[tuple[list[int], int]]:
    """Configurations and how often each is used, as whole numbers at or under the optimum of the linear programme.

    The simplex method over configurations: ``basis`` holds a configuration for each size, and the knapsack over the
    sizes' prices either finds one that enters or proves how near the value is to the best.
    """
    length, need = np.array(sizes, np.int64), np.array(counts, np.float64)
    basis = np.diag((capacity // length).astype(np.float64))
    inverse = np.diag(1 / np.diag(basis))
    used = (inverse * need).sum(1)
    for step in range(100 * len(sizes)):
        prices = inverse.sum(0)
        worth, taken = _best_configuration(length, prices, capacity)
        if worth <= 1 + NEAR:
            break
        change = (inverse * taken).sum(1)
        fits = np.flatnonzero(change > 1e-9)
        if not len(fits):
            break
        out = fits[np.argmin(used[fits] / change[fits])]
        basis[:, out] = taken
        inverse = _inverted(basis) if step % 64 == 63 else _pivoted(inverse, change, out)
        used = np.maximum((inverse * need).sum(1), 0.0)
    left, found = [int(c) for c in counts], []
    for k in np.argsort(-used, kind="stable").tolist():
        taken = [int(round(x)) for x in basis[:, k]]
        times = min([int(used[k] + 1e-6), *(n // t for n, t in zip(left, taken) if t)])
        if times > 0:
            left = [n - t * times for n, t in zip(left, taken)]
            found.append((taken, times))
    return found


def _fullest(sizes: list[int], counts: list[int], capacity: int) -> list[int]:
    """How often each size is taken in the fullest sequence that holds the largest size left (subset sums as bits)."""
    start = next(i for i, n in enumerate(counts) if n)
    room = capacity - sizes[start]
    mask, sums, steps = (1 << room + 1) - 1, 1, []
    for i in range(start, len(sizes)):
        for _ in range(min(counts[i] - (i == start), room // sizes[i])):
            more = (sums | sums << sizes[i]) & mask
            if more == sums:
                break
            steps.append((i, sums))
            sums = more
            if sums >> room & 1:
                break
        if sums >> room & 1:
            break
    taken = [0] * len(sizes)
    taken[start] = 1
    at = sums.bit_length() - 1
    for i, before in reversed(steps):
        if not before >> at & 1:
            taken[i] += 1
            at -= sizes[i]
    return taken


def plan(lengths: dict[int, int], capacity: int = CAPACITY, groups: int = GROUPS) -> list[Run]:
    """The runs that place every piece of the histogram ``lengths`` (length: pieces)."""
    runs, next_rank, made = [], defaultdict(int), 0
    full = lengths.get(capacity, 0)
    if full:
        runs.append(Run(capacity, 0, full, 0, 1, 0))
        made = full
    small_most = capacity // SMALL_SHARE
    large = {n: c for n, c in lengths.items() if small_most < n < capacity and c}
    open_bins: dict[int, list[Bins]] = defaultdict(list)  # by the room left

    def substitute(stock: list[list[tuple[int, int]]], taken: list[int], times: int) -> None:
        """Give ``times`` sequences of a configuration the longest pieces left in their groups."""
        nonlocal made
        need = [(i, t) for i, t in enumerate(taken) if t]
        while times:
            # As many at once as have the same lengths; where a length runs out, one sequence with mixed lengths.
            m = times
            for i, t in need:
                have = stock[i][-1][1]
                m = min(m, have // t) if have >= t else 0
            m, used = max(m, 1), 0
            for i, t in need:
                left = t * m
                while left:
                    length, have = stock[i][-1]
                    n = min(left, have)
                    runs.append(Run(length, next_rank[length], next_rank[length] + n, made, n // m, used))
                    next_rank[length] += n
                    used += n // m * length
                    left -= n
                    stock[i][-1] = (length, have - n)
                    if have == n:
                        stock[i].pop()
            open_bins[capacity - used].append(Bins(made, m, used))
            made += m
            times -= m

    while sum(large.values()) > groups:
        grouped = _groups(large, groups)
        stock = [list(reversed(parts)) for _, parts in grouped]
        chosen = optimised([size for size, _ in grouped], [sum(c for _, c in parts) for _, parts in grouped], capacity)
        if not chosen:
            break
        for taken, times in chosen:
            substitute(stock, taken, times)
        large = defaultdict(int)
        for parts in stock:
            for length, c in parts:
                large[length] += c
    sizes = sorted(large, reverse=True)
    counts = [large[n] for n in sizes]
    stock = [[(n, c)] for n, c in zip(sizes, counts)]
    while any(counts):
        taken = _fullest(sizes, counts, capacity)
        times = min(n // t for n, t in zip(counts, taken) if t)
        counts = [n - t * times for n, t in zip(counts, taken)]
        substitute(stock, taken, times)
    rooms = np.zeros(capacity + 1, bool)
    for room, bins in open_bins.items():
        rooms[room] = bool(bins)
    for length in sorted((n for n in lengths if 0 < n <= small_most), reverse=True):
        left = lengths[length]
        while left:
            fits = np.flatnonzero(rooms[length:])
            if fits.size:
                room = length + int(fits[0])
                bins = open_bins[room].pop()
                rooms[room] = bool(open_bins[room])
            else:
                room = capacity
                bins = Bins(made, -(-left // (capacity // length)), 0)
                made += bins.count
            per = min(room // length, left)
            m = min(bins.count, left // per)
            if m < bins.count:
                open_bins[room].append(Bins(bins.first + m, bins.count - m, bins.used))
                rooms[room] = True
            rank = next_rank[length]
            runs.append(Run(length, rank, rank + m * per, bins.first, per, bins.used))
            next_rank[length] += m * per
            left -= m * per
            after = room - per * length
            open_bins[after].append(Bins(bins.first, m, bins.used + per * length))
            rooms[after] = True
    return runs


def pieces(docs: DataFrame, path: str, capacity: int = CAPACITY, end_id: int = 0) -> DataFrame:
    """``(doc_id, piece, start, length, ids_crc32)``: every document's ids and one ``end_id``, cut at the capacity."""
    end = end_id.to_bytes(4, "little")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enter("tokens")
        token_counts.worker(path)
        for batch in slices(batches):
            at, piece, start, length, crc = [], [], [], [], []
            for row, text in enumerate(batch.column("text").to_pylist()):
                ids = memoryview(token_counts.packed_ids(text, path) + end)
                for k, begin in enumerate(range(0, len(ids), 4 * capacity)):
                    part = ids[begin : begin + 4 * capacity]
                    at.append(row)
                    piece.append(k)
                    start.append(begin // 4)
                    length.append(len(part) // 4)
                    crc.append(zlib.crc32(part))
            yield pa.RecordBatch.from_pydict({"doc_id": batch.column("doc_id").take(pa.array(at, pa.int64())), "piece": pa.array(piece, pa.int32()), "start": pa.array(start, pa.int64()), "length": pa.array(length, pa.int64()), "ids_crc32": pa.array(crc, pa.int64())})

    return docs.selectExpr("cast(doc_id as long) doc_id", "text").mapInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long")


def place(cut: DataFrame, capacity: int = CAPACITY, groups: int = GROUPS) -> DataFrame:
    """``cut`` with ``sequence_id`` and ``offset``; needs a column ``length`` between 1 and ``capacity``."""
    spark = cut.sparkSession
    # At most `capacity` rows come to the driver, whatever the corpus.
    counts = {r["length"]: r["n"] for r in cut.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}
    runs = sorted(plan(counts, capacity, groups), key=lambda r: (r.length, r.lo))
    cells = F.broadcast(spark.createDataFrame([(n, -(-c // CELL)) for n, c in counts.items()], "length long, cells long"))
    dealt = cut.join(cells, "length")
    salt = F.pmod(F.xxhash64("doc_id", "piece"), F.col("cells"))
    numbered = ranked(dealt, ["length"], [F.col("doc_id"), F.col("piece")], salt, "_rank").drop("cells")
    table = np.array(runs, np.int64).reshape(-1, 6)
    starts = table[:, 0] << 44 | table[:, 1]
    kept = cut.columns

    def put(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            length, rank = (batch.column(c).to_numpy() for c in ("length", "_rank"))
            run = table[np.searchsorted(starts, length << 44 | rank, side="right") - 1]
            step = rank - run[:, 1]
            where = {"sequence_id": pa.array(run[:, 3] + step // run[:, 4]), "offset": pa.array(run[:, 5] + step % run[:, 4] * length)}
            yield pa.RecordBatch.from_pydict({c: batch.column(c) for c in kept} | where)

    schema = ", ".join(f"{c} {t}" for c, t in cut.dtypes)
    return numbered.mapInArrow(put, f"{schema}, sequence_id long, offset long")


def pack(docs: DataFrame, path: str, capacity: int = CAPACITY, groups: int = GROUPS) -> DataFrame:
    """Pack ``docs(doc_id, text)`` into sequences of at most ``capacity`` tokens.

    Returns ``(doc_id, piece, start, length, ids_crc32, sequence_id, offset)``, a row per piece. A null or empty text
    is its end id alone, one piece of length 1. Repeated and null ids are documents of their own; other columns are
    ignored; an empty table gives an empty result. Ties between equal lengths go by id, then piece.
    """
    cut = materialise(pieces(docs, path, capacity), "pieces")
    return place(cut, capacity, groups)
