"""N-grams as numbers, for measures that never show an n-gram.

An n-gram travels as two 64-bit numbers, made from two keyed hashes of each of its words. Texts are cut, hashed,
screened and added up in the scan's tasks by arrays, so that what is shuffled is a number or two for each n-gram, cell of
the stream and chunk of text: as rows, or packed in one row of arrays for each task and slot. A pass takes the n-grams of
one slice of the numbers, so that less is on disk at once; every n-gram lies in one pass. Two n-grams meet in both numbers
with a chance of 2**-128 for a pair.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pandas.util import hash_array
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from freqstream.sources import scratch

from . import corpus, positions, relational

#: Bytes of text that a task makes n-grams of at once.
CHUNK = 4 << 20
#: N-grams of a stream that one pass takes its share of, and the most passes: every pass makes all n-grams again, and disk
#: may grow with the input.
PASS_ROWS, MOST_PASSES = 40_000_000, 3
#: The same where no screen drops most of them.
WHOLE_ROWS = 10_000_000
#: Bits of the largest screen: 32 MB.
SCREEN_MOST = 1 << 28
ROWS = "n int, a long, b long, cell int, at long, c long"
#: Numbers of one slot and order as arrays: 64-bit words for ``a``, ``b`` and ``c``, 32-bit words for ``cell``.
PACKED = "slot int, n int, a binary, b binary, cell binary, c binary"
KINDS = {"a": "<u8", "b": "<u8", "cell": "<i4", "c": "<i8"}
#: Bytes of packed numbers that a task holds before it sends them.
HOLD_BYTES = 16 << 20
_SEEDS = ("first-word-numbe", "other-word-numbe")
_STEPS = (np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93))
#: What a byte of text is: part of a word, a blank, or the end of a line, as in :mod:`corpus`.
_KIND = np.zeros(256, np.uint8)
_KIND[list(b" \t\r\f")] = 1
_KIND[ord("\n")] = 2


def _mixed(h: np.ndarray) -> np.ndarray:
    """A one-to-one spread over all 64 bits, in place."""
    h ^= h >> np.uint64(30)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x94D049BB133111EB)
    h ^= h >> np.uint64(31)
    return h


def _words(texts: pa.Array) -> tuple[list[np.ndarray], np.ndarray, np.ndarray]:
    """The words' numbers under both keys, their lines, and where each text's words begin (and the last one's end)."""
    wide = np.int64 if pa.types.is_large_string(texts.type) else np.int32
    ends = np.frombuffer(texts.buffers()[1], wide)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    data = np.frombuffer(texts.buffers()[2] or b"", np.uint8)[ends[0] : ends[-1]]
    ends = ends - ends[0]
    kind = _KIND[data]
    letter = kind == 0
    begins = letter.copy()
    begins[1:] &= ~letter[:-1]
    firsts = ends[:-1][ends[:-1] < ends[1:]]
    begins[firsts] = letter[firsts]
    at = np.flatnonzero(begins)
    bounds = np.searchsorted(at, ends)
    line = np.cumsum(kind == 2, dtype=np.int32)[at] + np.repeat(np.arange(len(texts), dtype=np.int32), np.diff(bounds))
    kept = np.ascontiguousarray(data[letter])
    cuts = np.append(np.flatnonzero(begins[letter]), len(kept)).astype(np.int32)
    coded = pa.Array.from_buffers(pa.binary(), len(at), [None, pa.py_buffer(cuts), pa.py_buffer(kept)]).dictionary_encode()
    names, code = np.array(coded.dictionary.to_pylist(), object), coded.indices.to_numpy()
    return [hash_array(names, hash_key=seed, categorize=False)[code] for seed in _SEEDS], line, bounds


def _sliced(a: np.ndarray, slices: int) -> np.ndarray:
    return ((a >> np.uint64(32)) * np.uint64(slices)) >> np.uint64(32)


def _chunks(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    """Runs of rows of about ``CHUNK`` bytes of text."""
    size = np.cumsum(pc.binary_length(batch.column("text")).to_numpy(zero_copy_only=False).astype(np.int64))
    begin = 0
    while begin < batch.num_rows:
        end = max(begin + 1, int(np.searchsorted(size, (size[begin - 1] if begin else 0) + CHUNK, "right")))
        yield batch.slice(begin, end - begin)
        begin = end


def _added(a: np.ndarray, b: np.ndarray, cell: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, ...]:
    """Entries of the same n-gram and cell added up to ``(a, b, cell, at, c)``, with the least place."""
    order = np.argsort(a, kind="stable")
    a, b, cell, at = a[order], b[order], cell[order], at[order]
    new = np.ones(len(a), bool)
    new[1:] = (a[1:] != a[:-1]) | (b[1:] != b[:-1]) | (cell[1:] != cell[:-1])
    firsts = np.flatnonzero(new)
    c = np.diff(np.append(firsts, len(a)))
    return a[firsts], b[firsts], cell[firsts], np.minimum.reduceat(at, firsts) if len(firsts) else at, c


def _counted(batches: Iterator[pa.RecordBatch], orders: list[int], cuts: dict[int, np.ndarray] | None, part: tuple[int, int], bits: np.ndarray | None) -> Iterator[tuple]:
    """``(n, a, b, cell, at, c)`` of each chunk of text and order; see :func:`rows`."""
    for batch in batches:
        for chunk in _chunks(batch.filter(pc.is_valid(batch.column("text")))):
            (wa, wb), line, bounds = _words(chunk.column("text"))
            a, b = wa.copy(), wb.copy()
            for k in range(1, max(orders) + 1):
                if k > len(wa):
                    break
                if k > 1:
                    a, b = _mixed(a[:-1] * _STEPS[0] + wa[k - 1 :]), _mixed(b[:-1] * _STEPS[1] + wb[k - 1 :])
                if k not in orders:
                    continue
                whole = line[k - 1 :] == line[: len(line) - k + 1]
                seen = np.concatenate([[0], np.cumsum(whole)])
                base = chunk.column(f"_b{k}").to_numpy() - seen[np.minimum(bounds[:-1], len(whole))]
                keep = whole & (_sliced(a, part[1]) == part[0]) if part[1] > 1 else whole
                if bits is not None:
                    bit = b & np.uint64(8 * len(bits) - 1)
                    keep &= ((bits[bit >> np.uint64(3)] >> (bit & np.uint64(7)).astype(np.uint8)) & 1).astype(bool)
                mine = np.flatnonzero(keep)
                at = seen[mine] + np.repeat(base, np.diff(bounds))[mine]
                cell = np.searchsorted(cuts[k], at, "right") if cuts else np.zeros(len(at), np.int64)
                yield k, *_added(a[mine], b[mine], cell, at)


def rows(texts: DataFrame, orders: list[int], cuts: dict[int, np.ndarray] | None = None, part: tuple[int, int] = (0, 1), screen: np.ndarray | None = None) -> DataFrame:
    """``(n, a, b, cell, at, c)``: n-grams of ``texts(text, _b<n>...)`` as numbers, added up by cell in each chunk of text.

    ``at`` is the least place, from what ``_b<n>`` says is before the text in the stream of the order; ``cell`` is how
    many of ``cuts[n]`` are at or before it. ``part`` is a slice and their number; only n-grams in the slice are made, and
    only those whose bit of ``screen`` is set, if one is given. Narrow.
    """
    sent = None if screen is None else texts.sparkSession.sparkContext.broadcast(screen)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for n, a, b, cell, at, c in _counted(batches, orders, cuts, part, None if sent is None else sent.value):
            columns = [np.full(len(a), n, np.int32), a.view(np.int64), b.view(np.int64), cell.astype(np.int32), at, c.astype(np.int64)]
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in columns], names=["n", "a", "b", "cell", "at", "c"])

    return texts.withColumn("text", F.lower("text")).mapInArrow(run, ROWS)


def slots_of(spark: SparkSession) -> int:
    """Slots that numbers are dealt to: some for each partition of a shuffle, as these are dealt by hash."""
    return min(1 << 16, 4 * int(spark.conf.get("spark.sql.shuffle.partitions")))


def _packs(found: Iterator[tuple], slots: int) -> Iterator[pa.RecordBatch]:
    """``PACKED`` rows of ``(n, a, b, cell, c)``, one for each order and slot of what is held at once."""

    def sent(n: int, several: list[tuple]) -> pa.RecordBatch:
        arrays = [np.concatenate(x) for x in zip(*several)]
        # The high half says which pass an n-gram is in, the low half which slot.
        slot = (((arrays[0] & np.uint64(0xFFFFFFFF)) * np.uint64(slots)) >> np.uint64(32)).astype(np.uint16)
        order = np.argsort(slot, kind="stable")
        slot = slot[order]
        firsts = np.flatnonzero(np.diff(slot, prepend=-1) if len(slot) else slot)
        ends = np.append(firsts, len(slot)).astype(np.int64)
        columns = [pa.array(slot[firsts].astype(np.int32)), pa.array(np.full(len(firsts), n, np.int32))]
        for x, kind in zip(arrays, KINDS.values()):
            data, step = np.ascontiguousarray(x[order], dtype=kind), np.dtype(kind).itemsize
            columns.append(pa.Array.from_buffers(pa.binary(), len(firsts), [None, pa.py_buffer((ends * step).astype(np.int32)), pa.py_buffer(data)]))
        return pa.RecordBatch.from_arrays(columns, names=["slot", "n", *KINDS])

    held: dict[int, list[tuple]] = {}
    size = 0
    for n, *arrays in found:
        held.setdefault(n, []).append(tuple(arrays))
        size += sum(x.nbytes for x in arrays)
        if size >= HOLD_BYTES:
            yield from (sent(k, held.pop(k)) for k in list(held))
            size = 0
    yield from (sent(k, held.pop(k)) for k in list(held))


def packed(texts: DataFrame, orders: list[int], cuts: dict[int, np.ndarray] | None = None, part: tuple[int, int] = (0, 1), screen: np.ndarray | None = None) -> DataFrame:
    """``PACKED`` rows of what :func:`rows` gives, without the places. Narrow."""
    sent, slots = None if screen is None else texts.sparkSession.sparkContext.broadcast(screen), slots_of(texts.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = _counted(batches, orders, cuts, part, None if sent is None else sent.value)
        yield from _packs(((n, a, b, cell.astype(np.int32), c) for n, a, b, cell, _, c in found), slots)

    return texts.withColumn("text", F.lower("text")).mapInArrow(run, PACKED)


def packed_counts(counts: DataFrame) -> DataFrame:
    """``PACKED`` rows of ``counts(n, a, b, occ)`` in cell 0, where :func:`packed` puts nothing if its cuts begin at 0. Narrow."""
    slots = slots_of(counts.sparkSession)

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple]:
        for batch in batches:
            n, a, b, c = (batch.column(x).to_numpy() for x in ("n", "a", "b", "occ"))
            for k in np.unique(n).tolist():
                at = np.flatnonzero(n == k)
                yield k, a[at].view(np.uint64), b[at].view(np.uint64), np.zeros(len(at), np.int32), c[at]

    return counts.select("n", "a", "b", "occ").mapInArrow(lambda batches: _packs(of(batches), slots), PACKED)


def by_slot(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple]:
    """``(n, a, b, cell, c)`` of each slot and order, sorted by the first three, from batches sorted by slot and order."""
    waiting: list[tuple] = []
    key = None

    def whole() -> tuple:
        a, b, cell, c = (np.concatenate(x) for x in zip(*waiting))
        order = np.lexsort((cell, b, a))
        return key[1], a[order], b[order], cell[order], c[order]

    for batch in batches:
        columns = [batch.column(x) for x in KINDS]
        for i, mine in enumerate(zip(batch.column("slot").to_pylist(), batch.column("n").to_pylist())):
            if waiting and mine != key:
                yield whole()
                waiting = []
            key = mine
            # Copied, as a batch is larger than its rows of one slot.
            waiting.append(tuple(np.frombuffer(x[i].as_buffer(), kind).copy() for x, kind in zip(columns, KINDS.values())))
    if waiting:
        yield whole()


def met(packs: DataFrame) -> DataFrame:
    """``PACKED`` rows dealt and sorted for :func:`by_slot`: the one shuffle of packed numbers."""
    return packs.repartition("slot").sortWithinPartitions("slot", "n")


def placed(docs: DataFrame, orders: list[int]) -> tuple[DataFrame, dict[int, int]]:
    """``(text, _b<n>...)`` of ``docs(doc_id, text)`` with the places before each text, and the streams' lengths.

    Places go to the executors up to ``relational.BROADCAST_MOST`` numbers; beyond that texts are joined with them once and
    written in ranges of ids.
    """
    totals = scratch.written(corpus.gram_totals(docs, orders), "totals")
    lengths = dict.fromkeys(orders, 0) | {r["n"]: r["total"] for r in positions.lengths(totals, ["n"]).collect()}
    before = positions.offsets(totals).groupBy("doc_id").agg(*(F.max(F.when(F.col("n") == n, F.col("before"))).alias(f"_b{n}") for n in orders))
    names = ["text", *(f"_b{n}" for n in orders)]
    if totals.count() // len(orders) * (len(orders) + 1) <= relational.BROADCAST_MOST:
        return docs.join(F.broadcast(scratch.written(before, "before")), "doc_id").select(*names), lengths
    return scratch.written(docs.join(before, "doc_id").repartitionByRange("doc_id").sortWithinPartitions("doc_id").select(*names), "placed"), lengths


def passes(lengths: dict[int, int], screened: bool = True) -> int:
    least = -(-sum(lengths.values()) // (PASS_ROWS if screened else WHOLE_ROWS))
    return max(1, min(least, MOST_PASSES) if screened else least)


def counted(docs: DataFrame, orders: list[int]) -> DataFrame:
    """``(n, a, b, occ)``: how often each n-gram occurs, written once."""
    flat = docs.select("text", *(F.lit(0).cast("long").alias(f"_b{n}") for n in orders))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for n, a, b, _, c in by_slot(batches):
            firsts = np.flatnonzero(np.append(True, (a[1:] != a[:-1]) | (b[1:] != b[:-1])))
            columns = [np.full(len(firsts), n, np.int32), a[firsts].view(np.int64), b[firsts].view(np.int64), np.add.reduceat(c, firsts)]
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in columns], names=["n", "a", "b", "occ"])

    return scratch.written(met(packed(flat, orders)).mapInArrow(run, "n int, a long, b long, occ long"), "counted")


def in_part(df: DataFrame, part: tuple[int, int]) -> DataFrame:
    """Rows of ``df(a, ...)`` in a slice, as :func:`rows` takes them."""
    high = F.shiftrightunsigned(F.col("a"), 32)
    return df.filter(F.shiftright(high * F.lit(part[1]).cast("long"), 32) == part[0])


def screen_of(asked: DataFrame) -> np.ndarray:
    """Bits set for ``asked(b, ...)``, eight or more for each row up to ``SCREEN_MOST``; more rows make it let more pass."""
    size = min(SCREEN_MOST, 1 << max(16, (8 * asked.count()).bit_length()))
    bit = F.col("b").bitwiseAND(size - 1)
    found = asked.groupBy(F.shiftright(bit, 6).alias("_at")).agg(F.bit_or(F.expr(f"shiftleft(1L, cast((b & {size - 1}) & 63 as int))")).alias("_bits")).toArrow()
    held = np.zeros(size // 64, np.int64)
    held[found["_at"].to_numpy()] = found["_bits"].to_numpy()
    return held.view(np.uint8)
