"""Approximate frequency counting with a bounded undercount, as plans over the whole stream.

An item's fate depends on its own counts by epoch alone. Let ``g`` be its frequency plus the error bound. A count of
``c`` in epoch ``T`` gives ``g = max(g, T - 1) + c``: either it is alive and grows, or it has been dropped and enters
again with the bound ``T - 1``. Unrolled, ``g = S + max(T_j - 1 - S_before_j)`` over the epochs where it occurs, with
``S`` the running count, and the bound comes from the latest epoch that reaches the maximum. So a sum by (item, epoch), a
running sum by item and one maximum replay the sequential algorithm exactly.

``tail``: ``literal`` cleans after complete epochs only, ``clean`` after the unfinished last one, too.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from freqstream.sources import scratch

from . import corpus, keyed, positions


def width_of(epsilon: float) -> int:
    """Items of an epoch; the effective error rate is its inverse."""
    if not 0 < epsilon < 1:
        raise ValueError("epsilon must lie between 0 and 1")
    return math.ceil(Fraction(1) / Fraction(str(epsilon)))


def _width(width: int | None, epochs: int | None, epsilon: float | None) -> Column:
    """The epoch's width: given, by error rate, or such that the stream has about ``epochs`` of them."""
    if sum(x is not None for x in (width, epochs, epsilon)) != 1:
        raise ValueError("give one of width, epochs, epsilon")
    if epochs is not None:
        return F.greatest(F.lit(1), F.expr(f"length div {int(epochs)}"))
    w = width_of(epsilon) if epsilon is not None else int(width)
    if w < 1:
        raise ValueError("width must be positive")
    return F.lit(w).cast("long")


def last_cleaned(tail: str, n: str = "length", w: str = "width") -> Column:
    if tail not in ("literal", "clean"):
        raise ValueError(f"unknown tail policy {tail}")
    return F.expr(f"{n} div {w}") if tail == "literal" else F.expr(f"({n} + {w} - 1) div {w}")


def epoch_counts(placed: DataFrame, keys: list[str]) -> DataFrame:
    """``(*keys, ngram, epoch, c)``; partial sums shrink what is shuffled, a hot item to a row for each epoch and task."""
    return placed.withColumn("epoch", F.expr("pos div width + 1")).groupBy(*keys, "ngram", "epoch").agg(F.count(F.lit(1)).alias("c"))


def fold(counted: DataFrame, keys: list[str]) -> DataFrame:
    """``(*keys, ngram, s, m, arg)``: total, the largest ``T - 1 - S_before`` and the latest epoch that has it."""
    before = Window.partitionBy(*keys, "ngram").orderBy("epoch").rowsBetween(Window.unboundedPreceding, -1)
    gap = F.col("epoch") - 1 - F.coalesce(F.sum("c").over(before), F.lit(0))
    return counted.withColumn("_gap", gap).groupBy(*keys, "ngram").agg(F.sum("c").alias("s"), F.max(F.struct(F.col("_gap").alias("m"), F.col("epoch").alias("arg"))).alias("_top")).select(*keys, "ngram", "s", "_top.m", "_top.arg")


def survivors(folded: DataFrame, keys: list[str], tail: str, support: float | None, more: list[str] | None = None, item: tuple[str, ...] = ("ngram",)) -> DataFrame:
    """``(*keys, *item, freq, delta)`` of the tuples alive at the end, above the support if one is given."""
    live = folded.filter(F.col("s") + F.col("m") > last_cleaned(tail))
    found = live.select(*keys, *item, (F.col("s") + F.col("m") - F.col("arg") + 1).alias("freq"), (F.col("arg") - 1).alias("delta"), "length", "width")
    if support is not None:
        s = Fraction(str(support))
        if not 0 < s < 1:
            raise ValueError("support must lie between 0 and 1")
        # freq >= (s - 1/w) length in whole numbers.
        big = lambda c: F.col(c).cast("decimal(38,0)")
        found = found.filter(big("freq") * big("width") * s.denominator >= big("length") * (big("width") * s.numerator - s.denominator))
    return found.select(*keys, *(more or []), *item, "freq", "delta")


def _placed(stream: DataFrame) -> DataFrame:
    """A stream with positions: as given by :func:`positions.placed`, or assigned by ``(doc_id, at)``."""
    return stream if "pos" in stream.columns else positions.assign(stream)


def replay(stream: DataFrame, width: int | None = None, epochs: int | None = None, epsilon: float | None = None, support: float | None = None, tail: str = "literal") -> DataFrame:
    """``(n, ngram, freq, delta)``: what the sequential one-pass algorithm returns on the stream, tuple for tuple.

    ``stream`` holds ``(n, ngram, pos, length)``, or ``(n, ngram, doc_id, at)``; every ``(n, length)`` is a stream of its
    own. ``support=None`` returns all tuples. Two shuffles: partial sums by item and epoch, then the items' rows.
    """
    if support is not None and epsilon is not None and epsilon >= support:
        raise ValueError("epsilon must be below the support")
    spread = _placed(stream).withColumn("width", _width(width, epochs, epsilon))
    scalars = ["n", "length", "width"]  # constant in a stream: carried along as keys
    return survivors(fold(epoch_counts(spread, scalars), scalars), scalars, tail, support).select("n", "ngram", "freq", "delta")


def folded(stream: DataFrame, epochs: list[int], more: tuple[str, ...] = ()) -> DataFrame:
    """``(*more, n, length, ngram, s, tops)``: the folds of several widths from one aggregate of the stream.

    Positions are grouped by their epochs under all widths at once, a running sum serves every width, and ``tops`` holds
    ``(epochs, width, m, arg)`` for each: inside an epoch the gap only falls, so its first group decides. ``s`` is the
    true count, so that exact counts come with it. An item has at most the sum of ``epochs`` (and one each) rows. ``more``
    are columns that follow from the item; a stream that lies by them is not shuffled again.
    """
    spread = _placed(stream)
    of = [F.greatest(F.lit(1), F.expr(f"length div {int(e)}")) for e in epochs]
    cells = [f"_e{i}" for i in range(len(epochs))]
    for cell, width in zip(cells, of):
        spread = spread.withColumn(cell, F.floor(F.col("pos") / width) + 1)
    keys = [*more, "n", "length", "ngram"]
    counted = spread.groupBy(*keys, *cells).agg(F.count(F.lit(1)).alias("c"), F.min("pos").alias("_at"))
    return _folds(counted, keys, epochs)


def _folds(counted: DataFrame, keys: list[str], epochs: list[int]) -> DataFrame:
    """``(*keys, s, tops)`` as in :func:`folded`, from ``counted(*keys, c, _at, _e0...)`` with an item's epochs under all widths."""
    of = [F.greatest(F.lit(1), F.expr(f"length div {int(e)}")) for e in epochs]
    cells = [f"_e{i}" for i in range(len(epochs))]
    before = Window.partitionBy(*keys).orderBy("_at").rowsBetween(Window.unboundedPreceding, -1)
    ran = counted.withColumn("_s", F.coalesce(F.sum("c").over(before), F.lit(0)))
    # Gap and epoch in one number, which is cheaper to compare; a stream has at most twice as many epochs as asked for.
    bits = (2 * max(int(e) for e in epochs) + 2).bit_length()
    tops = [F.max((F.col(cell) - 1 - F.col("_s")) * (1 << bits) + F.col(cell)).alias(cell) for cell in cells]
    each = [F.struct(F.lit(e).alias("epochs"), width.cast("long").alias("width"), F.shiftright(cell, bits).alias("m"), F.col(cell).bitwiseAND((1 << bits) - 1).alias("arg")) for e, width, cell in zip(epochs, of, cells)]
    return ran.groupBy(*keys).agg(F.sum("c").alias("s"), *tops).select(*keys, "s", F.array(*each).alias("tops"))


def _cuts(lengths: dict[int, int], epochs: list[int]) -> dict[int, np.ndarray]:
    """Where the epochs of all widths begin in each order's stream; the first is 0."""
    return {n: np.unique(np.concatenate([np.arange(0, length + 1, max(1, length // e)) for e in epochs])) for n, length in lengths.items()}


def folded_keys(texts: DataFrame, lengths: dict[int, int], epochs: list[int], part: tuple[int, int] = (0, 1), screen: np.ndarray | None = None) -> DataFrame:
    """``(n, length, a, b, s, tops)``: :func:`folded` of :func:`keyed.placed` texts, with n-grams as numbers, of one slice of them.

    One shuffle: rows are added up in the scan's tasks, and lie by n-gram from there on.
    """
    cuts = _cuts(lengths, epochs)
    length = F.coalesce(*(F.when(F.col("n") == n, F.lit(length).cast("long")) for n, length in lengths.items()))
    dealt = keyed.rows(texts, list(lengths), cuts, part, screen).repartition("n", "a", "b").withColumn("length", length)
    keys = ["n", "length", "a", "b"]
    counted = dealt.groupBy(*keys, "cell").agg(F.sum("c").alias("c"), F.min("at").alias("_at"))
    for i, e in enumerate(epochs):
        counted = counted.withColumn(f"_e{i}", F.expr(f"_at div greatest(1, length div {int(e)}) + 1"))
    return _folds(counted, keys, list(epochs))


def _alive_arrays(item: np.ndarray, cell: np.ndarray, c: np.ndarray, cuts: np.ndarray, length: int, epochs: list[int]) -> list[np.ndarray]:
    """For each number of epochs, which items are alive at the end; ``item`` (from 0) and ``cell`` sort the rows, each of an item's has one."""
    firsts = np.flatnonzero(np.append(True, item[1:] != item[:-1]))
    ran = np.cumsum(c) - c
    before = ran - ran[firsts][item]
    s = np.add.reduceat(c, firsts)
    widths = [max(1, length // e) for e in epochs]
    # A cell lies in one epoch of every width.
    return [s + np.maximum.reduceat(cuts[cell - 1] // w - before, firsts) > length // w for w in widths]


def found_keys(texts: DataFrame, lengths: dict[int, int], epochs: list[int], asked: DataFrame, part: tuple[int, int] = (0, 1), screen: np.ndarray | None = None) -> DataFrame:
    """``(n, epochs, found)``: how often n-grams of ``asked(n, a, b, occ)`` that are alive at the end were asked; 0 epochs for all that occur.

    What :func:`alive` of :func:`folded_keys` gives, joined with ``asked`` and added up, from one shuffle of packed numbers
    of both sides: a slot's n-grams are folded by arrays, and a task gives a row for each order and number of epochs.
    """
    cuts = _cuts(lengths, epochs)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = dict.fromkeys(((n, e) for n in lengths for e in (0, *epochs)), 0)
        for n, a, b, cell, c in keyed.by_slot(batches):
            new = np.append(True, (a[1:] != a[:-1]) | (b[1:] != b[:-1]))
            item = np.cumsum(new) - 1
            occ = np.zeros(item[-1] + 1, np.int64)
            np.add.at(occ, item[cell == 0], c[cell == 0])
            # Rows of the stream of n-grams that are asked, an n-gram's cell once.
            mine = np.flatnonzero((cell > 0) & (occ[item] > 0))
            if not len(mine):
                continue
            item, cell = item[mine], cell[mine]
            firsts = np.flatnonzero(np.append(True, (item[1:] != item[:-1]) | (cell[1:] != cell[:-1])))
            c, item, cell = np.add.reduceat(c[mine], firsts), item[firsts], cell[firsts]
            names, item = np.unique(item, return_inverse=True)
            found[n, 0] += int(occ[names].sum())
            for e, live in zip(epochs, _alive_arrays(item, cell, c, cuts[n], lengths[n], epochs)):
                found[n, e] += int(occ[names[live]].sum())
        some = [(n, e, x) for (n, e), x in found.items() if x]
        if some:
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*some), (pa.int32(), pa.int32(), pa.int64()))], names=["n", "epochs", "found"])

    both = keyed.packed(texts, list(lengths), cuts, part, screen).unionByName(keyed.packed_counts(asked))
    return keyed.met(both).mapInArrow(run, "n int, epochs int, found long").groupBy("n", "epochs").agg(F.sum("found").alias("found"))


def sharded_keys(texts: DataFrame, n: int, length: int, shards: list[int], epochs: int, part: tuple[int, int] = (0, 1)) -> DataFrame:
    """``(shards, a, b, true, freq)``: what :func:`sharded` returns for each number of shards, of one slice of n-grams as numbers.

    One shuffle serves all: cells are cut at every shard's epochs, a running sum over the whole stream less its value at
    the shard's begin is the shard's own.
    """
    width = max(1, length // epochs)
    firsts = {p: [(j * length + p - 1) // p for j in range(p + 1)] for p in shards}
    cuts = np.unique(np.concatenate([np.arange(a, max(b, a + 1), width) for ends in firsts.values() for a, b in zip(ends, ends[1:])]))
    bound = {p: sum((b - a) // width for a, b in zip(ends, ends[1:])) for p, ends in firsts.items()}
    keys = ["a", "b"]
    dealt = keyed.rows(texts, [n], {n: cuts}, part).repartition(*keys)
    counted = dealt.groupBy(*keys, "cell").agg(F.sum("c").alias("c"), F.min("at").alias("at"))
    item = Window.partitionBy(*keys)
    before = item.orderBy("at").rowsBetween(Window.unboundedPreceding, -1)
    first = lambda p, shard: f"(({shard}) * {length} + {p} - 1) div {p}"
    done = lambda p, shard: f"({first(p, f'{shard} + 1')} - {first(p, shard)}) div {width}"
    epoch = lambda p, shard: f"((at - {first(p, shard)}) div {width} + 1)"
    # What an n-gram's count must exceed to be alive in a shard where it occurs; most n-grams fall short everywhere.
    short = {p: F.min(F.expr(f"{done(p, f'at * {p} div {length}')} - {epoch(p, f'at * {p} div {length}')} + 1")).over(item) for p in shards}
    ran = counted.select("*", F.coalesce(F.sum("c").over(before), F.lit(0)).alias("_s"), F.sum("c").over(item).alias("true"), *(x.alias(f"_short{p}") for p, x in short.items()))
    some = F.array_compact(F.array(*(F.when(F.col("true") > F.col(f"_short{p}"), F.lit(p)) for p in shards)))
    each = ran.select(*keys, "c", "at", "_s", "true", F.explode(some).alias("shards")).withColumn("shard", F.expr(f"at * shards div {length}"))
    bits, t = (2 * epochs + 2).bit_length(), F.expr(epoch("shards", "shard"))
    alone = each.groupBy(*keys, "true", "shards", "shard").agg(F.sum("c").alias("s"), F.min("_s").alias("_begin"), F.max((t - 1 - F.col("_s")) * (1 << bits) + t).alias("_top"))
    ended = F.expr(done("shards", "shard"))
    m, arg = F.shiftright("_top", bits) + F.col("_begin"), F.col("_top").bitwiseAND((1 << bits) - 1)
    live = F.col("s") + m > ended
    merged = alone.groupBy(*keys, "true", "shards").agg(F.sum(F.when(live, F.col("s") + m - arg + 1)).alias("freq"), F.sum(F.when(live, arg - 1 - ended)).alias("_over"))
    whole = F.coalesce(*(F.when(F.col("shards") == p, F.lit(b)) for p, b in bound.items()))
    return merged.filter(F.col("freq") + F.col("_over") + whole > length // width).select("shards", *keys, "true", "freq")


def alive(folds: DataFrame, tail: str = "literal", item: tuple[str, ...] = ("ngram",)) -> DataFrame:
    """``(epochs, width, n, *item, freq, delta)``: the tuples of every width that are alive at the end of :func:`folded`."""
    each = folds.select("n", "length", *item, "s", F.explode("tops").alias("_t")).select("n", "length", *item, "s", "_t.*")
    return survivors(each, ["epochs", "n"], tail, None, ["width"], item).select("epochs", "width", "n", *item, "freq", "delta")


def sweep(stream: DataFrame, epochs: list[int], tail: str = "literal") -> DataFrame:
    """``(epochs, width, n, ngram, freq, delta)``: :func:`replay` for several widths over one scan of the stream."""
    return alive(folded(stream, epochs), tail)


def sharded(docs: DataFrame, n: int, shards: int, width: int | None = None, epochs: int | None = None, epsilon: float | None = None) -> DataFrame:
    """``(n, ngram, freq, delta)``: contiguous shards of the stream of one order are counted alone, pruned, and merged.

    Documents travel to the shards that their n-grams lie in; there the n-grams are made, counted in order with a
    bounded table, and only what survives is shuffled. Frequencies add up; so do the bounds, a shard without the item
    adding its number of complete epochs. The undercount stays within the epochs of the whole stream, and no item
    above that is lost. One shard gives :func:`replay`. Ids must be unique.
    """
    if shards < 1:
        raise ValueError("shards must be positive")
    totals = scratch.written(corpus.gram_totals(docs, [n]), "totals")
    whole = totals.agg(F.coalesce(F.sum("total"), F.lit(0)).alias("length")).withColumn("width", _width(width, epochs, epsilon))
    length, wide = whole.head()
    if not length:
        return docs.sparkSession.createDataFrame([], "n int, ngram string, freq long, delta long")
    firsts = [(p * length + shards - 1) // shards for p in range(shards + 1)]
    where = positions.offsets(totals).join(totals, ["n", "doc_id"]).filter("total > 0").select("doc_id", "before", (F.col("before") + F.col("total")).alias("_end"))
    shard_at = lambda pos: F.floor(pos * shards / F.lit(length)).cast("int")
    dealt = docs.select("doc_id", "text").join(where, "doc_id").withColumn("shard", F.explode(F.sequence(shard_at(F.col("before")), shard_at(F.col("_end") - 1))))
    ordered = dealt.repartition(shards, "shard").sortWithinPartitions("shard", "before")
    each = corpus.ngrams(ordered, [n], ["shard", "before"]).select("shard", (F.col("before") + F.col("at")).alias("pos"), "ngram")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # A task holds the live tuples of one shard at a time.
        current, counter = None, Counter(wide)
        for batch in batches:
            shard, pos = batch.column("shard").to_numpy(), batch.column("pos").to_numpy()
            for p in sorted(set(shard.tolist())):
                here = np.flatnonzero((shard == p) & (pos >= firsts[p]) & (pos < firsts[p + 1]))
                if p != current:
                    if current is not None:
                        yield _rows(counter, n)
                    current, counter = p, Counter(wide)
                if len(here):
                    counter.add_all(batch.column("ngram").slice(int(here[0]), len(here)))
        if current is not None:
            yield _rows(counter, n)

    return _merged(each.mapInArrow(run, LOCAL), wide)


class Counter:
    """The sequential algorithm on one stream of items, with a table of bounded size."""

    def __init__(self, width: int) -> None:
        self.width, self.seen, self.table = width, 0, {}

    def add_all(self, items: pa.Array) -> None:
        """A run of items in order, counted epoch by epoch."""
        at = 0
        while at < len(items):
            n = min(len(items) - at, self.width - self.seen % self.width)
            epoch = self.seen // self.width + 1
            counts = items.slice(at, n).value_counts()
            for item, c in zip(counts.field(0).to_pylist(), counts.field(1).to_pylist()):
                entry = self.table.get(item)
                if entry is None:
                    self.table[item] = [c, epoch - 1]
                else:
                    entry[0] += c
            at += n
            self.seen += n
            self._clean()

    def _clean(self) -> None:
        if self.seen % self.width == 0:
            epoch = self.seen // self.width
            self.table = {k: v for k, v in self.table.items() if v[0] + v[1] > epoch}

    def add(self, item: object) -> None:
        epoch = self.seen // self.width + 1
        entry = self.table.get(item)
        if entry is None:
            self.table[item] = [1, epoch - 1]
        else:
            entry[0] += 1
        self.seen += 1
        self._clean()


LOCAL = "n int, ngram string, freq bigint, delta bigint, missed bigint"


def _rows(counter: Counter, n: int) -> pa.RecordBatch:
    """A counter's live tuples; the last row carries what an item that is absent here may have lost."""
    done = counter.seen // counter.width
    names = [*counter.table, None]
    freq = [*(v[0] for v in counter.table.values()), counter.seen]
    delta = [*(v[1] for v in counter.table.values()), done]
    return pa.RecordBatch.from_pydict({"n": pa.array([n] * len(names), pa.int32()), "ngram": pa.array(names, pa.string()), "freq": pa.array(freq, pa.int64()), "delta": pa.array(delta, pa.int64()), "missed": pa.array([done] * len(names), pa.int64())})


def _merged(local: DataFrame, width: int) -> DataFrame:
    """Local tables added up: frequencies, bounds, and the complete epochs of every shard that lacks the item."""
    merged = local.groupBy("n", "ngram").agg(F.sum("freq").alias("freq"), F.sum("delta").alias("delta"), F.sum(F.col("delta") - F.col("missed")).alias("_over"))
    bounds = merged.filter("ngram is null").select("n", F.col("freq").alias("length"), F.col("delta").alias("bound"))
    found = merged.filter("ngram is not null").join(F.broadcast(bounds), "n").withColumn("delta", F.col("_over") + F.col("bound"))
    return found.filter(F.col("freq") + F.col("delta") > F.expr(f"length div {int(width)}")).select("n", "ngram", "freq", "delta")


def sharded_local(stream: DataFrame, width: int) -> DataFrame:
    """``(n, ngram, freq, delta)``: every task counts what it reads with a bounded table; only survivors are shuffled.

    The form for inputs too large to number or to shuffle: shards are the scan's own partitions, so the result
    depends on how files are cut, within the same bounds as :func:`sharded`. A task holds at most its live tuples.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counters: dict[int, Counter] = {}
        for batch in batches:
            orders = batch.column("n").to_numpy()
            cuts = [0, *(np.flatnonzero(np.diff(orders)) + 1).tolist(), batch.num_rows]
            for a, b in zip(cuts, cuts[1:]):
                if b > a:
                    counters.setdefault(int(orders[a]), Counter(width)).add_all(batch.column("ngram").slice(a, b - a))
        for n, counter in counters.items():
            yield _rows(counter, n)

    return _merged(stream.select("n", "ngram").mapInArrow(run, LOCAL), width)


def advance(state: DataFrame, batch: DataFrame, width: int, seen: int) -> DataFrame:
    """Fold a batch of ``(ngram, pos)`` (positions in the batch, from 0) into ``state(ngram, freq, delta)``.

    ``seen`` items came before. The state is the sequential table after them, so counting in batches, however cut,
    gives what one pass gives. Returns the new state; items dropped by the cleanings up to now are gone.
    """
    length = batch.agg(F.count(F.lit(1)).alias("_n"))
    placed = batch.select("ngram", F.expr(f"(pos + {int(seen)}) div {int(width)} + 1").alias("epoch"))
    counted = placed.groupBy("ngram", "epoch").agg(F.count(F.lit(1)).alias("c"))
    folded = fold(counted, [])
    both = state.select("ngram", "freq", "delta").join(folded, "ngram", "full").crossJoin(F.broadcast(length))
    alive = F.col("freq") + F.col("delta")
    # The state takes part as one more candidate, with no count before it; later ones win ties.
    stays = F.col("s").isNull() | (alive > F.col("m"))
    s = F.coalesce("s", F.lit(0))
    delta = F.when(F.col("freq").isNotNull() & stays, F.col("delta")).otherwise(F.col("arg") - 1)
    g = s + F.when(F.col("freq").isNotNull() & stays, alive).otherwise(F.col("m"))
    merged = both.select("ngram", (g - delta).alias("freq"), delta.alias("delta"), "_n")
    return merged.filter(F.col("freq") + F.col("delta") > F.expr(f"({int(seen)} + _n) div {int(width)}")).select("ngram", "freq", "delta")


def space_trace(stream: DataFrame, epochs: int | None = None, width: int | None = None) -> DataFrame:
    """``(n, epoch, live_before, live_after)``: tuples held at the end of each complete epoch, before and after cleaning.

    An update in epoch ``T`` leaves a tuple that lives until its ``g`` or its next update; each such stretch adds one at
    its beginning and takes one at its end.
    """
    placed = _placed(stream).withColumn("width", _width(width, epochs, None))
    keys = ["n", "length", "width"]
    counted = epoch_counts(placed, keys)
    order = Window.partitionBy(*keys, "ngram").orderBy("epoch")
    so_far = order.rowsBetween(Window.unboundedPreceding, 0)
    total = F.sum("c").over(so_far)
    # g after this update: the running total plus the largest gap so far.
    stretched = counted.withColumn("_s", total).withColumn("_gap", F.col("epoch") - 1 - F.col("_s") + F.col("c")).withColumn("g", F.col("_s") + F.max("_gap").over(so_far)).withColumn("_next", F.lead("epoch").over(order))
    end = F.least("g", F.coalesce(F.col("_next") - 1, F.lit(1 << 62)))
    spans = stretched.select("n", "length", "width", "epoch", end.alias("until"), F.col("g"), "_next")
    # Held before the cleaning of epochs [epoch, until], after it of [epoch, until - 1] (or until, if an update renews it).
    after_end = F.when(F.col("g") <= F.coalesce(F.col("_next") - 1, F.lit(1 << 62)), F.col("g") - 1).otherwise(F.col("_next") - 1)
    steps = spans.select("n", "length", "width", F.explode(F.array(F.struct(F.col("epoch").alias("epoch"), F.lit(1).alias("b"), F.lit(0).alias("a")), F.struct((F.col("until") + 1).alias("epoch"), F.lit(-1).alias("b"), F.lit(0).alias("a")), F.struct(F.col("epoch").alias("epoch"), F.lit(0).alias("b"), F.when(after_end >= F.col("epoch"), 1).otherwise(0).alias("a")), F.struct((after_end + 1).alias("epoch"), F.lit(0).alias("b"), F.when(after_end >= F.col("epoch"), -1).otherwise(0).alias("a")))).alias("x")).select("n", "length", "width", "x.*")
    change = steps.groupBy("n", "length", "width", "epoch").agg(F.sum("b").alias("b"), F.sum("a").alias("a"))
    running = Window.partitionBy("n").orderBy("epoch").rowsBetween(Window.unboundedPreceding, 0)
    return change.select("n", "length", "width", "epoch", F.sum("b").over(running).alias("live_before"), F.sum("a").over(running).alias("live_after")).filter(F.col("epoch") <= F.expr("length div width")).select("n", "epoch", "live_before", "live_after")


def guarantees(counts: DataFrame, true: DataFrame, width: int, length: int, support: float) -> DataFrame:
    """``(rule, violations)`` for the promises of a literal run with ``support``: none lost, none far below, small errors."""
    s = Fraction(str(support))
    both = true.select("ngram", F.col("freq").alias("true")).join(counts.select("ngram", "freq", "delta"), "ngram", "full")
    lost = F.col("freq").isNull() & (F.col("true") * s.denominator > s.numerator * length)
    low = F.col("freq").isNotNull() & (F.coalesce("true", F.lit(0)) * s.denominator * width < (s.numerator * width - s.denominator) * length)
    gap = F.coalesce("true", F.lit(0)) - F.col("freq")
    wrong = F.col("freq").isNotNull() & ((gap < 0) | (gap > F.least(F.col("delta"), F.lit(length // width))))
    row = both.agg(F.count_if(lost).alias("lost"), F.count_if(low).alias("low"), F.count_if(wrong).alias("wrong"))
    return row.select(F.explode(F.array(*(F.struct(F.lit(name).alias("rule"), F.col(c).alias("violations")) for c, name in (("lost", "no item above the support is lost"), ("low", "no item far below the support is returned"), ("wrong", "the undercount is within the bound"))))).alias("x")).select("x.*")
