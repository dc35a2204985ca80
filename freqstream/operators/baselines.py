"""Pruned and smoothed models and other frequent-item summaries to compare with."""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from freqstream.sources import scratch

from .lm import split_gram


def cutoff(counts: DataFrame, threshold: int) -> DataFrame:
    """Only n-grams with ``threshold`` occurrences or more."""
    return counts.filter(F.col("freq") >= threshold)


# Modified Kneser-Ney ---------------------------------------------------------------------------------------------------


def adjusted(counts: DataFrame, order: int) -> DataFrame:
    """``(n, ngram, a)``: raw counts at the top order, else the number of different left neighbours."""
    top = counts.filter(F.col("n") == order).select("n", "ngram", F.col("freq").alias("a"))
    if order == 1:
        return top
    longer = counts.filter(F.col("n").between(2, order))
    below = longer.groupBy((F.col("n") - 1).alias("n"), F.expr("substring(ngram, instr(ngram, ' ') + 1)").alias("ngram")).agg(F.count(F.lit(1)).alias("a"))
    return top.unionByName(below)


def discounts(a: DataFrame) -> DataFrame:
    """``(n, d1, d2, d3)`` from the counts of counts; one discount for all where those do not serve."""
    of = lambda k: F.sum(F.when(F.col("a") == k, 1).otherwise(0)).cast("double")
    c = a.groupBy("n").agg(*(of(k).alias(f"c{k}") for k in range(1, 5)))
    y = F.col("c1") / F.nullif(F.col("c1") + 2 * F.col("c2"), F.lit(0.0))
    plain = F.coalesce(F.when(y > 0, y), F.lit(0.5))
    ratio = lambda k: k - (k + 1) * y * F.col(f"c{k + 1}") / F.nullif(F.col(f"c{k}"), F.lit(0.0))
    good = F.least("c1", "c2", "c3", "c4") > 0
    for k in (1, 2, 3):
        good = good & ratio(k).between(0, k)
    return c.select("n", *(F.when(good, ratio(k)).otherwise(plain).alias(f"d{k}") for k in (1, 2, 3)))


def _discount() -> Column:
    return F.when(F.col("a") == 1, F.col("d1")).when(F.col("a") == 2, F.col("d2")).otherwise(F.col("d3"))


SUFFIX = "substring(ngram, instr(ngram, ' ') + 1)"


def kneser_ney(counts: DataFrame, order: int, written: bool = False) -> DataFrame:
    """``(n, context, word, ngram, logp, logbow)``: interpolated modified Kneser-Ney up to ``order``.

    Unigrams are mixed with a uniform share for the vocabulary and one unknown word, ``<unk>``. ``logbow`` is the log
    weight of an n-gram as a context, 0 if it is none. Counts (unless ``written``), weights and every order are written
    and read again, so that no plan holds more than one order's joins. Written tables hold n-grams once, as contexts and
    words follow from them, and go when the model is there.
    """
    of = counts.filter(F.col("n") <= order).select("n", "ngram", "freq")
    raw = of if written else scratch.written(of, "counts", ["n"])
    kept = [scratch.written(adjusted(raw, order), "adjusted", ["n"])]
    if not written:
        scratch.dropped(raw)
    plain = split_gram(kept[0])
    a = plain.join(F.broadcast(discounts(plain)), "n").withColumn("d", F.least(_discount(), F.col("a").cast("double"))).drop("d1", "d2", "d3")
    weights = scratch.written(a.groupBy("n", "context").agg(F.sum("a").alias("total"), (F.sum("d") / F.sum("a")).alias("gamma")), "weights", ["n"])
    vocabulary = plain.filter("n = 1").agg((F.count(F.lit(1)) + 1).alias("v"))
    share = weights.filter("n = 1").crossJoin(F.broadcast(vocabulary))  # one row
    one = a.filter("n = 1").crossJoin(F.broadcast(share.select("total", "gamma", "v")))
    model = one.select("n", "ngram", ((F.col("a") - F.col("d")) / F.col("total") + F.col("gamma") / F.col("v")).alias("p"))
    unknown = share.select(F.lit(1).alias("n"), F.lit("<unk>").alias("ngram"), (F.col("gamma") / F.col("v")).alias("p"))
    whole = below = scratch.written(model.unionByName(unknown), "order-1")
    kept += [weights, below]
    for k in range(2, order + 1):
        lower = below.select(F.col("ngram").alias("_suffix"), F.col("p").alias("_low"))
        this = a.filter(F.col("n") == k).join(weights.filter(F.col("n") == k).drop("n"), "context").withColumn("_suffix", F.expr(SUFFIX)).join(lower, "_suffix", "left")
        below = scratch.written(this.select("n", "ngram", ((F.col("a") - F.col("d")) / F.col("total") + F.col("gamma") * F.coalesce("_low", F.lit(0.0))).alias("p")), f"order-{k}")
        kept.append(below)
        whole = whole.unionByName(below)
    as_context = weights.filter("n > 1").select((F.col("n") - 1).alias("n"), F.col("context").alias("ngram"), F.col("gamma").alias("bow"))
    found = whole.join(as_context, ["n", "ngram"], "left").select("n", "ngram", F.log("p").alias("logp"), F.log(F.coalesce("bow", F.lit(1.0))).alias("logbow"))
    found = scratch.written(found, "model", ["n"])
    for table in kept:
        scratch.dropped(table)
    return split_gram(found).select("n", "context", "word", "ngram", "logp", "logbow")


# Pruned backoff models -------------------------------------------------------------------------------------------------

TINY = 1e-12


def _lower(rows: DataFrame, model: DataFrame, weights: DataFrame | None, k: int, keys: list[str], made: list[DataFrame]) -> DataFrame:
    """``rows(*keys, ngram, ...)`` of order ``k`` with ``low``: the probability that the next lower order gives them.

    The suffix's own probability where the model has it; else the suffix's context weight in ``weights(*keys, n, ngram,
    logbow)`` times what the order below gives. Only rows without an answer go on. Tables that are written go to ``made``.
    """
    known = model.filter(F.col("n") == k - 1).select(*keys, F.col("ngram").alias("_s"), F.exp("logp").alias("low"))
    made.append(scratch.written(rows.withColumn("_s", F.expr(SUFFIX)).join(known, [*keys, "_s"], "left").drop("_s"), f"lower-{k}"))
    both = made[-1].withColumn("_s", F.expr(SUFFIX))
    if k == 2:
        return both.drop("_s").withColumn("low", F.coalesce("low", F.lit(TINY)))
    missing = both.filter("low is null")
    if missing.limit(1).count() == 0:
        return both.drop("_s")
    # The suffix takes the row's place; its own name comes back with the answer.
    asked = missing.select(*keys, F.col("_s").alias("ngram")).distinct()
    deeper = _lower(asked, model, weights, k - 1, keys, made).withColumn("_c", F.expr(f"substring_index(ngram, ' ', {k - 2})"))
    if weights is not None:
        bow = weights.filter(F.col("n") == k - 2).select(*keys, F.col("ngram").alias("_c"), F.col("logbow").alias("_b"))
        deeper = deeper.join(bow, [*keys, "_c"], "left").withColumn("low", F.col("low") * F.exp(F.coalesce("_b", F.lit(0.0)))).drop("_b")
    answers = deeper.select(*keys, F.col("ngram").alias("_s"), F.col("low").alias("_d"))
    return both.join(answers, [*keys, "_s"], "left").withColumn("low", F.coalesce("low", "_d", F.lit(TINY))).drop("_s", "_d")


def context_sums(rows: DataFrame, keys: list[str]) -> DataFrame:
    """``(*keys, context, sp, sl)``: a context's explicit probabilities and those of the lower order, added up."""
    return rows.groupBy(*keys, "context").agg(F.sum("p").alias("sp"), F.sum("low").alias("sl"))


def entropy_losses(model: DataFrame, order: int, written: bool = False) -> DataFrame:
    """``model`` with ``loss``: the share by which the training perplexity rises when the n-gram goes.

    All are judged on the unpruned model. An n-gram that is the history of longer ones has at least the largest loss
    of those, as it must stay as long as one of them does; so one number an n-gram serves every threshold. Unigrams
    never go. Histories are multiplied up from the lowest order, losses passed down from the highest; the model (unless
    ``written``) and each order are written and read again, contexts and words left out as they follow from the n-gram.
    """
    columns = model.columns
    slim = model.drop("context", "word")
    model = split_gram(slim if written else scratch.written(slim, "model", ["n"])).select(*columns)
    history = model.filter("n = 1").select(F.col("ngram").alias("context"), F.exp("logp").alias("ph"))
    histories = {1: history}
    for k in range(2, order):
        step = model.filter(F.col("n") == k).select("ngram", "context", F.exp("logp").alias("_p"))
        history = scratch.written(step.join(history, "context").select(F.col("ngram").alias("context"), (F.col("ph") * F.col("_p")).alias("ph")), f"history-{k}")
        histories[k] = history
    out = model.filter(F.col("n") == 1).withColumn("loss", F.lit(float("inf")))
    longer: DataFrame | None = None
    for k in range(order, 1, -1):
        made: list[DataFrame] = []
        rows = _lower(model.filter(F.col("n") == k).drop("context", "word"), model, model.select("n", "ngram", "logbow"), k, [], made)
        rows = split_gram(rows).withColumn("p", F.exp("logp"))
        rows = rows.join(context_sums(rows, []), "context").join(histories[k - 1], "context", "left").withColumn("ph", F.coalesce("ph", F.lit(0.0)))
        rest = F.greatest(1 - F.col("sp"), F.lit(TINY))
        bow = F.log(rest / F.greatest(1 - F.col("sl"), F.lit(TINY)))
        after = F.log((rest + F.col("p")) / F.greatest(1 - F.col("sl") + F.col("low"), F.lit(TINY)))
        loss = -F.col("ph") * (F.col("p") * (F.log("low") + after - F.col("logp")) + (after - bow) * rest)
        judged = rows.select(*columns, F.greatest(F.expm1(loss), F.lit(0.0)).alias("loss"))
        if longer is not None:
            needed = longer.groupBy(F.col("context").alias("ngram")).agg(F.max("loss").alias("_needed"))
            judged = judged.join(needed, "ngram", "left").withColumn("loss", F.greatest("loss", F.coalesce("_needed", F.lit(0.0)))).drop("_needed")
        longer = split_gram(scratch.written(judged.drop("context", "word"), f"loss-{k}")).select(*columns, "loss")
        for table in made:
            scratch.dropped(table)
        out = out.unionByName(longer)
    return out


def entropy_prune(model: DataFrame, epsilon: float, order: int) -> DataFrame:
    """``model`` without the n-grams whose removal raises the training perplexity by a share below ``epsilon``.

    Backoff weights are made anew for what is kept; threshold 0 keeps everything.
    """
    kept = entropy_losses(model, order).filter(F.col("loss") >= epsilon)
    return with_backoff(kept.drop("loss"), order)


def cutoff_prune(model: DataFrame, counts: DataFrame, threshold: int, order: int) -> DataFrame:
    """``model`` without the n-grams of fewer than ``threshold`` occurrences; ``<unk>`` stays and takes their unigrams' share."""
    frequent = cutoff(counts, threshold).select("n", "ngram")
    return with_backoff(model.join(frequent, ["n", "ngram"], "left_semi").unionByName(model.filter("ngram = '<unk>'")), order)


def with_backoff(kept: DataFrame, order: int, keys: list[str] | None = None) -> DataFrame:
    """``kept`` with ``logbow`` such that every context's explicit and backed-off probabilities add up to 1.

    Orders from the lowest up, as the lower order's probability of a suffix that was pruned comes from the weights
    below. ``keys`` tell several models in one table apart; ``<unk>`` takes what the kept unigrams leave.
    """
    keys, columns = keys or [], kept.columns
    kept = scratch.written(kept.drop("logbow"), "kept", ["n"])
    one = kept.filter("n = 1")
    known = one.filter("ngram != '<unk>'")
    left = known.groupBy(*keys).agg(F.log(F.greatest(1 - F.sum(F.exp("logp")), F.lit(TINY))).alias("_unk"))
    unknown = one.filter("ngram = '<unk>'")
    unknown = (unknown.join(F.broadcast(left), keys) if keys else unknown.crossJoin(F.broadcast(left))).withColumn("logp", F.col("_unk")).drop("_unk")
    kept = kept.filter("n > 1").unionByName(known).unionByName(unknown.select(*kept.columns))
    weights: DataFrame | None = None
    for k in range(2, order + 1):
        made: list[DataFrame] = []
        rows = _lower(kept.filter(F.col("n") == k).select(*keys, "context", "ngram", F.exp("logp").alias("p")), kept, weights, k, keys, made)
        bow = F.log(F.greatest(1 - F.col("sp"), F.lit(TINY)) / F.greatest(1 - F.col("sl"), F.lit(TINY)))
        part = scratch.written(context_sums(rows, keys).select(*keys, F.lit(k - 1).alias("n"), F.col("context").alias("ngram"), bow.alias("logbow")), f"bow-{k}")
        weights = part if weights is None else weights.unionByName(part)
        for table in made:
            scratch.dropped(table)
    if weights is None:
        return kept.withColumn("logbow", F.lit(0.0)).select(*columns)
    return kept.join(weights, [*keys, "n", "ngram"], "left").withColumn("logbow", F.coalesce("logbow", F.lit(0.0))).select(*columns)


# Frequent items and sketches -------------------------------------------------------------------------------------------


#: Tasks that merge summaries before the last one.
GROUPS = 64


def frequent_items(stream: DataFrame, capacity: int) -> DataFrame:
    """``(ngram, low)``: at most ``capacity`` counters a task, merged; ``low`` falls short by at most N / (capacity + 1)."""

    def shrink(held: Counter) -> Counter:
        if len(held) <= capacity:
            return held
        off = sorted(held.values(), reverse=True)[capacity]
        return Counter({k: v - off for k, v in held.items() if v > off})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: Counter = Counter()
        for batch in batches:
            held.update(batch.column("ngram").to_pylist())
            held = shrink(held)
        yield pa.RecordBatch.from_pydict({"ngram": pa.array(list(held), pa.string()), "low": pa.array(list(held.values()), pa.int64())})

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: Counter = Counter()
        for batch in batches:
            for k, v in zip(batch.column("ngram").to_pylist(), batch.column("low").to_pylist()):
                held[k] += v
            if len(held) > 4 * capacity:
                held = shrink(held)
        held = shrink(held)
        yield pa.RecordBatch.from_pydict({"ngram": pa.array(list(held), pa.string()), "low": pa.array(list(held.values()), pa.int64())})

    schema = "ngram string, low long"
    local = stream.select("ngram").mapInArrow(run, schema)
    # Summaries are of bounded size: merged by item in groups, then in one task that gets capacity x groups rows.
    return local.repartition(GROUPS, "ngram").mapInArrow(merge, schema).repartition(1).mapInArrow(merge, schema)


def approx_top(stream: DataFrame, k: int, capacity: int = 10_000) -> DataFrame:
    """``(ngram, estimate)`` by the built-in mergeable sketch of frequent items."""
    found = stream.agg(F.expr(f"approx_top_k(ngram, {int(k)}, {int(capacity)})").alias("_t"))
    return found.select(F.explode("_t").alias("_t")).select(F.col("_t.item").alias("ngram"), F.col("_t.count").alias("estimate"))


#: Most bits or cells of a block of a summary. All that an n-gram sets lies in one block, so that blocks are made and
#: asked alone; a summary of one block is the plain one.
BLOCK = 1 << 16
#: Rows that a task answers together, at least.
TOGETHER = 50_000
_PRIMES = tuple(np.uint64(p) for p in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5))


def _blocks(size: int) -> tuple[int, int]:
    """Number and size of the blocks of a summary of ``size`` bits or cells."""
    blocks = -(-size // BLOCK)
    return blocks, -(-size // blocks)


def _place(size: int, *more: Column | str) -> Column:
    blocks, width = _blocks(size)
    return F.pmod(F.xxhash64("ngram"), F.lit(blocks)) * width + F.pmod(F.xxhash64("ngram", *more), F.lit(width))


def _hashed(seeds: np.ndarray, value: int) -> np.ndarray:
    """What ``xxhash64`` makes of one more integer column, as in :func:`_place`."""
    a, b, c, d = _PRIMES
    h = (seeds + d + np.uint64(4)) ^ (np.uint64(value) * a)
    h = ((h << np.uint64(23)) | (h >> np.uint64(41))) * b + c
    h = (h ^ (h >> np.uint64(33))) * b
    h = (h ^ (h >> np.uint64(29))) * c
    return h ^ (h >> np.uint64(32))


def _inside(hashes: np.ndarray, width: int) -> np.ndarray:
    return np.mod(hashes.view(np.int64), width)


def _answered(rows: DataFrame, size: int, answer: Callable[[pa.Table, np.ndarray, np.ndarray, int], pa.RecordBatch], schema: str) -> DataFrame:
    """``answer`` on all n-grams of ``rows(ngram, freq)``, whose counts are added up first, by whole blocks.

    It gets the rows, their numbers' bits, the number of their block among those at hand, and how many these are.
    One shuffle, of the rows by block; no bit or cell travels.
    """
    blocks, _ = _blocks(size)
    dealt = rows.select("ngram", "freq", F.pmod(F.xxhash64("ngram"), F.lit(blocks)).cast("int").alias("_block")).repartition("_block")
    held = dealt.groupBy("_block", "ngram").agg(F.sum("freq").alias("freq")).sortWithinPartitions("_block").withColumn("_key", F.xxhash64("ngram"))

    def whole(table: pa.Table) -> pa.RecordBatch:
        _, block = np.unique(table["_block"].to_numpy(), return_inverse=True)
        with np.errstate(over="ignore"):
            return answer(table, table["_key"].to_numpy().view(np.uint64), block, int(block[-1]) + 1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        waiting, least = [], TOGETHER
        for batch in batches:
            waiting.append(batch)
            if sum(b.num_rows for b in waiting) < least:
                continue
            table = pa.Table.from_batches(waiting)
            block = table["_block"].to_numpy()
            cut = int(np.searchsorted(block, block[-1]))
            if cut:
                yield whole(table.slice(0, cut))
            waiting, least = table.slice(cut).to_batches(), TOGETHER if cut else 2 * least
        if sum(b.num_rows for b in waiting):
            yield whole(pa.Table.from_batches(waiting))

    return held.mapInArrow(run, schema)


def _column(table: pa.Table, name: str) -> pa.Array:
    found = table[name].combine_chunks()
    return found.combine_chunks() if isinstance(found, pa.ChunkedArray) else found


def _cell(depth: int, width: int) -> Column:
    return F.array(*(F.struct(F.lit(r).alias("row"), _place(width, F.lit(r)).alias("cell")) for r in range(depth)))


def count_min(counts: DataFrame, width: int, depth: int) -> DataFrame:
    """``(row, cell, held)``: a count-min table of ``depth`` rows; adds up over partial inputs."""
    each = counts.select(F.explode(_cell(depth, width)).alias("_c"), "freq")
    return each.groupBy("_c.row", "_c.cell").agg(F.sum("freq").alias("held"))


def count_min_estimate(sketch: DataFrame, asked: DataFrame, width: int, depth: int) -> DataFrame:
    """``(ngram, estimate)``: never below the true count."""
    each = asked.select("ngram", F.explode(_cell(depth, width)).alias("_c")).select("ngram", "_c.row", "_c.cell")
    return each.join(sketch, ["row", "cell"], "left").groupBy("ngram").agg(F.min(F.coalesce("held", F.lit(0))).alias("estimate"))


def count_min_answers(rows: DataFrame, width: int, depth: int) -> DataFrame:
    """``(ngram, estimate, freq)``: :func:`count_min` of the counts of ``rows(ngram, freq)``, asked for all its n-grams.

    An n-gram may have any number of rows; those that are only asked have 0. Table and answers are made block by block.
    """
    _, inside = _blocks(width)

    def answer(table: pa.Table, keys: np.ndarray, block: np.ndarray, blocks: int) -> pa.RecordBatch:
        freq, least = table["freq"].to_numpy(), None
        for r in range(depth):
            cell = block * inside + _inside(_hashed(keys, r), inside)
            held = np.zeros(blocks * inside, np.int64)
            np.add.at(held, cell, freq)
            least = held[cell] if least is None else np.minimum(least, held[cell])
        return pa.RecordBatch.from_pydict({"ngram": _column(table, "ngram"), "estimate": pa.array(least), "freq": _column(table, "freq")})

    return _answered(rows, width, answer, "ngram string, estimate long, freq long")


def _level(base: float) -> Column:
    return (F.floor(F.log(F.col("freq").cast("double")) / F.log(F.lit(base))) + 1).cast("int")


def _bits(bits: int, hashes: int) -> Column:
    return F.array(*(_place(bits, "level", F.lit(h)) for h in range(hashes)))


def bloom_lm(counts: DataFrame, bits: int, hashes: int, base: float = 2.0) -> DataFrame:
    """``(bit)``: the set bits after every n-gram was entered once for each level up to its quantised log count."""
    return counts.withColumn("level", F.explode(F.sequence(F.lit(1), _level(base)))).select(F.explode(_bits(bits, hashes)).alias("bit")).distinct()


def bloom_estimate(bloom: DataFrame, asked: DataFrame, bits: int, hashes: int, base: float = 2.0, levels: int = 40) -> DataFrame:
    """``(ngram, level, estimate)``: the last level in a row whose bits are all set, as a count; 0 if none.

    Absent n-grams appear at a small rate, present ones always at their level or above.
    """
    each = asked.select("ngram").distinct().withColumn("level", F.explode(F.sequence(F.lit(1), F.lit(levels)))).select("ngram", "level", F.explode(_bits(bits, hashes)).alias("bit"))
    hits = each.join(bloom.withColumn("_set", F.lit(1)), "bit", "left").groupBy("ngram", "level").agg(F.min(F.coalesce("_set", F.lit(0))).alias("_all"))
    first = hits.groupBy("ngram").agg(F.coalesce(F.min(F.when(F.col("_all") == 0, F.col("level"))), F.lit(levels + 1)).alias("_gap"))
    level = F.col("_gap") - 1
    return first.select("ngram", level.alias("level"), F.when(level == 0, 0.0).otherwise(F.pow(F.lit(base), (level - 1).cast("double"))).alias("estimate"))


def bloom_answers(rows: DataFrame, bits: int, hashes: int, base: float = 2.0, levels: int = 40) -> DataFrame:
    """``(ngram, level, estimate, freq)``: :func:`bloom_lm` of the counts of ``rows(ngram, freq)``, asked for all its n-grams.

    An n-gram may have any number of rows; those that are only asked have 0. Bits are set and asked block by block, a
    level after the other, until no n-gram is left whose bits are all set.
    """
    _, inside = _blocks(bits)

    def answer(table: pa.Table, keys: np.ndarray, block: np.ndarray, blocks: int) -> pa.RecordBatch:
        # The logarithm as in :func:`_level`.
        freq = table["freq"].to_numpy()
        top = np.where(freq > 0, np.floor(np.log(np.maximum(freq, 1).astype(float)) / np.log(base)) + 1, 0).astype(int)
        held = np.zeros(blocks * inside, bool)
        places = lambda at, level, h: block[at] * inside + _inside(_hashed(_hashed(keys[at], level), h), inside)
        for level in range(1, int(top.max()) + 1):
            at = np.flatnonzero(top >= level)
            for h in range(hashes):
                held[places(at, level, h)] = True
        found, at = np.zeros(len(keys), np.int32), np.arange(len(keys))
        for level in range(1, levels + 1):
            for h in range(hashes):
                at = at[held[places(at, level, h)]]
            if not len(at):
                break
            found[at] = level
        estimate = np.where(found == 0, 0.0, np.power(float(base), found - 1.0))
        return pa.RecordBatch.from_pydict({"ngram": _column(table, "ngram"), "level": pa.array(found), "estimate": pa.array(estimate), "freq": _column(table, "freq")})

    return _answered(rows, bits, answer, "ngram string, level int, estimate double, freq long")


def _print(bits: int) -> Column:
    return F.pmod(F.xxhash64("ngram"), F.lit(1 << bits))


def fingerprint_lm(counts: DataFrame, bits: int) -> DataFrame:
    """``(print, freq)``: counts under short fingerprints; n-grams that share one keep the larger count."""
    return counts.groupBy(_print(bits).alias("print")).agg(F.max("freq").alias("freq"))


def fingerprint_estimate(model: DataFrame, asked: DataFrame, bits: int) -> DataFrame:
    """``(ngram, estimate)``: 0 if the fingerprint is unknown; false hits at about the share of used fingerprints."""
    return asked.select("ngram", _print(bits).alias("print")).join(model, "print", "left").select("ngram", F.coalesce("freq", F.lit(0)).alias("estimate"))


def quantise(model: DataFrame, bits: int) -> DataFrame:
    """``model`` with ``code`` and ``value``: log probabilities by equal-frequency bins of each order, sorted for prefix storage."""
    bins = 1 << bits
    cuts = model.groupBy("n").agg(F.percentile_approx("logp", [i / bins for i in range(1, bins)], 10_000).alias("_cuts"))
    coded = model.join(F.broadcast(cuts), "n").withColumn("code", F.size(F.filter("_cuts", lambda c: c < F.col("logp")))).drop("_cuts")
    centres = coded.groupBy("n", "code").agg(F.avg("logp").alias("value"))
    return coded.join(F.broadcast(centres), ["n", "code"]).sortWithinPartitions("n", "context", "word")
