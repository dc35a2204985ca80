"""Sharding by balanced label propagation over documents that are linked by equal texts.

A node of the propagation is a block: the documents of one group that began in one shard. Blocks are the rows of a
small table (singletons have no links and need none); each round gives every block its group's labels and aims it at
the shard that holds most of its group. Moves are accepted by falling gain, all of one gain at once and net of what
leaves; those that do not fit are taken back and passed over. Rounds go on until none is accepted: each move raises a
group's sum of squares, so they end. Groups larger than a share of a shard aim at as many shards as they need. At the
end the documents without links, whose moves cut nothing, level the shards exactly.
"""

from __future__ import annotations

from bisect import bisect_left
from collections import defaultdict
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import materialise, ranked

SHARDS, CELL = 16, 512
#: Cells of like moves, finer after each round in a row without a move; the last such round ends the propagation.
FINER = (64, 512, 4096)


def measured(docs: DataFrame) -> DataFrame:
    """``(doc_id, size, text_crc32, key)``; ``key`` is equal for equal texts (64-bit hash; crc and size go with it)."""
    text = F.coalesce(F.col("text"), F.lit(""))
    return docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        (F.octet_length(text) + 1).cast("long").alias("size"),
        F.crc32(text.cast("binary")).alias("text_crc32"),
        F.xxhash64(text).alias("key"),
    )


def _start(shards: int) -> Column:
    """The first label: the id's hash, so that no shard is favoured."""
    return F.pmod(F.xxhash64(F.col("doc_id"), F.lit(7)), F.lit(shards)).cast("int")


GROUP = ["key", "size", "text_crc32"]


def accept(movers: list[tuple[int, int, int, int]], loads: list[int], capacity: int) -> list[bool]:
    """Which of the ``(from, to, gain, n)`` to move: no shard ends above the capacity, or above its load if that is more.

    Of each gain, from the highest, all are moved and the shards that are too full then send some back: the least
    that is enough, or else the largest. What was sent back and fits in the end moves after all.
    """
    load, limit = list(loads), [max(capacity, n) for n in loads]
    ok = [False] * len(movers)

    def move(i: int, back: bool = False) -> None:
        source, to, _, n = movers[i]
        load[to] += -n if back else n
        load[source] -= -n if back else n
        ok[i] = not back

    levels = defaultdict(list)
    for i, m in enumerate(movers):
        levels[m[2]].append(i)
    for gain in sorted(levels, reverse=True):
        into = defaultdict(list)
        for i in levels[gain]:
            move(i)
            into[movers[i][1]].append((movers[i][3], i))
        for held in into.values():
            held.sort()
        full = [t for t in range(len(load)) if load[t] > limit[t]]
        while full:
            t = full.pop()
            while load[t] > limit[t]:
                i = into[t].pop(min(bisect_left(into[t], (load[t] - limit[t], -1)), len(into[t]) - 1))[1]
                move(i, back=True)
                full.append(movers[i][0])
        again = True
        while again:
            again = False
            for i in levels[gain]:
                if not ok[i] and load[movers[i][1]] + movers[i][3] <= limit[movers[i][1]]:
                    move(i)
                    again = True
    return ok


def propagate(rows: DataFrame, shards: int = SHARDS) -> DataFrame:
    """Blocks ``(key, size, text_crc32, first, n, shard)`` of all groups of two or more after the propagation."""
    blocks = rows.groupBy(*GROUP, _start(shards).alias("first")).agg(F.count(F.lit(1)).alias("n"))
    sized = Window.partitionBy(*GROUP)  # at most `shards` rows each
    linked = blocks.withColumn("whole", F.sum("n").over(sized)).filter("whole > 1").withColumn("shard", F.col("first"))
    state = materialise(linked, "blocks")
    total = rows.count()
    capacity = max(1, total // shards)
    done = idle = 0
    while True:
        label = Window.partitionBy(*GROUP, "shard")
        held = state.withColumn("held", F.sum("n").over(label))
        favour = F.xxhash64("key", "shard", F.lit(done))  # labels that hold as much take turns, in case one has no room
        # How many shards the group needs, and the wanted ones in order of what they hold.
        need = F.least(F.lit(shards), F.greatest(F.lit(1), F.ceil(F.col("whole") * 2 / capacity)))
        wanted = F.array_distinct(F.transform(F.array_sort(F.collect_set(F.struct(-F.col("held"), favour.alias("f"), F.col("shard"))).over(sized)), lambda x: x["shard"]))
        aimed = held.withColumn("top", F.slice(wanted, F.lit(1), need.cast("int")))
        target = F.when(F.array_contains("top", F.col("shard")), F.col("shard")).otherwise(F.get("top", F.pmod(F.xxhash64("key", "first", F.lit(done)), F.size("top")).cast("int")))
        cell = F.pmod(F.xxhash64("key", "first", F.lit(-done - 1)), F.lit(FINER[idle])).cast("int")
        gain = F.floor(F.log2(F.col("held") + 1)).cast("int")
        moves = materialise(aimed.select(*GROUP, "first", "n", "whole", "shard", target.alias("to"), gain.alias("gain"), cell.alias("cell")), "blocks")
        # Bounded by constants: cells of (from, to, gain).
        loads = {r["shard"]: r["n"] for r in moves.groupBy("shard").agg(F.sum("n").alias("n")).collect()}
        cells = moves.filter("`to` != shard").groupBy("shard", "to", "gain", "cell").agg(F.sum("n").alias("n")).orderBy("shard", "to", "gain", "cell").collect()
        ok = accept([(r["shard"], r["to"], r["gain"], r["n"]) for r in cells], [loads.get(s, 0) for s in range(shards)], capacity)
        taken = [(r["shard"], r["to"], r["gain"], r["cell"], True) for r, yes in zip(cells, ok) if yes]
        done, idle = done + 1, 0 if taken else idle + 1
        if not cells or idle == len(FINER):
            return moves.select(*GROUP, "first", "n", "whole", "shard")
        if not taken:
            state = moves.select(*GROUP, "first", "n", "whole", "shard")
            continue
        chosen = rows.sparkSession.createDataFrame(taken, "shard int, to int, gain int, cell int, ok boolean")
        moved = moves.join(F.broadcast(chosen), ["shard", "to", "gain", "cell"], "left")
        state = moved.select(*GROUP, "first", "n", "whole", F.when(F.col("ok"), F.col("to")).otherwise(F.col("shard")).alias("shard"))


def cut_edges(state: DataFrame) -> DataFrame:
    """One row ``(edges, cut)``: pairs of equal texts, and those whose ends lie in different shards."""
    per = state.groupBy(*GROUP, "shard").agg(F.sum("n").alias("n"))
    groups = per.groupBy(*GROUP).agg(F.sum("n").alias("n"), F.sum(F.col("n") * (F.col("n") - 1) / 2).alias("kept"))
    return groups.agg(F.sum(F.col("n") * (F.col("n") - 1) / 2).cast("long").alias("edges"), F.sum(F.col("n") * (F.col("n") - 1) / 2 - F.col("kept")).cast("long").alias("cut"))


def shard(docs: DataFrame, shards: int = SHARDS) -> DataFrame:
    """``(doc_id, size, text_crc32, law, shard, slot, grown_shard)`` under the law ``rows``: counts at most one apart.

    A null text has size 1 and the crc of the empty text, and groups with empty texts. Repeated and null ids are
    documents of their own. Other columns are ignored; an empty table gives an empty result. ``grown_shard`` is null.
    """
    rows = materialise(measured(docs), "measured")
    state = propagate(rows, shards)
    total = rows.count()
    first = rows.withColumn("first", _start(shards))
    same = reduce(lambda a, b: a & b, (F.col(f"r.{c}") == F.col(f"s.{c}") for c in [*GROUP, "first"]))
    labelled = first.alias("r").join(state.alias("s"), same, "left").select("r.doc_id", "r.size", "r.text_crc32", F.coalesce("s.shard", "r.first").alias("shard"), F.col("s.shard").isNull().cast("int").alias("free"))
    labelled = materialise(labelled, "labels")
    # Level: behind its quota a shard gives rows away, free ones first as they rank last.
    loads = {r["shard"]: r["n"] for r in labelled.groupBy("shard").agg(F.count(F.lit(1)).alias("n")).collect()}
    quota = {s: total // shards + (s < total % shards) for s in range(shards)}
    cells = max(1, -(-total // (shards * CELL)))
    salt = F.col("free") * cells + F.pmod(F.xxhash64("doc_id", "size", "text_crc32"), F.lit(cells))
    placed = ranked(labelled, ["shard"], [F.col("doc_id"), F.col("text_crc32")], salt, "slot")
    # The surplus of all shards in one order fills the gaps in shard order: a rule of at most 2 x shards steps.
    gives, at = [], 0
    for s in range(shards):
        gives.append((at, quota[s]))
        at += max(0, loads.get(s, 0) - quota[s])
    gaps, start = [], 0
    for s in range(shards):
        lack = max(0, quota[s] - loads.get(s, 0))
        if lack:
            gaps.append((start, start + lack, s, loads.get(s, 0)))
            start += lack
    pick = lambda values: F.element_at(F.array(*(F.lit(int(v)).cast("long") for v in values)), F.col("shard") + 1)
    quotas = pick([q for _, q in gives])
    number = F.col("slot") - quotas + pick([a for a, _ in gives])
    to, at = F.col("shard").cast("long"), F.col("slot")
    for lo, hi, s, held in gaps:
        here = (F.col("slot") >= quotas) & (number >= lo) & (number < hi)
        to, at = F.when(here, F.lit(s).cast("long")).otherwise(to), F.when(here, number - lo + held).otherwise(at)
    return placed.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), to.cast("int").alias("shard"), at.cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))
