"""N-gram Jaccard self-join by a MinHash LSH forest.

Texts with one set of shingles form a class, which takes part once. Every class has a label in each tree of the forest,
a row of MinHash components. The labels of all trees are sorted, so that a trie's nodes are runs of rows with one
prefix. A class begins with its full label and shortens it, component by component, until a partner at the least
similarity that its size allows shares the prefix in some tree with the target recall: short texts, whose similarities
lie far apart, stop at longer prefixes than long ones. What lies under the node reached is tied to the run's first
row, not paired; tied classes form candidate components, and inside these every pair is verified exactly: members are
dealt into blocks, bounded in rows and shingles, by the size of their sets, and only blocks whose sizes allow the
threshold meet. Verification counts links and keeps a spanning forest, so what leaves a pair of blocks is linear in
its members.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import enter, byte_slices, components, materialise, narrowed
from .word_hash import mixed, shingle_set

THRESHOLD, TARGET = 0.8, 0.995
TREES, DEPTH = 24, 12
#: Members of a block: as many as tasks need to be even, within these bounds; and their shingles.
BLOCK_LEAST, BLOCK_MOST, BLOCK_SHINGLES = 64, 1024, 1 << 20
#: Text held at a time while signatures are made.
BYTES = 2 << 20
#: Rows of a trie held at a time.
CHUNK = 1 << 16
#: From this many shingles on, a size allows similarities as near to the threshold as makes no difference.
LARGE = 400
#: Shingles that this many members share are compared by matrix products, rarer ones pair by pair.
DENSE = 8
COLUMNS = 2048


def recall(similarity: float, depth: int, trees: int = TREES) -> float:
    """Chance that a pair of this similarity shares a prefix of ``depth`` in one of the trees."""
    return 1 - (1 - similarity**depth) ** trees


def least_similarity(size: int, threshold: float = THRESHOLD) -> float | None:
    """The least similarity from the threshold on that a set of ``size`` can have with another set; None if there is none."""
    if size >= LARGE:
        return threshold
    t, best = round(threshold * 1000), None
    for other in range(-(-size * t // 1000), size * 1000 // t + 1):
        shared = -(-t * (size + other) // (1000 + t))
        union = size + other - shared
        if shared <= min(size, other) and shared < union and (best is None or shared / union < best):
            best = shared / union
    return best


@lru_cache(maxsize=4096)
def matched_depth(size: int = LARGE, threshold: float = THRESHOLD, target: float = TARGET, trees: int = TREES, depth: int = DEPTH) -> int:
    """Where a class of ``size`` shingles stops: its label is shortened from the full depth until the recall is reached.

    One more than the full depth if no other set can be linked to it.
    """
    similarity = least_similarity(size, threshold)
    if similarity is None:
        return depth + 1
    while depth > 1 and recall(similarity, depth, trees) < target:
        depth -= 1
    return depth


def _multipliers(count: int) -> tuple[np.ndarray, np.ndarray]:
    seeds = mixed(np.arange(1, 2 * count + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    return seeds[:count] | np.uint64(1), seeds[count:]


def signatures(docs: DataFrame, threshold: float = THRESHOLD, target: float = TARGET, trees: int = TREES, depth: int = DEPTH) -> DataFrame:
    """``(doc_id, n, set_a, set_b, stop, labels)``: size and 128-bit name of each text's shingle set, the depth where its
    walk ends, and its labels, ``depth`` bytes for each tree."""
    times, plus = _multipliers(trees * depth)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enter("shingles")
        for batch in byte_slices(batches, "text", BYTES):
            sets = [shingle_set(t) for t in batch.column("text").to_pylist()]
            sizes = np.array([len(s) for s in sets], np.int64)
            some = np.flatnonzero(sizes)
            labels = np.zeros((len(sets), trees * depth), np.uint8)
            name = np.zeros((2, len(sets)), np.uint64)
            if len(some):
                every = np.concatenate([sets[i] for i in some])
                starts = np.concatenate([[0], np.cumsum(sizes[some])[:-1]])
                name[0, some] = np.add.reduceat(mixed(every + np.uint64(1)), starts)
                name[1, some] = np.add.reduceat(mixed(every ^ np.uint64(0x5555555555555555)), starts)
                for at in range(trees * depth):
                    least = np.minimum.reduceat(every * times[at] + plus[at], starts)
                    # A component is a byte of the mixed minimum: unequal ones agree once in 256 times.
                    labels[some, at] = (mixed(least) >> np.uint64(56)).astype(np.uint8)
            stops = [matched_depth(min(n, LARGE), threshold, target, trees, depth) for n in sizes.tolist()]
            packed = pa.array([row.tobytes() if n else b"" for row, n in zip(labels, sizes)], pa.binary())
            yield pa.RecordBatch.from_pydict({"doc_id": batch.column("doc_id"), "n": pa.array(sizes), "set_a": pa.array(name[0].view(np.int64)), "set_b": pa.array(name[1].view(np.int64)), "stop": pa.array(stops, pa.int32()), "labels": packed})

    return docs.selectExpr("cast(doc_id as long) doc_id", "text").filter("doc_id is not null").mapInArrow(run, "doc_id long, n long, set_a long, set_b long, stop int, labels binary")


def walk(labels: np.ndarray, stops: np.ndarray, least: int) -> np.ndarray:
    """For sorted ``labels`` (a row each, tree first), the first row of the node where each row's walk ends; itself if alone.

    A node at a depth is a run of rows whose neighbours share so long a prefix. It ties its rows if some row's walk
    goes up to it. The runs at both ends may go on elsewhere and are tied from the least depth on.
    """
    n, depth = labels.shape[0], labels.shape[1] - 1
    shared = np.logical_and.accumulate(labels[1:] == labels[:-1], axis=1).sum(1) - 1
    head = np.arange(n)
    free = np.ones(n, bool)
    for level in range(least, depth + 1):
        starts = np.flatnonzero(np.concatenate([[True], shared < level]))
        lengths = np.diff(np.concatenate([starts, [n]]))
        reached = np.minimum.reduceat(stops, starts) <= level
        if level == least:
            reached[[0, -1]] = True
        rows = np.repeat(reached, lengths) & free
        head[rows] = np.repeat(starts, lengths)[rows]
        free &= ~rows
        if not free.any():
            break
    return head


def forest_ties(sets: DataFrame, trees: int, depth: int, least: int) -> DataFrame:
    """``(a, b)``: classes of ``sets(node, stop, labels)`` that meet in a trie, each tied to the first row of its node.

    All tries are one sorted table, cut into ranges; ranges meet at their ends, so that no node needs one task.
    """
    label = F.concat(F.to_binary(F.lpad(F.hex("_tree"), 2, "0"), F.lit("hex")), F.substring("labels", F.col("_tree") * depth + 1, F.lit(depth)))
    rows = sets.select("node", "stop", "labels", F.explode(F.sequence(F.lit(0), F.lit(trees - 1))).alias("_tree")).select("node", "stop", label.alias("label"))
    ordered = rows.repartitionByRange("label", "node").sortWithinPartitions("label", "node")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part = TaskContext.get().partitionId()
        last: tuple[bytes, int] | None = None

        def out(a: list[int], b: list[int | None], edge: list[bytes | None]) -> pa.RecordBatch:
            return pa.RecordBatch.from_pydict({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64()), "edge": pa.array(edge, pa.binary()), "part": pa.array([part] * len(a), pa.int32())})

        for batch in batches:
            for at in range(0, batch.num_rows, CHUNK):
                some = batch.slice(at, CHUNK)
                names = some.column("label").to_pylist()
                nodes = some.column("node").to_numpy()
                head = walk(np.frombuffer(b"".join(names), np.uint8).reshape(len(names), depth + 1), some.column("stop").to_numpy(), least)
                tied = np.flatnonzero(head != np.arange(len(head)))
                yield out(nodes[tied].tolist(), nodes[head[tied]].tolist(), [None] * len(tied))
                first = (names[0], int(nodes[0]))
                if last is None:
                    yield out([first[1]], [None], [first[0]])
                elif last[0][: least + 1] == first[0][: least + 1]:
                    yield out([first[1]], [last[1]], [None])
                last = (names[-1], int(nodes[-1]))
        if last is not None:
            yield out([last[1]], [None], [last[0]])

    found = materialise(ordered.mapInArrow(run, "a long, b long, edge binary, part int"), "ties")
    # Two rows a range: its first and its last.
    ends = Window.orderBy("part", "edge", "a")
    same = F.lag("edge").over(ends).isNotNull() & (F.substring(F.lag("edge").over(ends), 1, least + 1) == F.substring("edge", 1, least + 1))
    across = found.filter("b is null").select("a", F.lag("a").over(ends).alias("b"), same.alias("_same")).filter("_same").drop("_same")
    return found.filter("b is not null").select("a", "b").unionByName(across).filter("a != b")


def shared_counts(sets: list[np.ndarray]) -> np.ndarray:
    """Sizes of the intersections of all pairs of ``sets``."""
    n = len(sets)
    out = np.zeros((n, n), np.float64)
    owner = np.repeat(np.arange(n), [len(s) for s in sets])
    every = np.concatenate(sets)
    order = np.argsort(every, kind="stable")
    every, owner = every[order], owner[order]
    starts = np.flatnonzero(np.concatenate([[True], every[1:] != every[:-1]]))
    counts = np.diff(np.concatenate([starts, [len(every)]]))
    for c in range(2, DENSE):
        first = starts[counts == c]
        for i in range(c):
            for j in range(i + 1, c):
                np.add.at(out, (owner[first + i], owner[first + j]), 1)
    dense = np.flatnonzero(counts >= DENSE)
    for at in range(0, len(dense), COLUMNS):
        part = dense[at : at + COLUMNS]
        column = np.repeat(np.arange(len(part)), counts[part])
        where = np.concatenate([np.arange(starts[p], starts[p] + counts[p]) for p in part])
        held = np.zeros((n, len(part)), np.float32)
        held[owner[where], column] = 1
        out += np.triu(held @ held.T, 1)
    return out + out.T


def linked(sets: list[np.ndarray], threshold: float = THRESHOLD) -> np.ndarray:
    """Which pairs reach the threshold, exactly; the diagonal is false."""
    sizes = np.array([len(s) for s in sets], np.float64)
    shared = shared_counts(sets)
    # J >= t as shared >= t * union, with the threshold as a ratio of whole thousandths.
    t = round(threshold * 1000)
    good = shared * 1000 >= t * (sizes[:, None] + sizes[None, :] - shared)
    np.fill_diagonal(good, False)
    return good


def _forest(a: np.ndarray, b: np.ndarray, n: int, known: np.ndarray) -> list[int]:
    """Indices of edges that join something new beside the pairs in ``known``."""
    root = list(range(n))

    def find(x: int) -> int:
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    for x, y in zip(*(side.tolist() for side in np.nonzero(known))):
        root[find(x)] = find(y)
    kept = []
    for k, (x, y) in enumerate(zip(a.tolist(), b.tolist())):
        x, y = find(x), find(y)
        if x != y:
            root[x] = y
            kept.append(k)
    return kept


def _verify(members: DataFrame, threshold: float) -> DataFrame:
    """``(a, b, links)`` from ``members(task, side, pair, node, set_a, copies, text)``: link counts (``b`` null) and forest edges.

    A text whose set has another name belongs to another row of the same id, and is passed over.
    """

    def group(rows: list[dict]) -> pa.RecordBatch | None:
        known = {}
        for r in rows:
            if r["node"] not in known:
                found = shingle_set(r["text"])
                if len(found) and int(mixed(found + np.uint64(1)).sum(dtype=np.uint64).view(np.int64)) == r["set_a"]:
                    known[r["node"]] = (r, found)
        if not known:
            return None
        nodes = np.array(list(known), np.int64)
        copies = np.array([r["copies"] for r, _ in known.values()], np.int64)
        good = linked([found for _, found in known.values()], threshold)
        side = np.array([r["side"] for r, _ in known.values()])
        inside = np.zeros_like(good)
        if rows[0]["pair"]:  # two blocks: pairs inside one are counted and joined by another task
            inside = good & (side[:, None] == side[None, :])
            good &= ~inside
        counts = good @ copies
        x, y = np.nonzero(np.triu(good))
        keep = _forest(x, y, len(nodes), np.triu(inside))
        hit = np.flatnonzero(counts)
        return pa.RecordBatch.from_pydict({"a": pa.array(np.concatenate([nodes[hit], nodes[x[keep]]])), "b": pa.array([None] * len(hit) + nodes[y[keep]].tolist(), pa.int64()), "links": pa.array(np.concatenate([counts[hit], np.zeros(len(keep), np.int64)]))})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enter("shingles")
        held: list[dict] = []
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                for row in batch.slice(at, 256).to_pylist():
                    if held and row["task"] != held[0]["task"]:
                        if (found := group(held)) is not None:
                            yield found
                        held = []
                    held.append(row)
        if held and (found := group(held)) is not None:
            yield found

    dealt = members.repartition("task").sortWithinPartitions("task")
    return dealt.select("task", "side", "pair", "node", "set_a", "copies", "text").mapInArrow(run, "a long, b long, links long")


def _tasks(members: DataFrame, threshold: float) -> DataFrame:
    """``members(comp, node, n, ...)`` with ``task``, ``side`` and ``pair``, a row for each pair of blocks it belongs to.

    Sizes are cut into steps of the inverse threshold, so that linked members lie in one step or in neighbours. A
    step's blocks are as many as its rows and shingles need, so that long texts meet in small blocks.
    """
    spark = members.sparkSession
    total = members.count()
    tasks = max(1, int(spark.conf.get("spark.sql.shuffle.partitions", "200")))
    block = min(BLOCK_MOST, max(BLOCK_LEAST, -(-total // (2 * tasks))))
    blocks = F.greatest(F.ceil(F.count(F.lit(1)) / block), F.ceil(F.sum("n") / BLOCK_SHINGLES)).cast("int")
    sizes = members.groupBy("comp").agg(blocks.alias("whole"))
    stepped = members.withColumn("step", F.floor(F.log("n") / F.log(F.lit(1 / threshold))))
    cells = materialise(stepped.groupBy("comp", "step").agg(blocks.alias("own")).join(sizes, "comp").filter("whole > 1").select("comp", "step", "own"), "cells")
    near = lambda d, name: cells.select("comp", (F.col("step") - d).alias("step"), F.col("own").alias(name))
    around = cells.join(near(1, "above"), ["comp", "step"], "left").join(near(-1, "below"), ["comp", "step"], "left")
    joined = stepped.join(around, ["comp", "step"], "left")
    i = F.pmod(F.xxhash64("node"), F.col("own")).cast("int")
    name = lambda s, a, t, b: F.xxhash64("comp", s, a, t, b)
    count = lambda c: F.when(F.coalesce(F.col(c), F.lit(0)) > 0, F.sequence(F.lit(0), F.col(c) - 1)).otherwise(F.array().cast("array<int>"))
    row = lambda task, side, pair: F.struct(task.alias("task"), side.cast("long").alias("side"), pair.alias("pair"))
    alone = F.array(row(F.xxhash64("comp"), F.lit(0), F.lit(False)))
    own = F.transform(count("own"), lambda j: row(name(F.col("step"), F.least(i, j), F.col("step"), F.greatest(i, j)), i, i != j))
    above = F.transform(count("above"), lambda j: row(name(F.col("step"), i, F.col("step") + 1, j), F.lit(-1), F.lit(True)))
    below = F.transform(count("below"), lambda j: row(name(F.col("step") - 1, j, F.col("step"), i), F.lit(-2), F.lit(True)))
    return joined.withColumn("_t", F.explode(F.when(F.col("own").isNull(), alone).otherwise(F.concat(own, above, below)))).select(*members.columns, "_t.task", "_t.side", "_t.pair")


NAME = ["n", "set_a", "set_b"]


def joined(docs: DataFrame, threshold: float = THRESHOLD, target: float = TARGET, trees: int = TREES, depth: int = DEPTH) -> DataFrame:
    """``(doc_id, n, set_a, set_b, class, class_id, n_links)`` for every row of ``docs(doc_id, text)`` with an id; see :func:`classes`.

    ``class`` tells classes apart that have one least id, as rows that repeat an id can be of several.
    """
    signed = materialise(signatures(docs, threshold, target, trees, depth), "signatures")
    grouped = signed.filter("n > 0").groupBy(*NAME).agg(F.min("doc_id").alias("first"), F.count(F.lit(1)).alias("copies"), F.first("stop").alias("stop"), F.first("labels").alias("labels"))
    # A set has a number of its own: rows that repeat an id may hold different sets.
    sets = materialise(grouped.withColumn("node", F.monotonically_increasing_id()), "sets")
    least = matched_depth(LARGE, threshold, target, trees, depth)
    ties = forest_ties(sets.filter(F.col("stop") <= depth), trees, depth, least).withColumnsRenamed({"a": "node", "b": "hub"}).distinct()
    # A member's hubs are tied to its least one, and only that one to the member: as connected, and mostly the same few pairs.
    tied = ties.withColumn("least", F.min("hub").over(Window.partitionBy("node")))  # at most a row for each tree and range
    near = components(tied.select(F.when(F.col("hub") == F.col("least"), F.col("node")).otherwise(F.col("hub")).alias("a"), F.col("least").alias("b")).filter("a != b").distinct(), "candidates")
    members = materialise(sets.select("node", "first", "set_a", "copies", "n").join(near.withColumnRenamed("component", "comp"), "node"), "members")
    texts = narrowed(docs.select(F.col("doc_id").cast("long").alias("first"), "text"), "first", members.select("first"))
    verified = materialise(_verify(_tasks(members, threshold).join(texts.hint("merge"), "first"), threshold), "verified")
    links = verified.filter("b is null").groupBy(F.col("a").alias("node")).agg(F.sum("links").alias("links"))
    groups = components(verified.filter("b is not null").select("a", "b"), "classes")
    named = groups.join(sets.select("node", "first"), "node")
    heads = named.join(named.groupBy("component").agg(F.min("first").alias("class_id")), "component").select("node", "component", "class_id")
    known = sets.select(*NAME, "node", "first", "copies").join(links, "node", "left").join(heads, "node", "left").select(*NAME, F.coalesce("component", "node").alias("class"), F.coalesce("class_id", "first").alias("class_id"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"))
    some = signed.filter("n > 0").select("doc_id", *NAME).join(known, NAME).select("doc_id", *NAME, "class", "class_id", "n_links")
    return some.unionByName(signed.filter("n = 0").select("doc_id", *NAME, F.lit(None).cast("long").alias("class"), F.col("doc_id").alias("class_id"), F.lit(0).cast("long").alias("n_links")))


def classes(docs: DataFrame, threshold: float = THRESHOLD, target: float = TARGET, trees: int = TREES, depth: int = DEPTH) -> DataFrame:
    """``(doc_id, class_id, n_links)`` for every row of ``docs(doc_id, text)`` with an id.

    ``n_links`` counts the other rows whose shingle sets have a Jaccard similarity of the threshold or more with this
    one's, copies included; ``class_id`` is the least id among the rows that links connect. Texts without a word have
    no shingle and stay alone; texts shorter than a shingle are one shingle. Rows that repeat an id are rows of their
    own, whether their texts agree or not; null ids are left out; an empty table gives an empty result.
    """
    return joined(docs, threshold, target, trees, depth).select("doc_id", "class_id", "n_links")


def keep_one(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """``docs`` with one row of each class, one with the least id; rows without an id, and texts without a word, stay.

    Rows that repeat an id stay where their texts are of different classes; of those in one class one stays.
    """
    found = materialise(joined(docs, threshold), "joined")
    repeated = found.groupBy("doc_id").agg(F.count(F.lit(1)).alias("_n")).filter("_n > 1").select("doc_id")
    alone = found.filter("doc_id = class_id").join(repeated, "doc_id", "left_anti").select(F.col("doc_id").alias("_kept"))
    chosen = docs.join(alone, docs["doc_id"] == alone["_kept"], "left_semi")
    # Rows of repeated ids, mostly none: only their texts tell their classes.
    again = docs.withColumn("_id", F.col("doc_id").cast("long"))
    again = narrowed(again, "_id", repeated.select(F.col("doc_id").alias("_id"))).join(repeated.select(F.col("doc_id").alias("_id")), "_id", "left_semi")
    again = materialise(again.drop("_id").withColumn("_row", F.monotonically_increasing_id()), "repeated")
    sets = signatures(again.select(F.col("_row").alias("doc_id"), "text"), threshold).select(F.col("doc_id").alias("_row"), *NAME).join(again.select("_row", F.col("doc_id").cast("long").alias("_id")), "_row")
    first = sets.filter("n > 0").join(found.filter("doc_id = class_id and n > 0").select(F.col("doc_id").alias("_id"), *NAME, F.col("class").alias("_class")).distinct(), ["_id", *NAME]).groupBy("_class").agg(F.min("_row").alias("_row")).select("_row")
    more = again.join(first.unionByName(sets.filter("n = 0").select("_row")), "_row", "left_semi").drop("_row")
    return chosen.unionByName(more).unionByName(docs.filter("doc_id is null"))
