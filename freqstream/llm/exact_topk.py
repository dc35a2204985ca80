"""Exact top-k inner products by a pivot table.

Distances of every vector to all pivots are computed once and written with it. For a query, the triangle inequality
makes the largest difference of its and a candidate's distances to a pivot a lower bound of their distance, and, as
``2 q.x = |q|^2 + |x|^2 - |q - x|^2``, an upper bound of their inner product. Candidates are evaluated in the order
of their bounds until the next bound is below the k-th score found; scores are exact integers.

Vectors are sorted by their nearest pivot, so that a block's distances to each pivot lie in a short range, and the
ranges bound all its scores at once. Queries first search the blocks of their best bounds; the k-th scores found
there eliminate other blocks unread, and are where the search of the remaining ones begins. Queries and candidates
travel in blocks of bounded size, so that neither side is gathered anywhere.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import materialise

SCALE = 1024
QUERY_EVERY = 100
PIVOTS = 48
#: Rows of the sample from which pivots are chosen; every row is indexed.
PIVOT_SAMPLE = 2048
QUERY_BLOCK, CANDIDATE_BLOCK = 256, 2048
#: Candidates evaluated between two looks at the bound.
STEP = 64
#: Blocks that a query block searches before the others are judged.
FIRST_BLOCKS = 4
#: Whole numbers up to here are exact as doubles.
EXACT = 1 << 53


def quantised(vectors: DataFrame, scale: int = SCALE) -> DataFrame:
    """``(vec_id, v)`` with ``v`` an array of integers; vectors that are null or hold null or non-finite parts go."""
    part = lambda x: F.floor(x.cast("double") * scale)
    good = lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))
    return vectors.filter(F.col("vec_id").isNotNull() & F.col("embedding").isNotNull() & F.forall("embedding", good)).select(F.col("vec_id").cast("long").alias("vec_id"), F.transform("embedding", part).alias("v"))


def choose_pivots(sample: np.ndarray, count: int = PIVOTS) -> np.ndarray:
    """Spread-out members of ``sample``: each next one is farthest from those chosen."""
    rows = sample.astype(np.float64)
    if not len(rows):
        return rows
    picked = [int(np.argmax((rows**2).sum(1)))]
    near = ((rows - rows[picked[0]]) ** 2).sum(1)
    while len(picked) < min(count, len(rows)) and near.max() > 0:
        picked.append(int(np.argmax(near)))
        near = np.minimum(near, ((rows - rows[picked[-1]]) ** 2).sum(1))
    return rows[picked]


def to_pivots(rows: np.ndarray, pivots: np.ndarray) -> np.ndarray:
    """Euclidean distances, a row for each pivot."""
    return np.stack([np.sqrt(((rows - p) ** 2).sum(1)) for p in pivots]) if len(pivots) else np.zeros((0, len(rows)))


def _slack(total: np.ndarray | float) -> np.ndarray | float:
    """Rounding: bounds are widened by a share of the magnitudes they come from."""
    return total * 1e-9 + 1


def search(queries: np.ndarray, query_ids: np.ndarray, query_table: np.ndarray, rows: np.ndarray, ids: np.ndarray, table: np.ndarray, k: int, begin: np.ndarray | None = None) -> list[tuple[int, int, int]]:
    """``(query_id, vec_id, score)``: each query's k best among ``rows`` without the query's own id, ties to smaller ids.

    The tables hold the distances to the pivots, a row for each; ``begin`` the k-th scores known from elsewhere: what
    is surely below them may be left out.
    """
    out = []
    as_float = rows.astype(np.float64)
    norms = (as_float**2).sum(1)
    widest = float(np.abs(as_float).max(initial=0)) * float(np.abs(queries).max(initial=0)) * rows.shape[1]
    exact = widest < EXACT
    whole = as_float if exact else rows.astype(object)
    for i, q in enumerate(queries):
        lower = np.zeros(len(rows))
        for p in range(len(table)):
            np.maximum(lower, np.abs(table[p] - query_table[p, i]), out=lower)
        square = float((q.astype(np.float64) ** 2).sum())
        bound = (square + norms - lower**2) / 2 + _slack(square + norms)
        known = -np.inf if begin is None else begin[i]
        some = np.flatnonzero(bound >= known)
        order = some[np.argsort(-bound[some], kind="stable")]
        q = q.astype(np.float64) if exact else q.astype(object)
        best: list[tuple[int, int]] = []  # (-score, id), in order
        for at in range(0, len(order), STEP):
            if len(best) >= k and bound[order[at]] < -best[k - 1][0]:
                break
            part = order[at : at + STEP]
            part = part[ids[part] != query_ids[i]]
            scores = whole[part] @ q
            best = sorted([*best, *((-int(s), int(v)) for s, v in zip(scores, ids[part]) if s >= known)])[:k]
        out += [(int(query_ids[i]), v, -s) for s, v in best]
    return out


def block_bounds(query_table: np.ndarray, squares: np.ndarray, low: np.ndarray, high: np.ndarray, norm: float) -> np.ndarray:
    """For each query the highest score that a block can hold, from its ranges of distances and its largest norm."""
    away = np.maximum(np.maximum(low[:, None] - query_table, query_table - high[:, None]), 0)
    lower = away.max(0) if len(away) else np.zeros(len(squares))
    return (squares + norm - lower**2) / 2 + _slack(squares + norm)


def pivot_table(rows: DataFrame, chosen: dict[int, np.ndarray]) -> DataFrame:
    """``(vec_id, dim, data, far, nearest, norm)`` of ``rows(vec_id, v)``: packed parts, and distances to the pivots of the dimension."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, CANDIDATE_BLOCK):
                batch = whole.slice(at, CANDIDATE_BLOCK)
                vectors = [v.values.to_numpy(zero_copy_only=False).astype(np.int64) for v in batch.column("v")]
                ids = batch.column("vec_id").to_numpy()
                dims = np.array([len(v) for v in vectors])
                for dim in np.unique(dims).tolist():
                    which = np.flatnonzero(dims == dim)
                    part = np.stack([vectors[i] for i in which])
                    far = to_pivots(part.astype(np.float64), chosen.get(dim, np.zeros((0, dim))))
                    nearest = far.argmin(0) if len(far) else np.zeros(len(which), np.int64)
                    columns = {"vec_id": pa.array(ids[which]), "dim": pa.array([dim] * len(which), pa.int32()), "data": pa.array([v.tobytes() for v in part], pa.binary()), "far": pa.array([f.tobytes() for f in np.ascontiguousarray(far.T)], pa.binary())}
                    yield pa.RecordBatch.from_pydict(columns | {"nearest": pa.array(nearest.astype(np.int32)), "norm": pa.array((part.astype(np.float64) ** 2).sum(1))})

    return rows.mapInArrow(run, "vec_id long, dim int, data binary, far binary, nearest int, norm double")


BLOCKS = "dim int, n int, ids binary, data binary, far binary, low binary, high binary, norm double"


def _blocks(table: DataFrame, size: int) -> DataFrame:
    """Rows of the sorted pivot table as blocks of at most ``size`` vectors of one dimension, with their ranges; ``BLOCKS``."""

    def block(held: list[dict]) -> pa.RecordBatch:
        far = np.stack([np.frombuffer(r["far"]) for r in held], 1)  # a row for each pivot
        row = {"dim": held[0]["dim"], "n": len(held), "ids": np.array([r["vec_id"] for r in held], np.int64).tobytes(), "data": b"".join(r["data"] for r in held), "far": far.tobytes(), "low": far.min(1).tobytes(), "high": far.max(1).tobytes(), "norm": max(r["norm"] for r in held)}
        types = {"dim": pa.int32(), "n": pa.int32(), "norm": pa.float64()}
        return pa.RecordBatch.from_pydict({c: pa.array([v], types.get(c, pa.binary())) for c, v in row.items()})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[dict] = []
        for batch in batches:
            for row in batch.to_pylist():
                if held and (len(held) >= size or row["dim"] != held[0]["dim"]):
                    yield block(held)
                    held = []
                held.append(row)
        if held:
            yield block(held)

    order = ["dim", "nearest", "norm", "vec_id"]
    sorted_rows = table.repartitionByRange(max(1, -(-table.count() // size)), *order).sortWithinPartitions(*order)
    return materialise(sorted_rows.mapInArrow(run, BLOCKS).withColumn("block", F.monotonically_increasing_id()), "blocks")


def _unpacked(row: dict, side: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Vectors, ids and distances of a block."""
    n, dim = row[f"{side}_n"], row["dim"]
    data, ids, far = (np.frombuffer(row[f"{side}_{c}"], t) for c, t in (("data", np.int64), ("ids", np.int64), ("far", np.float64)))
    return data.reshape(n, dim), ids, far.reshape(-1, n)


def top_k(vectors: DataFrame, k: int = 10, every: int = QUERY_EVERY, pivots: int = PIVOTS) -> DataFrame:
    """``(query_id, rank, vec_id, score)`` for the queries, the rows of ``vectors(vec_id, embedding)`` whose id ``every`` divides.

    Each gets its ``k`` highest inner products with other ids' vectors of its dimension, all if fewer; ties go to
    smaller ids. Null ids take no part. Rows that repeat an id and a vector count once; an id with several
    vectors has each as a candidate, and its least vector as a query. An empty table gives an empty result.
    """
    rows = materialise(quantised(vectors).distinct(), "vectors")
    # A bounded sample by hash order; a pivot serves the vectors of its dimension.
    sample: dict[int, list] = {}
    for r in rows.orderBy(F.xxhash64("vec_id"), "vec_id").limit(PIVOT_SAMPLE).collect():
        sample.setdefault(len(r["v"]), []).append(r["v"])
    chosen = {dim: choose_pivots(np.array(v, np.int64), pivots) for dim, v in sample.items()}
    table = materialise(pivot_table(rows, chosen), "pivot-table")
    asked = table.filter(F.col("vec_id") % every == 0)
    # Of an id with several vectors the least one asks; packed parts are told apart by their arrays.
    least = rows.filter(F.col("vec_id") % every == 0).groupBy("vec_id").agg(F.min("v").alias("v"), F.count(F.lit(1)).alias("_n"))
    several = pivot_table(least.filter("_n > 1").select("vec_id", "v"), chosen)
    asked = asked.join(least.filter("_n > 1").select("vec_id"), "vec_id", "left_anti").unionByName(several)
    named = lambda df, side: df.select("dim", *(F.col(c).alias(f"{side}_{c}") for c in df.columns if c != "dim"))
    queries = named(_blocks(asked, QUERY_BLOCK).drop("low", "high", "norm"), "q")
    candidates = named(_blocks(table, CANDIDATE_BLOCK), "c")
    sums = candidates.select("dim", "c_block", "c_low", "c_high", "c_norm")

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Pairs of blocks with the highest bound of all queries over what they have already."""
        for batch in batches:
            out = []
            for row in batch.to_pylist():
                data, _, far = _unpacked(row, "q")
                squares = (data.astype(np.float64) ** 2).sum(1)
                bounds = block_bounds(far, squares, np.frombuffer(row["c_low"]), np.frombuffer(row["c_high"]), row["c_norm"])
                begin = np.full(len(bounds), -np.inf) if row["begin"] is None else np.frombuffer(row["begin"])
                if (bounds >= begin).any():
                    out.append((row["q_block"], row["c_block"], float(bounds.sum())))
            yield pa.RecordBatch.from_pydict({n: pa.array([o[i] for o in out], t) for i, (n, t) in enumerate((("q_block", pa.int64()), ("c_block", pa.int64()), ("bound", pa.float64())))})

    def pairs(asking: DataFrame) -> DataFrame:
        # A block's ranges, not its vectors, meet the queries; both sides of a pair are of bounded size.
        keys = asking.select("dim", "q_block").join(sums.select("dim", "c_block"), "dim").repartition("q_block", "c_block")
        both = keys.join(asking, ["dim", "q_block"]).join(sums, ["dim", "c_block"])
        return both.select("dim", "q_block", "q_n", "q_ids", "q_data", "q_far", "begin", "c_block", "c_low", "c_high", "c_norm").mapInArrow(judge, "q_block long, c_block long, bound double")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(batch.num_rows):
                row = batch.slice(at, 1).to_pylist()[0]
                (q, q_ids, q_far), (c, c_ids, c_far) = _unpacked(row, "q"), _unpacked(row, "c")
                found = search(q, q_ids, q_far, c, c_ids, c_far, k, None if row["begin"] is None else np.frombuffer(row["begin"]))
                yield pa.RecordBatch.from_pydict({n: pa.array([f[i] for f in found], pa.int64()) for i, n in enumerate(("query_id", "vec_id", "score"))} | {"q_block": pa.array([row["q_block"]] * len(found), pa.int64())})

    def searched(chosen_pairs: DataFrame, asking: DataFrame) -> DataFrame:
        work = chosen_pairs.select("q_block", "c_block").repartition("q_block", "c_block").join(asking, "q_block").join(candidates.drop("dim"), "c_block")
        return work.select("dim", "q_block", "q_n", "q_ids", "q_data", "q_far", "begin", "c_n", "c_ids", "c_data", "c_far").mapInArrow(run, "query_id long, vec_id long, score long, q_block long")

    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    top = lambda df: df.withColumn("rank", F.row_number().over(best)).filter(F.col("rank") <= k)
    fresh = queries.withColumn("begin", F.lit(None).cast("binary"))
    near = Window.partitionBy("q_block").orderBy(F.desc("bound"), "c_block")
    first = materialise(pairs(fresh).withColumn("_r", F.row_number().over(near)).filter(F.col("_r") <= FIRST_BLOCKS).select("q_block", "c_block"), "first-blocks")
    tops = materialise(top(searched(first, fresh)).drop("rank"), "first-scores")
    known = tops.groupBy("q_block", "query_id").agg(F.count(F.lit(1)).alias("_n"), F.min("score").alias("_k")).filter(F.col("_n") >= k)
    # At most a query block's scores in a row.
    scores = known.groupBy("q_block").agg(F.map_from_entries(F.collect_list(F.struct("query_id", "_k"))).alias("_known"))

    def begun(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = []
            for ids, known in zip(batch.column("q_ids").to_pylist(), batch.column("_known").to_pylist()):
                have = dict(known or ())
                # A little below the score, so that no tie is lost to rounding.
                found.append(np.array([have[i] - 1 - abs(have[i]) * 1e-12 if i in have else -np.inf for i in np.frombuffer(ids, np.int64).tolist()]).tobytes())
            kept = {c: batch.column(c) for c in batch.schema.names if c not in ("_known", "begin")}
            yield pa.RecordBatch.from_pydict(kept | {"begin": pa.array(found, pa.binary())})

    asking = queries.join(scores, "q_block", "left")
    schema = ", ".join(f"{c} {t}" for c, t in queries.dtypes)
    asking = materialise(asking.select(*queries.columns, "_known").mapInArrow(begun, f"{schema}, begin binary"), "queries")
    rest = pairs(asking).join(first, ["q_block", "c_block"], "left_anti")
    return top(tops.unionByName(searched(rest, asking))).select("query_id", "rank", "vec_id", "score")
