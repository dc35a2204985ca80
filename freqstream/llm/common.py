"""Shared helpers of the training-data operators: reading, materialising, hashing and distributed ranking."""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable, Iterator
from functools import reduce

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from freqstream.sources import scratch

#: Rows handed to a Python kernel at a time; bounds its memory whatever the Arrow batch size is.
SLICE_ROWS = 256


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables, read only through Spark so that any store it knows will do."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def materialise(df: DataFrame, name: str = "step") -> DataFrame:
    """Cut the lineage: write ``df`` as Parquet in the shared folder (``spark.checkpoint.dir``) and read it again.

    Survives lost executors; the files go when the driver's JVM ends.
    """
    return scratch.written(df, name)


def narrowed(rows: DataFrame, key: str, wanted: DataFrame, bits: int = 1 << 22) -> DataFrame:
    """``rows`` without most whose ``key`` is not in ``wanted(key)``, before any shuffle; a join on it must follow.

    The wanted keys set bits of a filter of fixed size, which is all that is broadcast; when they are too many for it,
    more rows pass, and none is lost.
    """
    place = F.pmod(F.xxhash64(F.col(key).cast("long")), F.lit(bits))
    word, bit = F.floor(place / 32), F.pow(F.lit(2.0), F.pmod(place, F.lit(32))).cast("long")
    marks = wanted.select(word.alias("_word"), bit.alias("_bit")).groupBy("_word").agg(F.bit_or("_bit").alias("_bits"))
    asked = rows.withColumns({"_word": word, "_bit": bit})
    return asked.join(F.broadcast(marks), "_word").filter(F.col("_bits").bitwiseAND(F.col("_bit")) != 0).select(*rows.columns)


def fold(doc_id: str | Column = "doc_id") -> Column:
    """crc32 of the id's decimal text, modulo 5; fold 0 is held out. Null ids fall into fold 1."""
    col = F.col(doc_id) if isinstance(doc_id, str) else doc_id
    return F.coalesce(F.crc32(col.cast("string").cast("binary")) % 5, F.lit(1))


#: How a worker forgets what a kernel has left in it, by the kernel's name.
FORGET: dict[str, Callable[[], None]] = {}
_running = ""


def enter(kernel: str) -> None:
    """For a kernel to call when its task begins: gives back what this process holds and does not need for it.

    A Python worker serves all kernels of a plan, one after the other. What others remember goes when another one
    begins, so that their memories do not add up, and freed memory goes back to the system at every task.
    """
    global _running
    if kernel != _running:
        for name, forget in FORGET.items():
            if name != kernel:
                forget()
        _running = kernel
        gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # only where the C library is the GNU one
    if trim is not None:
        trim(0)


def slices(batches: Iterator[pa.RecordBatch], rows: int = SLICE_ROWS) -> Iterator[pa.RecordBatch]:
    """The batches cut to at most ``rows`` rows."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def byte_slices(batches: Iterator[pa.RecordBatch], column: str, most: int, rows: int = 1 << 14) -> Iterator[pa.RecordBatch]:
    """The batches cut so that ``column`` holds about ``most`` bytes in each; one longer row makes a slice of its own."""
    for batch in batches:
        sizes = pc.binary_length(batch.column(column)).to_pylist()
        start = total = 0
        for i, n in enumerate(sizes):
            n = n or 0
            if i > start and (total + n > most or i - start >= rows):
                yield batch.slice(start, i - start)
                start, total = i, 0
            total += n
        if batch.num_rows > start:
            yield batch.slice(start)


def ranked(df: DataFrame, group: list[str], order: list[Column], salt: Column, out: str = "rank") -> DataFrame:
    """Rank from 0 within ``group`` without gathering a group in one task.

    ``salt`` deals a group into cells; rows are numbered inside a cell and cells are offset by the sizes of those before.
    """
    cells = [*group, "_salt"]
    dealt = df.withColumn("_salt", salt)
    sizes = dealt.groupBy(*cells).agg(F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy(*group).orderBy("_salt").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sizes.select(*cells, F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    inside = dealt.withColumn("_at", F.row_number().over(Window.partitionBy(*cells).orderBy(*order)) - 1)
    same = reduce(lambda a, b: a & b, (F.col(f"a.{c}").eqNullSafe(F.col(f"b.{c}")) for c in cells))
    joined = inside.alias("a").join(offsets.alias("b"), same)
    return joined.select(*(F.col(f"a.{c}") for c in df.columns), (F.col("_at") + F.col("_before")).cast("long").alias(out))


def components(edges: DataFrame, name: str = "components") -> DataFrame:
    """Connected components of ``edges(a, b)`` as ``(node, component)``; the component is its least node.

    Every round hooks each node on the least label around it and jumps pointers once; rounds grow with the
    logarithm of a component's diameter, and each is one written table. Only aggregates travel.
    """
    both = materialise(edges.select("a", "b").union(edges.select(F.col("b"), F.col("a"))).distinct(), f"{name}-edges")
    labels = materialise(both.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.first("a")).alias("component")), name)
    while True:
        seen = both.join(labels.withColumnRenamed("node", "b"), "b").groupBy(F.col("a").alias("node")).agg(F.min("component").alias("least"))
        hooked = labels.join(seen, "node").select("node", F.least("component", "least").alias("component"), F.col("component").alias("old"))
        # A label adopts its own node's new label, so that chains halve.
        roots = hooked.select(F.col("node").alias("component"), F.col("component").alias("root"))
        jumped = hooked.join(roots, "component").select("node", F.least("component", "root").alias("component"), "old")
        labels = materialise(jumped, name)
        if labels.filter("component < old").limit(1).count() == 0:
            return labels.select("node", "component")
        labels = labels.select("node", "component")
