"""Counting over Structured Streaming."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle, StreamingQuery

from freqstream.operators import lossy, positions
from freqstream.sources import scratch

STATE = "ngram string, freq bigint, delta bigint"


class BatchCounter:
    """The sequential algorithm, a micro-batch at a time: a versioned state table in ``path`` and the items seen so far.

    Each batch writes the state after it under its id, so a batch that is run again overwrites itself and reads what
    the one before left.
    """

    def __init__(self, spark: SparkSession, path: str, width: int) -> None:
        self.spark, self.path, self.width = spark, path, width

    def _read(self, batch_id: int) -> tuple[DataFrame, int]:
        if batch_id < 0:
            return self.spark.createDataFrame([], STATE), 0
        seen = self.spark.read.parquet(f"{self.path}/seen/batch={batch_id}").head()["seen"]
        return self.spark.read.schema(STATE).parquet(f"{self.path}/state/batch={batch_id}"), seen

    def add(self, stream: DataFrame, batch_id: int) -> None:
        """Fold a batch with the columns of an item stream of one order, ordered inside by ``(doc_id, at)``."""
        state, seen = self._read(batch_id - 1)
        placed = scratch.written(positions.assign(stream), "batch")
        length = placed.count()
        lossy.advance(state, placed, self.width, seen).write.mode("overwrite").parquet(f"{self.path}/state/batch={batch_id}")
        self.spark.createDataFrame([(seen + length,)], "seen bigint").write.mode("overwrite").parquet(f"{self.path}/seen/batch={batch_id}")

    def result(self, batch_id: int) -> DataFrame:
        return self._read(batch_id)[0]


class BucketCounter(StatefulProcessor):
    """The sequential algorithm on the items of one hash bucket: a map of live tuples, and the number of items seen.

    A batch reads and writes the tuples of its own items; all are looked at only when epochs end, to drop the dead.
    """

    def __init__(self, width: int) -> None:
        self.width = width

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.live = handle.getMapState("live", "ngram string", "freq bigint, delta bigint")
        self.seen = handle.getValueState("seen", "seen bigint")

    def handleInputRows(self, key, rows, timerValues):  # noqa: ANN001, ANN201, N802, N803
        begun = seen = self.seen.get()[0] if self.seen.exists() else 0
        held: dict[str, list[int]] = {}
        for part in rows:
            for ngram in part["ngram"]:
                epoch = seen // self.width + 1
                if ngram not in held:
                    held[ngram] = list(self.live.getValue((ngram,))) if self.live.containsKey((ngram,)) else [0, epoch - 1]
                entry = held[ngram]
                if sum(entry) <= epoch - 1:  # dropped at the end of an epoch, or new
                    entry[:] = [0, epoch - 1]
                entry[0] += 1
                seen += 1
        done = seen // self.width
        for ngram, (freq, delta) in held.items():
            if freq + delta > done:
                self.live.updateValue((ngram,), (freq, delta))
            elif self.live.containsKey((ngram,)):
                self.live.removeKey((ngram,))
        gone = [k for k, (freq, delta) in held.items() if freq + delta <= done]
        if done > begun // self.width:
            dead = [k[0] for k, v in self.live.iterator() if v[0] + v[1] <= done]
            for ngram in dead:
                self.live.removeKey((ngram,))
            gone += dead
        self.seen.update((seen,))
        out = [(int(key[0]), k, f, d) for k, (f, d) in held.items() if f + d > done] + [(int(key[0]), k, 0, done) for k in gone]
        yield pd.DataFrame(out, columns=["bucket", "ngram", "freq", "delta"])

    def close(self) -> None:
        pass


def stream(items: DataFrame, width: int, buckets: int) -> DataFrame:
    """Changed tuples of a streaming ``items(ngram)`` by bucket, each with its own epochs of ``width`` of its items.

    A dropped tuple comes once with frequency 0. A bucket's undercount is at most its own items over ``width``; needs the RocksDB state store.
    """
    dealt = items.withColumn("bucket", F.pmod(F.xxhash64("ngram"), F.lit(buckets)).cast("int"))
    return dealt.groupBy("bucket").transformWithStateInPandas(BucketCounter(width), "bucket int, ngram string, freq bigint, delta bigint", "Update", "None")


def timed(events: DataFrame) -> DataFrame:
    """``events`` with ``ts`` as an instant, fit for watermarks."""
    return events.withColumn("ts", F.col("ts").cast("timestamp"))


def windowed(events: DataFrame, kind: str, length: str, key: str, step: str | None = None, delay: str | None = None) -> DataFrame:
    """``(start, end, key, count)`` over tumbling, sliding or session windows; the same for batch and stream."""
    ready = events.withWatermark("ts", delay) if delay else events
    span = {"tumbling": lambda: F.window("ts", length), "sliding": lambda: F.window("ts", length, step), "session": lambda: F.session_window("ts", length)}[kind]()
    counted = ready.groupBy(span.alias("_w"), key).agg(F.count(F.lit(1)).alias("count"))
    return counted.select(F.col("_w.start").alias("start"), F.col("_w.end").alias("end"), key, "count")


def dedupe(events: DataFrame, keys: list[str], delay: str) -> DataFrame:
    """Each key once as far as the watermark's delay reaches."""
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(keys)


def run_to_memory(df: DataFrame, name: str, checkpoint: str, mode: str = "append") -> StreamingQuery:
    """Run what is available now into a named in-memory table."""
    return df.writeStream.format("memory").queryName(name).option("checkpointLocation", checkpoint).outputMode(mode).trigger(availableNow=True).start()
