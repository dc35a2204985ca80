"""Tables written on the way, in the folder that all executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_local_dir: str | None = None
#: Setting under which a query's shuffle files go when it ends.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"

#: Share of the driver's largest heap that its JVM may hold before garbage is collected between steps.
HEAP_SHARE = 0.5


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share (``spark.checkpoint.dir``).

    Where it is unset, a temporary folder serves in local mode only; on a cluster that is an error.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if base:
        return base
    master = spark.sparkContext.master
    if master != "local" and not master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    global _local_dir
    if _local_dir is None:
        _local_dir = tempfile.mkdtemp(prefix="freqstream-")
    return f"file://{_local_dir}"


def collected(spark: SparkSession) -> None:
    """Collect the driver's garbage if its heap has grown beyond ``HEAP_SHARE``.

    Plans and broadcasts of steps that have ended go, and the JVM gives the memory back; by itself it takes all of its
    heap first.
    """
    runtime = spark.sparkContext._jvm.java.lang.Runtime.getRuntime()
    if runtime.totalMemory() > HEAP_SHARE * runtime.maxMemory():
        spark.sparkContext._jvm.java.lang.System.gc()


def written(df: DataFrame, name: str = "step", by: list[str] | None = None) -> DataFrame:
    """Cut the lineage: write ``df`` as Parquet in the shared folder, split by the columns ``by``, and read it again.

    Survives lost executors, and keeps the plans that read it small; the files go when the driver's JVM ends. The
    write's own shuffle files go when it is done, so that they do not add up over a query's tables.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    before = spark.conf.get(CLEANUP, None)
    spark.conf.set(CLEANUP, "true")
    try:
        (df.write.partitionBy(*by) if by else df.write).parquet(path)
    finally:
        spark.conf.unset(CLEANUP) if before is None else spark.conf.set(CLEANUP, before)
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(target)
    collected(spark)
    found = spark.read.schema(df.schema).parquet(path).select(*df.columns)
    found._written_at = path
    return found


def dropped(df: DataFrame) -> None:
    """Delete what :func:`written` returned as ``df``, which nothing may read any more."""
    jvm = df.sparkSession.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(df._written_at)
    target.getFileSystem(df.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(target, True)
