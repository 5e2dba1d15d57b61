"""Session helpers shared by every part of the library."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))


#: Bytes of an Arrow batch that goes to a Python worker, at most.
BATCH_BYTES = 4 << 20


def prepare(spark: SparkSession) -> SparkSession:
    """Let Python workers import this package when it was not shipped with --py-files,
    bound the bytes of Arrow batches, which Spark counts in rows, and have workers
    give large arrays back to the system as soon as they are free."""
    most = "spark.sql.execution.arrow.maxBytesPerBatch"
    if int(spark.conf.get(most, str(2**31 - 1)).rstrip("b")) > BATCH_BYTES:
        spark.conf.set(most, BATCH_BYTES)
    env = spark.sparkContext.environment
    for name, value in (("MALLOC_MMAP_THRESHOLD_", 4 << 20), ("MALLOC_TRIM_THRESHOLD_", 16 << 20), ("MALLOC_ARENA_MAX", 2), ("ARROW_DEFAULT_MEMORY_POOL", "system")):
        env.setdefault(name, str(value))
    paths = [p for p in env.get("PYTHONPATH", "").split(os.pathsep) if p]
    if ROOT not in paths:
        env["PYTHONPATH"] = os.pathsep.join([*paths, ROOT])
    return spark


def give_back(spark: SparkSession) -> None:
    """Have executors collect their garbage, a task for each core. A heap that grew in
    one stage is else kept at its largest in all later ones, beside which Python
    workers have little room; a full collection gives what is free back to the system."""
    n = spark.sparkContext.defaultParallelism
    spark.range(0, n, 1, n).select(F.expr("java_method('java.lang.System', 'gc')")).write.format("noop").mode("overwrite").save()


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir.

    Where the session names none, a local folder is set, but only on a local
    master (tests, a laptop): executors elsewhere would not see it.
    """
    path = spark.conf.get("spark.checkpoint.dir", None)
    current = spark.sparkContext._jsc.sc().getCheckpointDir()
    if not path and current.isDefined():
        return current.get()
    if not path:
        master = spark.sparkContext.master
        if master != "local" and not master.startswith("local["):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        path = tempfile.mkdtemp(prefix="reelgraph-checkpoints-")
    if not current.isDefined():
        spark.sparkContext.setCheckpointDir(path)
    return path


def staged(df: DataFrame, name: str) -> DataFrame:
    """Cut lineage: write ``df`` to the shared folder once and read it back."""
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    found = spark.read.schema(df.schema).parquet(path)
    found._staged_path = path
    return found


def discard(*frames: DataFrame | None) -> None:
    """Delete what :func:`staged` wrote for frames that nothing will read again."""
    for frame in frames:
        if path := getattr(frame, "_staged_path", None):
            sc = frame.sparkSession.sparkContext
            at = sc._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(sc._jsc.hadoopConfiguration()).delete(at, True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return prepare(spark).read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")
