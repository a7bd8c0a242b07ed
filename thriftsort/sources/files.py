"""What files and event logs tell: layout of written tables, task metrics, freed space."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from thriftsort import session

#: The part of a task's end event that the metrics need; no inference scan reads the log.
TASK_END = (
    "Event string, `Stage ID` int, `Task Metrics` struct<`Executor Run Time`:bigint, `Executor CPU Time`:bigint, `Peak Execution Memory`:bigint,"
    " `Memory Bytes Spilled`:bigint, `Disk Bytes Spilled`:bigint, `JVM GC Time`:bigint,"
    " `Shuffle Read Metrics`:struct<`Remote Bytes Read`:bigint, `Local Bytes Read`:bigint>, `Shuffle Write Metrics`:struct<`Shuffle Bytes Written`:bigint>>"
)


def file_layout_report(spark: SparkSession, path: str) -> DataFrame:
    """files, rows, bytes, mean_bytes of a table's files; only metadata columns are read."""
    per = spark.read.parquet(path).groupBy("_metadata.file_path").agg(F.count("*").alias("n"), F.max("_metadata.file_size").alias("size"))
    return per.agg(F.count("*").alias("files"), F.sum("n").alias("rows"), F.sum("size").alias("bytes"), F.avg("size").alias("mean_bytes"))


def event_log_metrics(spark: SparkSession, path: str) -> DataFrame:
    """One row per stage of an uncompressed event log: tasks, time, spill, shuffle, memory.

    Events of other kinds and tasks without metrics (lost ones) count no time.
    """
    m = "`Task Metrics`"
    total = lambda field, name: F.coalesce(F.sum(F.col(f"{m}.{field}")), F.lit(0)).alias(name)
    read = F.col(f"{m}.`Shuffle Read Metrics`.`Remote Bytes Read`") + F.col(f"{m}.`Shuffle Read Metrics`.`Local Bytes Read`")
    ends = spark.read.schema(TASK_END).json(path).where(F.col("Event") == "SparkListenerTaskEnd")
    return ends.groupBy(F.col("`Stage ID`").alias("stage")).agg(
        F.count("*").alias("tasks"), total("`Executor Run Time`", "run_ms"), F.coalesce(F.max(F.col(f"{m}.`Executor Run Time`")), F.lit(0)).alias("longest_ms"),
        total("`JVM GC Time`", "gc_ms"), total("`Disk Bytes Spilled`", "spilled"), F.coalesce(F.sum(read), F.lit(0)).alias("shuffle_read"),
        total("`Shuffle Write Metrics`.`Shuffle Bytes Written`", "shuffle_written"), F.coalesce(F.max(F.col(f"{m}.`Peak Execution Memory`")), F.lit(0)).alias("peak_memory"),
    )


def _fs(spark: SparkSession, path: str):
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return p, p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())


def exists(spark: SparkSession, path: str) -> bool:
    p, fs = _fs(spark, path)
    return fs.exists(p)


def data_files(spark: SparkSession, path: str) -> list[tuple[str, int]]:
    """(file, bytes) of the Parquet files right below a path, by name."""
    p, fs = _fs(spark, path)
    found = [(s.getPath().toString(), s.getLen()) for s in fs.listStatus(p)]
    return sorted((n, size) for n, size in found if n.endswith(".parquet"))


def matching(spark: SparkSession, pattern: str) -> list[str]:
    """Paths that a glob pattern matches, by name."""
    p, fs = _fs(spark, pattern)
    return sorted(s.getPath().toString() for s in fs.globStatus(p) or [])


def held_bytes(spark: SparkSession, path: str) -> tuple[int, int]:
    """(files, bytes) under a path; zeros where there is none."""
    p, fs = _fs(spark, path)
    if not fs.exists(p):
        return 0, 0
    s = fs.getContentSummary(p)
    return s.getFileCount(), s.getLength()


def reclaim(spark: SparkSession, path: str) -> int:
    """Gives an owned path's space back (the store's counterpart of a discard); bytes freed."""
    if not session.owned(path):
        raise PermissionError(f"{path} isn't owned by this session")
    _, size = held_bytes(spark, path)
    session.delete(spark, path)
    return size
