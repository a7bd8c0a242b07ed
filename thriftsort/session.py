"""Loading of tables, and stages that survive lost executors."""

from __future__ import annotations

import atexit
import contextlib
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
_stages: list = []


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share; a temporary one only where none is named."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:
        spark.sparkContext.setCheckpointDir("file://" + tempfile.mkdtemp(prefix="thriftsort-"))
        named = spark.sparkContext.getCheckpointDir()
    return named.rstrip("/")


@contextlib.contextmanager
def shuffle_cleanup(spark: SparkSession):
    """Within it, the shuffle files of an execution go when the execution ends."""
    before = spark.conf.get(CLEANUP, None)
    spark.conf.set(CLEANUP, "true")
    try:
        yield
    finally:
        spark.conf.unset(CLEANUP) if before is None else spark.conf.set(CLEANUP, before)


def fresh_path(spark: SparkSession, tag: str = "staged") -> str:
    """A path in the shared folder that this process owns; it goes when the process ends."""
    path = f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    _stages.append((spark, path))
    return path


def staged(df: DataFrame) -> DataFrame:
    """df as a written table read again: lineage is cut durably, its shuffles are removed."""
    path = fresh_path(df.sparkSession)
    with shuffle_cleanup(df.sparkSession):
        df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def delete(spark: SparkSession, path: str) -> None:
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(conf).delete(p, True)


def rename(spark: SparkSession, old: str, new: str) -> None:
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    p = jvm.org.apache.hadoop.fs.Path(old)
    if not p.getFileSystem(conf).rename(p, jvm.org.apache.hadoop.fs.Path(new)):
        raise OSError(f"{old} can't be renamed to {new}")


def owned(path: str) -> bool:
    return any(path.startswith(p) for _, p in _stages)


@atexit.register
def _drop_stages() -> None:
    for spark, path in _stages:
        with contextlib.suppress(Exception):
            delete(spark, path)
