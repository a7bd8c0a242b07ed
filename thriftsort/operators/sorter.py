"""The sorters: fresh output, general, overwriting, lazy, one-pass; and the run kernel."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from thriftsort import session
from thriftsort.operators.partitioning import two_level, uniform_id
from thriftsort.operators.validate import checksum
from thriftsort.plans.planner import SparkPlan, plan_spark_sort


@dataclass
class SortResult:
    path: str
    df: DataFrame
    manifest: DataFrame


def fresh_sort(df: DataFrame, plan: SparkPlan | int, key: str = "key", tie: str = "rid") -> DataFrame:
    """Tuned route: ranges by arithmetic on uniform keys, then a local sort. The exchange's
    write and read are the two passes; tasks sort within memory. A plan of two levels has two
    exchanges; a number is a plan of so many parts and one level."""
    if isinstance(plan, int) or plan.levels == 1:
        parts = plan if isinstance(plan, int) else plan.parts
        dealt = df.repartitionById(parts, uniform_id(F.col(key), parts))
    else:
        dealt = two_level(df, plan.parts, plan.fan_out, key)
    return dealt.sortWithinPartitions(key, tie)


def sort_by_plan(df: DataFrame, total_bytes: float, key: str = "key", tie: str = "rid") -> DataFrame:
    """fresh_sort with the parts and levels that the planner has for an input of this size."""
    return fresh_sort(df, plan_spark_sort(total_bytes), key, tie)


def general_sort(df: DataFrame, *order, parts: int | None = None) -> DataFrame:
    """General route: any orderable columns, ranges from a sample."""
    return df.repartitionByRange(parts, *order).sortWithinPartitions(*order) if parts else df.orderBy(*order)


def piped_sort(df: DataFrame, *order) -> DataFrame:
    """Lazy: feeds the next operator without an output of its own."""
    return df.orderBy(*order)


def one_pass_sort(df: DataFrame, memory: float, record: int, *order) -> DataFrame:
    """For inputs that fit memory: a local sort in one task, no exchange of sorted runs."""
    n = df.count()
    if n * record > memory:
        raise ValueError(f"{n} records of {record} bytes don't fit {memory:.0f} bytes: sort in two passes")
    return df.coalesce(1).sortWithinPartitions(*order)


def write_sorted(df: DataFrame, path: str, key: str = "key") -> SortResult:
    """Ordered Parquet parts and their manifest (part, least, most, n, checksum)."""
    df.write.parquet(path)
    back = df.sparkSession.read.schema(df.schema).parquet(path)
    manifest = back.groupBy(F.regexp_extract("_metadata.file_name", r"part-(\d+)", 1).cast("int").alias("part")).agg(F.min(key).alias("least"), F.max(key).alias("most"), F.count("*").alias("n"), checksum(F.col(key)).alias("checksum"))
    return SortResult(path, back, manifest)


def overwrite_sort(spark, path: str, *order) -> DataFrame:
    """The sorted result takes the place of an owned path, by a swap after it is written."""
    if not session.owned(path):
        raise PermissionError(f"{path} isn't owned by this session")
    df = spark.read.parquet(path)
    fresh, old = f"{path}-new", f"{path}-old"
    df.orderBy(*order).write.parquet(fresh)
    session.rename(spark, path, old)
    session.rename(spark, fresh, path)
    session.delete(spark, old)
    return spark.read.schema(df.schema).parquet(path)


def run_kernel(runs: DataFrame, run: str = "run") -> DataFrame:
    """Each run sorted by an Arrow kernel: detached 3-byte prefixes are sorted stably, equal
    prefixes are repaired by whole keys, and whole records (all columns) are gathered once."""

    def kernel(t: pa.Table) -> pa.Table:
        keys = np.array([k.encode() for k in t.column("key").to_pylist()])
        pre = np.array([int(k[:6], 16) for k in keys], np.uint32)
        order = np.arange(len(keys))
        for shift in (0, 8, 16):
            order = order[np.argsort((pre[order] >> shift).astype(np.uint8), kind="stable")]
        rid = t.column("rid").to_numpy()
        ranked = pre[order]
        cut = np.flatnonzero(np.append(True, ranked[1:] != ranked[:-1]))
        for a, b in zip(cut, np.append(cut[1:], len(order)), strict=True):
            if b - a > 1:
                g = order[a:b]
                order[a:b] = g[np.lexsort((rid[g], keys[g]))]
        return t.take(pa.array(order)).append_column("slot", pa.array(np.arange(len(order))))

    return runs.groupBy(run).applyInArrow(kernel, ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in runs.schema) + ", slot long")
