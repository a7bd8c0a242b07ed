"""Sorted runs as written files, and their multiway merge.

A run is a folder ``run=k`` of rows (slot, key, rid and whatever a record holds), sorted. A
merge deals the slices of all runs that belong to one key range to one task. There each run's
slice is a sorted sequence already, so sequences are merged pair by pair: positions come from
binary searches of one in the other, no slice is sorted again. Records are gathered once, at
the end, by the merged order of (key, index) entries.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from thriftsort import session
from thriftsort.operators.partitioning import uniform_id

#: Bytes of a record beside its key, and their filler.
PAYLOAD, FILLER = 90, "."


def with_payload(records: DataFrame) -> DataFrame:
    """Records of 100 bytes: the key (10 bytes as 20 hex digits) and 90 bytes that name it."""
    return records.withColumn("payload", F.rpad(F.concat_ws(":", F.col("rid").cast("string"), "key"), PAYLOAD, FILLER))


def write_runs(cut: DataFrame, path: str, key: str = "key", tie: str = "rid") -> DataFrame:
    """Sorts each run of cut (with a column run) and writes it; returns the written runs with their slots.

    One exchange by run; a run is one task's memory, its file is in the order of its slots.
    """
    slot = F.row_number().over(Window.partitionBy("run").orderBy(key, tie)) - 1
    runs = cut.withColumn("slot", slot.cast("long"))
    with session.shuffle_cleanup(cut.sparkSession):
        runs.write.partitionBy("run").parquet(path)
    return read_runs(runs, path)


def read_runs(like: DataFrame, path: str) -> DataFrame:
    """The written runs at a path, with the columns of like."""
    return like.sparkSession.read.schema(like.schema).parquet(path)


def entries(key: pa.ChunkedArray, rid: pa.ChunkedArray) -> np.ndarray:
    """Fixed-width entries in the order of (key, rid): the key's bytes, then rid's, highest first."""
    k = np.array(key.to_pylist(), "S")
    low = (rid.to_numpy().astype(np.int64).view(np.uint64) ^ np.uint64(1 << 63)).astype(">u8")
    out = np.zeros((len(k), k.dtype.itemsize + 8), np.uint8)
    out[:, :-8] = k.view(np.uint8).reshape(len(k), -1)
    out[:, -8:] = low.view(np.uint8).reshape(-1, 8)
    # A width above any content keeps trailing zero bytes significant only by position.
    return out.view(f"S{out.shape[1]}").ravel()


def merge_two(e: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Indices a and b, each in the order of entries e, as one sequence."""
    out = np.empty(len(a) + len(b), np.int64)
    at = np.searchsorted(e[a], e[b], "right") + np.arange(len(b))
    mine = np.ones(len(out), bool)
    mine[at] = False
    out[at], out[mine] = b, a
    return out


def merge_sequences(e: np.ndarray, parts: list[np.ndarray]) -> np.ndarray:
    """All parts, each in order, as one sequence, by a tree of merges of two."""
    while len(parts) > 1:
        parts = [merge_two(e, *parts[i : i + 2]) if i + 1 < len(parts) else parts[i] for i in range(0, len(parts), 2)]
    return parts[0] if parts else np.zeros(0, np.int64)


def merge(runs: DataFrame, parts: int, by: tuple[str, ...] = (), key: str = "key", tie: str = "rid", name: str = "at") -> DataFrame:
    """Merges runs (run, slot, key, ...) range by range, in groups of the columns `by`.

    Adds part (the key range) and `name` (the place within its part and group). Ranges hold
    about equal shares of uniform keys; parts are planned so that one fits a task.
    """
    tagged = runs.withColumn("part", uniform_id(F.col(key), parts))

    def kernel(t: pa.Table) -> pa.Table:
        run, slot = t.column("run").to_numpy(), t.column("slot").to_numpy()
        # Slices arrive in any order: put back each run's own sequence, by numbers only.
        order = np.lexsort((slot, run))
        cut = np.flatnonzero(np.diff(run[order])) + 1
        merged = merge_sequences(entries(t.column(key), t.column(tie)), np.split(order, cut))
        return t.take(pa.array(merged)).append_column(name, pa.array(np.arange(len(merged))))

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in tagged.schema) + f", {name} long"
    return tagged.groupBy(*by, "part").applyInArrow(kernel, schema)


def with_rank(merged: DataFrame, by: tuple[str, ...] = (), place: str = "at", name: str = "pos_out") -> DataFrame:
    """Places within parts as ranks over all parts (of each group `by`); merged is a written table."""
    # A row for each part and group.
    sizes = merged.groupBy(*by, "part").agg(F.count("*").alias("__n"))
    before = F.sum("__n").over(Window.partitionBy(*by).orderBy("part").rowsBetween(Window.unboundedPreceding, -1))
    offsets = sizes.select(*by, "part", F.coalesce(before, F.lit(0)).alias("__before"))
    return merged.join(F.broadcast(offsets) if not by else offsets, [*by, "part"]).withColumn(name, F.col(place) + F.col("__before")).drop("__before", place, "part")


def merge_sort(cut: DataFrame, parts: int, name: str = "pos_out") -> DataFrame:
    """Two passes over records with a column run: written runs, then one merge of all of them."""
    spark = cut.sparkSession
    path = session.fresh_path(spark, "runs")
    merged = session.staged(merge(write_runs(cut, path), parts))
    session.delete(spark, path)
    return with_rank(merged, name=name)


def three_pass(cut: DataFrame, fan_in: int, parts: int) -> DataFrame:
    """Three passes: runs, super-runs of fan_in runs each, and the merge of these.

    Adds super, slot2 (the place in the super-run) and pos_out.
    """
    spark = cut.sparkSession
    first, second = (session.fresh_path(spark, x) for x in ("runs", "super"))
    runs = write_runs(cut, first).withColumn("super", F.floor(F.col("run") / fan_in).cast("long"))
    merged = session.staged(merge(runs, parts, by=("super",)))
    session.delete(spark, first)
    supers = with_rank(merged, ("super",), name="slot2").drop("run", "slot")
    supers.withColumnsRenamed({"super": "run", "slot2": "slot"}).write.partitionBy("run").parquet(second)
    back = spark.read.parquet(second).withColumn("run", F.col("run").cast("long"))
    out = with_rank(session.staged(merge(back, parts)))
    return out.withColumnsRenamed({"run": "super", "slot": "slot2"})
