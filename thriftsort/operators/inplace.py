"""A sort that reuses the space of its input and survives the loss of its driver.

The input's files are dealt into buckets (key ranges) batch by batch, and each batch's files
go as soon as its buckets are written and checked. Then groups of buckets are sorted, one
Spark job for a group, and each group's staged files go as soon as its output is written and
checked. So at most the data and one batch or one group exist at a time.

What is done stands in a ledger beside the data: numbered files, each complete when its name
appears, the last one counts. A run reads the ledger before anything else, undoes what is
written but not entered, and goes on; any driver that finds the ledger may do so.
"""

from __future__ import annotations

import json
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, DataFrameWriter, Observation, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from thriftsort import session
from thriftsort.operators.partitioning import uniform_id
from thriftsort.sources import files

#: Share of the data that a batch or a group may take beside it.
SLACK = 0.1


@dataclass
class InPlaceResult:
    path: str
    df: DataFrame
    #: (step, bytes held after it and before its source went), in order.
    trace: list[tuple[str, int]]
    size: int

    #: Staged files there were at most; each has a footer beside its rows.
    staged: int

    @property
    def peak(self) -> float:
        """Most bytes ever held, as a share of the input."""
        return max(held for _, held in self.trace) / self.size

    def within(self, slack: float, footer: int = 4096) -> bool:
        """Whether no more than slack of the input was held beside it, but for footers."""
        return max(held for _, held in self.trace) <= (1 + slack) * self.size + footer * self.staged


class Ledger:
    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.folder = spark, f"{path}-ledger"
        jvm = spark.sparkContext._jvm
        self.at = lambda name: jvm.org.apache.hadoop.fs.Path(f"{self.folder}/{name}")
        self.fs = self.at("x").getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())

    def read(self) -> dict | None:
        if not self.fs.exists(self.at("x").getParent()):
            return None
        names = sorted(s.getPath().getName() for s in self.fs.listStatus(self.at("x").getParent()))
        done = [n for n in names if n.endswith(".json")]
        if not done:
            return None
        stream = self.fs.open(self.at(done[-1]))
        try:
            return json.loads(bytes(stream.readAllBytes()).decode())
        finally:
            stream.close()

    def write(self, state: dict) -> None:
        state["version"] = state.get("version", 0) + 1
        name = f"{state['version']:08d}"
        stream = self.fs.create(self.at(name + ".tmp"), True)
        stream.write(bytearray(json.dumps(state).encode()))
        stream.close()
        if not self.fs.rename(self.at(name + ".tmp"), self.at(name + ".json")):
            raise OSError("the ledger can't be written")

    def delete(self) -> None:
        session.delete(self.spark, self.folder)


def _digest(columns: list[str]) -> list[Column]:
    """Rows and an order-independent checksum."""
    return [F.count(F.lit(1)).alias("rows"), F.coalesce(F.sum(F.xxhash64(*columns).cast("decimal(38,0)")), F.lit(0)).alias("digest")]


def _write_checked(rows: DataFrame, arrange: Callable[[DataFrame], DataFrameWriter], path: str, columns: list[str], schema: T.StructType, hook: Callable[[], None]) -> None:
    """Writes rows, arranged, and compares what is read back with what went in."""
    seen, spark = Observation(), rows.sparkSession
    with session.shuffle_cleanup(spark):
        arrange(rows.observe(seen, *_digest(columns))).parquet(path)
    hook()
    back = spark.read.schema(schema).parquet(path).agg(*_digest(columns)).head()
    if (back["rows"], back["digest"]) != (seen.get["rows"], seen.get["digest"]):
        raise OSError(f"{path} doesn't hold what was written")


def _batches(sizes: list[tuple[str, int]], limit: float) -> list[list[str]]:
    """Files in batches of at most limit bytes, or of one file."""
    out, held = [], 0
    for name, size in sizes:
        if not out or held + size > limit:
            out.append([])
            held = 0
        out[-1].append(name)
        held += size
    return out


def in_place_sort(spark: SparkSession, path: str, buckets: int, key: str = "key", tie: str = "rid", slack: float = SLACK, hook: Callable[[str], None] = lambda step: None) -> InPlaceResult:
    """Sorts the owned Parquet files of path within `slack` more space than they take, or goes on where a ledger says.

    A batch or a group has a file or a bucket at least. hook is told each step; tests make it fail.
    """
    ledger = Ledger(spark, path)
    stage, out = f"{path}-buckets", f"{path}-sorted"
    state = ledger.read()
    if state is None:
        if not session.owned(path):
            raise PermissionError(f"{path} isn't owned by this session")
        df = spark.read.parquet(path)
        sizes = files.data_files(spark, path)
        total = sum(s for _, s in sizes)
        state = {"schema": df.schema.json(), "batches": _batches(sizes, slack * total), "size": total, "buckets": buckets, "group": max(1, int(slack * buckets)), "dealt": 0, "freed": 0, "sorted": 0, "cleared": 0, "trace": []}
        ledger.write(state)
        hook("planned")
    schema = T.StructType.fromJson(json.loads(state["schema"]))
    columns, buckets = schema.names, state["buckets"]
    read = lambda *p: spark.read.schema(schema).parquet(*p)

    def held(step: str) -> None:
        state["trace"].append([step, sum(files.held_bytes(spark, p)[1] for p in (path, stage, out))])

    # Undone: what was written after the last entry.
    while state["dealt"] < len(state["batches"]):
        n = state["dealt"]
        if state["freed"] == n:
            session.delete(spark, f"{stage}/batch={n}")
            deal = lambda rows: rows.withColumn("bucket", uniform_id(F.col(key), buckets)).repartitionById(buckets, F.col("bucket")).write.partitionBy("bucket")
            _write_checked(read(*state["batches"][n]), deal, f"{stage}/batch={n}", columns, schema, lambda n=n: hook(f"dealt {n}"))
            held(f"dealt {n}")
            state["dealt"] = n + 1
            ledger.write(state)
            hook(f"entered {n}")
        _free(spark, state, ledger, hook)
    _free(spark, state, ledger, hook)

    groups = -(-buckets // state["group"])
    while state["sorted"] < groups:
        g = state["sorted"]
        if state["cleared"] == g:
            mine = range(g * state["group"], min(buckets, (g + 1) * state["group"]))
            session.delete(spark, f"{out}/group={g}")
            rows = _staged_rows(spark, schema, stage, mine)
            if rows is not None:
                settle = lambda rows, mine=mine: rows.repartitionById(len(mine), uniform_id(F.col(key), buckets) - mine[0]).sortWithinPartitions(key, tie).write
                _write_checked(rows, settle, f"{out}/group={g}", columns, schema, lambda g=g: hook(f"sorted {g}"))
            held(f"sorted {g}")
            state["sorted"] = g + 1
            ledger.write(state)
            hook(f"settled {g}")
        _clear(spark, state, ledger, stage, hook)
    _clear(spark, state, ledger, stage, hook)

    if not state.get("moved"):
        session.delete(spark, stage)
        if files.exists(spark, out):
            session.delete(spark, path)
            session.rename(spark, out, path)
        state["moved"] = True
        ledger.write(state)
        hook("moved")
    ledger.delete()
    back = spark.read.schema(T.StructType([*schema.fields, T.StructField("group", T.IntegerType())])).parquet(path)
    return InPlaceResult(path, back.select(*columns), [tuple(x) for x in state["trace"]], state["size"], len(state["batches"]) * buckets)


def _free(spark: SparkSession, state: dict, ledger: Ledger, hook) -> None:
    """The files of batches that are dealt and entered go."""
    while state["freed"] < state["dealt"]:
        for name in state["batches"][state["freed"]]:
            session.delete(spark, name)
        hook(f"freed {state['freed']}")
        state["freed"] += 1
        ledger.write(state)


def _clear(spark: SparkSession, state: dict, ledger: Ledger, stage: str, hook) -> None:
    """The staged files of groups that are sorted and entered go."""
    while state["cleared"] < state["sorted"]:
        g = state["cleared"]
        for b in range(g * state["group"], min(state["buckets"], (g + 1) * state["group"])):
            for n in range(len(state["batches"])):
                session.delete(spark, f"{stage}/batch={n}/bucket={b}")
        hook(f"cleared {g}")
        state["cleared"] = g + 1
        ledger.write(state)


def _staged_rows(spark: SparkSession, schema: T.StructType, stage: str, mine: range) -> DataFrame | None:
    there = files.matching(spark, f"{stage}/batch=*/bucket=*")
    paths = [p for p in there if int(p.rsplit("=", 1)[1]) in mine]
    return spark.read.schema(schema).parquet(*paths) if paths else None
