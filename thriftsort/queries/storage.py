"""Layouts, logs, space and sinks as queries."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from thriftsort import session
from thriftsort.catalog import register
from thriftsort.operators import steps
from thriftsort.queries.paper import M, SQL_KEYED, records
from thriftsort.queries.streams import events
from thriftsort.session import load
from thriftsort.sources import files

#: Files of the two inputs: many small transfers against few large ones.
LAYOUTS = (("buffered", 64), ("direct", 4))


@register("B15 D9", " UNION ALL ".join(f"SELECT '{name}' AS layout, CAST({n} AS BIGINT) AS files, count(*) AS rows FROM lineitem" for name, n in LAYOUTS))
def file_layout(spark, d):
    """The same rows in many files and in few."""
    out = None
    for name, n in LAYOUTS:
        path = session.fresh_path(spark, name)
        load(spark, d, "lineitem").repartition(n).write.parquet(path)
        one = files.file_layout_report(spark, path).select(F.lit(name).alias("layout"), "files", "rows")
        out = one if out is None else out.unionByName(one)
    return out


@register(
    "B12 C19 E9",
    "SELECT CAST(o_orderkey % 7 AS INT) AS stage, count(*) AS tasks, CAST(sum(o_custkey) AS BIGINT) AS run_ms, CAST(max(o_custkey) AS BIGINT) AS longest_ms, CAST(sum(o_custkey % 11) AS BIGINT) AS gc_ms, CAST(sum(o_custkey % 13) AS BIGINT) AS spilled, CAST(sum(o_orderkey + 1) AS BIGINT) AS shuffle_read, CAST(sum(2 * o_orderkey) AS BIGINT) AS shuffle_written, CAST(max(o_orderkey) AS BIGINT) AS peak_memory FROM orders WHERE o_orderkey % 5 <> 0 GROUP BY 1",
)
def event_log_stages(spark, d):
    """The log reader on lines in the form of an event log, made from orders (not a run's log)."""
    c = F.col
    zero = F.lit(0).cast("long")
    metrics = F.struct(
        c("o_custkey").alias("Executor Run Time"), zero.alias("Executor CPU Time"), c("o_orderkey").alias("Peak Execution Memory"), zero.alias("Memory Bytes Spilled"),
        (c("o_custkey") % 13).alias("Disk Bytes Spilled"), (c("o_custkey") % 11).alias("JVM GC Time"),
        F.struct(c("o_orderkey").alias("Remote Bytes Read"), F.lit(1).cast("long").alias("Local Bytes Read")).alias("Shuffle Read Metrics"),
        F.struct((2 * c("o_orderkey")).alias("Shuffle Bytes Written")).alias("Shuffle Write Metrics"),
    )
    kind = F.when(c("o_orderkey") % 5 == 0, "SparkListenerTaskStart").otherwise("SparkListenerTaskEnd")
    lines = load(spark, d, "orders").select(F.to_json(F.struct(kind.alias("Event"), (c("o_orderkey") % 7).cast("int").alias("Stage ID"), metrics.alias("Task Metrics"))).alias("value"))
    path = session.fresh_path(spark, "log")
    lines.write.text(path)
    return files.event_log_metrics(spark, path)


@register("A20 A10f", "SELECT * FROM (VALUES ('input', 4::BIGINT, 0::BIGINT, true), ('output', 4, 4, false)) t(what, files_before, files_after, freed)")
def reclaim_space(spark, d):
    """A made input goes after its output is committed; the output's files stay."""
    source, target = (session.fresh_path(spark, x) for x in ("input", "output"))
    data = lambda p: len(spark.read.parquet(p).inputFiles())
    load(spark, d, "orders").repartition(4).write.parquet(source)
    spark.read.parquet(source).repartition(4).write.parquet(target)
    before = data(source), data(target)
    freed = files.reclaim(spark, source)
    left = files.held_bytes(spark, source)[0], data(target)
    return spark.createDataFrame([("input", before[0], left[0], freed > 0), ("output", before[1], left[1], False)], "what string, files_before long, files_after long, freed boolean")


@register("E21", f"WITH {SQL_KEYED}, p AS (SELECT *, pos // {M} AS run, substr(key, 1, 4) AS prefix FROM keyed) SELECT a.run, a.rid AS earlier, b.rid AS later FROM p a JOIN p b ON a.run = b.run AND a.prefix = b.prefix AND a.pos < b.pos AND a.key > b.key")
def join_self_inversions(spark, d):
    """Pairs inside a run that two bytes leave in the wrong order."""
    p = records(spark, d).withColumn("run", steps.run_of(F.col("pos"), M)).withColumn("prefix", F.substring("key", 1, 4))
    a, b = p.alias("a"), p.alias("b")
    on = (F.col("a.run") == F.col("b.run")) & (F.col("a.prefix") == F.col("b.prefix")) & (F.col("a.pos") < F.col("b.pos")) & (F.col("a.key") > F.col("b.key"))
    return a.join(b, on).select("a.run", F.col("a.rid").alias("earlier"), F.col("b.rid").alias("later"))


@register("E8", "SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
def stream_memory_sink(spark, d):
    """A small aggregate (a row for each of few types) in the in-memory sink."""
    name = f"sink_{uuid.uuid4().hex}"
    counts = events(spark, d).groupBy("event_type").agg(F.count("*").alias("n"))
    counts.writeStream.format("memory").queryName(name).outputMode("complete").option("checkpointLocation", session.fresh_path(spark, "sink")).trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)


@register("E8", "SELECT count(*) AS n FROM orders")
def noop_sink(spark, d):
    """Rows that a sort hands to a sink that keeps none, counted on their way."""
    from pyspark.sql import Observation

    seen = Observation()
    records(spark, d).orderBy("key", "rid").observe(seen, F.count("*").alias("n")).write.format("noop").mode("overwrite").save()
    return spark.createDataFrame([(seen.get["n"],)], "n long")
