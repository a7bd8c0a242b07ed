"""Structured Streaming on the events table; the SQL is that of the final state."""

from __future__ import annotations

import functools
import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from thriftsort import session
from thriftsort.catalog import register
from thriftsort.functions import keys as K
from thriftsort.operators import partitioning as P
from thriftsort.operators import runs, steps
from thriftsort.session import load

_C = "CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS cents"


def events(spark, d, per_trigger: int = 1) -> DataFrame:
    """The events as a stream; ts as TIMESTAMP, which watermarks need."""
    schema = load(spark, d, "events").schema
    s = spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).option("pathGlobFilter", "events*.parquet").parquet(d)
    return s.withColumn("ts", F.col("ts").cast("timestamp"))


def drain(df: DataFrame, mode: str) -> DataFrame:
    """Runs the stream over what is there and returns the final state as a table.

    complete: the last state; append: all rows ever sent. Both are written tables; the
    checkpoint lies in the shared folder, so a restart goes on where it stopped.
    """
    spark = df.sparkSession
    path, ck = session.fresh_path(spark, "stream"), session.fresh_path(spark, "stream-checkpoint")

    def keep(batch: DataFrame, n: int) -> None:
        # Idempotent by batch number: a repeated batch overwrites its own folder.
        batch.write.mode("overwrite").parquet(f"{path}/batch={n}")

    df.writeStream.outputMode(mode).option("checkpointLocation", ck).trigger(availableNow=True).foreachBatch(keep).start().awaitTermination()
    out = spark.read.schema(df.schema).option("basePath", path).parquet(path).select(*df.columns)
    if mode == "complete":
        tagged = spark.read.option("basePath", path).parquet(path)
        last = tagged.agg(F.max("batch")).head()[0]
        out = tagged.where(F.col("batch") == last).drop("batch")
    return out


@register("S2", f"SELECT CAST(epoch(date_trunc('day', ts)) AS BIGINT) AS start, count(*) AS samples, {_C} FROM events GROUP BY 1")
def stream_energy_tumbling(spark, d):
    w = events(spark, d).groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("samples"), F.sum(K.cents(F.col("value"))).alias("cents"))
    return drain(w.select(F.unix_timestamp("w.start").alias("start"), "samples", "cents"), "complete")


@register("S3", f"SELECT CAST(epoch(s) AS BIGINT) AS start, count(*) AS samples, {_C} FROM (SELECT value, unnest([time_bucket(INTERVAL '30 minutes', ts), time_bucket(INTERVAL '30 minutes', ts) - INTERVAL '30 minutes', time_bucket(INTERVAL '30 minutes', ts) - INTERVAL '60 minutes', time_bucket(INTERVAL '30 minutes', ts) - INTERVAL '90 minutes']) AS s FROM events) GROUP BY 1")
def stream_energy_sliding(spark, d):
    w = events(spark, d).groupBy(F.window("ts", "2 hours", "30 minutes").alias("w")).agg(F.count("*").alias("samples"), F.sum(K.cents(F.col("value"))).alias("cents"))
    return drain(w.select(F.unix_timestamp("w.start").alias("start"), "samples", "cents"), "complete")


@register("S4", "WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL '30 minutes' THEN 0 ELSE 1 END AS new FROM events), i AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS s FROM g) SELECT user_id, CAST(floor(epoch(min(ts))) AS BIGINT) AS start, count(*) AS n FROM i GROUP BY user_id, s")
def stream_sessions(spark, d):
    w = events(spark, d).groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count("*").alias("n"))
    return drain(w.select("user_id", F.unix_timestamp("w.start").alias("start"), "n"), "complete")


@register("S5", "SELECT count(DISTINCT (user_id, event_type)) AS n FROM events")
def stream_dedup(spark, d):
    once = events(spark, d).withWatermark("ts", "365 days").dropDuplicatesWithinWatermark(["user_id", "event_type"])
    return drain(once.select("user_id", "event_type"), "append").agg(F.count("*").alias("n"))


@register("S9", "SELECT event_type, count(*) AS n, CAST(sum(CAST('0x' || substr(md5(CAST(event_id AS VARCHAR)), 1, 8) AS BIGINT)) AS DECIMAL(38,0)) AS checksum FROM events GROUP BY 1")
def stream_checksum(spark, d):
    s = events(spark, d).groupBy("event_type").agg(F.count("*").alias("n"), F.sum(K.first32(F.col("event_id").cast("string")).cast("decimal(28,0)")).cast("decimal(38,0)").alias("checksum"))
    return drain(s, "complete")


@register("S7", "SELECT event_type, c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY ALL")
def stream_static_join(spark, d):
    c = load(spark, d, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return drain(events(spark, d).join(c, "user_id").groupBy("event_type", "c_mktsegment").agg(F.count("*").alias("n")), "complete")


@register("S7", "SELECT count(*) AS pairs FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL '1 hour'")
def stream_stream_join(spark, d):
    a = events(spark, d).where("event_type = 'click'").withWatermark("ts", "1 hour").select(F.col("user_id").alias("u"), F.col("ts").alias("t0"))
    b = events(spark, d).where("event_type = 'purchase'").withWatermark("ts", "1 hour").select("user_id", F.col("ts").alias("t1"))
    j = a.join(b, F.expr("u = user_id AND t1 BETWEEN t0 AND t0 + INTERVAL 1 HOUR"))
    return drain(j.select("u", "t0", "t1"), "append").agg(F.count("*").alias("pairs"))


def in_batches(spark, d, cuts: list) -> DataFrame:
    """The events as a stream of several files, a micro-batch each: those that meet the first condition, then the second, and so on."""
    path = session.fresh_path(spark, "batches")
    rows = load(spark, d, "events")
    for k, cut in enumerate(cuts):
        # The source takes files by their time of change.
        rows.where(cut).coalesce(1).write.parquet(f"{path}/batch-{k}")
        time.sleep(0.02)
    s = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").option("pathGlobFilter", "*.parquet").parquet(path)
    return s.withColumn("ts", F.col("ts").cast("timestamp"))


#: Records of a run and runs that are merged into one.
RUN, FAN = 1000, 3


def _arrivals(spark, d) -> DataFrame:
    """Five micro-batches of whole runs, in order of arrival."""
    n = load(spark, d, "events").count()
    size = max(RUN, -(-n // (5 * RUN)) * RUN)
    cuts = [(F.col("event_id") >= k * size) & (F.col("event_id") < (k + 1) * size) for k in range(-(-n // size))]
    return in_batches(spark, d, cuts).select(F.col("event_id").alias("rid"), K.uniform_key(F.col("event_id")).alias("key"))


SQL_RUNS = f"SELECT event_id AS rid, substr(md5(CAST(event_id AS VARCHAR)), 1, 20) AS key, event_id // {RUN} AS run FROM events"


@register("S1", f"WITH r AS ({SQL_RUNS}) SELECT run, row_number() OVER (PARTITION BY run ORDER BY key, rid) - 1 AS slot, rid, key FROM r")
def stream_run_formation(spark, d):
    """Each micro-batch is cut into runs by arrival, and each run is written sorted, with its slots."""
    path, ck = session.fresh_path(spark, "runs"), session.fresh_path(spark, "runs-checkpoint")

    def form(batch: DataFrame, n: int) -> None:
        # A repeated batch writes the same folder anew.
        session.delete(spark, f"{path}/batch={n}")
        if not batch.isEmpty():
            runs.write_runs(batch.withColumn("run", steps.run_of(F.col("rid"), RUN)), f"{path}/batch={n}")

    _arrivals(spark, d).writeStream.option("checkpointLocation", ck).trigger(availableNow=True).foreachBatch(form).start().awaitTermination()
    return spark.read.schema("slot long, rid long, key string, batch int, run long").parquet(path).select("run", "slot", "rid", "key")


@register("S8", "SELECT event_id AS rid, substr(md5(CAST(event_id AS VARCHAR)), 1, 20) AS key, row_number() OVER (ORDER BY substr(md5(CAST(event_id AS VARCHAR)), 1, 20), event_id) - 1 AS pos_out FROM events")
def stream_compaction(spark, d):
    """A sorted table kept while records arrive: each micro-batch adds a sorted run, and as soon as FAN runs of a
    level are there, they are merged into one of the next, so a record is written once a level. The merge of what
    is left at the end gives the ranks."""
    top, ck = session.fresh_path(spark, "levels"), session.fresh_path(spark, "levels-checkpoint")
    levels: dict[int, list[str]] = {}

    def merged(paths: list[str]) -> DataFrame:
        # The place of a path is its run.
        parts = [spark.read.parquet(p).withColumn("run", F.lit(k).cast("long")) for k, p in enumerate(paths)]
        rows = functools.reduce(DataFrame.unionByName, parts)
        return runs.with_rank(session.staged(runs.merge(rows.select("run", "slot", "rid", "key"), 4)))

    def add(batch: DataFrame, n: int) -> None:
        name = f"{top}/batch-{n}"
        if name in sum(levels.values(), []) or batch.isEmpty():
            return
        session.delete(spark, name)
        P.uniform_rank(batch, 4, "slot").write.parquet(name)
        levels.setdefault(0, []).append(name)
        level = 0
        while len(levels.get(level, [])) >= FAN:
            into = f"{top}/level-{level + 1}-{n}"
            session.delete(spark, into)
            merged(levels[level]).select("rid", "key", F.col("pos_out").alias("slot")).write.parquet(into)
            for path in levels.pop(level):
                session.delete(spark, path)
            level += 1
            levels.setdefault(level, []).append(into)

    _arrivals(spark, d).writeStream.option("checkpointLocation", ck).trigger(availableNow=True).foreachBatch(add).start().awaitTermination()
    return merged([p for k in sorted(levels, reverse=True) for p in levels[k]]).select("rid", "key", "pos_out")


_LATE = """WITH e AS (SELECT date_trunc('day', ts) AS day, ts, event_id % 10 = 0 AS late, event_id < 9 * (count(*) OVER () // 10) AS early FROM events),
mark AS (SELECT max(ts) FILTER (NOT late AND early) - INTERVAL '1 day' AS first, max(ts) - INTERVAL '1 day' AS last FROM e),
w AS (SELECT day, count(*) AS delivered, count(*) FILTER (NOT late OR day + INTERVAL '1 day' > first) AS n FROM e, mark GROUP BY day)
SELECT CAST(epoch(day) AS BIGINT) AS start, n, delivered, delivered - n AS dropped FROM w, mark WHERE day + INTERVAL '1 day' <= last"""


@register("S6", _LATE)
def stream_late(spark, d):
    """A tenth of the rows comes after all others: windows that a day's watermark has closed by then drop them, and
    each closed window says how many rows it was sent, counted and dropped. A batch is held against the watermark
    of the batch before the last one, so the others come in two."""
    late, early = F.col("event_id") % 10 == 0, F.col("event_id") < 9 * (load(spark, d, "events").count() // 10)
    w = in_batches(spark, d, [~late & early, ~late & ~early, late]).withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n"))
    counted = drain(w.select(F.unix_timestamp("w.start").alias("start"), "n"), "append")
    sent = load(spark, d, "events").groupBy(F.unix_timestamp(F.window(F.col("ts").cast("timestamp"), "1 day").start).alias("start")).agg(F.count("*").alias("delivered"))
    return counted.join(sent, "start").select("start", "n", "delivered", (F.col("delivered") - F.col("n")).alias("dropped"))
