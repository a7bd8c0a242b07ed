"""Destinations of records: by arithmetic on uniform keys, or by sampled bounds."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from thriftsort.functions.keys import first32, prefix24


def uniform_id(key: Column, parts: int) -> Column:
    """Monotone in the key, so ids are ranges; no sample is needed."""
    return F.floor(prefix24(key) * parts / F.lit(1 << 24)).cast("int")


def sampled_bounds(df: DataFrame, parts: int, every: int = 16) -> DataFrame:
    """(bound, key, rid): cuts at equal ranks of a sample chosen by a hash of rid.

    Bounded: the sample ranks happen on 1/every of narrow rows, cut rows are parts - 1.
    """
    sample = df.where(F.pmod(first32(F.col("rid").cast("string")), F.lit(every)) == 0).select("key", "rid")
    ranked = global_rank(sample, ["key", "rid"], max(1, parts // 4))
    m = ranked.count()
    cuts = [s * m // parts for s in range(1, parts)]
    return ranked.where(F.col("pos_out").isin(cuts)).select("key", "rid", "pos_out")


def global_rank(df: DataFrame, keys: list, parts: int, name: str = "pos_out") -> DataFrame:
    """0-based rank by a total order, without a window over all rows: ranges, local
    positions, and offsets from one count per range. Ranges are materialised first, as a
    range sample may be drawn anew by a later job."""
    from thriftsort.session import staged

    cols = df.columns
    out = df.repartitionByRange(parts, *keys).sortWithinPartitions(*keys)
    pid = F.spark_partition_id()
    out = staged(out.select(*cols, pid.alias("__pid"), (F.monotonically_increasing_id() - F.shiftleft(pid.cast("long"), 33)).alias("__at")))
    return _with_offsets(out, out, cols, name)


def uniform_rank(df: DataFrame, parts: int, name: str = "pos_out", key: str = "key", tie: str = "rid") -> DataFrame:
    """The same for uniform keys: one exchange, no sample and no materialised stage."""
    cols = df.columns
    tagged = df.withColumn("__pid", uniform_id(F.col(key), parts))
    dealt = tagged.repartitionById(parts, F.col("__pid")).sortWithinPartitions(key, tie)
    at = F.monotonically_increasing_id() - F.shiftleft(F.spark_partition_id().cast("long"), 33)
    return _with_offsets(dealt.withColumn("__at", at), tagged, cols, name)


def _with_offsets(out: DataFrame, counted: DataFrame, cols: list[str], name: str) -> DataFrame:
    # A row per range: the only table that is ordered in one place.
    sizes = counted.groupBy("__pid").agg(F.count("*").alias("__n"))
    before = F.sum("__n").over(Window.orderBy("__pid").rowsBetween(Window.unboundedPreceding, -1))
    offsets = sizes.select("__pid", F.coalesce(before, F.lit(0)).alias("__before"))
    return out.join(F.broadcast(offsets), "__pid").select(*cols, (F.col("__at") + F.col("__before")).alias(name))


def two_level(df: DataFrame, parts: int, fan_out: int, key: str = "key") -> DataFrame:
    """Two exchanges of about the root of the parts each, for shuffle blocks that stay large.

    What the first one deals into coarse ranges is written; each file holds one coarse range, so a task
    of the second exchange sends to that range's parts only.
    """
    from thriftsort.session import staged

    fine = uniform_id(F.col(key), parts)
    coarse = F.floor(fine / F.lit(-(-parts // fan_out))).cast("int")
    return staged(df.repartitionById(fan_out, coarse)).repartitionById(parts, fine)


def running(df: DataFrame, keys: list, value: str, parts: int, name: str, rank: str | None = None) -> DataFrame:
    """Adds name, the sum of value over all rows up to this one in the order of keys (and the row's 0-based rank), range by range.

    A window over one range at a time and offsets from a row per range; no task sees all rows.
    """
    from thriftsort.session import staged

    cols = df.columns
    pid = F.spark_partition_id()
    out = staged(df.repartitionByRange(parts, *keys).sortWithinPartitions(*keys).select(*cols, pid.alias("__pid"), (F.monotonically_increasing_id() - F.shiftleft(pid.cast("long"), 33)).alias("__at")))
    here = F.sum(value).over(Window.partitionBy("__pid").orderBy("__at").rowsBetween(Window.unboundedPreceding, 0))
    upto = Window.orderBy("__pid").rowsBetween(Window.unboundedPreceding, -1)
    per = out.groupBy("__pid").agg(F.sum(value).alias("__sum"), F.count("*").alias("__n"))
    before = per.select("__pid", F.coalesce(F.sum("__sum").over(upto), F.lit(0)).alias("__before"), F.coalesce(F.sum("__n").over(upto), F.lit(0)).alias("__rows"))
    both = out.withColumn("__here", here).join(F.broadcast(before), "__pid")
    more = [(F.col("__at") + F.col("__rows")).alias(rank)] if rank else []
    return both.select(*cols, *more, (F.col("__here") + F.col("__before")).cast("long").alias(name))


def skew(sizes: DataFrame) -> DataFrame:
    return sizes.agg(F.min("n").alias("least"), F.max("n").alias("most"), F.round(F.max("n") / F.avg("n"), 6).alias("skew"))
