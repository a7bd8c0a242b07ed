"""Checks of an output: order, multiset, duplicates, and a digest of the sequence."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from thriftsort.functions.keys import first32


def checksum(text: Column) -> Column:
    """Order-independent; wide enough for any number of records."""
    return F.sum(first32(text).cast("decimal(38,0)")).cast("decimal(38,0)")


def descents(ranked: DataFrame, part: int = 4096) -> DataFrame:
    """Pairs of neighbours out of order; slices of ranks carry their first key over."""
    s = F.floor(F.col("pos_out") / part)
    inner = ranked.withColumn("s", s).withColumn("prev", F.lag("key").over(Window.partitionBy("s").orderBy("pos_out")))
    heads = ranked.where(F.col("pos_out") % part == 0).select(F.col("key").alias("k"), (F.col("pos_out") / part).cast("long").alias("s"))
    tails = ranked.where((F.col("pos_out") + 1) % part == 0).select(F.col("key").alias("t"), ((F.col("pos_out") + 1) / part).cast("long").alias("s"))
    inside = inner.agg(F.coalesce(F.sum((F.col("prev") > F.col("key")).cast("long")), F.lit(0)).alias("a"))
    across = heads.join(tails, "s").agg(F.coalesce(F.sum((F.col("t") > F.col("k")).cast("long")), F.lit(0)).alias("b"))
    return inside.crossJoin(across).select((F.col("a") + F.col("b")).alias("descents"))


def surplus_duplicates(df: DataFrame, *columns: str) -> DataFrame:
    return df.groupBy(*columns).agg(F.count("*").alias("n")).agg(F.coalesce(F.sum(F.col("n") - 1), F.lit(0)).cast("long").alias("duplicates"))


def ordered_digest(ranked: DataFrame, part: int) -> DataFrame:
    """md5 of the parts' md5s in order; a part holds `part` ranks, so tasks are bounded."""
    rows = ranked.groupBy(F.floor(F.col("pos_out") / part).alias("s")).agg(F.sort_array(F.collect_list(F.struct("pos_out", "key"))).alias("r"))
    digests = rows.select("s", F.md5(F.array_join(F.transform("r", lambda x: x["key"]), "\n")).alias("d"))
    return digests.agg(F.sort_array(F.collect_list(F.struct("s", "d"))).alias("r")).select(F.md5(F.array_join(F.transform("r", lambda x: x["d"]), "")).alias("digest"))
