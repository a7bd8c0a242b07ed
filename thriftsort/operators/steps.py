"""The inner steps of the two-pass merge sort as relations.

All start from ``records(rid, key, pos)`` with a total order (key, rid) and 0-based
arrival positions. Windows are partitioned by run; orders over all blocks are ranges with
offsets, and neighbours in such an order meet in a join on their ranks.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from thriftsort.functions.keys import digit
from thriftsort.operators.partitioning import global_rank, running, uniform_rank

ALL_BEFORE = (Window.unboundedPreceding, -1)


def rank0(*order: str, by: tuple[str, ...] = ()) -> Column:
    return (F.row_number().over(Window.partitionBy(*by).orderBy(*order)) - 1).cast("long")


def run_of(pos: Column, run: int, ramp: bool = False) -> Column:
    """The run of a position; with a ramp the first run's place is cut at a third."""
    plain = F.floor(pos / run).cast("long")
    if not ramp:
        return plain
    return F.when(pos < run // 3, F.lit(0)).otherwise(plain + 1).cast("long")


def form_runs(records: DataFrame, run: int, ramp: bool = False) -> DataFrame:
    """(run, slot, rid, key, pos): each run sorted."""
    if run <= 0:
        raise ValueError("a run needs a positive size")
    cut = records.withColumn("run", run_of(F.col("pos"), run, ramp))
    return cut.withColumn("slot", rank0("key", "rid", by=("run",))).select("run", "slot", "rid", "key", "pos")


def blocks_of(runs: DataFrame, block: int) -> DataFrame:
    """(run, blk, head, last, n, head_rid)."""
    return runs.groupBy("run", F.floor(F.col("slot") / block).cast("long").alias("blk")).agg(
        F.min("key").alias("head"), F.max("key").alias("last"), F.count("*").alias("n"), F.min_by("rid", F.struct("key", "rid")).alias("head_rid")
    )


#: Ranges that orders over all blocks are cut into.
RANGES = 8


def fetch_order(blocks: DataFrame, ranges: int = RANGES) -> DataFrame:
    """Adds fetch_no: the order in which a merge needs the blocks. One row a block."""
    return global_rank(blocks, ["head", "head_rid"], ranges, "fetch_no")


def emitted(fetch: DataFrame, records: DataFrame, parts: int) -> DataFrame:
    """Adds emitted: how many records precede each block's head, by one join on global ranks."""
    ranks = uniform_rank(records.select("rid", "key"), parts, "emitted").select(F.col("rid").alias("head_rid"), "emitted")
    return fetch.join(ranks, "head_rid")


def fetched(fetch: DataFrame, ranges: int = RANGES) -> DataFrame:
    """Adds upto: records of all blocks fetched up to each one."""
    return running(fetch, ["fetch_no"], "n", ranges, "upto")


def buffered(fetch: DataFrame, ahead: int) -> DataFrame:
    """Adds buffered: records in memory at each fetch if blocks are read `ahead` early."""
    all_ = fetched(fetch)
    later = all_.select((F.col("fetch_no") - ahead).alias("fetch_no"), F.col("upto").alias("__read"))
    total = fetch.agg(F.sum("n").alias("__total"))
    out = all_.join(later, "fetch_no", "left").crossJoin(F.broadcast(total))
    return out.withColumn("buffered", F.coalesce("__read", "__total") - F.col("emitted")).select(*fetch.columns, "buffered")


def merge_batches(fetch: DataFrame, group: int, total: int, block: int) -> DataFrame:
    """(batch, emitted_now, efficient): what may leave after each group of fetched blocks."""
    heads = fetch.where(F.col("fetch_no") % group == 0).select((F.col("fetch_no") / group).cast("long").alias("batch"), "emitted")
    nxt = heads.select((F.col("batch") - 1).alias("batch"), F.col("emitted").alias("__next"))
    now = F.coalesce("__next", F.lit(total)) - F.col("emitted")
    return heads.join(nxt, "batch", "left").select("batch", now.cast("long").alias("emitted_now")).withColumn("efficient", F.col("emitted_now") >= block)


def dry_blocks(fetch: DataFrame, runs: DataFrame, block: int, ahead: int, least: int) -> DataFrame:
    """(fetch_no, run, blk, left, joined): of each block that isn't its run's first, how many records the run's block before it
    still holds when this one is read `ahead` fetches early, and whether these are so few (under least) that the merger joins both."""
    at = F.greatest(F.col("fetch_no") - ahead, F.lit(0))
    later = fetch.where("blk > 0").select("fetch_no", "run", "blk", at.alias("__at"))
    bound = later.join(fetch.select(F.col("fetch_no").alias("__at"), F.col("head").alias("bound")), "__at")
    own = runs.select("run", (F.floor(F.col("slot") / block) + 1).cast("long").alias("blk"), "key")
    left = own.join(bound, ["run", "blk"]).groupBy("fetch_no", "run", "blk").agg(F.count_if(F.col("key") >= F.col("bound")).alias("left"))
    return left.withColumn("joined", F.col("left") < least)


def round_robin(fetch: DataFrame) -> DataFrame:
    """Adds late: by how many fetches the order run by run, block by block misses need."""
    return global_rank(fetch, ["blk", "run"], RANGES, "rr").withColumn("late", F.greatest(F.lit(0), F.col("rr") - F.col("fetch_no")).cast("long"))


def split_points(runs: DataFrame, ranks: DataFrame, total: int, parts: int) -> DataFrame:
    """(slice, run, cut): how many of each run's records go before each output slice."""
    # A record lies before slice s if its rank is below floor(total * s / parts): it is
    # counted once, at the first such s, and summed over slices.
    first = F.ceil((F.col("pos_out") + 1) * parts / F.lit(total)).cast("long")
    per = runs.join(ranks, "rid").select("run", first.alias("slice")).groupBy("run", "slice").agg(F.count("*").alias("n"))
    return per.withColumn("cut", F.sum("n").over(Window.partitionBy("run").orderBy("slice"))).select("slice", "run", "cut")


# ---------------------------------------------------------------- radix


def radix_pass(df: DataFrame, d: int, by: str = "run") -> DataFrame:
    """One stable counting pass on key byte d: cur is replaced by the new position.

    The exclusive sum of the run's histogram is a count over smaller digits. Both windows are
    met by one exchange by run, which a chain of passes shares.
    """
    with_digit = df.withColumn("__d", digit(F.col("key"), d))
    below = F.count(F.lit(1)).over(Window.partitionBy(by).orderBy("__d").rangeBetween(Window.unboundedPreceding, -1))
    place = F.row_number().over(Window.partitionBy(by, "__d").orderBy("cur")) - 1
    return with_digit.withColumn("cur", (below + place).cast("long")).select(*df.columns)


def radix_sort(df: DataFrame, digits: tuple[int, ...] = (2, 1, 0), by: str = "run") -> DataFrame:
    df = df.repartition(by)
    for d in digits:
        df = radix_pass(df, d, by)
    return df


def chunked_pass(df: DataFrame, d: int, chunk: int, by: str = "run") -> DataFrame:
    """The pass of parallel workers: offsets by (digit, chunk), counts of own records only."""
    tagged = df.withColumn("__d", digit(F.col("key"), d)).withColumn("__c", F.floor(F.col("cur") / chunk))
    hist = tagged.groupBy(by, "__d", "__c").agg(F.count("*").alias("__n"))
    base = F.coalesce(F.sum("__n").over(Window.partitionBy(by).orderBy("__d", "__c").rowsBetween(*ALL_BEFORE)), F.lit(0))
    place = F.row_number().over(Window.partitionBy(by, "__d", "__c").orderBy("cur")) - 1
    out = tagged.withColumn("__at", place).join(hist.select(by, "__d", "__c", base.alias("__base")), [by, "__d", "__c"])
    return out.withColumn("cur", (F.col("__base") + F.col("__at")).cast("long")).select(*df.columns)


def insertion_finish(df: DataFrame, prefix_hex: int, by: str = "run") -> DataFrame:
    """Adds final: positions after repair inside groups of equal prefixes."""
    group = F.substr(F.col("key"), F.lit(1), F.lit(prefix_hex))
    w = Window.partitionBy(by, "__p")
    out = df.withColumn("__p", group)
    out = out.withColumn("__base", F.min("cur").over(w)).withColumn("__in", F.row_number().over(w.orderBy("key", "rid")) - 1)
    return out.withColumn("final", (F.col("__base") + F.col("__in")).cast("long")).drop("__p", "__base", "__in")


def inversions(df: DataFrame, prefix_hex: int, by: str = "run") -> DataFrame:
    """(by, shifts): pairs of equal prefix in wrong order; an equi join on the prefix."""
    p = df.select(by, F.substr("key", F.lit(1), F.lit(prefix_hex)).alias("p"), "key", "rid", "cur")
    a, b = p.alias("a"), p.alias("b")
    wrong = (F.col("a.cur") < F.col("b.cur")) & ((F.col("a.key") > F.col("b.key")) | ((F.col("a.key") == F.col("b.key")) & (F.col("a.rid") > F.col("b.rid"))))
    return a.join(b, [by, "p"]).where(wrong).groupBy(by).agg(F.count("*").alias("shifts"))


# ---------------------------------------------------------------- in place


def ledger(fetch: DataFrame) -> DataFrame:
    """(fetch_no, run, blk, n, emitted, freed, overrun, live) from blocks with emitted."""
    out = fetched(fetch).withColumn("freed", (F.col("upto") - F.col("n")).cast("long")).drop("upto")
    return out.withColumn("overrun", F.greatest(F.lit(0), F.col("emitted") - F.col("freed")).cast("long"))


def reversed_slots(fetch: DataFrame) -> DataFrame:
    """Adds physical and left: a run's blocks lie in reverse, so the tail goes first."""
    nblk = F.count("*").over(Window.partitionBy("run"))
    return fetch.withColumn("physical", (nblk - 1 - F.col("blk")).cast("long")).withColumn("left", (nblk - 1 - F.col("blk")).cast("long"))


def extents(fetch: DataFrame) -> DataFrame:
    """(extents, blocks): pieces of an output that takes freed slots first-freed-first."""
    # A row for each run.
    base = fetch.groupBy("run").agg(F.count("*").alias("k")).withColumn("base", F.coalesce(F.sum("k").over(Window.orderBy("run").rowsBetween(*ALL_BEFORE)), F.lit(0)))
    addr = reversed_slots(fetch).join(F.broadcast(base.select("run", "base")), "run").select("fetch_no", (F.col("base") + F.col("physical")).alias("addr"))
    before = addr.select((F.col("fetch_no") + 1).alias("fetch_no"), (F.col("addr") + 1).alias("__next"))
    jump = (~F.col("addr").eqNullSafe(F.col("__next"))).cast("long")
    return addr.join(before, "fetch_no", "left").agg(F.sum(jump).alias("extents"), F.count("*").alias("blocks"))
