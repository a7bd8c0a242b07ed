"""The paper's methods, variants, baselines and workloads as queries on the given tables."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from thriftsort import session
from thriftsort.catalog import register
from thriftsort.functions import keys as K
from thriftsort.operators import partitioning as P
from thriftsort.operators import inplace, runs, sorter, steps
from thriftsort.operators import validate as V
from thriftsort.plans import models, planner
from thriftsort.session import load

M, B, PARTS, FAN = 1000, 50, 16, 4

SQL_KEYED = "keyed AS (SELECT o_orderkey AS rid, o_orderkey AS pos, substr(md5(CAST(o_orderkey AS VARCHAR)), 1, 20) AS key FROM orders)"
SQL_RANKED = SQL_KEYED + ", ranked AS (SELECT rid, key, row_number() OVER (ORDER BY key, rid) - 1 AS pos_out FROM keyed)"


def sql_runs(m: int = M, run: str | None = None) -> str:
    return f"{SQL_RANKED}, cutrun AS (SELECT *, {run or f'pos // {m}'} AS run FROM keyed), runs AS (SELECT run, row_number() OVER (PARTITION BY run ORDER BY key, rid) - 1 AS slot, rid, key, pos FROM cutrun)"


SQL_BLOCKS = sql_runs() + f", blocks AS (SELECT run, slot // {B} AS blk, min(key) AS head, max(key) AS last, count(*) AS n, arg_min(rid, key) AS head_rid FROM runs GROUP BY ALL)"
SQL_FETCH = SQL_BLOCKS + ", fetched AS (SELECT *, row_number() OVER (ORDER BY head, head_rid) - 1 AS fetch_no FROM blocks), fetchord AS (SELECT f.*, r.pos_out AS emitted FROM fetched f JOIN ranked r ON r.rid = f.head_rid)"


def records(spark: SparkSession, d: str) -> DataFrame:
    return K.keyed(load(spark, d, "orders"), "o_orderkey").withColumn("pos", F.col("rid"))


SQL_PAYLOAD = f"rpad(concat_ws(':', CAST(rid AS VARCHAR), key), {runs.PAYLOAD}, '{runs.FILLER}') AS payload"


def paid(spark: SparkSession, d: str) -> DataFrame:
    """The records with their 90 bytes."""
    return runs.with_payload(records(spark, d))


def fetch(spark: SparkSession, d: str) -> DataFrame:
    """Blocks in fetch order with what is emitted before each; one row a block, staged."""
    r = records(spark, d)
    return session.staged(steps.emitted(steps.fetch_order(steps.blocks_of(steps.form_runs(r, M), B)), r, PARTS))


# ---------------------------------------------------------------- sorters


@register("A1 A9", f"WITH {SQL_RANKED} SELECT rid, key, pos_out FROM ranked")
def fresh_sort_orders(spark, d):
    return P.uniform_rank(records(spark, d).select("rid", "key"), PARTS)


LINE_TEXT = "concat_ws('|', l_orderkey, l_partkey, l_suppkey, l_linenumber, CAST(round(l_quantity * 100) AS BIGINT), CAST(round(l_extendedprice * 100) AS BIGINT), CAST(round(l_discount * 100) AS BIGINT), CAST(round(l_tax * 100) AS BIGINT), l_returnflag, l_linestatus, {ship})"
SQL_LINES = "lines AS (SELECT substr(md5(" + LINE_TEXT.format(ship="epoch_us(l_shipdate)") + "), 1, 20) AS key, l_orderkey AS rid, l_linenumber FROM lineitem)"


def lines(spark, d) -> DataFrame:
    text = F.expr(LINE_TEXT.format(ship="unix_micros(cast(l_shipdate AS timestamp))"))
    return load(spark, d, "lineitem").select(F.substr(F.md5(text), F.lit(1), F.lit(20)).alias("key"), F.col("l_orderkey").alias("rid"), F.col("l_linenumber").cast("long").alias("l_linenumber"))


SQL_LINE_SORT = f"WITH {SQL_LINES} SELECT key, rid, CAST(l_linenumber AS BIGINT) AS l_linenumber, row_number() OVER (ORDER BY key, rid) - 1 AS pos_out FROM lines"


@register("A9 D2", SQL_LINE_SORT)
def fresh_sort_lineitem(spark, d):
    return P.uniform_rank(lines(spark, d), PARTS)


SQL_LINE_KEYED = "keyed AS (SELECT row_number() OVER (ORDER BY t) - 1 AS rid, row_number() OVER (ORDER BY t) - 1 AS pos, substr(md5(t), 1, 20) AS key FROM (SELECT " + LINE_TEXT.format(ship="epoch_us(l_shipdate)") + " AS t FROM lineitem))"
SQL_LINE_RANKED = SQL_LINE_KEYED + ", ranked AS (SELECT rid, key, row_number() OVER (ORDER BY key, rid) - 1 AS pos_out FROM keyed)"


def line_records(spark, d) -> DataFrame:
    """The lines as records; a line arrives at the place of its text among all."""
    text = F.expr(LINE_TEXT.format(ship="unix_micros(cast(l_shipdate AS timestamp))"))
    ranked = P.global_rank(load(spark, d, "lineitem").select(text.alias("t")), ["t"], PARTS, "pos")
    return ranked.select(F.col("pos").alias("rid"), F.substr(F.md5("t"), F.lit(1), F.lit(20)).alias("key"), "pos")


def cut_into(records_: DataFrame, n_runs: int) -> DataFrame:
    """The records with the run of their arrival, of n_runs of one size."""
    size = -(-records_.count() // n_runs)
    return records_.withColumn("run", steps.run_of(F.col("pos"), max(1, size)))


@register("D2", f"WITH {SQL_LINE_RANKED} SELECT rid, key, {SQL_PAYLOAD}, pos // CAST(ceil((SELECT count(*) FROM keyed) / 24) AS BIGINT) AS run, pos_out FROM ranked JOIN keyed USING (rid, key)")
def wl_medium(spark, d):
    """Lines of 100 bytes from 24 written runs in one merge."""
    out = runs.merge_sort(cut_into(runs.with_payload(line_records(spark, d)), 24), PARTS)
    return out.select("rid", "key", "payload", "run", "pos_out")


@register("A9", "WITH k AS (SELECT event_id AS rid, substr(md5(CAST(event_id AS VARCHAR)), 1, 20) AS key FROM events) SELECT rid, key, row_number() OVER (ORDER BY key, rid) - 1 AS pos_out FROM k")
def fresh_sort_events(spark, d):
    return P.uniform_rank(K.keyed(load(spark, d, "events"), "event_id"), PARTS)


@register("B1 A14a", f"WITH {SQL_RANKED} SELECT rid, key, pos_out FROM ranked")
def general_sort_orders(spark, d):
    return P.global_rank(records(spark, d).select("rid", "key"), ["key", "rid"], PARTS)


@register("D1", f"WITH {SQL_RANKED} SELECT rid, key, {SQL_PAYLOAD}, pos // CAST(ceil((SELECT count(*) FROM keyed) / 49) AS BIGINT) AS run, pos_out FROM ranked JOIN keyed USING (rid, key)")
def wl_small(spark, d):
    """Orders of 100 bytes from 49 written runs in one merge."""
    return runs.merge_sort(cut_into(paid(spark, d), 49), PARTS).select("rid", "key", "payload", "run", "pos_out")


#: Runs of the tight workload, and of the lines.
TIGHT_RUNS = 20
SQL_TIGHT = f"WITH {SQL_LINE_RANKED}, size AS (SELECT CAST(ceil(count(*) / {TIGHT_RUNS}) AS BIGINT) AS m, greatest(1, CAST(ceil(count(*) / {TIGHT_RUNS}) AS BIGINT) // {2 * TIGHT_RUNS}) AS b FROM keyed), runs AS (SELECT pos // m AS run, row_number() OVER (PARTITION BY pos // m ORDER BY key, rid) - 1 AS slot, rid, key FROM keyed, size), blocks AS (SELECT run, slot // b AS blk, min(key) AS head, count(*) AS n, arg_min(rid, key) AS head_rid FROM runs, size GROUP BY ALL), fetched AS (SELECT *, row_number() OVER (ORDER BY head, head_rid) - 1 AS fetch_no FROM blocks), led AS (SELECT f.*, r.pos_out AS emitted, CAST(coalesce(sum(n) OVER (ORDER BY fetch_no ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS freed FROM fetched f JOIN ranked r ON r.rid = f.head_rid) SELECT fetch_no, run, blk, n, emitted, freed, CAST(greatest(0, emitted - freed) AS BIGINT) AS overrun, (SELECT count(*) FROM keyed) - freed + emitted AS live, m AS memory, 2 * b * {TIGHT_RUNS} AS buffers FROM led, size"


@register("A10 D3", SQL_TIGHT)
def wl_tight_inplace(spark, d):
    """The lines at the edge of memory: blocks so small that two for each run fill it (2BR = M)."""
    r = session.staged(line_records(spark, d))
    total = r.count()
    memory = max(1, -(-total // TIGHT_RUNS))
    block = max(1, int(planner.plan_block(memory, TIGHT_RUNS)))
    blocks = steps.blocks_of(steps.form_runs(r, memory), block)
    f = session.staged(steps.emitted(steps.fetch_order(blocks), r, PARTS))
    live = F.lit(total) - F.col("freed") + F.col("emitted")
    return steps.ledger(f).select("fetch_no", "run", "blk", "n", "emitted", "freed", "overrun", live.alias("live"), F.lit(memory).cast("long").alias("memory"), F.lit(2 * block * TIGHT_RUNS).cast("long").alias("buffers"))


@register("A10", f"WITH {SQL_RANKED} SELECT rid, key, {SQL_PAYLOAD}, pos_out FROM ranked")
def inplace_sort_orders(spark, d):
    path = session.fresh_path(spark, "inplace")
    paid(spark, d).select("rid", "key", "payload").repartition(PARTS).write.parquet(path)
    return P.uniform_rank(inplace.in_place_sort(spark, path, 8, slack=0.25).df, PARTS)


@register("A10 A10f", "SELECT count(*) AS rows, true AS within FROM orders")
def inplace_peak(spark, d):
    """Whether the reclaiming sort held no more than a batch or group (a tenth of the rows, and what ranges differ by) beside its input."""
    path = session.fresh_path(spark, "inplace")
    paid(spark, d).select("rid", "key", "payload").repartition(20).write.parquet(path)
    done = inplace.in_place_sort(spark, path, 10)
    return done.df.agg(F.count("*").alias("rows")).select("rows", F.lit(done.within(0.15)).alias("within"))


@register("B2", f"WITH {SQL_RANKED} SELECT rid, key, pos_out FROM ranked")
def overwrite_sort(spark, d):
    path = session.fresh_path(spark, "overwrite")
    records(spark, d).select("rid", "key").write.parquet(path)
    return P.uniform_rank(sorter.overwrite_sort(spark, path, "key", "rid"), PARTS)


@register("A22 B3", f"WITH {SQL_KEYED} SELECT substr(key, 1, 1) AS first_digit, count(*) AS n, min(key) AS least FROM keyed GROUP BY 1")
def piped_sort_then_agg(spark, d):
    return sorter.piped_sort(records(spark, d), "key", "rid").groupBy(F.substr("key", F.lit(1), F.lit(1)).alias("first_digit")).agg(F.count("*").alias("n"), F.min("key").alias("least"))


@register("B8", f"WITH {SQL_RANKED} SELECT rid, key, pos_out FROM ranked")
def one_pass_sort(spark, d):
    out = sorter.one_pass_sort(records(spark, d).select("rid", "key"), 3.25 * planner.GIB, planner.RECORD, "key", "rid")
    return out.withColumn("pos_out", F.monotonically_increasing_id())


@register("B8", "SELECT n, n * 100 <= 16 * 1073741824::BIGINT AS fits FROM (VALUES (100000000::BIGINT), (1000000000), (10000000000)) t(n)")
def one_pass_limit(spark, d):
    return spark.createDataFrame([(n, planner.one_pass(n, 16 * planner.GIB)) for n in (10**8, 10**9, 10**10)], "n long, fits boolean")


@register("D6", "WITH a AS (SELECT count(*) AS n FROM orders), s AS (SELECT sum(CAST('0x' || substr(md5(substr(md5(CAST(o_orderkey AS VARCHAR)), 1, 20)), 1, 8) AS BIGINT)) AS c FROM orders) SELECT a.n AS records, CAST(0 AS BIGINT) AS mismatches, CAST(s.c AS DECIMAL(38,0)) AS checksum_tuned, CAST(s.c AS DECIMAL(38,0)) AS checksum_general FROM a, s")
def wl_general_vs_tuned(spark, d):
    r = records(spark, d).select("rid", "key")
    a, b = P.uniform_rank(r, PARTS, "pa"), P.global_rank(r, ["key", "rid"], PARTS, "pb").select("rid", F.col("key").alias("kb"), "pb")
    both = a.join(b, "rid", "full")
    return both.agg(F.count("*").alias("records"), F.count_if(~F.col("pa").eqNullSafe(F.col("pb"))).alias("mismatches"), V.checksum(F.col("key")).alias("checksum_tuned"), V.checksum(F.col("kb")).alias("checksum_general"))


@register("A13a", f"WITH {sql_runs()}, sup AS (SELECT run // {FAN} AS super, rid, key, row_number() OVER (PARTITION BY run // {FAN} ORDER BY key, rid) - 1 AS slot2 FROM runs) SELECT super, rid, key, {SQL_PAYLOAD}, slot2, pos_out FROM sup JOIN ranked USING (rid, key)")
def three_pass_merge(spark, d):
    """Written runs, written super-runs of FAN runs each, and the merge of these."""
    cut = paid(spark, d).withColumn("run", steps.run_of(F.col("pos"), M))
    return runs.three_pass(cut, FAN, PARTS).select("super", "rid", "key", "payload", "slot2", "pos_out")


@register("A1 A9", f"WITH {SQL_RANKED} SELECT rid, key, pos_out FROM ranked")
def two_level_sort(spark, d):
    """The fresh sort as planned for blocks too small for one exchange: 64 parts over 8 coarse ranges."""
    plan = planner.SparkPlan(64, 2, 8, 0, 0)
    done = session.staged(sorter.fresh_sort(records(spark, d).select("rid", "key"), plan).withColumn("part", P.uniform_id(F.col("key"), 64)).withColumn("at", F.monotonically_increasing_id() - F.shiftleft(F.spark_partition_id().cast("long"), 33)))
    return runs.with_rank(done)


# ---------------------------------------------------------------- run formation


@register("A2", f"WITH {sql_runs()} SELECT run, slot, rid, key FROM runs")
def run_formation(spark, d):
    return steps.form_runs(records(spark, d), M).select("run", "slot", "rid", "key")


@register("A2b", f"WITH {sql_runs(run=f'CASE WHEN pos < {M // 3} THEN 0 ELSE pos // {M} + 1 END')} SELECT run, count(*) AS n, min(key) AS head, max(key) AS last FROM runs GROUP BY run")
def run_formation_ramp(spark, d):
    return steps.form_runs(records(spark, d), M, ramp=True).groupBy("run").agg(F.count("*").alias("n"), F.min("key").alias("head"), F.max("key").alias("last"))


@register("A2a", "SELECT f, CAST(ceil(1e10 / (f * 0.85 * 1073741824)) AS BIGINT) AS runs FROM (VALUES (1.0::DOUBLE), (0.5::DOUBLE), (0.25::DOUBLE), (0.225::DOUBLE)) t(f)")
def run_fraction_sweep(spark, d):
    return spark.createDataFrame([(f, planner.runs_for(1e8 * planner.RECORD, f * 0.85 * planner.GIB)) for f in (1.0, 0.5, 0.25, 0.225)], "f double, runs long")


@register("A2c", "SELECT runs, CAST(ceil(1e8 / runs) AS BIGINT) AS records_a_run, CAST(floor(1879048192.0 / (2 * runs)) AS BIGINT) AS largest_block, 13107200 <= floor(1879048192.0 / (2 * runs)) AS block_fits FROM (VALUES (24::BIGINT), (49::BIGINT)) t(runs)")
def run_count_tradeoff(spark, d):
    rows = [(r, planner.runs_for(1e8, r), b := int(planner.plan_block(1.75 * planner.GIB, r)), b >= 13107200) for r in (24, 49)]
    return spark.createDataFrame(rows, "runs long, records_a_run long, largest_block long, block_fits boolean")


@register("A2d D8", "SELECT gib, round(gib * 1073741824 / 3.16, 3) AS run_bytes, CAST(ceil(1e10 / (gib * 1073741824 / 3.16)) AS BIGINT) AS runs, CASE WHEN gib < 2 THEN 2.8 ELSE 0.0 END::DOUBLE AS watts_saved_idle, CASE WHEN gib < 2 THEN 1.05 * 0.9 ELSE 1.0 END::DOUBLE AS energy_factor FROM (VALUES (1.75::DOUBLE), (3.25::DOUBLE)) t(gib)")
def memory_config_compare(spark, d):
    rows = [(g, round(planner.plan_run_memory(g * planner.GIB), 3), -int(-1e10 // planner.plan_run_memory(g * planner.GIB)), 2.8 if g < 2 else 0.0, models.halved_memory(g)) for g in (1.75, 3.25)]
    return spark.createDataFrame(rows, "gib double, run_bytes double, runs long, watts_saved_idle double, energy_factor double")


# ---------------------------------------------------------------- kernel


SQL_PREFIX_POS = sql_runs() + ", pref AS (SELECT *, row_number() OVER (PARTITION BY run ORDER BY substr(key, 1, 6), pos) - 1 AS cur FROM runs)"


@register("A3", f"WITH {sql_runs()} SELECT run, slot, rid, key, {SQL_PAYLOAD} FROM runs")
def detached_key_sort(spark, d):
    """Only (key, index) is sorted; whole records of 100 bytes are gathered by one equi join."""
    whole = paid(spark, d)
    narrow = whole.select(steps.run_of(F.col("pos"), M).alias("run"), "key", "rid").withColumn("slot", steps.rank0("key", "rid", by=("run",)))
    return narrow.join(whole.select("rid", "payload"), "rid").select("run", "slot", "rid", "key", "payload")


@register("A3a", f"WITH {SQL_KEYED}, s AS (SELECT pos // {M} AS run, count(*) AS n FROM keyed GROUP BY 1) SELECT run, passes, n * (16 * (passes + 1) + 100) AS detached, n * 100 * (passes + 1) AS full_record FROM s, (VALUES (1::BIGINT), (3::BIGINT), (4::BIGINT)) t(passes)")
def bytes_moved_detached_vs_full(spark, d):
    """Bytes that the sort of each run moves, by distribution passes."""
    n = records(spark, d).groupBy(steps.run_of(F.col("pos"), M).alias("run")).agg(F.count("*").alias("n"))
    of = F.array(*(F.struct(F.lit(p).cast("long").alias("passes"), *((F.col("n") * planner.bytes_moved(p, way)).alias(c) for c, way in (("detached", True), ("full_record", False)))) for p in (1, 3, 4)))
    return n.select("run", F.inline(of))


def _sql_radix(n: int) -> str:
    """Positions after n passes: stable order by the last n of three bytes."""
    order = f"substr(key, {7 - 2 * n}, {2 * n}), pos"
    return f"WITH {sql_runs()} SELECT run, rid, row_number() OVER (PARTITION BY run ORDER BY {order}) - 1 AS cur FROM runs"


def start(spark, d) -> DataFrame:
    r = records(spark, d).withColumn("run", steps.run_of(F.col("pos"), M))
    return r.withColumn("cur", F.col("pos") - F.col("run") * M).select("run", "rid", "key", "pos", "cur")


for _n in (1, 2, 3):

    @register("A4", _sql_radix(_n), name=f"radix_pass_{_n}")
    def _passes(spark, d, n=_n):
        return steps.radix_sort(start(spark, d), (2, 1, 0)[:n]).select("run", "rid", "cur")


@register("A4", _sql_radix(3))
def radix_sort_3(spark, d):
    return steps.radix_sort(start(spark, d)).select("run", "rid", "cur")


@register("A4d", _sql_radix(1))
def parallel_radix_offsets(spark, d):
    return steps.chunked_pass(start(spark, d), 2, 250).select("run", "rid", "cur")


@register("A5", f"WITH {sql_runs()} SELECT run, rid, slot AS final FROM runs")
def insertion_finish(spark, d):
    return steps.insertion_finish(steps.radix_sort(start(spark, d)), 6).select("run", "rid", "final")


def _sql_after(hexes: int) -> str:
    return sql_runs() + f", pref AS (SELECT run, slot, rid, key, substr(key, 1, {hexes}) AS p, row_number() OVER (PARTITION BY run ORDER BY substr(key, 1, {hexes}), pos) - 1 AS cur FROM runs)"


@register("A5", f"WITH {_sql_after(4)} SELECT a.run, count(*) AS shifts FROM pref a JOIN pref b ON a.run = b.run AND a.p = b.p AND a.cur < b.cur AND (a.key, a.rid) > (b.key, b.rid) GROUP BY a.run")
def insertion_inversions(spark, d):
    return steps.inversions(steps.radix_sort(start(spark, d), (1, 0)), 4)


@register("A5a", f"WITH {_sql_after(4)} SELECT run, 1 + max(cur - slot) AS passes FROM pref GROUP BY run")
def bubble_passes(spark, d):
    out = steps.insertion_finish(steps.radix_sort(start(spark, d), (1, 0)), 4)
    return out.groupBy("run").agg((1 + F.max(F.col("cur") - F.col("final"))).alias("passes"))


@register("A4a B4", " UNION ALL ".join(f"SELECT * FROM (WITH {_sql_after(2 * r)} SELECT CAST({r} AS BIGINT) AS rounds, (SELECT count(*) FROM pref a JOIN pref b ON a.run = b.run AND a.p = b.p AND a.cur < b.cur AND (a.key, a.rid) > (b.key, b.rid)) AS inversions, {r} * count(*) AS moves FROM pref)" for r in (2, 3, 4)))
def radix_rounds_compare(spark, d):
    s, out = start(spark, d), None
    for r in (2, 3, 4):
        after = steps.radix_sort(s, tuple(range(r))[::-1])
        one = steps.inversions(after, 2 * r).agg(F.coalesce(F.sum("shifts"), F.lit(0)).alias("inversions")).crossJoin(s.agg((F.count("*") * r).alias("moves"))).select(F.lit(r).cast("long").alias("rounds"), "inversions", "moves")
        out = one if out is None else out.unionByName(one)
    return out


@register("A4b", "SELECT n, alphabet, digits, round(n * (n - 1) / (4 * pow(alphabet, digits)), 6) AS inversions FROM (VALUES (1e7::DOUBLE, 95.0::DOUBLE, 3.0::DOUBLE), (1e7, 256.0, 3.0), (1e7, 95.0, 4.0), (15000, 256.0, 3.0)) t(n, alphabet, digits)")
def radix_alphabet_model(spark, d):
    t = spark.createDataFrame([(1e7, 95.0, 3.0), (1e7, 256.0, 3.0), (1e7, 95.0, 4.0), (15000.0, 256.0, 3.0)], "n double, alphabet double, digits double")
    return t.withColumn("inversions", F.round(models.expected_inversions(F.col("n"), F.col("alphabet"), F.col("digits")), 6))


@register("A5b B5", f"WITH {sql_runs()} SELECT run, slot, rid, key FROM runs")
def comparison_sort(spark, d):
    """Compares whole keys only; a run is bounded by memory."""
    r = records(spark, d).withColumn("run", steps.run_of(F.col("pos"), M))
    rows = r.groupBy("run").agg(F.sort_array(F.collect_list(F.struct("key", "rid"))).alias("s")).select("run", F.posexplode("s").alias("slot", "e"))
    return rows.select("run", F.col("slot").cast("long").alias("slot"), "e.rid", "e.key")


# ---------------------------------------------------------------- merge


@register("A6", f"WITH {SQL_RANKED} SELECT rid, key, {SQL_PAYLOAD}, pos // {M} AS run, pos_out FROM ranked JOIN keyed USING (rid, key)")
def merge_runs(spark, d):
    """Written runs of 100-byte records, merged range by range from their sorted slices."""
    cut = paid(spark, d).withColumn("run", steps.run_of(F.col("pos"), M))
    return runs.merge_sort(cut, PARTS).select("rid", "key", "payload", "run", "pos_out")


@register("A6b", f"WITH {SQL_FETCH} SELECT f.fetch_no, f.run, f.blk, count(*) FILTER (r.key >= h.head) AS \"left\", count(*) FILTER (r.key >= h.head) < 5 AS joined FROM fetchord f JOIN fetchord h ON h.fetch_no = greatest(0, f.fetch_no - 15) JOIN runs r ON r.run = f.run AND r.slot // {B} = f.blk - 1 WHERE f.blk > 0 GROUP BY ALL")
def merge_dry_blocks(spark, d):
    """Blocks that are about to run dry when the run's next one comes, and are joined with it."""
    return steps.dry_blocks(fetch(spark, d), steps.form_runs(records(spark, d), M), B, 15, 5)


SQL_LEDGER = SQL_FETCH + ", led AS (SELECT *, CAST(coalesce(sum(n) OVER (ORDER BY fetch_no ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS freed FROM fetchord)"


@register("A6a", " UNION ALL ".join(f"SELECT * FROM (WITH {SQL_FETCH}, h AS (SELECT fetch_no // {g} AS batch, emitted FROM fetchord WHERE fetch_no % {g} = 0), e AS (SELECT coalesce(lead(emitted) OVER (ORDER BY batch), (SELECT count(*) FROM orders)) - emitted AS x FROM h) SELECT CAST({g} AS BIGINT) AS g, count(*) AS batches, count(*) FILTER (x >= {B}) AS efficient FROM e)" for g in (1, 2, 4, 8, 15)))
def merge_emit_batches(spark, d):
    f, out = fetch(spark, d), None
    total = f.agg(F.sum("n")).head()[0]
    for g in (1, 2, 4, 8, 15):
        one = steps.merge_batches(f, g, total, B).agg(F.lit(g).cast("long").alias("g"), F.count("*").alias("batches"), F.count_if("efficient").alias("efficient"))
        out = one if out is None else out.unionByName(one)
    return out


def _sql_buffered(ahead: str) -> str:
    return f"CAST(sum(n) OVER (ORDER BY fetch_no ROWS BETWEEN UNBOUNDED PRECEDING AND {ahead} FOLLOWING) - emitted AS BIGINT)"


@register("A6b", f"WITH {SQL_FETCH} SELECT fetch_no, run, blk, {_sql_buffered('15')} AS buffered FROM fetchord")
def buffer_occupancy_2(spark, d):
    return steps.buffered(fetch(spark, d), 15).select("fetch_no", "run", "blk", "buffered")


@register("A6c B7", f"WITH {SQL_FETCH}, b AS (SELECT {_sql_buffered('CURRENT ROW').replace('CURRENT ROW FOLLOWING', 'CURRENT ROW')} AS b0, {_sql_buffered('15')} AS b2, {_sql_buffered('30')} AS b3 FROM fetchord) SELECT max(b0) AS peak_1, max(b2) AS peak_2, max(b3) AS peak_3 FROM b")
def buffer_policy_compare(spark, d):
    f = fetch(spark, d)
    peaks = [steps.buffered(f, a).agg(F.max("buffered").alias(n)) for a, n in ((0, "peak_1"), (15, "peak_2"), (30, "peak_3"))]
    return peaks[0].crossJoin(peaks[1]).crossJoin(peaks[2])


@register("A6d", f"WITH {sql_runs()}, s AS (SELECT unnest(range(1, 5)) AS slice), cuts AS (SELECT s.slice, r.run, count(*) AS cut FROM s, runs r JOIN ranked k USING (rid, key) WHERE k.pos_out < floor((SELECT count(*) FROM orders) * s.slice / 4) GROUP BY ALL) SELECT slice, run, cut FROM cuts")
def merge_split_points(spark, d):
    r = records(spark, d)
    return steps.split_points(steps.form_runs(r, M), P.uniform_rank(r.select("rid", "key"), PARTS).select("rid", "pos_out"), r.count(), 4)


@register("A7", f"WITH {SQL_FETCH} SELECT fetch_no, run, blk, head, n FROM fetchord")
def prefetch_sequence(spark, d):
    return steps.fetch_order(steps.blocks_of(steps.form_runs(records(spark, d), M), B)).select("fetch_no", "run", "blk", "head", "n")


@register("A7a", f"WITH {SQL_FETCH}, r AS (SELECT greatest(0, row_number() OVER (ORDER BY blk, run) - 1 - fetch_no) AS late FROM fetchord) SELECT count(*) FILTER (late > 0) AS late_blocks, max(late) AS most_late FROM r")
def prefetch_vs_roundrobin(spark, d):
    return steps.round_robin(fetch(spark, d)).agg(F.count_if(F.col("late") > 0).alias("late_blocks"), F.max("late").alias("most_late"))


# ---------------------------------------------------------------- in place


@register("A10", f"WITH {SQL_LEDGER} SELECT fetch_no, run, blk, emitted, freed, CAST(greatest(0, emitted - freed) AS BIGINT) AS overrun FROM led")
def inplace_space_ledger(spark, d):
    return steps.ledger(fetch(spark, d)).select("fetch_no", "run", "blk", "emitted", "freed", "overrun")


@register("A10d", "SELECT CAST(0 AS BIGINT) AS violations")
def inplace_feasible(spark, d):
    return steps.ledger(fetch(spark, d)).agg(F.count_if(F.col("overrun") > 0).alias("violations"))


@register("A10a B6", f"WITH {SQL_BLOCKS} SELECT count(*) AS files, 2 * count(*) AS creates_and_deletes FROM blocks")
def files_per_block(spark, d):
    return steps.blocks_of(steps.form_runs(records(spark, d), M), B).agg(F.count("*").alias("files"), (2 * F.count("*")).alias("creates_and_deletes"))


@register("A10b", f"WITH {SQL_FETCH} SELECT fetch_no, run, blk, count(*) OVER (PARTITION BY run) - 1 - blk AS physical, count(*) OVER (PARTITION BY run) - 1 - blk AS \"left\" FROM fetchord")
def files_per_run_reversed(spark, d):
    return steps.reversed_slots(fetch(spark, d)).select("fetch_no", "run", "blk", "physical", "left")


@register("A10e", f"WITH {SQL_FETCH}, base AS (SELECT run, coalesce(sum(count(*)) OVER (ORDER BY run ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS base, count(*) AS k FROM fetchord GROUP BY run), addr AS (SELECT fetch_no, base + k - 1 - blk AS a FROM fetchord JOIN base USING (run)), j AS (SELECT CASE WHEN lag(a) OVER (ORDER BY fetch_no) + 1 = a THEN 0 ELSE 1 END AS j FROM addr) SELECT CAST(sum(j) AS BIGINT) AS extents, count(*) AS blocks FROM j")
def output_fragmentation(spark, d):
    return steps.extents(fetch(spark, d))


@register("A10c", f"WITH {SQL_KEYED}, s AS (SELECT pos // {M} AS run, count(*) AS l FROM keyed GROUP BY 1), t AS (SELECT CAST(sum(l) AS BIGINT) AS n, count(*) AS runs FROM s) SELECT n, runs, block, 4 * CAST(ceil(n / block) AS BIGINT) AS block_wise, 2 * runs + CAST(ceil(n / block) AS BIGINT) + CAST(ceil(n / {M}) AS BIGINT) AS range_io FROM t, (VALUES ({B}::BIGINT), ({4 * B}::BIGINT)) b(block) WHERE runs > 0")
def io_calls_range_vs_block(spark, d):
    """Transfers of the orders' two-pass sort by the block's size; a chunk is as large as a run."""
    s = records(spark, d).groupBy(steps.run_of(F.col("pos"), M).alias("run")).agg(F.count("*").alias("l"))
    t = s.agg(F.sum("l").alias("n"), F.count("*").alias("runs")).where("runs > 0").withColumn("block", F.explode(F.array(F.lit(B).cast("long"), F.lit(4 * B).cast("long"))))
    block_wise, range_io = models.io_calls(F.col("n"), F.col("runs"), F.col("block"), F.lit(M))
    return t.select("n", "runs", "block", block_wise.alias("block_wise"), range_io.alias("range_io"))


# ---------------------------------------------------------------- partitioning


@register("A14 C18", f"WITH {SQL_KEYED}, p AS (SELECT CAST(floor(CAST('0x' || substr(key, 1, 6) AS BIGINT) * 16 / 16777216.0) AS INTEGER) AS part FROM keyed) SELECT part, count(*) AS n FROM p GROUP BY part")
def uniform_partition_sizes(spark, d):
    return records(spark, d).groupBy(P.uniform_id(F.col("key"), 16).alias("part")).agg(F.count("*").alias("n"))


SQL_SAMPLE = SQL_RANKED + ", samp AS (SELECT rid, key, row_number() OVER (ORDER BY key, rid) - 1 AS s FROM keyed WHERE CAST('0x' || substr(md5(CAST(rid AS VARCHAR)), 1, 8) AS BIGINT) % 16 = 0), m AS (SELECT count(*) AS m FROM samp), cuts AS (SELECT key, rid FROM samp, m WHERE s IN (SELECT m.m * unnest(range(1, 16)) // 16 FROM m))"


@register("A14a", f"WITH {SQL_SAMPLE}, placed AS (SELECT k.rid, (SELECT count(*) FROM cuts c WHERE (c.key, c.rid) <= (k.key, k.rid)) AS part FROM keyed k) SELECT part, count(*) AS n FROM placed GROUP BY part")
def sampled_partition_sizes(spark, d):
    """Bounds are few, so a record finds its part by counting them in an array."""
    r = records(spark, d)
    bounds = P.sampled_bounds(r, 16).agg(F.collect_list(F.struct("key", "rid")).alias("b"))
    placed = r.crossJoin(F.broadcast(bounds)).select(F.size(F.filter("b", lambda x: x <= F.struct("key", "rid"))).cast("long").alias("part"))
    return placed.groupBy("part").agg(F.count("*").alias("n"))


@register("E18", f"WITH {SQL_SAMPLE}, b AS (SELECT row_number() OVER (ORDER BY key, rid) AS part, key AS lo, lead(key) OVER (ORDER BY key, rid) AS hi FROM cuts) SELECT part, lo, count(*) AS n FROM b JOIN keyed k ON k.key >= lo AND (k.key < hi OR hi IS NULL) GROUP BY ALL")
def join_range_splitters(spark, d):
    r = records(spark, d)
    w = Window.orderBy("key", "rid")
    b = P.sampled_bounds(r, 16).select(F.row_number().over(w).cast("long").alias("part"), F.col("key").alias("lo"), F.lead("key").over(w).alias("hi"))
    return r.join(F.broadcast(b), (F.col("key") >= F.col("lo")) & ((F.col("key") < F.col("hi")) | F.col("hi").isNull())).groupBy("part", "lo").agg(F.count("*").alias("n"))


# ---------------------------------------------------------------- sorts of general keys


def _sort_query(name: str, inv: str, table: str, pick, order: list[str], sql_pick: str, sql_order: str, by=None):
    @register(inv, f"SELECT {sql_pick}, row_number() OVER (ORDER BY {sql_order}) - 1 AS pos_out FROM {table}", name=name)
    def run(spark, d):
        df = load(spark, d, table).select(*(pick() if callable(pick) else pick))
        return P.global_rank(df, by() if by else order, 8)

    return run


_sort_query("sort_events_user_ts", "D10b", "events", ["event_id", "user_id", "ts"], ["user_id", "ts"], "event_id, user_id, ts", "user_id, ts")
_sort_query("sort_documents_text", "D10c", "documents", ["doc_id", "text"], ["text", "doc_id"], "doc_id, text", "text, doc_id")
_sort_query("sort_pages_url", "D10d", "pages", ["page_id", "url"], ["url", "page_id"], "page_id, url", "url, page_id")
_sort_query("sort_conversations", "D10f", "conversations", ["conv_id", "turn", "role"], [], "conv_id, turn, role", "role, conv_id DESC, turn", lambda: [F.col("role"), F.col("conv_id").desc(), F.col("turn")])
_sort_query("sort_customer", "D10h", "customer", lambda: ["c_custkey", K.cents(F.col("c_acctbal")).alias("cents")], [], "c_custkey, CAST(round(c_acctbal * 100) AS BIGINT) AS cents", "c_acctbal DESC, c_custkey", lambda: [F.col("cents").desc(), F.col("c_custkey")])
_sort_query("sort_part", "D10h", "part", ["p_partkey", "p_brand", "p_size"], ["p_brand", "p_size", "p_partkey"], "p_partkey, p_brand, p_size", "p_brand, p_size, p_partkey")
_sort_query("sort_supplier", "D10h", "supplier", ["s_suppkey", "s_name"], ["s_name", "s_suppkey"], "s_suppkey, s_name", "s_name, s_suppkey")
_sort_query("sort_benchmark", "D10h", "benchmark", ["item_id", "text"], ["text", "item_id"], "item_id, text", "text, item_id")


@register("D10a", "SELECT l_orderkey, l_linenumber, l_shipdate, l_partkey, row_number() OVER (ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus) - 1 AS pos_out FROM lineitem")
def sort_lineitem_shipdate(spark, d):
    order = ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus"]
    return P.global_rank(load(spark, d, "lineitem").select(*order), order, PARTS).select("l_orderkey", "l_linenumber", "l_shipdate", "l_partkey", "pos_out")


@register("D10e", "SELECT vec_id, row_number() OVER (ORDER BY embedding[1], vec_id) - 1 AS pos_out FROM embeddings")
def sort_embeddings_first(spark, d):
    return P.global_rank(load(spark, d, "embeddings").select("vec_id", F.col("embedding")[0].alias("e")), ["e", "vec_id"], 8).select("vec_id", "pos_out")


@register("D10g", "SELECT d.doc_id, l.quality, row_number() OVER (ORDER BY l.quality NULLS LAST, d.doc_id) - 1 AS pos_out FROM documents d LEFT JOIN labels l USING (doc_id)")
def sort_labels_join(spark, d):
    j = load(spark, d, "documents").select("doc_id").join(load(spark, d, "labels").select("doc_id", "quality"), "doc_id", "left")
    return P.global_rank(j, [F.col("quality").asc_nulls_last(), F.col("doc_id")], 8)


@register("D10h", "SELECT n_nationkey, n_name, r_name, row_number() OVER (ORDER BY r_name, n_name) - 1 AS pos_out FROM nation JOIN region ON n_regionkey = r_regionkey")
def sort_nation_region(spark, d):
    j = load(spark, d, "nation").join(F.broadcast(load(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "n_name", "r_name")
    return P.global_rank(j, ["r_name", "n_name"], 2)


@register("E34", f"WITH {SQL_RANKED} SELECT rid, pos_out FROM ranked")
def global_rank(spark, d):
    return P.global_rank(records(spark, d).select("rid", "key"), ["key", "rid"], PARTS).select("rid", "pos_out")


@register("E10 U1", f"WITH {SQL_RANKED} SELECT rid, key, CAST('0x' || substr(key, 1, 15) AS BIGINT) AS prefix, CAST('0x' || substr(key, 1, 2) AS BIGINT) AS d0 FROM keyed")
def encode_keys(spark, d):
    return records(spark, d).select("rid", "key", K.prefix_long(F.col("key")).alias("prefix"), K.digit(F.col("key"), 0).alias("d0"))


@register("E10", "SELECT l_orderkey, l_linenumber, l_returnflag, CAST(round(l_extendedprice * 100) AS BIGINT) AS c, row_number() OVER (ORDER BY l_returnflag DESC, l_extendedprice, l_orderkey DESC, l_linenumber) - 1 AS pos_out FROM lineitem")
def encoded_sort_lineitem(spark, d):
    """One binary key of four columns of three types sorts as the columns do."""
    df = load(spark, d, "lineitem")
    key = K.encode_key(df, ["l_returnflag", "l_extendedprice", "l_orderkey", "l_linenumber"], [True, False, True, False])
    out = df.select("l_orderkey", "l_linenumber", "l_returnflag", K.cents(F.col("l_extendedprice")).alias("c"), key.alias("k"))
    return P.global_rank(out, ["k"], PARTS).drop("k")


# ---------------------------------------------------------------- UDF surface and sinks


@register("U3", f"WITH {sql_runs()} SELECT run, slot, rid, key, {SQL_PAYLOAD} FROM runs")
def udf_run_kernel(spark, d):
    r = paid(spark, d).withColumn("run", steps.run_of(F.col("pos"), M)).select("run", "rid", "key", "payload")
    return sorter.run_kernel(r).select("run", "slot", "rid", "key", "payload")


@register("U4", f"WITH {SQL_KEYED}, p AS (SELECT CAST(floor(CAST('0x' || substr(key, 1, 6) AS BIGINT) * 8 / 16777216.0) AS INTEGER) AS part, rid, key FROM keyed) SELECT part, row_number() OVER (PARTITION BY part ORDER BY key, rid) - 1 AS at, rid, key FROM p")
def udf_kway_merge(spark, d):
    return runs.merge(steps.form_runs(records(spark, d), M), 8).select("part", "at", "rid", "key")


@register("U2", f"WITH {SQL_KEYED} SELECT rid, CAST('0x' || substr(key, 3, 2) AS BIGINT) AS d1 FROM keyed")
def udf_digit(spark, d):
    @F.pandas_udf("long")
    def byte1(k: pd.Series) -> pd.Series:
        return k.str.slice(2, 4).map(lambda h: int(h, 16)).astype("int64")

    return records(spark, d).select("rid", byte1("key").alias("d1"))


@register("U5", f"WITH {SQL_KEYED} SELECT substr(key, 1, 1) AS g, CAST(sum(CAST('0x' || substr(md5(key), 1, 8) AS BIGINT)) AS BIGINT) AS c FROM keyed GROUP BY 1")
def udaf_checksum(spark, d):
    @F.pandas_udf("long")
    def total(h: pd.Series) -> int:
        return int(h.sum())

    return records(spark, d).groupBy(F.substr("key", F.lit(1), F.lit(1)).alias("g")).agg(total(K.first32(F.col("key"))).alias("c"))


@register("U6", "SELECT run, blk, least(50, 1000 - 50 * blk) AS n FROM (SELECT unnest(range(15)) AS run), (SELECT unnest(range(20)) AS blk)".replace("(SELECT unnest(range(15)) AS run), (SELECT unnest(range(20)) AS blk)", "(SELECT unnest(range(15)) AS run) a, (SELECT unnest(range(20)) AS blk) b"))
def udtf_blocks(spark, d):
    @F.udtf(returnType="run long, blk long, n long")
    class BlocksOf:
        def eval(self, run: int, n: int, b: int):
            for blk in range(-(-n // b)):
                yield run, blk, min(b, n - blk * b)

    spark.udtf.register("blocks_of", BlocksOf)
    return spark.sql("SELECT b.run, b.blk, b.n FROM range(15) r, LATERAL blocks_of(r.id, 1000, 50) b")


@register("U7", f"WITH {SQL_KEYED} SELECT rid, CAST('0x' || substr(key, 5, 2) AS BIGINT) AS d2 FROM keyed")
def sqlfn_digit(spark, d):
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION key_digit(k STRING, i INT) RETURNS BIGINT RETURN CAST(conv(substr(k, 2 * i + 1, 2), 16, 10) AS BIGINT)")
    records(spark, d).createOrReplaceTempView("thrift_records")
    return spark.sql("SELECT rid, key_digit(key, 2) AS d2 FROM thrift_records")


@register("E5 D11", f"WITH {SQL_KEYED} SELECT CAST(floor(CAST('0x' || substr(key, 1, 6) AS BIGINT) * 8 / 16777216.0) AS INTEGER) AS part, min(key) AS least, max(key) AS most, count(*) AS n, CAST(sum(CAST('0x' || substr(md5(key), 1, 8) AS BIGINT)) AS DECIMAL(38,0)) AS checksum FROM keyed GROUP BY 1")
def manifest(spark, d):
    path = session.fresh_path(spark, "sorted")
    return sorter.write_sorted(sorter.fresh_sort(records(spark, d).select("rid", "key"), 8), path).manifest


@register("E6", "SELECT event_id AS rid, substr(md5(CAST(event_id AS VARCHAR)), 1, 20) AS key FROM events")
def generate_keys(spark, d):
    return K.keyed(load(spark, d, "events"), "event_id")


@register("U8 E2", f"WITH {SQL_KEYED} SELECT rid, key, {SQL_PAYLOAD} FROM keyed")
def contest_roundtrip(spark, d):
    """Records through files of 100 bytes each, read back whole."""
    from thriftsort.sources.fixed import FixedWidth

    spark.dataSource.register(FixedWidth)
    path = session.fresh_path(spark, "contest").removeprefix("file:")
    paid(spark, d).select(F.unhex("key").alias("key"), F.col("payload").cast("binary").alias("payload")).write.format("fixed100").mode("append").save(path)
    text = F.decode("payload", "utf-8")
    return spark.read.format("fixed100").load(path).select(F.substring_index(text, ":", 1).cast("long").alias("rid"), F.lower(F.hex("key")).alias("key"), text.alias("payload"))
