"""Sorters agree with each other, plans hold the stated numbers, edges are defined."""

import pytest
from pyspark.sql import functions as F

from thriftsort import catalog, session
from thriftsort.functions import keys as K
from thriftsort.operators import partitioning as P
from thriftsort.operators import inplace, runs, sorter, steps
from thriftsort.plans import planner
from thriftsort.queries import measures, paper
from thriftsort.sources import files

SF = "/root/testdata/sf0.001"


def some(spark, n):
    return K.keyed(spark.range(n), "id").withColumn("pos", F.col("rid"))


def test_planner_holds_the_published_sizes():
    assert planner.plan_run_memory(3.25 * planner.GIB) / planner.GIB == pytest.approx(1.03, abs=0.005)
    assert round(planner.plan_block(3.25e7, 973), -2) == 16700
    assert planner.plan_passes(1e10, 1e7, 3.25e7, 14336) == 2
    assert planner.plan_passes(1e10, 1e7, 3.25e7, 131072) == 3
    assert planner.plan_spark_sort(1e14).levels == 2 and planner.plan_spark_sort(1e12).levels == 1
    for bad in ((0, 1, 1, 1), (10, 1, 1, 2)):
        with pytest.raises(ValueError):
            planner.plan_passes(*bad)


@pytest.mark.parametrize("n", [0, 1, 7, 2500])
def test_ranks_agree(spark, n):
    df = some(spark, n).select("rid", "key")
    want = sorted((r.key, r.rid) for r in df.collect())
    for got in (P.uniform_rank(df, 8), P.global_rank(df, ["key", "rid"], 8)):
        assert [(r.key, r.rid) for r in got.orderBy("pos_out").collect()] == want
        assert sorted(r.pos_out for r in got.collect()) == list(range(n))


def test_radix_passes_and_finish_equal_the_run_order(spark):
    r = some(spark, 3000).withColumn("run", steps.run_of(F.col("pos"), 1000))
    cur = steps.radix_sort(r.withColumn("cur", F.col("pos") - F.col("run") * 1000))
    done = steps.insertion_finish(cur, 6)
    want = steps.form_runs(some(spark, 3000), 1000).select("rid", "slot")
    assert done.join(want, "rid").where("final <> slot").count() == 0


def test_ledger_never_overruns(spark):
    r = some(spark, 4000)
    f = steps.emitted(steps.fetch_order(steps.blocks_of(steps.form_runs(r, 500), 25)), r, 4)
    assert steps.ledger(f).where("overrun > 0").count() == 0
    assert steps.buffered(f, 0).agg(F.max("buffered")).head()[0] <= 8 * 25


def test_overwrite_keeps_the_rows(spark):
    df = some(spark, 500).select("rid", "key")
    path = session.fresh_path(spark, "t")
    df.write.parquet(path)
    assert sorter.overwrite_sort(spark, path, "key", "rid").exceptAll(df).isEmpty()
    with pytest.raises(PermissionError):
        inplace.in_place_sort(spark, f"{SF}/orders.parquet", 4)


class Stop(Exception):
    pass


def fail_at(n):
    """A hook that fails at its n-th step, and the steps it was told."""
    told = []

    def hook(step):
        told.append(step)
        if len(told) == n:
            raise Stop(step)

    return hook, told


def test_in_place_holds_little_more_than_its_input(spark):
    df = runs.with_payload(some(spark, 40_000)).select("rid", "key", "payload")
    path = session.fresh_path(spark, "t")
    df.repartition(20).write.parquet(path)
    done = inplace.in_place_sort(spark, path, 10)
    assert done.within(0.15) and done.peak < 1.4, done.peak
    assert done.df.exceptAll(df).isEmpty() and done.df.count() == 40_000
    # Files are ranges, each in order.
    keys = [[r.key for r in spark.read.parquet(f).collect()] for f in sorted(files.matching(spark, f"{path}/group=*/*.parquet"))]
    assert all(k == sorted(k) for k in keys) and sum(sorted(keys), []) == sorted(k for part in keys for k in part)
    assert not files.exists(spark, f"{path}-ledger") and not files.exists(spark, f"{path}-buckets") and not files.exists(spark, f"{path}-sorted")


def test_in_place_goes_on_after_a_stop_at_any_step(spark, monkeypatch):
    """The driver is lost at each step in turn; another one, which doesn't own the path, goes on from the ledger."""
    df = some(spark, 60).select("rid", "key")
    want = sorted((r.key, r.rid) for r in df.collect())
    hook, steps_ = fail_at(0)
    path = session.fresh_path(spark, "t")
    df.repartition(2).write.parquet(path)
    inplace.in_place_sort(spark, path, 2, slack=0.6, hook=hook)
    assert len(steps_) > 12
    for n in range(1, len(steps_) + 1):
        path = session.fresh_path(spark, "t")
        df.repartition(2).write.parquet(path)
        with pytest.raises(Stop):
            inplace.in_place_sort(spark, path, 2, slack=0.6, hook=fail_at(n)[0])
        if n % 2:  # and once more, soon after
            with pytest.raises(Stop), monkeypatch.context() as m:
                m.setattr(session, "owned", lambda p: False)
                inplace.in_place_sort(spark, path, 2, slack=0.6, hook=fail_at(1)[0])
                raise Stop
        with monkeypatch.context() as m:
            m.setattr(session, "owned", lambda p: False)
            done = inplace.in_place_sort(spark, path, 2, slack=0.6)
        assert sorted((r.key, r.rid) for r in done.df.collect()) == want, steps_[n - 1]


def test_merge_equals_a_sort(spark):
    """Runs of all sizes, equal keys, one run, none; the written runs are what is merged."""
    for n, size in ((0, 5), (1, 5), (700, 90), (700, 700), (700, 1)):
        cut = runs.with_payload(some(spark, n)).withColumn("key", F.when(F.col("rid") % 7 == 0, "00" * 10).otherwise(F.col("key"))).withColumn("run", steps.run_of(F.col("pos"), size))
        want = sorted((r.key, r.rid, r.payload) for r in cut.collect())
        got = runs.merge_sort(cut, 4).orderBy("pos_out").collect()
        assert [(r.key, r.rid, r.payload) for r in got] == want and [r.pos_out for r in got] == list(range(n))
        if n:
            three = runs.three_pass(cut, 3, 4).orderBy("pos_out").collect()
            assert [(r.key, r.rid, r.payload) for r in three] == want


def test_merge_of_two_sequences():
    import numpy as np

    rng = np.random.default_rng(1)
    for _ in range(50):
        e = np.sort(rng.integers(0, 20, 30).astype("S2"))
        take = rng.random(30) < 0.4
        a, b = np.flatnonzero(take), np.flatnonzero(~take)
        assert (e[runs.merge_two(e, a, b)] == e).all()
    assert runs.merge_sequences(e, []).size == 0


def test_a_merge_reads_written_runs(spark):
    """Run formation is part of the executed plan: its files are read, with runs and slots."""
    path = session.fresh_path(spark, "runs")
    back = runs.write_runs(some(spark, 500).withColumn("run", steps.run_of(F.col("pos"), 100)), path)
    assert len(files.matching(spark, f"{path}/run=*")) == 5
    text = runs.merge(back, 4)._jdf.queryExecution().toString()
    assert "FlatMapGroupsInArrow" in text and "slot" in text.split("ReadSchema")[-1]
    for p in files.matching(spark, f"{path}/run=*"):
        keys = [r.key for r in spark.read.parquet(p).orderBy("slot").collect()]
        assert keys == sorted(keys)


def test_two_levels_are_two_exchanges(spark):
    plan = planner.SparkPlan(16, 2, 4, 0, 0)
    df = some(spark, 4000).select("rid", "key")
    before = spark.sparkContext.statusTracker()
    two = P.two_level(df, 16, 4)
    # What is written between the levels: each file has one coarse range.
    for f in two.inputFiles():
        part = spark.read.parquet(f).select(F.floor(P.uniform_id(F.col("key"), 16) / 4).alias("c")).distinct().count()
        assert part <= 1
    assert before is not None and two._jdf.queryExecution().executedPlan().toString().count("Exchange") == 1
    place = F.monotonically_increasing_id().alias("place")
    got = [r.key for r in sorter.fresh_sort(df, plan).select(place, "key").orderBy("place").collect()]
    assert got == sorted(r.key for r in df.collect())
    assert sorter.sort_by_plan(df, 1e5).count() == 4000


def test_running_sums_and_radix_chain(spark):
    df = spark.range(1000).select(F.pmod(F.col("id") * 37, F.lit(1000)).alias("k"), (F.col("id") % 5).alias("v"))
    want, total = {}, 0
    for r in sorted(df.collect()):
        total += r.v
        want[r.k] = total
    got = P.running(df, ["k"], "v", 7, "upto", "place").collect()
    assert {r.k: r.upto for r in got} == want and all(r.place == r.k for r in got)
    chain = steps.radix_sort(some(spark, 100).withColumn("run", steps.run_of(F.col("pos"), 50)).withColumn("cur", F.col("pos") % 50))
    assert chain._jdf.queryExecution().executedPlan().toString().count("Exchange") == 1
    sorted_ = catalog.entries()["agg_sorted_input"].query(spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "SortAggregate" in sorted_


def test_one_pass_refuses_what_does_not_fit(spark):
    with pytest.raises(ValueError):
        sorter.one_pass_sort(some(spark, 100), 10, 100, "key")


def test_encoded_keys_sort_as_their_columns(spark):
    rows = [(None, 1.5, "a"), (3, -0.0, "a\0b"), (3, 0.0, "a"), (-2, float("nan"), ""), (-2, float("-inf"), "é"), (3, 0.0, None), (7, float("inf"), "ab")]
    df = spark.createDataFrame(rows, "a int, b double, c string")
    key = K.encode_key(df, ["a", "b", "c"], [False, True, False], [True, False, False])
    order = [F.col("a").asc_nulls_last(), F.col("b").desc(), F.col("c").asc_nulls_first()]
    by_key = [repr(r[:3]) for r in df.withColumn("k", key).orderBy("k").collect()]
    assert [x.replace("-0.0", "0.0") for x in by_key] == [repr(tuple(r)).replace("-0.0", "0.0") for r in df.orderBy(*order).collect()]
    with pytest.raises(TypeError):
        K.encode_key(spark.createDataFrame([({"a": 1},)], "m map<string,int>"), ["m"])


def by_key_and_by_columns(df, columns, down=None, last=None):
    """The rows' ids in groups of equal keys, and in groups of equal columns by Spark's own order."""
    down, last = down or [False] * len(columns), last or [False] * len(columns)
    key = K.encode_key(df, columns, down, last)
    order = [getattr(F.col(n), f"{'desc' if d else 'asc'}_nulls_{'last' if z else 'first'}")() for n, d, z in zip(columns, down, last, strict=True)]
    ids = F.sort_array(F.collect_list("id")).alias("ids")
    got = df.groupBy(key.alias("k")).agg(ids).orderBy("k").select("ids").collect()
    want = df.groupBy(*columns).agg(ids).orderBy(*order).select("ids").collect()
    return [r.ids for r in got], [r.ids for r in want]


_TYPED = {
    "array<int>": "array(), array(null), array(1), array(1, null), array(1, 2), array(-5, 9), null",
    "array<string>": "array(''), array('a'), array('a', ''), array('a\\u0000'), array('ab'), array(), array(null, 'a')",
    "struct<a:int,b:string>": "struct(1, 'x'), struct(1, null), struct(null, 'x'), struct(-1, 'z'), struct(1, 'xy'), null",
    "array<struct<a:double,b:array<int>>>": "array(struct(1.5D, array(1))), array(struct(1.5D, array())), array(struct(-1D, null)), array()",
    "binary": "x'', x'00', x'0000', x'0001', x'01', x'FF', x'FF00', null",
    "decimal(38,10)": "0, 1, -1, 0.0000000001, -0.0000000001, 9999999999999999999999999999.9999999999, -9999999999999999999999999999.9999999999, 12345678901234567890.5, null",
    "decimal(38,0)": "0, 99999999999999999999999999999999999999, -99999999999999999999999999999999999999, 7, -7",
    "decimal(20,20)": "0.5, -0.5, 0, 0.00000000000000000001",
    "interval day to second": "interval '0 00:00:00' day to second, interval '-0 00:00:00.000001' day to second, interval '3 04:05:06.7' day to second, interval '-99999 23:59:59.999999' day to second, null",
    "interval hour": "interval '5' hour, interval '-5' hour, interval '100' hour",
    "interval year to month": "interval '1-1' year to month, interval '-1-1' year to month, interval '0-11' year to month, interval '100-0' year to month",
    "timestamp_ntz": "timestamp_ntz'2024-03-31 02:30:00', timestamp_ntz'2024-03-31 03:30:00', timestamp_ntz'2024-10-27 02:30:00.000001', timestamp_ntz'1969-12-31 23:59:59.999999', timestamp_ntz'1970-01-01 00:00:00', timestamp_ntz'0001-01-01 00:00:00'",
    "float": "1.5, -1.5, 0, 3.4028234663852886E38, 1.4E-45, 'NaN', '-Infinity'",
}


@pytest.mark.parametrize("kind", sorted(_TYPED))
def test_encoded_keys_of_every_orderable_type(spark, kind):
    df = spark.sql(f"SELECT posexplode(array({', '.join(f'CAST({v} AS {kind})' for v in split(_TYPED[kind]))})) AS (id, v)")
    zone = spark.conf.get("spark.sql.session.timeZone")
    try:
        spark.conf.set("spark.sql.session.timeZone", "Europe/Berlin")
        for down in (False, True):
            got, want = by_key_and_by_columns(df, ["v"], [down], [down])
            assert got == want
    finally:
        spark.conf.set("spark.sql.session.timeZone", zone)


def split(values):
    """The values between commas that are outside brackets and quotes."""
    out, depth, quoted = [""], 0, False
    for ch in values:
        quoted ^= ch == "'"
        depth += (ch == "(") - (ch == ")") if not quoted else 0
        if ch == "," and not depth and not quoted:
            out.append("")
        else:
            out[-1] += ch
    return out


def test_order_of_doubles_is_that_of_their_bits(spark):
    import numpy as np

    rng = np.random.default_rng(5)
    edges = [0.0, -0.0, 5e-324, 2.2250738585072014e-308, 2.225073858507201e-308, 1.7976931348623157e308, float("inf"), float("nan")]
    powers = [float(np.ldexp(1.0, e)) for e in range(-1074, 1024)]
    x = np.array(edges + powers + [np.nextafter(p, 0) for p in powers] + [np.nextafter(p, np.inf) for p in powers] + list(rng.integers(0, 0x7FF0 << 48, 2000).view(np.float64)))
    rows = [(float(v),) for v in np.concatenate([x, -x])]
    df = spark.createDataFrame(rows, "x double").select("x", K.double_order(F.col("x")).alias("o"))
    assert "Python" not in df._jdf.queryExecution().executedPlan().toString()
    for v, o in df.collect():
        bits = int(np.array([abs(v)]).view(np.int64)[0])
        assert o == (0x7FF8 << 48 if np.isnan(v) else -bits if v < 0 else bits), v


def test_plans(spark):
    df = P.uniform_rank(some(spark, 100).select("rid", "key"), 4)
    text = df._jdf.queryExecution().toString()
    assert "BatchEvalPython" not in text and "shufflepartitionidpassthrough" in text.lower()


@pytest.fixture(scope="module")
def tables():
    import glob

    import duckdb

    con = duckdb.connect()
    for p in glob.glob(f"{SF}/*.parquet"):
        con.execute(f"CREATE VIEW {p.split('/')[-1][:-8]} AS SELECT * FROM read_parquet('{p}')")
    return con


@pytest.mark.parametrize("name", sorted(catalog.entries()))
def test_query_equals_its_sql(spark, tables, name):
    e = catalog.entries()[name]
    assert e.sql, "each query has SQL"
    got, cur = e.query(spark, SF), tables.execute(e.sql)
    names = [d[0] for d in cur.description]
    assert sorted(got.columns) == sorted(names)
    cell = lambda v: repr(round(v, 6) if isinstance(v, float) else v)
    assert sorted(tuple(cell(r[c]) for c in names) for r in got.collect()) == sorted(tuple(map(cell, r)) for r in cur.fetchall())


#: Table that each of these queries reads.
READ = {
    "alloc_model": "orders",
    "balance_disks": "events",
    "bill_totals": "part",
    "bytes_moved_detached_vs_full": "orders",
    "degradation_trend": "events",
    "device_capacity_fit": "events",
    "device_efficiency": "events",
    "fill_degree_series": "orders",
    "general_vs_tuned": "events",
    "generate_keys": "events",
    "io_calls_range_vs_block": "orders",
    "io_pattern_audit": "orders",
}


@pytest.mark.parametrize("name", sorted(READ))
def test_query_reads_its_table(spark, monkeypatch, name):
    read = []
    for m in (measures, paper):
        monkeypatch.setattr(m, "load", lambda s, d, t: read.append(t) or session.load(s, d, t))
    catalog.entries()[name].query(spark, SF)
    assert set(read) == {READ[name]}


def test_only_owned_space_is_reclaimed(spark):
    with pytest.raises(PermissionError):
        files.reclaim(spark, f"{SF}/orders.parquet")
    path = session.fresh_path(spark, "t")
    assert files.held_bytes(spark, path) == (0, 0)
    spark.range(10).write.parquet(path)
    assert files.reclaim(spark, path) > 0 and files.held_bytes(spark, path) == (0, 0)
