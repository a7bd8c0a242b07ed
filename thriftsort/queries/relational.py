"""Operators around the sort: scans, joins, aggregates, windows, sets and functions."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from thriftsort import session
from thriftsort.catalog import register
from thriftsort.functions.keys import cents, digit, uniform_key
from thriftsort.queries.paper import SQL_KEYED, records
from thriftsort.plans import models
from thriftsort.session import load



def c(name: str):
    return F.col(name)


def n_rows():
    return F.count("*").alias("n")


CP = "CAST(round(o_totalprice * 100) AS BIGINT)"
CE = "CAST(round(l_extendedprice * 100) AS BIGINT)"


def q(inv: str, sql: str | None):
    return register(inv, sql)


@q("E1", "SELECT l_returnflag, count(*) AS n FROM lineitem GROUP BY 1")
def scan_projection(spark, d):
    return load(spark, d, "lineitem").groupBy("l_returnflag").agg(n_rows())


@q("E11", f"WITH {SQL_KEYED} SELECT rid, key FROM keyed WHERE key BETWEEN '40' AND '41'")
def key_range_scan(spark, d):
    return records(spark, d).where(c("key").between("40", "41")).select("rid", "key")


@q("E12", "SELECT l_orderkey, l_linenumber, l_partkey FROM lineitem WHERE l_quantity < 10 AND l_discount >= 0.05 AND l_returnflag IN ('A', 'R')")
def filter_compound(spark, d):
    return load(spark, d, "lineitem").where((c("l_quantity") < 10) & (c("l_discount") >= 0.05) & c("l_returnflag").isin("A", "R")).select("l_orderkey", "l_linenumber", "l_partkey")


@q("E12", "SELECT p_partkey, p_name FROM part WHERE p_name LIKE '%1%' AND regexp_matches(p_name, '[0-9]$')")
def filter_like(spark, d):
    return load(spark, d, "part").where(c("p_name").like("%1%") & c("p_name").rlike("[0-9]$")).select("p_partkey", "p_name")


@q("E12", "SELECT CASE WHEN o_totalprice > 300000 THEN 'high' WHEN o_totalprice > 100000 THEN 'mid' ELSE 'low' END AS band, count(*) AS n FROM orders GROUP BY 1")
def case_bucket(spark, d):
    band = F.when(c("o_totalprice") > 300000, "high").when(c("o_totalprice") > 100000, "mid").otherwise("low")
    return load(spark, d, "orders").groupBy(band.alias("band")).agg(n_rows())


@q("E13", f"WITH {SQL_KEYED} SELECT rid FROM keyed WHERE CAST('0x' || substr(key, 1, 8) AS BIGINT) % 16 = 0")
def hash_sample(spark, d):
    return records(spark, d).where(F.pmod(F.conv(F.substr("key", F.lit(1), F.lit(8)), 16, 10).cast("long"), F.lit(16)) == 0).select("rid")


# ---------------------------------------------------------------- joins


@q("E14", f"SELECT o_orderpriority, CAST(sum({CE}) AS BIGINT) AS cents FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def join_merge_orders_lineitem(spark, d):
    o, li = load(spark, d, "orders").select("o_orderkey", "o_orderpriority"), load(spark, d, "lineitem").select("l_orderkey", cents(c("l_extendedprice")).alias("x"))
    return o.hint("merge").join(li, c("o_orderkey") == c("l_orderkey")).groupBy("o_orderpriority").agg(F.sum("x").alias("cents"))


@q("E4", f"SELECT o_orderpriority, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def bucketed_sorted_join(spark, d):
    """Both sides are bucketed and sorted tables, so the join needs no exchange."""
    for t, k in (("orders", "o_orderkey"), ("lineitem", "l_orderkey")):
        path = session.fresh_path(spark, f"bucketed-{t}")
        spark.sql(f"DROP TABLE IF EXISTS thrift_{t}")
        load(spark, d, t).write.bucketBy(8, k).sortBy(k).option("path", path).saveAsTable(f"thrift_{t}")
    o, li = spark.table("thrift_orders"), spark.table("thrift_lineitem")
    return o.join(li, c("o_orderkey") == c("l_orderkey")).groupBy("o_orderpriority").agg(n_rows())


@q("E15", "SELECT n_name, count(*) AS n FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY 1")
def join_broadcast_nation(spark, d):
    return load(spark, d, "supplier").join(F.broadcast(load(spark, d, "nation")), c("s_nationkey") == c("n_nationkey")).groupBy("n_name").agg(n_rows())


@q("E16", f"SELECT p_brand, CAST(sum({CE}) AS BIGINT) AS cents FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")
def join_hash_part(spark, d):
    li = load(spark, d, "lineitem").select("l_partkey", cents(c("l_extendedprice")).alias("x"))
    return li.join(load(spark, d, "part").select("p_partkey", "p_brand").hint("shuffle_hash"), c("l_partkey") == c("p_partkey")).groupBy("p_brand").agg(F.sum("x").alias("cents"))


_NEEDS = [("small", 200.0, 300.0), ("medium", 900.0, 500.0), ("large", 1500.0, 300.0)]


@q("E17", f"SELECT need, dev FROM {models.values_sql(_NEEDS, 'need string, gb double, mib double').replace(' t(', ' n(')} JOIN {models.values_sql(models.DEVICES, models.DEVICE_COLUMNS).replace(' t(', ' d(')} ON 4 * cap_gb >= gb AND 4 * read_mib >= mib")
def join_theta_devices(spark, d):
    """Which arrays of four devices hold and feed which needs: inequalities only, so a nested loop over literals."""
    needs = spark.createDataFrame(_NEEDS, "need string, gb double, mib double")
    return needs.join(F.broadcast(models.devices(spark)), (4 * c("cap_gb") >= c("gb")) & (4 * c("read_mib") >= c("mib"))).select("need", "dev")


@q("E19", "SELECT p.event_id, k.event_id AS click_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'click') k ON p.user_id = k.user_id AND p.ts >= k.ts")
def join_asof_events(spark, d):
    """One sort per user: the last click before each purchase is carried along."""
    e = load(spark, d, "events").where(c("event_type").isin("click", "purchase")).select("event_id", "user_id", "ts", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts").rowsBetween(Window.unboundedPreceding, 0)
    out = e.withColumn("click_id", F.last(F.when(c("event_type") == "click", c("event_id")), ignorenulls=True).over(w))
    return out.where("event_type = 'purchase'").select("event_id", "click_id")


@q("E20", "SELECT count(*) AS pairs FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id <> b.event_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL '1 hour'")
def join_interval_events(spark, d):
    """Equi join on (user, hour): the partner lies in the same hour or the next."""
    e = load(spark, d, "events").select("event_id", "user_id", F.unix_micros(c("ts").cast("timestamp")).alias("us"))
    hour = 3_600_000_000
    a = e.withColumn("h", F.explode(F.array(F.floor(c("us") / hour), F.floor(c("us") / hour) + 1))).alias("a")
    b = e.withColumn("h", F.floor(c("us") / hour)).alias("b")
    j = a.join(b, (c("a.user_id") == c("b.user_id")) & (c("a.h") == c("b.h")) & (c("a.event_id") != c("b.event_id")) & c("b.us").between(c("a.us"), c("a.us") + hour))
    return j.agg(F.count("*").alias("pairs"))


@q("E21", "SELECT d.doc_id, l.quality FROM documents d LEFT JOIN labels l USING (doc_id)")
def join_left_labels(spark, d):
    return load(spark, d, "documents").select("doc_id").join(load(spark, d, "labels").select("doc_id", "quality"), "doc_id", "left")


@q("E21", "SELECT count(*) FILTER (c_custkey IS NULL) AS only_orders, count(*) FILTER (o_custkey IS NULL) AS only_customers, count(*) AS n FROM customer FULL JOIN (SELECT DISTINCT o_custkey FROM orders) ON c_custkey = o_custkey")
def join_full(spark, d):
    o = load(spark, d, "orders").select("o_custkey").distinct()
    j = load(spark, d, "customer").select("c_custkey").join(o, c("c_custkey") == c("o_custkey"), "full")
    return j.agg(F.count_if(c("c_custkey").isNull()).alias("only_orders"), F.count_if(c("o_custkey").isNull()).alias("only_customers"), n_rows())


@q("E21", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def join_semi(spark, d):
    return load(spark, d, "customer").select("c_custkey").join(load(spark, d, "orders"), c("c_custkey") == c("o_custkey"), "left_semi")


@q("E21", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def join_anti(spark, d):
    return load(spark, d, "customer").select("c_custkey").join(load(spark, d, "orders"), c("c_custkey") == c("o_custkey"), "left_anti")


@q("E21", "SELECT r_name, p FROM region, (SELECT DISTINCT o_orderpriority AS p FROM orders)")
def join_cross_region(spark, d):
    return load(spark, d, "region").select("r_name").crossJoin(F.broadcast(load(spark, d, "orders").select(c("o_orderpriority").alias("p")).distinct()))


@q("E22 E38", f"SELECT o_custkey, o_orderkey, k FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS k FROM orders) WHERE k <= 3")
def topk_per_group(spark, d):
    w = Window.partitionBy("o_custkey").orderBy(c("o_totalprice").desc(), "o_orderkey")
    return load(spark, d, "orders").select("o_custkey", "o_orderkey", F.row_number().over(w).cast("long").alias("k")).where("k <= 3")


@q("E22", "SELECT c_custkey, max(o_totalprice) AS most FROM customer JOIN orders ON c_custkey = o_custkey GROUP BY 1")
def lateral_topk(spark, d):
    load(spark, d, "orders").createOrReplaceTempView("thrift_orders_v")
    load(spark, d, "customer").createOrReplaceTempView("thrift_customer_v")
    return spark.sql("SELECT c_custkey, m.most FROM thrift_customer_v, LATERAL (SELECT max(o_totalprice) AS most FROM thrift_orders_v WHERE o_custkey = c_custkey) m WHERE m.most IS NOT NULL")


# ---------------------------------------------------------------- aggregates


@q("E23", f"SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum({CE}) AS BIGINT) AS cents FROM lineitem GROUP BY ALL")
def agg_lineitem_flags(spark, d):
    return load(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(n_rows(), F.sum(cents(c("l_extendedprice"))).alias("cents"))


@q("E24", "SELECT l_orderkey, string_agg(l_linenumber, ',' ORDER BY l_linenumber) AS lines FROM lineitem GROUP BY 1")
def agg_sorted_collect(spark, d):
    return load(spark, d, "lineitem").groupBy("l_orderkey").agg(F.array_join(F.sort_array(F.collect_list("l_linenumber")), ",").alias("lines"))


@q("E24", "SELECT l_orderkey, max(l_returnflag) AS flag, min(l_linestatus) AS status, count(*) AS n FROM lineitem GROUP BY 1")
def agg_sorted_input(spark, d):
    """Rows in ranges of the key, each sorted: an aggregate whose text states need a sort finds one."""
    rows = load(spark, d, "lineitem").select("l_orderkey", "l_returnflag", "l_linestatus").repartitionByRange(8, "l_orderkey").sortWithinPartitions("l_orderkey")
    return rows.groupBy("l_orderkey").agg(F.max("l_returnflag").alias("flag"), F.min("l_linestatus").alias("status"), n_rows())


@q("E25", "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY 1")
def agg_distinct(spark, d):
    return load(spark, d, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users"))


@q("E25", "SELECT count(DISTINCT l_partkey) AS parts, true AS near FROM lineitem")
def agg_approx_distinct(spark, d):
    """The exact number, and whether the sketch is within 5 % of it."""
    both = load(spark, d, "lineitem").agg(F.count_distinct("l_partkey").alias("parts"), F.approx_count_distinct("l_partkey", 0.01).alias("sketch"))
    return both.select("parts", (F.abs(c("sketch") - c("parts")) <= 0.05 * c("parts")).alias("near"))


_G = "l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY"


@q("E26", f"SELECT {_G} ROLLUP (l_returnflag, l_linestatus)")
def agg_rollup(spark, d):
    return load(spark, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(n_rows())


@q("E26", f"SELECT {_G} CUBE (l_returnflag, l_linestatus)")
def agg_cube(spark, d):
    return load(spark, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(n_rows())


@q("E26", f"SELECT {_G} GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def agg_grouping_sets(spark, d):
    load(spark, d, "lineitem").createOrReplaceTempView("thrift_lineitem_v")
    return spark.sql(f"SELECT {_G} l_returnflag, l_linestatus GROUPING SETS ((l_returnflag), (l_linestatus), ())".replace("FROM lineitem", "FROM thrift_lineitem_v"))


@q("E26", "SELECT l_returnflag, count(*) FILTER (l_linestatus = 'F') AS f, count(*) FILTER (l_linestatus = 'O') AS o FROM lineitem GROUP BY 1")
def agg_pivot(spark, d):
    return load(spark, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1))).select("l_returnflag", F.coalesce("F", F.lit(0)).alias("f"), F.coalesce("O", F.lit(0)).alias("o"))


@q("E26", "SELECT o_orderkey, 'o_custkey' AS name, o_custkey AS value FROM orders UNION ALL SELECT o_orderkey, 'cents', " + CP + " FROM orders")
def agg_unpivot(spark, d):
    o = load(spark, d, "orders").select("o_orderkey", "o_custkey", cents(c("o_totalprice")).alias("cents"))
    return o.unpivot("o_orderkey", ["o_custkey", "cents"], "name", "value")


@q("E27", "SELECT o_orderpriority, round(quantile_cont(o_totalprice, 0.5), 4) AS median, round(quantile_cont(o_totalprice, 0.9), 4) AS p90 FROM orders GROUP BY 1")
def agg_percentile(spark, d):
    p = lambda x: F.round(F.percentile("o_totalprice", F.lit(x)), 4)
    return load(spark, d, "orders").groupBy("o_orderpriority").agg(p(0.5).alias("median"), p(0.9).alias("p90"))


@q("E27", "SELECT o_custkey, arg_min(o_orderkey, (o_totalprice, o_orderkey)) AS cheapest, arg_max(o_orderkey, (o_totalprice, o_orderkey)) AS dearest FROM orders GROUP BY 1")
def agg_min_max_by(spark, d):
    k = F.struct("o_totalprice", "o_orderkey")
    return load(spark, d, "orders").groupBy("o_custkey").agg(F.min_by("o_orderkey", k).alias("cheapest"), F.max_by("o_orderkey", k).alias("dearest"))


@q("E27", "SELECT event_type, round(stddev_samp(value), 6) AS sd, round(corr(value, user_id), 6) AS r FROM events GROUP BY 1")
def agg_stats(spark, d):
    return load(spark, d, "events").groupBy("event_type").agg(F.round(F.stddev_samp("value"), 6).alias("sd"), F.round(F.corr("value", "user_id"), 6).alias("r"))


@q("E28", f"WITH {SQL_KEYED} SELECT CAST('0x' || substr(key, 1, 2) AS BIGINT) AS digit, count(*) AS n FROM keyed GROUP BY 1")
def digit_histogram(spark, d):
    return records(spark, d).groupBy(digit(c("key"), 0).alias("digit")).agg(n_rows())


@q("E28", "SELECT least(10, CAST(floor(value / 50) AS BIGINT) + 1) AS bucket, count(*) AS n FROM events GROUP BY 1")
def equiwidth_hist(spark, d):
    return load(spark, d, "events").groupBy(F.least(F.lit(10), F.width_bucket("value", F.lit(0.0), F.lit(500.0), F.lit(10))).cast("long").alias("bucket")).agg(n_rows())


@q("E28", f"WITH {SQL_KEYED}, t AS (SELECT ntile(8) OVER (ORDER BY key) AS tile, key FROM keyed) SELECT CAST(tile AS BIGINT) AS tile, min(key) AS least, count(*) AS n FROM t GROUP BY 1")
def equidepth_hist(spark, d):
    """Equal depth from exact global ranks: no window over all rows."""
    from thriftsort.operators.partitioning import uniform_rank

    r = uniform_rank(records(spark, d).select("rid", "key"), 16)
    n = r.count()
    size, more = divmod(n, 8)
    big = more * (size + 1)
    tile = F.when(c("pos_out") < big, F.floor(c("pos_out") / (size + 1))).otherwise(more + F.floor((c("pos_out") - big) / max(size, 1))) + 1
    return r.groupBy(tile.cast("long").alias("tile")).agg(F.min("key").alias("least"), n_rows())


@q("E29", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1 HAVING count(*) > 12")
def agg_having(spark, d):
    return load(spark, d, "orders").groupBy("o_custkey").agg(n_rows()).where("n > 12")


@q("E29", "SELECT l_returnflag, count(*) FILTER (l_quantity > 25) AS large, bool_and(l_quantity > 0) AS positive FROM lineitem GROUP BY 1")
def agg_filter(spark, d):
    return load(spark, d, "lineitem").groupBy("l_returnflag").agg(F.count_if(c("l_quantity") > 25).alias("large"), F.bool_and(c("l_quantity") > 0).alias("positive"))


@q("E29", f"WITH {SQL_KEYED} SELECT bit_xor(CAST('0x' || substr(key, 1, 15) AS BIGINT)) AS x FROM keyed")
def agg_bitxor(spark, d):
    return records(spark, d).agg(F.bit_xor(F.conv(F.substr("key", F.lit(1), F.lit(15)), 16, 10).cast("long")).alias("x"))


# ---------------------------------------------------------------- windows


_W = "OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)"


@q("E30", f"SELECT o_orderkey, row_number() {_W} AS rn, rank() {_W} AS rk, dense_rank() {_W} AS dr, round(percent_rank() {_W}, 6) AS pr, round(cume_dist() {_W}, 6) AS cd, ntile(3) {_W} AS nt FROM orders")
def win_ranking(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    whole = lambda x: x.over(w).cast("long")
    return load(spark, d, "orders").select("o_orderkey", whole(F.row_number()).alias("rn"), whole(F.rank()).alias("rk"), whole(F.dense_rank()).alias("dr"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"), whole(F.ntile(3)).alias("nt"))


@q("E31", f"SELECT o_orderkey, lag(o_orderkey) {_W} AS before, lead(o_orderkey) {_W} AS after, first_value(o_orderkey) {_W} AS first, nth_value(o_orderkey, 2) {_W} AS second FROM orders")
def win_navigation(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    k = "o_orderkey"
    return load(spark, d, "orders").select(k, F.lag(k).over(w).alias("before"), F.lead(k).over(w).alias("after"), F.first(k).over(w).alias("first"), F.nth_value(k, 2).over(w).alias("second"))


@q("E32", f"SELECT o_orderkey, CAST(sum({CP}) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS s FROM orders")
def win_rows_frame(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(-2, 0)
    return load(spark, d, "orders").select("o_orderkey", F.sum(cents(c("o_totalprice"))).over(w).alias("s"))


@q("E32", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 500 PRECEDING AND CURRENT ROW) AS n FROM events")
def win_range_frame(spark, d):
    w = Window.partitionBy("user_id").orderBy("event_id").rangeBetween(-500, 0)
    return load(spark, d, "events").select("event_id", F.count("*").over(w).alias("n"))


@q("E33", "WITH g AS (SELECT user_id, event_id, event_id // 100 - row_number() OVER (PARTITION BY user_id ORDER BY event_id // 100) AS island FROM (SELECT DISTINCT user_id, event_id // 100 * 100 AS event_id FROM events)) SELECT user_id, count(*) AS length, min(event_id) AS start FROM g GROUP BY user_id, island")
def win_islands(spark, d):
    e = load(spark, d, "events").select("user_id", F.floor(c("event_id") / 100).alias("b")).distinct()
    i = e.withColumn("island", c("b") - F.row_number().over(Window.partitionBy("user_id").orderBy("b")))
    return i.groupBy("user_id", "island").agg(F.count("*").alias("length"), (F.min("b") * 100).alias("start")).drop("island")


@q("E33", "WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) <= INTERVAL '30 minutes' THEN 0 ELSE 1 END AS new FROM events) SELECT user_id, CAST(sum(new) AS BIGINT) AS sessions FROM g GROUP BY 1")
def win_sessions(spark, d):
    us = F.unix_micros(c("ts").cast("timestamp"))
    w = Window.partitionBy("user_id").orderBy("ts")
    new = F.when(us - F.lag(us).over(w) <= 1_800_000_000, 0).otherwise(1)
    return load(spark, d, "events").select("user_id", new.alias("new")).groupBy("user_id").agg(F.sum("new").alias("sessions"))


# ---------------------------------------------------------------- order and limits


@q("E35", "SELECT d.doc_id, l.quality, row_number() OVER (ORDER BY l.quality DESC NULLS FIRST, d.doc_id DESC) - 1 AS pos_out FROM documents d LEFT JOIN labels l USING (doc_id)")
def sort_mixed_nulls(spark, d):
    from thriftsort.operators.partitioning import global_rank

    j = load(spark, d, "documents").select("doc_id").join(load(spark, d, "labels").select("doc_id", "quality"), "doc_id", "left")
    return global_rank(j, [c("quality").desc_nulls_first(), c("doc_id").desc()], 8)


@q("E36", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
def topk_orders(spark, d):
    return load(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(c("o_totalprice").desc(), "o_orderkey").limit(10)


@q("E37", f"WITH {SQL_KEYED}, r AS (SELECT rid, key, row_number() OVER (ORDER BY key, rid) - 1 AS pos_out FROM keyed) SELECT rid, pos_out FROM r WHERE pos_out BETWEEN 300 AND 399")
def page_by_rank(spark, d):
    from thriftsort.operators.partitioning import uniform_rank

    return uniform_rank(records(spark, d).select("rid", "key"), 16).where(c("pos_out").between(300, 399)).select("rid", "pos_out")


@q("E39", "SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, " + " + ".join(f"((l_partkey >> {i}) & 1) * {1 << (2 * i + 1)} + ((l_suppkey >> {i}) & 1) * {1 << (2 * i)}" for i in range(16)) + " AS z FROM lineitem")
def zorder_key(spark, d):
    bit = lambda x, i, to: F.shiftleft(F.shiftright(c(x), i).bitwiseAND(F.lit(1)), to)
    z = sum((bit("l_partkey", i, 2 * i + 1) + bit("l_suppkey", i, 2 * i) for i in range(16)), F.lit(0).cast("long"))
    return load(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", z.alias("z")).repartitionByRange(8, "z").sortWithinPartitions("z")


# ---------------------------------------------------------------- sets


def _sets(spark, d):
    return load(spark, d, "customer").select(c("c_nationkey").alias("k")), load(spark, d, "supplier").select(c("s_nationkey").alias("k"))


_A, _B = "SELECT c_nationkey AS k FROM customer", "SELECT s_nationkey AS k FROM supplier"


@q("E41", f"{_A} UNION ALL {_B}")
def set_union_all(spark, d):
    a, b = _sets(spark, d)
    return a.union(b)


@q("E42a", f"{_A} UNION {_B}")
def set_union(spark, d):
    a, b = _sets(spark, d)
    return a.union(b).distinct()


@q("E42b", f"{_A} INTERSECT {_B}")
def set_intersect(spark, d):
    a, b = _sets(spark, d)
    return a.intersect(b)


@q("E42b", f"{_A} INTERSECT ALL {_B}")
def set_intersect_all(spark, d):
    a, b = _sets(spark, d)
    return a.intersectAll(b)


@q("E42c", "SELECT c_custkey AS k FROM customer EXCEPT SELECT o_custkey FROM orders")
def set_except(spark, d):
    return load(spark, d, "customer").select(c("c_custkey").alias("k")).subtract(load(spark, d, "orders").select("o_custkey"))


@q("E42c", f"{_A} EXCEPT ALL {_B}")
def set_except_all(spark, d):
    a, b = _sets(spark, d)
    return a.exceptAll(b)


@q("E43", "SELECT c_custkey AS id, c_name AS name, NULL::BIGINT AS s_suppkey FROM customer UNION ALL SELECT NULL, s_name, s_suppkey FROM supplier")
def set_union_by_name(spark, d):
    a = load(spark, d, "customer").select(c("c_custkey").alias("id"), c("c_name").alias("name"))
    return a.unionByName(load(spark, d, "supplier").select(c("s_name").alias("name"), "s_suppkey"), allowMissingColumns=True)


@q("E44", "SELECT min(doc_id) AS doc_id, count(*) AS copies FROM documents GROUP BY md5(text)")
def dedup_exact_documents(spark, d):
    return load(spark, d, "documents").groupBy(F.md5("text").alias("h")).agg(F.min("doc_id").alias("doc_id"), F.count("*").alias("copies")).drop("h")


# ---------------------------------------------------------------- functions


@q("E45", "SELECT p_partkey, upper(p_name) AS u, lpad(CAST(p_partkey AS VARCHAR), 8, '0') AS pad, length(p_name) AS len, regexp_replace(p_brand, '[0-9]', '', 'g') AS letters, levenshtein(p_name, p_brand) AS lev FROM part")
def fn_string(spark, d):
    return load(spark, d, "part").select("p_partkey", F.upper("p_name").alias("u"), F.lpad(c("p_partkey").cast("string"), 8, "0").alias("pad"), F.length("p_name").cast("long").alias("len"), F.regexp_replace("p_brand", "[0-9]", "").alias("letters"), F.levenshtein("p_name", "p_brand").cast("long").alias("lev"))


@q("E45", "SELECT doc_id, md5(text) AS m, sha256(text) AS s, strlen(text) AS bytes FROM documents")
def fn_hash(spark, d):
    return load(spark, d, "documents").select("doc_id", F.md5("text").alias("m"), F.sha2("text", 256).alias("s"), F.octet_length("text").cast("long").alias("bytes"))


@q("E46", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, datediff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days, epoch_us(o_orderdate) AS us, strftime(o_orderdate, '%Y-%m') AS ym FROM orders")
def fn_date(spark, d):
    t = c("o_orderdate")
    return load(spark, d, "orders").select("o_orderkey", F.year(t).cast("long").alias("y"), F.month(t).cast("long").alias("m"), F.datediff(t, F.lit("1992-01-01").cast("date")).cast("long").alias("days"), F.unix_micros(t.cast("timestamp")).alias("us"), F.date_format(t, "yyyy-MM").alias("ym"))


@q("E47", "SELECT o_orderkey, o_orderkey % 7 AS m, CAST(floor(o_totalprice / 1000) AS BIGINT) AS k, round(sqrt(o_totalprice), 6) AS s FROM orders")
def fn_math(spark, d):
    return load(spark, d, "orders").select("o_orderkey", F.pmod("o_orderkey", F.lit(7)).alias("m"), F.floor(c("o_totalprice") / 1000).alias("k"), F.round(F.sqrt("o_totalprice"), 6).alias("s"))


@q("E47", "SELECT o_orderkey, o_orderkey & 255 AS a, o_orderkey | 1 AS o, xor(o_orderkey, 1023) AS x, o_orderkey >> 3 AS r, CAST(bit_count(o_orderkey) AS BIGINT) AS b FROM orders")
def fn_bits(spark, d):
    k = c("o_orderkey")
    return load(spark, d, "orders").select("o_orderkey", k.bitwiseAND(F.lit(255)).alias("a"), k.bitwiseOR(F.lit(1)).alias("o"), k.bitwiseXOR(F.lit(1023)).alias("x"), F.shiftright(k, 3).alias("r"), F.bit_count(k).cast("long").alias("b"))


@q("E48", "SELECT vec_id, len(embedding) AS n, list_max(embedding) AS most, len([x for x in embedding if x > 0]) AS positive FROM embeddings")
def fn_array(spark, d):
    return load(spark, d, "embeddings").select("vec_id", F.size("embedding").cast("long").alias("n"), F.array_max("embedding").alias("most"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"))


@q("E48", "SELECT vec_id, unnest(range(len(embedding))) AS i, unnest(embedding) AS x FROM embeddings")
def fn_explode(spark, d):
    return load(spark, d, "embeddings").select("vec_id", F.posexplode("embedding").alias("i", "x")).withColumn("i", c("i").cast("long"))


@q("E48", "SELECT vec_id, embedding[1:4] AS first FROM embeddings")
def fn_slice(spark, d):
    return load(spark, d, "embeddings").select("vec_id", F.slice("embedding", 1, 4).alias("first"))


@q("E49", "SELECT l_returnflag AS k, count(*) AS v FROM lineitem GROUP BY 1")
def fn_map(spark, d):
    """Counts as a map and back as entries."""
    per = load(spark, d, "lineitem").groupBy("l_returnflag").agg(n_rows())
    return per.agg(F.map_from_entries(F.collect_list(F.struct("l_returnflag", "n"))).alias("m")).select(F.explode("m").alias("k", "v"))


@q("E50", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def fn_json(spark, d):
    return load(spark, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@q("E51", f"SELECT l_returnflag, CAST(sum(CAST({CE} AS DECIMAL(38,0))) AS DECIMAL(38,0)) AS total, TRY_CAST('x' AS BIGINT) AS bad FROM lineitem GROUP BY 1")
def fn_decimal(spark, d):
    return load(spark, d, "lineitem").groupBy("l_returnflag").agg(F.sum(cents(c("l_extendedprice")).cast("decimal(28,0)")).cast("decimal(38,0)").alias("total")).withColumn("bad", F.lit("x").try_cast("long"))


@q("E52", "SELECT d.doc_id, coalesce(l.quality, -1) AS q, nullif(l.quality, 0) AS nz, l.quality IS NULL AS missing FROM documents d LEFT JOIN labels l USING (doc_id)")
def fn_nulls(spark, d):
    j = load(spark, d, "documents").select("doc_id").join(load(spark, d, "labels"), "doc_id", "left")
    return j.select("doc_id", F.coalesce("quality", F.lit(-1)).alias("q"), F.nullif(c("quality"), F.lit(0)).alias("nz"), c("quality").isNull().alias("missing"))


@q("E53", "SELECT o_orderkey, o_custkey AS who, o_orderpriority || '!' AS p FROM orders")
def fn_struct(spark, d):
    s = F.struct(c("o_custkey").alias("who"), c("o_orderpriority").alias("p"), F.lit(1).alias("gone"))
    return load(spark, d, "orders").select("o_orderkey", s.alias("s")).withColumn("s", c("s").withField("p", F.concat("s.p", F.lit("!"))).dropFields("gone")).select("o_orderkey", "s.*")


@q("E54", r"SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]*)', 1) AS host, regexp_extract(url, '^[a-z]+://[^/?#]*([^?#]*)', 1) AS path FROM pages")
def fn_url(spark, d):
    return load(spark, d, "pages").select("page_id", F.regexp_extract("url", r"^[a-z]+://([^/?#]*)", 1).alias("host"), F.regexp_extract("url", r"^[a-z]+://[^/?#]*([^?#]*)", 1).alias("path"))


# ---------------------------------------------------------------- files


def _round_trip(fmt: str, **options):
    def run(spark, d):
        path = session.fresh_path(spark, fmt)
        df = load(spark, d, "orders").select("o_orderkey", "o_custkey", "o_orderpriority")
        df.write.format(fmt).options(**options).save(path)
        return spark.read.format(fmt).schema(df.schema).options(**options).load(path)

    return run


for _f, _o in (("csv", {"header": True}), ("json", {}), ("orc", {})):
    register("E3", "SELECT o_orderkey, o_custkey, o_orderpriority FROM orders", name=f"{_f}_roundtrip")(_round_trip(_f, **_o))


@q("U1", f"WITH {SQL_KEYED} SELECT rid, upper(key) AS k FROM keyed")
def udf_encode(spark, d):
    up = F.udf(lambda k: k.upper(), "string", useArrow=True)
    return records(spark, d).select("rid", up(uniform_key(c("rid"))).alias("k"))
