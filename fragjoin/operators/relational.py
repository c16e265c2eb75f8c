"""Operators that surround pushed blocks on the host, and some that blocks contain, with SQL twins."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fragjoin.plans.block import Agg, Block
from fragjoin.plans.engine import run
from fragjoin.plans.execute import BROADCAST_BYTES
from fragjoin.sources.catalog import load, sizes
from fragjoin.workloads import W1, add, shown


def interval_join(points: DataFrame, spans: DataFrame, at: str, low: str, high: str, width: int) -> DataFrame:
    """Points inside [low, high) of whole numbers: both sides meet on cells of ``width``, each span in all cells it crosses.

    Spans much wider than ``width`` repeat often: choose it near their usual length.
    """
    cell = lambda c: F.floor(F.col(c) / width)
    p = points.withColumn("_fj_cell", cell(at))
    s = spans.where(F.col(high) > F.col(low)).withColumn("_fj_cell2", F.explode(F.sequence(cell(low), F.floor((F.col(high) - 1) / width))))
    return p.join(s, (p["_fj_cell"] == s["_fj_cell2"]) & (F.col(at) >= F.col(low)) & (F.col(at) < F.col(high))).drop("_fj_cell", "_fj_cell2")


def asof_join(left: DataFrame, right: DataFrame, key: tuple[str, str], time: tuple[str, str], value: str) -> DataFrame:
    """For each left row the latest right value of its key at or before its time: one union, one sort a key, no pair of rows is made."""
    cols = left.columns
    a = left.select(F.col(key[0]).alias("_fj_k"), F.col(time[0]).alias("_fj_t"), F.lit(1).alias("_fj_side"), F.struct(*cols).alias("_fj_row"), F.lit(None).cast(right.schema[value].dataType).alias(value))
    b = right.select(F.col(key[1]).alias("_fj_k"), F.col(time[1]).alias("_fj_t"), F.lit(0).alias("_fj_side"), F.lit(None).cast(a.schema["_fj_row"].dataType).alias("_fj_row"), F.col(value))
    w = Window.partitionBy("_fj_k").orderBy("_fj_t", "_fj_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    out = a.unionByName(b).withColumn(value, F.last(value, ignorenulls=True).over(w)).where("_fj_side = 1")
    return out.select("_fj_row.*", value)


def money(c: str | Column) -> Column:
    return (F.col(c) if isinstance(c, str) else c).cast("decimal(18,2)")


def _t(spark: SparkSession, sf: str, name: str) -> DataFrame:
    return load(spark, sf, name)


def _lo(spark, sf, hint):
    return _t(spark, sf, "lineitem").join(_t(spark, sf, "orders").hint(hint), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderstatus").agg(F.count("*").alias("n"), F.sum(money("l_tax")).cast("double").alias("tax"))


_LO_SQL = "SELECT o_orderstatus, count(*) AS n, CAST(sum(CAST(l_tax AS DECIMAL(18,2))) AS DOUBLE) AS tax FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1"


def _checked(spark, sf):
    """The small side travels whole only after its size is looked up; beyond the bound both sides are shuffled."""
    small = _t(spark, sf, "supplier")
    if sizes(spark, sf, ["supplier"])["supplier"] <= BROADCAST_BYTES:
        small = F.broadcast(small)
    return _t(spark, sf, "lineitem").join(small, F.col("l_suppkey") == F.col("s_suppkey")).groupBy("s_nationkey").agg(F.count("*").alias("n"))


def _sized(spark, sf, how):
    o, li = _t(spark, sf, "orders"), _t(spark, sf, "lineitem").where("l_quantity > 45")
    j = o.join(li, F.col("o_orderkey") == F.col("l_orderkey"), how)
    has = F.count("l_orderkey") if how in ("left", "full") else F.lit(0).cast("long")
    return j.groupBy("o_orderpriority").agg(F.count("*").alias("n"), has.alias("matched")) if how in ("left", "full") else j.groupBy("o_orderpriority").agg(F.count("*").alias("n"))


def _suppliers(spark, sf):
    return _t(spark, sf, "lineitem").groupBy("l_suppkey").agg(F.sum(money("l_extendedprice")).alias("v"))


def register() -> None:
    def q(name, fn, sql):
        add(name, fn, sql)

    q("scan_lineitem", lambda s, d: _t(s, d, "lineitem").select("l_orderkey", "l_partkey").agg(F.sum("l_partkey").alias("s"), F.count("*").alias("n")), "SELECT CAST(sum(l_partkey) AS BIGINT) AS s, count(*) AS n FROM lineitem")
    q("sort_max", lambda s, d: _t(s, d, "lineitem").agg(F.max(13 - 7 * F.col("l_partkey")).alias("m")), "SELECT max(13 - 7 * l_partkey) AS m FROM lineitem")
    q("filter_shipdate", lambda s, d: _t(s, d, "lineitem").where("l_shipdate BETWEEN timestamp_ntz'1996-01-01 00:00:00' AND timestamp_ntz'1996-12-31 00:00:00' AND l_returnflag IN ('A', 'R') AND l_linestatus LIKE 'O%' AND l_tax IS NOT NULL").groupBy("l_returnflag").agg(F.count("*").alias("n")), "SELECT l_returnflag, count(*) AS n FROM lineitem WHERE l_shipdate BETWEEN TIMESTAMP '1996-01-01' AND TIMESTAMP '1996-12-31' AND l_returnflag IN ('A', 'R') AND l_linestatus LIKE 'O%' AND l_tax IS NOT NULL GROUP BY 1")
    q("project_rev", lambda s, d: _t(s, d, "lineitem").select("l_orderkey", "l_linenumber", (money("l_extendedprice") * (1 - money("l_discount"))).cast("double").alias("rev")), "SELECT l_orderkey, l_linenumber, CAST(CAST(l_extendedprice AS DECIMAL(18,2)) * (1 - CAST(l_discount AS DECIMAL(18,2))) AS DOUBLE) AS rev FROM lineitem")
    for name, hint in (("join_hash", "shuffle_hash"), ("join_merge", "merge")):
        q(name, lambda s, d, h=hint: _lo(s, d, h), _LO_SQL)
    q("join_broadcast", _checked, "SELECT s_nationkey, count(*) AS n FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1")
    q("join_theta", lambda s, d: _t(s, d, "supplier").join(_t(s, d, "nation"), F.col("s_nationkey") < F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n")), "SELECT n_name, count(*) AS n FROM supplier JOIN nation ON s_nationkey < n_nationkey GROUP BY 1")
    q("join_interval", lambda s, d: interval_join(_t(s, d, "orders").select("o_orderkey"), _t(s, d, "supplier").select("s_suppkey", (F.col("s_suppkey") * 20).alias("a"), (F.col("s_suppkey") * 20 + 50).alias("b")), "o_orderkey", "a", "b", 50).groupBy("s_suppkey").agg(F.count("*").alias("n")), "SELECT s_suppkey, count(*) AS n FROM orders JOIN supplier ON o_orderkey >= s_suppkey * 20 AND o_orderkey < s_suppkey * 20 + 50 GROUP BY 1")
    q("join_asof", lambda s, d: asof_join(_t(s, d, "events").where("event_type = 'purchase'").select("event_id", "user_id", "ts"), _t(s, d, "events").where("event_type = 'view'").select("user_id", "ts", F.col("event_id").alias("view_id")), ("user_id", "user_id"), ("ts", "ts"), "view_id").select("event_id", "view_id"), "SELECT p.event_id, (SELECT arg_max(v.event_id, v.ts) FROM events v WHERE v.event_type = 'view' AND v.user_id = p.user_id AND v.ts <= p.ts) AS view_id FROM events p WHERE p.event_type = 'purchase'")
    q("join_left", lambda s, d: _sized(s, d, "left"), "SELECT o_orderpriority, count(*) AS n, count(l_orderkey) AS matched FROM orders LEFT JOIN (SELECT * FROM lineitem WHERE l_quantity > 45) l ON o_orderkey = l_orderkey GROUP BY 1")
    q("join_full", lambda s, d: _sized(s, d, "full"), "SELECT o_orderpriority, count(*) AS n, count(l_orderkey) AS matched FROM orders FULL JOIN (SELECT * FROM lineitem WHERE l_quantity > 45) l ON o_orderkey = l_orderkey GROUP BY 1")
    q("join_semi", lambda s, d: _sized(s, d, "left_semi"), "SELECT o_orderpriority, count(*) AS n FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem WHERE l_quantity > 45) GROUP BY 1")
    q("join_anti", lambda s, d: _sized(s, d, "left_anti"), "SELECT o_orderpriority, count(*) AS n FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem WHERE l_quantity > 45) GROUP BY 1")
    q("agg_two_level", lambda s, d: shown(run(s, d, W1, "pairgrid", 8)), f"{_w1()}")
    q("agg_distinct", lambda s, d: _t(s, d, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_suppkey").alias("suppliers")), "SELECT l_returnflag, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1")
    q("agg_rollup", lambda s, d: _t(s, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.grouping_id().cast("int").alias("g")), "SELECT l_returnflag, l_linestatus, count(*) AS n, grouping(l_returnflag, l_linestatus)::INT AS g FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
    q("agg_cube", lambda s, d: _t(s, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")), "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
    by_nation = lambda: Window.partitionBy("s_nationkey").orderBy(F.desc("v"), "s_suppkey")
    q("win_rank_supplier", lambda s, d: _suppliers(s, d).join(_t(s, d, "supplier"), F.col("l_suppkey") == F.col("s_suppkey")).select("s_suppkey", "s_nationkey", F.rank().over(by_nation()).alias("r"), F.dense_rank().over(by_nation()).alias("dr"), F.ntile(3).over(by_nation()).alias("t"), F.lag("s_suppkey").over(by_nation()).alias("prev")), "SELECT s_suppkey, s_nationkey, rank() OVER w AS r, dense_rank() OVER w AS dr, ntile(3) OVER w AS t, lag(s_suppkey) OVER w AS prev FROM (SELECT l_suppkey, sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS v FROM lineitem GROUP BY 1) x JOIN supplier ON l_suppkey = s_suppkey WINDOW w AS (PARTITION BY s_nationkey ORDER BY v DESC, s_suppkey)")
    per_user = lambda: Window.partitionBy("user_id").orderBy("ts", "event_id")
    q("win_running", lambda s, d: _t(s, d, "events").select("event_id", F.round(F.sum("value").over(per_user().rowsBetween(-2, 0)), 4).alias("last3"), F.count("*").over(per_user().rowsBetween(Window.unboundedPreceding, 0)).alias("k"), F.lead("event_id").over(per_user()).alias("nxt")), "SELECT event_id, round(sum(value) OVER (w ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS last3, count(*) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS k, lead(event_id) OVER w AS nxt FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
    q("topk_supplier", lambda s, d: _suppliers(s, d).orderBy(F.desc("v"), "l_suppkey").limit(10).select("l_suppkey", F.col("v").cast("double").alias("v")), "SELECT l_suppkey, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS DOUBLE) AS v FROM lineitem GROUP BY 1 ORDER BY sum(CAST(l_extendedprice AS DECIMAL(18,2))) DESC, 1 LIMIT 10")
    q("topk_per_nation", lambda s, d: _t(s, d, "customer").withColumn("r", F.row_number().over(Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey"))).where("r <= 3").select("c_nationkey", "r", "c_custkey"), "SELECT c_nationkey, r::INT AS r, c_custkey FROM (SELECT *, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM customer) x WHERE r <= 3")
    q("sort_offset", lambda s, d: _t(s, d, "orders").select("o_orderkey").orderBy(F.desc("o_orderkey")).offset(5).limit(7), "SELECT o_orderkey FROM orders ORDER BY 1 DESC LIMIT 7 OFFSET 5")
    for name, fn, sql in (("set_union_all", "unionAll", "UNION ALL"), ("set_intersect", "intersect", "INTERSECT"), ("set_intersect_all", "intersectAll", "INTERSECT ALL"), ("set_except", "subtract", "EXCEPT"), ("set_except_all", "exceptAll", "EXCEPT ALL")):
        q(
            name,
            lambda s, d, f=fn: getattr(_t(s, d, "part").select(F.col("p_size").alias("k")), f)(_t(s, d, "customer").select(F.col("c_nationkey").alias("k"))),
            f"SELECT p_size AS k FROM part {sql} SELECT c_nationkey FROM customer",
        )
    q("set_union", lambda s, d: _t(s, d, "customer").select(F.col("c_nationkey").alias("k")).union(_t(s, d, "supplier").select("s_nationkey")).distinct(), "SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier")
    q("fn_string", lambda s, d: _t(s, d, "customer").select("c_custkey", F.upper("c_mktsegment").alias("u"), F.substring("c_name", 1, 4).alias("h"), F.split_part("c_name", F.lit("#"), F.lit(2)).alias("num"), F.regexp_replace("c_name", "[0-9]+", "N").alias("x"), F.length("c_name").alias("n")), "SELECT c_custkey, upper(c_mktsegment) AS u, substr(c_name, 1, 4) AS h, split_part(c_name, '#', 2) AS num, regexp_replace(c_name, '[0-9]+', 'N', 'g') AS x, length(c_name)::INT AS n FROM customer")
    q("fn_date", lambda s, d: _t(s, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.date_format(F.date_trunc("month", F.col("o_orderdate").cast("timestamp")), "yyyy-MM-dd").alias("mon"), F.datediff(F.lit("2000-01-01").cast("date"), F.col("o_orderdate").cast("date")).alias("days")), "SELECT o_orderkey, year(o_orderdate)::INT AS y, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS mon, date_diff('day', o_orderdate::DATE, DATE '2000-01-01')::INT AS days FROM orders")
    q("fn_math", lambda s, d: _t(s, d, "part").select("p_partkey", F.pmod(F.col("p_partkey") - 50, F.lit(7)).alias("m"), F.floor(F.col("p_retailprice") / 10).alias("f"), F.abs(F.col("p_size") - 25).alias("a")), "SELECT p_partkey, ((p_partkey - 50) % 7 + 7) % 7 AS m, floor(p_retailprice / 10)::BIGINT AS f, abs(p_size - 25) AS a FROM part")
    q("fn_json", lambda s, d: _t(s, d, "events").select("event_id", F.from_json("props", "k INT")["k"].alias("k")), "SELECT event_id, (props->>'k')::INT AS k FROM events")
    q("fn_array", lambda s, d: _t(s, d, "nation").select("n_nationkey", F.aggregate(F.transform(F.sequence(F.lit(0), F.col("n_nationkey")), lambda x: x * 2), F.lit(0), lambda a, x: a + x).alias("s")), "SELECT n_nationkey, list_sum(list_transform(range(0, n_nationkey + 1), lambda x: x * 2))::INT AS s FROM nation")
    q("sub_scalar", lambda s, d: _t(s, d, "customer").crossJoin(F.broadcast(_t(s, d, "customer").agg(F.avg("c_acctbal").alias("mean")))).where("c_acctbal > mean").groupBy("c_mktsegment").agg(F.count("*").alias("n")), "SELECT c_mktsegment, count(*) AS n FROM customer WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer) GROUP BY 1")
    q("sub_exists", lambda s, d: _t(s, d, "customer").join(_t(s, d, "orders").where("o_totalprice > 100000"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").groupBy("c_mktsegment").agg(F.count("*").alias("n")), "SELECT c_mktsegment, count(*) AS n FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o_totalprice > 100000) GROUP BY 1")
    q("sub_in", lambda s, d: _viewed(s, d, "SELECT c_mktsegment, count(*) AS n FROM v_customer WHERE c_nationkey IN (SELECT s_nationkey FROM v_supplier WHERE s_acctbal > 5000) GROUP BY 1"), "SELECT c_mktsegment, count(*) AS n FROM customer WHERE c_nationkey IN (SELECT s_nationkey FROM supplier WHERE s_acctbal > 5000) GROUP BY 1")
    q("sub_lateral", lambda s, d: _viewed(s, d, "SELECT n_name, x.n, x.top FROM v_nation, LATERAL (SELECT count(*) AS n, max(s_suppkey) AS top FROM v_supplier WHERE s_nationkey = n_nationkey) x"), "SELECT n_name, x.n, x.top FROM nation, LATERAL (SELECT count(*) AS n, max(s_suppkey) AS top FROM supplier WHERE s_nationkey = n_nationkey) x")
    q("agg_approx_distinct", lambda s, d: _approx(s, d), "SELECT l_returnflag, TRUE AS within FROM lineitem GROUP BY 1")
    q("agg_two_arguments", _two_arguments, "SELECT o_orderpriority, round(corr(l_quantity, l_extendedprice), 6) AS r, round(covar_samp(l_quantity, l_extendedprice), 3) AS cs, round(covar_pop(l_quantity, l_extendedprice), 3) AS cp, round(regr_slope(l_quantity, l_extendedprice), 9) AS b FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
    q("stream_sessions_batch", lambda s, d: _sessions(s, d), "SELECT user_id, count(*) AS sessions, CAST(sum(n) AS BIGINT) AS n FROM (SELECT user_id, k, count(*) AS n FROM (SELECT user_id, sum(brk) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM (SELECT user_id, ts, event_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 1 DAY THEN 0 ELSE 1 END AS brk FROM events) a) b GROUP BY 1, 2) c GROUP BY 1")


def _viewed(s, d, sql: str):
    for t in ("customer", "supplier", "nation"):
        _t(s, d, t).createOrReplaceTempView(f"v_{t}")
    return s.sql(sql)


def _approx(s, d):
    """Distinct suppliers by sketches that merge over units, within six standard errors of the exact number."""
    block = Block(("lineitem", "orders"), W1.joins, ("l_returnflag",), (Agg("approx_distinct", "about", "l_suppkey"), Agg("count_distinct", "exact", "l_suppkey")))
    got = run(s, d, block, "pairgrid", 4)
    return got.select("l_returnflag", (F.abs(F.col("about") - F.col("exact")) <= F.greatest(F.lit(1.0), 6 * 1.04 / 64 * F.col("exact"))).alias("within"))


def _two_arguments(s, d):
    """Aggregates of two arguments by mergeable sums over units."""
    kinds = (("corr", "r", 6), ("covar_samp", "cs", 3), ("covar_pop", "cp", 3), ("regr_slope", "b", 9))
    block = Block(W1.tables, W1.joins, W1.group_by, tuple(Agg(k, a, "l_quantity", "l_extendedprice") for k, a, _ in kinds))
    return run(s, d, block, "pairgrid", 4).select("o_orderpriority", *[F.round(a, n).alias(a) for _, a, n in kinds])


def _sessions(s, d):
    e = _t(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return e.groupBy(F.session_window("ts", "1 day"), "user_id").agg(F.count("*").alias("n")).groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("n"))


def _w1() -> str:
    from fragjoin.workloads import _W1

    return _W1
