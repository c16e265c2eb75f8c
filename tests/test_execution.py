"""Every method, mode and number of units gives the exact answer; plans move what they should."""

import pytest
from pyspark.sql import functions as F

from fragjoin import registry, workloads
from fragjoin.operators import segment
from fragjoin.plans import allocate, baselines, engine, execute, nested, workunits
from fragjoin.plans.block import Agg, Block, Join
from fragjoin.sources import catalog
from tests.oracle import same

GOLD = {"1-URGENT": (1147, 57983856.4381), "2-HIGH": (1260, 63086120.9201), "3-MEDIUM": (1244, 61131032.5260), "4-NOT SPECIFIED": (1149, 58546706.4024), "5-LOW": (1200, 60523123.8706)}
SLOW = {"stream_load", "stream_block", "run_units_fault"}
NAMES = [n for n in registry.queries() if n in registry.sql()]


def test_entry_gives_the_golden_rows(spark):
    import __spark_entry__

    got = {r["o_orderpriority"]: (r["n"], round(r["rev"], 4)) for r in __spark_entry__.entry(spark).collect()}
    assert got == GOLD


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_its_sql(spark, sf, name):
    same(registry.queries()[name](spark, sf), sf, registry.sql()[name])


@pytest.mark.parametrize("m", [1, 3, 4, 7])
@pytest.mark.parametrize("method", ["ridgrid", "pairgrid"])
def test_number_of_units_changes_nothing(spark, sf, method, m):
    same(workloads.shown(engine.run(spark, sf, workloads.W2, method, m)), sf, registry.sql()["w2_default"])


def _exchanges(df) -> int:
    df.collect()
    plan = df._jdf.queryExecution().executedPlan().toString().split("== Initial Plan ==")[0]
    return sum(" Exchange " in line or line.strip().startswith(("Exchange", "+- Exchange")) for line in plan.split("\n"))


def test_inputs_move_once_and_nothing_between_joins(spark, sf):
    """One exchange a cut table, one for the final aggregate."""
    rows = catalog.rows(spark, sf, workloads.W1.tables)
    inputs = {t: catalog.load(spark, sf, t, True) for t in workloads.W1.tables}
    df = execute.tagged(workloads.W1, inputs, execute.ridgrid(workloads.W1.tables, {"lineitem": 5, "orders": 2}), rows)
    df.collect()
    plan = df._jdf.queryExecution().executedPlan().toString().split("Initial Plan")[0]
    assert plan.count("REPARTITION_BY_NUM") + plan.count("REPARTITION_BY") >= 2
    assert plan.count("ENSURE_REQUIREMENTS") - plan.count("BroadcastExchange") <= 4 and "SortMergeJoin" not in plan


def test_bucketed_tables_join_without_exchange(spark, sf):
    inputs = {t: catalog.load(spark, sf, t) for t in workloads.W1.tables}
    pair = ("lineitem", "orders")
    df = baselines.fullpart(workloads.W1, baselines.prepare_fullpart(workloads.W1, inputs, 4, pair), pair)
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") <= 2 and "l_orderkey" not in "".join(x for x in plan.split("\n") if "Exchange" in x)


def test_filters_and_columns_reach_the_scan(spark, sf):
    inputs = {t: catalog.load(spark, sf, t, True) for t in workloads.W1.tables}
    plan = execute.narrowed(workloads.W4_W1, "lineitem", inputs["lineitem"])._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThanOrEqual(l_shipdate" in plan and "l_tax" not in plan


def test_segments_are_disjoint_and_complete(spark, sf):
    df = segment.by_rid(segment.file_rids(catalog.load(spark, sf, "lineitem", True)), 7, 6000)
    counts = [r["count"] for r in df.groupBy(segment.SEG).count().collect()]
    assert sum(counts) == 6000 and max(counts) - min(counts) <= 1 and len(counts) == 7
    assert df.select(segment.RID).distinct().count() == 6000
    by = segment.by_bytes(segment.file_rids(catalog.load(spark, sf, "orders", True)), 4, "o_orderkey % 7 + 1", 6000)
    assert sum(r["count"] for r in by.groupBy(segment.SEG).count().collect()) == 1500


def test_units_of_a_grid(spark):
    rows = workunits.grid(spark, [2, 3]).orderBy("wu").collect()
    assert [(r["wu"], r["coord"]) for r in rows] == [(i, [i // 3, i % 3]) for i in range(6)]
    got = spark.range(1).select(workunits.units_of(F.lit(1), 1, [2, 3, 2]).alias("u")).first()["u"]
    assert sorted(got) == sorted(a * 6 + 1 * 2 + c for a in range(2) for c in range(2))
    kept = workunits.prune(workunits.grid(spark, [2, 2]), {0: [(0, 4), (5, 9)], 1: [(0, 3), (8, 12)]}, 0, 1).collect()
    assert sorted(r["wu"] for r in kept) == [0, 3]


def test_duplicates_and_nulls_survive(spark):
    left = spark.createDataFrame([(1, 1.0), (1, 1.0), (2, None), (None, 3.0)], "lk int, v double").withColumns({catalog.FILE: F.lit("f"), catalog.ROW: F.monotonically_increasing_id()})
    right = spark.createDataFrame([(1, "a"), (1, "a"), (2, None)], "rk int, g string").withColumns({catalog.FILE: F.lit("f"), catalog.ROW: F.monotonically_increasing_id()})
    left, right = (df.drop(catalog.FILE, catalog.ROW) for df in (left, right))
    aggs = (Agg("count_star", "n"), Agg("count", "c", "v"), Agg("sum", "s", "v"), Agg("avg", "a", "v"), Agg("stddev_samp", "d", "v"), Agg("var_pop", "p", "v"), Agg("min", "lo", "v"), Agg("max", "hi", "v"), Agg("corr", "r", "v", "lk"), Agg("approx_distinct", "u", "v"))
    b = Block(("l", "r"), (Join("l", "r", (("lk", "rk"),)),), ("g",), aggs)
    got = {r["g"]: r for r in execute.plain(b, {"l": left, "r": right}).collect()}
    assert got["a"]["n"] == 4 and got["a"]["s"] == 4.0 and got["a"]["d"] == 0 and got["a"]["u"] == 1
    assert got[None]["n"] == 1 and got[None]["c"] == 0 and got[None]["s"] is None and got[None]["a"] is None and got[None]["d"] is None
    whole = execute.plain(Block(b.tables, b.joins, (), aggs[:3], {"l": "lk > 5"}), {"l": left, "r": right}).collect()
    assert [tuple(r) for r in whole] == [(0, 0, None)]


def test_heavy_keys_are_salted(spark):
    big = spark.range(1000).select(F.when(F.col("id") < 600, 7).otherwise(F.col("id")).alias("k"))
    second = spark.range(1000).select(F.col("id").alias("j"))
    a, b, heavy = segment.salted(big, second, ("k", "j"), 8, 0.1)
    assert heavy == [7] and a.where("k = 7").select("_fj_salt").distinct().count() > 1
    assert a.join(b, (F.col("k") == F.col("j")) & (a["_fj_salt"] == b["_fj_salt"])).count() == 1000


def test_nested_bounds_cover_exactly(spark, sf):
    rows = {"lineitem": 6000, "orders": 1500}
    a = allocate.asymmetric({"lineitem": 6000.0, "orders": 1500.0}, {"lineitem": 3, "orders": 2}, [1, 1, 2, 3, 4, 1.5])
    cuts = nested.bounds_of(a, rows)
    assert all(own[-1] == rows[t] for t in cuts for own in cuts[t]) and len(cuts["lineitem"]) == 2
    parts = nested.tag(workloads.W1, {t: catalog.load(spark, sf, t, True) for t in rows}, a, rows)
    assert parts["lineitem"].count() == 6000 * 2 and parts["orders"].count() == 1500 * 3


def test_clustering_predicate(spark, sf):
    df = segment.by_predicate(catalog.load(spark, sf, "orders"), "o_orderkey", 100, 200)
    assert df.count() == 100
