"""What must hold when tables are wide, keys are hot or units many."""

import pytest
from pyspark.sql import functions as F

from fragjoin.operators import segment, userdefined
from fragjoin.plans import aggregate, allocate, engine, execute, gate, pull
from fragjoin.plans.block import Agg, Block, Join
from fragjoin.sources import catalog


def test_gate_takes_only_aggregates_that_decompose(spark, sf):
    for name, want in userdefined.VERDICTS:
        assert userdefined.verdict_of(spark, sf, name) == want, name


def test_gate_refuses_functions_however_spelt():
    for f in ("rand() < 0.5", "RAND (3) < v", "uuid() = x", "monotonically_increasing_id() > 1"):
        assert gate.classify(Block(("a",), filters={"a": f})).ok == "no"
    assert gate.classify(Block(("a",), filters={"a": "brand = 'x' AND strand > 1"})).ok == "block"


def test_wide_text_is_measured_before_it_is_broadcast(spark, monkeypatch):
    docs = spark.range(100).select("id", F.repeat(F.lit("x"), 10_000).alias("text"))
    marks = spark.range(100).select(F.col("id").alias("m_id"))
    block = Block(("docs", "marks"), (Join("docs", "marks", (("id", "m_id"),)),), ("text",), (Agg("count_star", "n"),))
    assert catalog.measured({"docs": docs, "marks": marks}) == {"docs": 100 * 10_008, "marks": 800}
    rows = {"docs": 100, "marks": 100}
    monkeypatch.setattr(execute, "BROADCAST_BYTES", 1 << 16)
    assert execute.within_bound(block, {"docs": docs, "marks": marks}, rows) == {"marks"}
    monkeypatch.setattr(execute, "BROADCAST_BYTES", 2 << 20)
    assert execute.within_bound(block, {"docs": docs, "marks": marks}, rows) == {"docs", "marks"}


def test_hot_key_of_a_pair_is_dealt_over_all_units(spark):
    big = spark.range(10_000).select(F.when(F.col("id") < 6_000, 500).otherwise(F.col("id") % 1000).alias("k"), F.col("id").alias("v"))
    second = spark.range(1000).select(F.col("id").alias("j"))
    a, b = segment.co_partition(big, second, ("k", "j"), 8)
    sizes = {r[segment.SEG]: r["count"] for r in a.groupBy(segment.SEG).count().collect()}
    assert max(sizes.values()) < 2_500 and len(sizes) == 8
    joined = a.join(b, (F.col("k") == F.col("j")) & (a[segment.SEG] == b[segment.SEG]))
    assert joined.count() == 10_000 and joined.select("v").distinct().count() == 10_000
    assert b.where("j = 500").count() == 8 and b.where("j <> 500").count() == 999


def test_string_keys_of_a_pair_are_hashed(spark):
    big = spark.range(100).select(F.concat(F.lit("k"), F.col("id") % 10).alias("k"))
    second = spark.range(10).select(F.concat(F.lit("k"), F.col("id")).alias("j"))
    a, b = segment.co_partition(big, second, ("k", "j"), 4)
    assert a.join(b, (F.col("k") == F.col("j")) & (a[segment.SEG] == b[segment.SEG])).count() == 100


def test_weighted_bounds_cut_equal_weights(spark):
    df = spark.range(10_000).select("id", F.when(F.col("id") < 1_000, 91).otherwise(1).alias("w"))
    bounds = segment.range_bounds(df, "id", 4, "w")
    got = [r[0] for r in segment.by_bounds(df, "id", bounds).groupBy(segment.SEG).agg(F.sum("w")).orderBy(segment.SEG).select("sum(w)").collect()]
    assert len(got) == 4 and max(got) < 1.7 * min(got)


def test_byte_segments_are_equal(spark, sf):
    df = segment.file_rids(catalog.load(spark, sf, "orders", True)).withColumn("w", F.col("o_orderkey") % 7 + 1)
    total = df.agg(F.sum("w")).first()[0]
    got = [r[0] for r in segment.by_bytes(df, 5, "w", total).groupBy(segment.SEG).agg(F.sum("w").alias("b")).select("b").collect()]
    assert len(got) == 5 and sum(got) == total and max(got) - min(got) <= 14


def test_distinct_values_are_counted_in_two_levels(spark):
    df = spark.range(1000).select((F.col("id") % 3).alias("g"), (F.col("id") % 50).alias("x"), (F.col("id") % 4).alias("u"), F.lit(1).alias("v"))
    aggs = (Agg("count_distinct", "d", "x"), Agg("sum", "s", "v"), Agg("avg", "a", "x"))
    parts = aggregate.partial(df, ("g",), aggs, "u")
    assert "collect" not in parts._jdf.queryExecution().optimizedPlan().toString()
    got = {r["g"]: (r["d"], r["s"]) for r in aggregate.final(parts, ("g",), aggs).collect()}
    assert got == {0: (50, 334), 1: (50, 333), 2: (50, 333)}
    assert [tuple(r) for r in aggregate.direct(df, (), aggs[:1]).collect()] == [(50,)]
    assert [tuple(r) for r in aggregate.direct(df.where("g > 5"), (), aggs[:2]).collect()] == [(0, None)]


def test_many_units_are_allocated_in_closed_form():
    sizes = {"l": 6e9, "o": 1.5e9, "s": 1e5}
    p = allocate.symmetric(sizes, 1 << 20)
    assert p["l"] * p["o"] * p["s"] == 1 << 20 and p["l"] >= p["o"] >= p["s"]
    small = allocate.symmetric({"l": 4.0, "o": 1.0}, 16)
    assert small == allocate._nearest({"l": 4.0, "o": 1.0}, ["l", "o"], 16)


def test_shares_of_a_pair_follow_speed():
    shares = allocate.asymmetric_pair({"l": 800.0, "o": 200.0, "s": 10.0}, ("l", "o"), [1.0, 1.0, 2.0])
    times = [r * (x + 10) for r, x in zip([1.0, 1.0, 2.0], shares, strict=True)]
    assert sum(shares) == pytest.approx(1000) and max(times) == pytest.approx(min(times), rel=1e-6)


def test_prepared_pair_is_the_plan_of_perfect_partitioning(spark, sf):
    from fragjoin import workloads
    from fragjoin.plans import baselines

    inputs = {t: catalog.load(spark, sf, t) for t in workloads.W1.tables}
    rows = catalog.rows(spark, sf, workloads.W1.tables)
    pair = ("lineitem", "orders")
    layout = execute.pairgrid(workloads.W1.tables, pair, dict.fromkeys(pair, 4))
    one = execute.prepared(workloads.W1, execute.prepare_pair(workloads.W1, inputs, pair, 4), layout, rows)
    two = baselines.fullpart(workloads.W1, baselines.prepare_fullpart(workloads.W1, inputs, 4, pair), pair)
    count = lambda df: df._jdf.queryExecution().executedPlan().toString().count("Exchange ")
    assert count(one) == count(two) and sorted(map(str, one.collect())) == sorted(map(str, two.collect()))


def test_pull_filters_as_it_reads_and_joins_text_keys(spark, tmp_path):
    import pyarrow as pa

    assert pull.pushed("a >= 3 AND b = 'x' AND c LIKE 'y%'") == ([("a", ">=", "3"), ("b", "=", "'x'")], "c LIKE 'y%'")
    assert pull.pushed("a > 3 OR b < 2") == ([], "a > 3 OR b < 2")
    left, right = pa.table({"a": ["x", "y", None, "x"], "v": [1, 2, 3, 4]}), pa.table({"b": ["x", "x", "z", None], "w": [5, 6, 7, 8]})
    for join in (pull.hash_join, pull.merge_join):
        got = join(left, right, [("a", "b")])
        assert sorted(zip(got["v"].to_pylist(), got["w"].to_pylist(), strict=True)) == [(1, 5), (1, 6), (4, 5), (4, 6)]
    spark.range(50).select(F.concat(F.lit("k"), F.col("id") % 5).alias("a"), F.col("id").alias("v")).write.parquet(f"{tmp_path}/l.parquet")
    spark.range(5).select(F.concat(F.lit("k"), F.col("id")).alias("b"), F.col("id").alias("w")).write.parquet(f"{tmp_path}/r.parquet")
    block = Block(("l", "r"), (Join("l", "r", (("a", "b"),)),), ("a",), (Agg("count_star", "n"),), {"l": "v >= 10"})
    got = pull.run(spark, str(tmp_path), block, execute.ridgrid(("l", "r"), {"l": 3, "r": 2}), {"l": 50, "r": 5})
    assert {r["a"]: r["n"] for r in got.collect()} == {f"k{i}": 8 for i in range(5)}


def test_scratch_needs_a_shared_folder_on_a_cluster():
    from types import SimpleNamespace

    from fragjoin.plans import scratch

    session = lambda master, named: SimpleNamespace(conf=SimpleNamespace(get=lambda k, d=None: named), sparkContext=SimpleNamespace(master=master))
    assert scratch.folder(session("local[4]", None)) == scratch.LOCAL
    assert scratch.folder(session("spark://x", "hdfs://a/b/")) == "hdfs://a/b"
    with pytest.raises(ValueError):
        scratch.folder(session("spark://x", None))


def test_unknown_tables_are_sized_by_measure(spark, sf):
    sizes = catalog.sizes(spark, sf, ("nation", "events"))
    events = catalog.load(spark, sf, "events")
    assert sizes["events"] == catalog.measured({"e": events})["e"] > 40 * events.count()
    assert engine.choose(Block(("nation", "events")), sizes, 4).m == 4


def test_units_beyond_a_hash_table_are_joined_by_sorting(spark, sf):
    """9 000 000 orders whole in each of four units, as the engine cuts them: a hash table of them fails."""
    from fragjoin import workloads

    inputs = {t: catalog.load(spark, sf, t, True) for t in workloads.W1.tables}
    counted = catalog.rows(spark, sf, workloads.W1.tables)
    layout = execute.ridgrid(workloads.W1.tables, {"lineitem": 4, "orders": 1})
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    large = execute.tagged(workloads.W1, inputs, layout, counted | {"orders": 9_000_000})
    assert "SortMergeJoin" in plan(large) and "ShuffledHashJoin" not in plan(large)
    assert "ShuffledHashJoin" in plan(execute.tagged(workloads.W1, inputs, execute.ridgrid(workloads.W1.tables, {"lineitem": 2, "orders": 2}), counted))
    assert sorted(map(str, workloads.shown(large).collect())) == sorted(map(str, workloads.shown(engine.run(spark, sf, workloads.W1, "default")).collect()))


def test_hash_tables_of_a_unit_are_bounded_together():
    from fragjoin.workloads import W2, W3

    cut = execute.ridgrid(W2.tables, {"lineitem": 3, "orders": 2})
    assert execute.most_rows(cut, {"lineitem": 10, "orders": 5, "supplier": 7}) == {"lineitem": 4, "orders": 3, "supplier": 7}
    pair = execute.pairgrid(W2.tables, ("lineitem", "orders"), {"lineitem": 3, "orders": 3})
    assert execute.most_rows(pair, {"lineitem": 10, "orders": 5, "supplier": 7}) == {"lineitem": 10, "orders": 5, "supplier": 7}
    assert execute.hints(W2, {}, {"lineitem": 10**9, "orders": 10**5, "supplier": 10**5}, "shuffle_hash") == dict.fromkeys(W2.tables, "shuffle_hash")
    got = execute.hints(W3, {}, {"lineitem": 10**9, "orders": 5 * 10**5, "customer": 5 * 10**5, "supplier": 100}, "shuffle_hash")
    assert got == {"lineitem": "shuffle_hash", "orders": "merge", "customer": "shuffle_hash", "supplier": "shuffle_hash"}
    one = Block(("a", "b"), (Join("a", "b", (("x", "y"),)),))
    assert execute.hints(one, {}, {"a": 1, "b": 10}, "shuffle_hash", {"a": 1, "b": 1 << 28})["b"] == "merge"


def test_units_sort_by_the_join_column_first(spark, sf):
    from fragjoin import workloads

    df = engine.run(spark, sf, workloads.W1, "ridgrid", layout=execute.ridgrid(workloads.W1.tables, {"lineitem": 2, "orders": 2}), hint="merge")
    line = next(x for x in df._jdf.queryExecution().executedPlan().toString().split("\n") if "SortMergeJoin" in x)
    assert line.index("l_orderkey") < line.index("_fj_wu")
