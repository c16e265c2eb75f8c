"""Gate, host split, model and real reassignment, cursor, byte ranges, streams."""

import time

import pytest
from pyspark.sql import functions as F

from fragjoin import runtime, workloads
from fragjoin.functions import workers
from fragjoin.plans import aggregate, gate, host
from fragjoin.plans.block import Agg, Block, Join
from fragjoin.sources import catalog, segment_csv
from fragjoin.streaming import monitor


def test_gate_on_blocks(spark):
    assert gate.classify(workloads.W3).ok == "block"
    assert gate.classify(Block(("a",), (), (), (Agg("median", "x", "v"),))).ok == "spj_only"
    assert gate.classify(Block(("a",), (), (), (Agg("sum", "x", "v"),), {"a": "rand() < 0.5"})).ok == "no"


def test_gate_on_plans(spark, sf):
    li, o = catalog.load(spark, sf, "lineitem"), catalog.load(spark, sf, "orders")
    on = li["l_orderkey"] == o["o_orderkey"]
    j = li.join(o, on)
    assert gate.classify_df(j.where("l_quantity > 3").groupBy("o_orderpriority").agg(F.sum("l_quantity"))).ok == "block"
    assert gate.classify_df(li.crossJoin(o)).ok == "block"
    for bad in (li.join(o, on, "left"), li.join(o, on, "left_semi"), li.join(o, on, "left_anti"), li.join(o, on, "full"), j.orderBy("l_tax"), j.limit(3), j.select(F.rand()), li.select("l_tax").union(li.select("l_tax")), j.select("l_tax").distinct(), li.groupBy("l_tax").count().where("count > 2"), j.select(F.explode(F.array("l_tax")))):
        assert gate.classify_df(bad).ok == "no"
    assert gate.classify_df(li.groupBy("l_returnflag").agg(F.median("l_tax"))).ok == "spj_only"
    assert gate.classify_df(li.join(o, on, "left"), allow_uncut_right=True).ok == "block"


def test_outer_join_goes_wrong_if_cut_and_unioned(spark):
    """Why the gate refuses it: a unit cannot know that a row finds its partner elsewhere."""
    left, right = spark.createDataFrame([(1,), (2,)], "a int"), spark.createDataFrame([(1,), (2,)], "b int")
    cut = [left.join(right.where(F.col("b") == b), F.col("a") == F.col("b"), "left") for b in (1, 2)]
    assert cut[0].union(cut[1]).count() == 4 and left.join(right, F.col("a") == F.col("b"), "left").count() == 2


def test_host_keeps_the_rest(spark, sf):
    q = host.Query(("lineitem", "orders", "customer"), (workloads.LO, workloads.OC), (), {}, ("c_mktsegment",), (Agg("count_star", "n"),), (lambda df: df.orderBy("n"),))
    sizes = {"lineitem": 100, "orders": 20, "customer": 5}
    block, residual = host.plan(q, sizes)
    assert block.aggs and set(block.tables) == {"lineitem", "orders", "customer"}
    q2 = host.Query(("lineitem", "orders"), (workloads.LO,), (host.HostJoin("customer", (("o_custkey", "c_custkey"),), "left"),), {}, ("c_mktsegment",), (Agg("count_star", "n"),))
    block2, residual2 = host.plan(q2, sizes)
    assert not block2.aggs
    from fragjoin.plans import execute

    tables = {t: catalog.load(spark, sf, t) for t in sizes}
    block2 = host.project(block2, block2.project, {t: df.columns for t, df in tables.items()})
    rows = residual2(execute.plain(block2, tables), tables)
    want = residual(execute.plain(block, tables), tables)
    assert sorted(map(tuple, rows.collect())) == sorted(map(tuple, want.collect()))


def _cell(spark, loads, slack=0.5, max_late=1, policy="reassign"):
    units = spark.createDataFrame([("s", i, f"w{i}", 100.0) for i in range(len(loads))], "scenario string, wu int, worker string, bytes double")
    w = spark.createDataFrame([("s", f"w{i}", 1.0, float(x)) for i, x in enumerate(loads)], "scenario string, worker string, lambda double, load double")
    return runtime.simulate(units, w, slack, max_late, policy)


def test_model_of_late_units(spark):
    end = lambda *a, **k: _cell(spark, *a, **k).agg(F.max("end_time")).first()[0]
    assert end([0, 0, 0, 0, 0]) == 100
    assert end([0.5, 0, 0, 0, 0]) == 200  # the copy would end at 250
    assert end([0.8, 0, 0, 0, 0]) == pytest.approx(250)  # the copy wins over 500
    assert end([1.0, 0, 0, 0, 0]) == pytest.approx(250)
    assert end([1.0, 0, 0, 0, 0], policy="static") == float("inf")
    assert end([1.0, 1.0, 0, 0, 0]) == float("inf")  # more silent units than the rule covers
    assert end([1.0, 1.0, 0, 0, 0], max_late=2) == pytest.approx(250)
    assert runtime.speculation_conf(10)["spark.speculation.quantile"] == "0.9"


def _units(spark, n=3):
    return [spark.range(100).where(F.col("id") % n == i).groupBy().agg(F.sum("id").alias("s"), F.count("*").alias("n")) for i in range(n)]


def test_failed_and_late_units_count_once(spark):
    def fault(wu, attempt, stop):
        if wu == 0 and attempt == 0:
            raise RuntimeError("gone")
        if wu == 2 and attempt == 0:
            stop.wait(60)

    began = time.monotonic()
    r = runtime.run_units(spark, _units(spark), ["a", "b", "c"], slack=0.2, fault=fault)
    assert time.monotonic() - began < 50
    assert r.frame.agg(F.sum("s"), F.sum("n")).first() == (4950, 100)
    assert [f[0] for f in r.failures][0] == 0 and [c[0] for c in r.copies] == [2]
    assert r.winners[2].number == 1 and r.frame.count() == 3


def test_cursor(spark):
    c = runtime.Cursor(spark.range(10)).open()
    assert len(c.fetch(4)) == 4 and len(c.fetch(100)) == 6
    c.close()
    with pytest.raises(RuntimeError):
        c.fetch(1)


def test_byte_ranges_cover_at_every_offset(tmp_path):
    lines = [b"1,a", b"22,", b"333,ccc", b"4,d", b"55,ee", b"6,f", b"77,last"]
    f = tmp_path / "x.csv"
    f.write_bytes(b"\n".join(lines))
    n = f.stat().st_size
    for cut in range(n + 1):
        got = [*segment_csv.records(str(f), 0, cut), *segment_csv.records(str(f), cut, n)]
        assert got == lines
    for parts in (1, 3, 7, 50, 400):
        assert [r for lo, hi in segment_csv.ranges(n, parts) for r in segment_csv.records(str(f), lo, hi)] == lines


def test_csv_source(spark, sf, tmp_path):
    segment_csv.register(spark)
    df = catalog.load(spark, sf, "orders").coalesce(1)
    segment_csv.export(df, str(tmp_path / "o"))
    got = spark.read.format("segment_csv").schema(catalog.SCHEMAS["orders"]).option("path", str(tmp_path / "o")).option("parts", "5").load()
    assert got.count() == 1500 and got.exceptAll(df).count() == 0
    with pytest.raises(Exception):
        spark.read.format("segment_csv").option("path", str(tmp_path / "o")).load().count()


def test_calibration_recovers_planted_rates(spark):
    rows = [(f"w{i}", b, 1e-6 * (i + 1) * b) for i in range(3) for b in (1000, 5000, 9000)] + [("w9", 1000, 5.0)]
    got = {r["worker"]: r for r in workers.calibrate(spark.createDataFrame(rows, "worker string, bytes long, seconds double")).collect()}
    assert got["w1"]["lambda"] == pytest.approx(2e-6) and got["w1"]["throughput"] == pytest.approx(5e5)
    assert got["w9"]["slope"] is None and got["w9"]["lambda"] == pytest.approx(2e-6)
    picked = workers.pick(spark.createDataFrame([("a", 1.0, 0.9, True), ("b", 2.0, 0.0, True), ("c", 1.0, 0.0, False), ("d", 3.0, 0.0, True)], "worker string, lambda double, load double, idle boolean"), 2)
    assert [r["worker"] for r in picked.collect()] == ["b", "d"]


def test_python_functions_and_their_built_in_twins(spark):
    df = spark.createDataFrame([(0.5,), (0.0,), (1.0,)], "load double")
    assert [r[0] for r in df.select(workers.slowdown_udf()("load")).collect()] == [2.0, 1.0, float("inf")]
    s = spark.createDataFrame([("a", 2.0, 4.0), ("a", 4.0, 8.0)], "worker string, bytes double, seconds double")
    assert s.groupBy("worker").agg(workers.slope_udaf()("bytes", "seconds").alias("x")).first()["x"] == pytest.approx(2.0)
    workers.register_segments(spark)
    assert [tuple(r) for r in spark.sql("SELECT * FROM segments(10, 3) ORDER BY seg").collect()] == [(0, 0, 4), (1, 4, 7), (2, 7, 10)]


def test_stream_equals_batch_and_drops_late_rows(spark, sf, tmp_path):
    events = catalog.load(spark, sf, "events").where("event_id < 200")
    first, more, late = events.where("event_id BETWEEN 100 AND 149"), events.where("event_id >= 150"), events.where("event_id < 5")
    first.coalesce(1).write.parquet(str(tmp_path / "events0"))
    time.sleep(1.1)
    more.coalesce(1).write.parquet(str(tmp_path / "events1"))
    of = monitor.samples(spark.readStream.schema(monitor.EVENTS).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "events*")))
    got = monitor.drain(monitor.loads(of, "1 hour", late="1 hour"), "late", ["window", "worker"])
    assert got.agg(F.sum("n")).first()[0] == 100
    time.sleep(1.1)
    late.coalesce(1).write.parquet(str(tmp_path / "events2"))
    of = monitor.samples(spark.readStream.schema(monitor.EVENTS).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "events*")))
    got = monitor.drain(monitor.loads(of, "1 hour", late="1 hour"), "late", ["window", "worker"])
    assert got.agg(F.sum("n")).first()[0] == 100  # rows before the watermark of the batch before do not count
    assert monitor.sessions(monitor.samples(events)).agg(F.sum("n")).first()[0] == 200
    assert monitor.once(monitor.samples(events.union(events))).count() == 200
