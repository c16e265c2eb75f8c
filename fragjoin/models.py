"""Allocation tables, cost measures and run models as small DataFrames with SQL twins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fragjoin import runtime
from fragjoin.functions import workers as wf
from fragjoin.operators import segment
from fragjoin.plans import allocate, costs, execute, nested, pull
from fragjoin.plans.workunits import UNIT
from fragjoin.sources import catalog
from fragjoin.streaming import monitor
from fragjoin.workloads import SQL, W1, W2, W4_W1, W4_W3, add, shown

MS = (1, 2, 4, 5, 8, 10, 16, 64, 100)
W = catalog.WIDTHS
_L, _O, _S = (f"(SELECT count(*) * {W[t]}.0::DOUBLE FROM {t})" for t in ("lineitem", "orders", "supplier"))
_MS = f"(SELECT unnest([{', '.join(map(str, MS))}]) AS m)"
_BEST1 = f"""(SELECT m, arg_min(p, {{}}) AS p FROM (SELECT m, p FROM {_MS} t, (SELECT unnest(generate_series(1, {max(MS)})) AS p) d WHERE m % p = 0) x GROUP BY m)"""
_ALLOC1 = _BEST1.format(f"round({_L} / p + {_O} * p / m, 6)")


def _table(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def _sizes(spark, sf_dir, *names):
    return catalog.sizes(spark, sf_dir, names)


def alloc_symmetric(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _sizes(spark, sf_dir, "lineitem", "orders")
    return _table(spark, [(m, t, p) for m in MS for t, p in allocate.symmetric(s, m).items()], "m int, table_name string, p int")


def alloc_pair(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _sizes(spark, sf_dir, *W2.tables)
    pair = allocate.pick_pair(W2, s)
    return _table(spark, [(m, t, p) for m in MS for t, p in allocate.symmetric_pair(s, pair, m).items()], "m int, table_name string, p int")


def _ratio_rows(spark, sf_dir, fn):
    s = _sizes(spark, sf_dir, "lineitem", "orders")
    rows = []
    for m in MS:
        rows += [(m, "ridgrid", round(fn(s, allocate.symmetric(s, m), m), 6)), (m, "pairgrid", round(fn(s, allocate.symmetric_pair(s, ("lineitem", "orders"), m), m), 6))]
    return _table(spark, rows, "m int, variant string, ratio double")


def predicted_ratio(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _ratio_rows(spark, sf_dir, costs.ratio_vs_fullpart)


def read_amplification(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _ratio_rows(spark, sf_dir, costs.read_amplification)


def volume_offdiagonal(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _sizes(spark, sf_dir, "lineitem", "orders")
    return _table(spark, [(m, *(round(v, 3) for v in costs.volume(s, m))) for m in MS], "m int, grid_volume double, diagonal_volume double")


def redundancy(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _table(spark, [(m, k, round(costs.redundancy(k, m), 9)) for m in MS for k in ("reassign", "mirror")], "m int, kind string, factor double")


def hetero_curve(spark: SparkSession, sf_dir: str, slow: float = 2.5) -> DataFrame:
    """Two fast workers and slow ones beside them: asymmetric, symmetric and perfect partitioning in equal parts."""
    s = _sizes(spark, sf_dir, "lineitem", "orders")
    rows = []
    for m in range(2, 10):
        rates, p = [1.0] * min(m, 2) + [slow] * (m - 2), {"lineitem": m, "orders": 1}
        rows.append((m, "asym", round(allocate.asymmetric(s, p, rates).rt, 3)))
        rows.append((m, "sym", round(max(rates) * sum(costs.share(s, p)), 3)))
        rows.append((m, "fullpart", round(max(rates) * sum(s.values()) / m, 3)))
    return _table(spark, rows, "m int, policy string, rt double")


def imbalance(spark: SparkSession, sf_dir: str, m: int = 5, slow: float = 2.5) -> DataFrame:
    s = _sizes(spark, sf_dir, "lineitem", "orders")
    rates, p = [1.0, 1.0] + [slow] * (m - 2), {"lineitem": m, "orders": 1}
    a = allocate.asymmetric(s, p, rates)
    rows = [("asym", f"w{c[-1]}", round(t, 3)) for c, t in a.times().items()]
    rows += [("sym", f"w{i}", round(r * sum(costs.share(s, p)), 3)) for i, r in enumerate(rates)]
    return _table(spark, rows, "policy string, worker string, t double")


def simulate_load(spark: SparkSession, sf_dir: str, m: int = 5, slack: float = 0.5) -> DataFrame:
    """Response time of the two-table block when one of five workers carries a load of 0 to 100 per cent (null: never ends)."""
    s = _sizes(spark, sf_dir, "lineitem", "orders")
    unit = {"ridgrid": s["lineitem"] / m + s["orders"], "pairgrid": (s["lineitem"] + s["orders"]) / m, "fullpart": (s["lineitem"] + s["orders"]) / m}
    kinds = F.array(*[F.struct(F.lit(k).alias("variant"), F.lit(b).alias("bytes")) for k, b in unit.items()])
    cells = spark.range(0, 101, 5).select(F.col("id").cast("int").alias("load_pct"), F.explode(kinds).alias("k")).crossJoin(spark.range(m).select(F.col("id").cast("int").alias("wu")))
    cells = cells.select(F.concat_ws("/", "k.variant", "load_pct").alias("scenario"), "load_pct", "k.variant", "k.bytes", "wu", F.concat(F.lit("w"), F.col("wu").cast("string")).alias("worker"))
    workers = cells.select("scenario", "worker", F.lit(1.0).alias("lambda"), F.when(F.col("wu") == 0, F.col("load_pct") / 100).otherwise(0.0).alias("load"))
    out = None
    for policy, names in (("reassign", ["ridgrid", "pairgrid"]), ("static", ["fullpart"])):
        one = runtime.simulate(cells.where(F.col("variant").isin(names)).select("scenario", "wu", "worker", "bytes"), workers, slack, policy=policy)
        out = one if out is None else out.unionByName(one)
    end = F.max("end_time").alias("rt")
    return out.groupBy("scenario").agg(end).select(F.split_part("scenario", F.lit("/"), F.lit(2)).cast("int").alias("load_pct"), F.split_part("scenario", F.lit("/"), F.lit(1)).alias("variant"), F.when(F.col("rt") < float("inf"), F.round("rt", 3)).alias("rt"))


def simulate_series(spark: SparkSession, sf_dir: str, m: int = 5, iterations: int = 8) -> DataFrame:
    """A sequence of queries, 75 per cent load on one worker from the third on, one spare worker: dynamic choice of workers against static placement."""
    s = _sizes(spark, sf_dir, "lineitem", "orders")
    loads = spark.range(1, iterations + 1).select(F.col("id").cast("int").alias("iteration")).crossJoin(spark.range(m + 1).select(F.concat(F.lit("w"), F.col("id").cast("string")).alias("worker")))
    loads = loads.withColumns({"lambda": F.lit(1.0), "load": F.when((F.col("worker") == "w0") & (F.col("iteration") >= 3), 0.75).otherwise(0.0)})
    out = None
    for policy, unit in (("dynamic", s["lineitem"] / m + s["orders"]), ("static", (s["lineitem"] + s["orders"]) / m)):
        one = runtime.simulate_series(spark, iterations, loads, m, unit, policy).select("iteration", F.lit(policy).alias("policy"), F.round("rt", 3).alias("rt"))
        out = one if out is None else out.unionByName(one)
    return out


def calibrate_lambda(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = catalog.load(spark, sf_dir, "events")
    samples = e.select(F.concat(F.lit("w"), F.pmod("user_id", F.lit(10)).cast("string")).alias("worker"), F.col("event_id").alias("bytes"), F.col("value").alias("seconds"))
    return wf.calibrate(samples).select("worker", F.round(F.col("lambda") * 1e6, 6).alias("lambda_e6"), F.round(F.col("slope") * 1e6, 6).alias("slope_e6"))


def pick_workers(spark: SparkSession, sf_dir: str, m: int = 4) -> DataFrame:
    """The m fastest by mean sample, loads scaled into [0, 1)."""
    e = monitor.samples(catalog.load(spark, sf_dir, "events"))
    by = e.groupBy("worker").agg(F.avg(F.least(F.greatest(F.col("load") / 1000, F.lit(0.0)), F.lit(0.99))).alias("load"), F.count("*").alias("k"))
    return wf.pick(by.select("worker", F.lit(1.0).alias("lambda"), "load", F.lit(True).alias("idle")), m).select("worker", F.round("score", 6).alias("score"))


_COLS = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]
_OCOLS = ["o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority"]


def segments_lineitem(spark: SparkSession, sf_dir: str, p: int = 7) -> DataFrame:
    """Record-id segments along a total order of all columns."""
    df = catalog.load(spark, sf_dir, "lineitem")
    seg = segment.by_rid(segment.ordered_rids(df, _COLS), p, df.count())
    return seg.groupBy(F.col(segment.SEG).alias("seg")).agg(F.count("*").alias("n_rows"), F.min("l_orderkey").alias("min_key"), F.max("l_orderkey").alias("max_key"))


def _ordered_units(spark, sf_dir, layout):
    inputs = {t: catalog.load(spark, sf_dir, t) for t in ("lineitem", "orders")}
    rows = catalog.rows(spark, sf_dir, inputs)
    return execute.tag(W1, inputs, layout, rows, {"lineitem": _COLS, "orders": _OCOLS})[0]


def unit_cover(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What each of 5 x 2 units holds and joins: every joined row is in exactly one."""
    parts = _ordered_units(spark, sf_dir, execute.ridgrid(("lineitem", "orders"), {"lineitem": 5, "orders": 2}))
    left = parts["lineitem"].groupBy(UNIT).agg(F.count("*").alias("n_left"))
    right = parts["orders"].groupBy(UNIT).agg(F.count("*").alias("n_right"))
    joined = execute.join_all(W1, parts, set(parts), "shuffle_hash").groupBy(UNIT).agg(F.count("*").alias("n_joined"))
    out = left.join(right, UNIT, "full").join(joined, UNIT, "left")
    return out.select(F.col(UNIT).alias("wu"), "n_left", "n_right", F.coalesce("n_joined", F.lit(0)).alias("n_joined"))


def agg_pushdown_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows that each unit returns with aggregation pushed down, and those it would return without."""
    parts = _ordered_units(spark, sf_dir, execute.ridgrid(("lineitem", "orders"), {"lineitem": 5, "orders": 2}))
    joined = execute.join_all(W1, parts, set(parts), "shuffle_hash")
    return joined.groupBy(UNIT, "o_orderpriority").agg(F.count("*").alias("k")).groupBy(F.col(UNIT).alias("wu")).agg(F.count("*").alias("n_groups"), F.sum("k").alias("n_rows"))


def w1_pull(spark: SparkSession, sf_dir: str, block=W1, m: int = 4, join_algo: str = "hash") -> DataFrame:
    rows = catalog.rows(spark, sf_dir, block.tables)
    sizes = {t: n * W[t] for t, n in rows.items()}
    return shown(pull.run(spark, sf_dir, block, execute.ridgrid(block.tables, allocate.symmetric(sizes, m)), rows, join_algo))


def w1_asym(spark: SparkSession, sf_dir: str, block=W1, rates=(1.0, 1.0, 2.5, 2.5, 2.5, 3.0)) -> DataFrame:
    """The block over nested bounds for two fast and four slow workers."""
    rows = catalog.rows(spark, sf_dir, block.tables)
    sizes = {t: n * W[t] for t, n in rows.items()}
    alloc = allocate.asymmetric(sizes, {"lineitem": 3, "orders": 2}, list(rates))
    return shown(nested.run(block, {t: catalog.load(spark, sf_dir, t, True) for t in block.tables}, alloc, rows))


def w2_asym(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three tables over nested bounds: the smallest is cut first, the largest last and most freely."""
    rows = catalog.rows(spark, sf_dir, W2.tables)
    alloc = allocate.asymmetric({t: n * W[t] for t, n in rows.items()}, {"lineitem": 2, "orders": 2, "supplier": 2}, [1.0, 1.0, 2.5, 2.5, 2.5, 3.0, 1.0, 2.0])
    return shown(nested.run(W2, {t: catalog.load(spark, sf_dir, t, True) for t in W2.tables}, alloc, rows))


def w1_pair_asym(spark: SparkSession, sf_dir: str, block=W1, rates=(1.0, 1.0, 2.5, 2.5, 2.5)) -> DataFrame:
    """The co-partitioned pair in key ranges of unequal weight, for two fast and three slow workers."""
    rows = catalog.rows(spark, sf_dir, block.tables)
    pair = ("lineitem", "orders")
    weights = allocate.asymmetric_pair({t: n * W[t] for t, n in rows.items()}, pair, list(rates))
    layout = execute.pairgrid(block.tables, pair, dict.fromkeys(pair, len(rates)), weights=tuple(weights))
    return shown(execute.tagged(block, {t: catalog.load(spark, sf_dir, t, True) for t in block.tables}, layout, rows))


def asym_shares(spark: SparkSession, sf_dir: str, rates=(1.0, 1.0, 2.5, 2.5, 2.5)) -> DataFrame:
    """Each worker's share of the pair: in proportion to its speed."""
    sizes = _sizes(spark, sf_dir, "lineitem", "orders")
    shares = allocate.asymmetric_pair(sizes, ("lineitem", "orders"), list(rates))
    return _table(spark, [(f"w{i}", round(s / sum(shares), 6)) for i, s in enumerate(shares)], "worker string, share double")


def agg_pushdown_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes that 5 x 2 units return with aggregation pushed down, and without (joined columns of the block)."""
    parts = _ordered_units(spark, sf_dir, execute.ridgrid(("lineitem", "orders"), {"lineitem": 5, "orders": 2}))
    joined = execute.join_all(W1, parts, set(parts), "shuffle_hash").select(UNIT, "o_orderpriority", "l_quantity")
    small = joined.groupBy(UNIT, "o_orderpriority").agg(F.sum("l_quantity").alias("q"))
    size = lambda df: df.agg(F.sum(catalog.row_bytes(df.drop(UNIT)).cast("long")).alias("n_bytes"))
    return size(small).select(F.lit("aggregated").alias("returned"), "n_bytes").unionAll(size(joined).select(F.lit("joined"), "n_bytes"))


def w4_sweep(spark: SparkSession, sf_dir: str, method: str = "pairgrid") -> DataFrame:
    """The two-table block under a selection that keeps 2 to 100 % of the large table."""
    from fragjoin.plans import engine
    from fragjoin.plans.block import Agg, Block

    out = None
    for most in SWEEP:
        block = Block(W1.tables, W1.joins, W1.group_by, (Agg("count_star", "n"),), {"lineitem": f"l_quantity <= {most}"})
        one = engine.run(spark, sf_dir, block, method, 4).select(F.lit(most).alias("most"), "*")
        out = one if out is None else out.unionAll(one)
    return out


#: Quantities run from 1 to 50: the selection keeps twice this many per cent.
SWEEP = (1, 5, 12, 25, 37, 50)


def w12_events(spark: SparkSession, sf_dir: str, method: str = "pairgrid") -> DataFrame:
    """A table against itself: views of a user before its purchases."""
    from fragjoin.plans import engine
    from fragjoin.plans.block import Agg, Block, Join

    block = Block(("views", "buys"), (Join("views", "buys", (("v_user", "b_user"),), "v_ts < b_ts"),), ("b_user",), (Agg("count_star", "n"), Agg("min", "first_view", "v_id")))
    inputs = {}
    for t, kind in (("views", "view"), ("buys", "purchase")):
        df = catalog.load(spark, sf_dir, "events", True).where(F.col("event_type") == kind)
        inputs[t] = df.select(*[F.col(c).alias(f"{t[0]}_{n}") for c, n in (("event_id", "id"), ("user_id", "user"), ("ts", "ts"))], catalog.FILE, catalog.ROW)
    # Filtered before numbering: ids follow an order of their own.
    if method == "ridgrid":
        inputs = {t: segment.ordered_rids(df.drop(catalog.FILE, catalog.ROW), [f"{t[0]}_id"]).withColumn(catalog.FILE, F.lit("one")).withColumnRenamed(segment.RID, catalog.ROW) for t, df in inputs.items()}
    rows = {t: df.count() for t, df in inputs.items()}
    return engine.run(spark, sf_dir, block, method, 4, inputs=inputs, rows=rows)


def stream_load(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = monitor.drain(monitor.loads(monitor.samples(monitor.source(spark, sf_dir)), "1 day"), "stream-load", ["window", "worker"])
    return got.select(F.date_format(F.col("window.start"), "yyyy-MM-dd").alias("window_start"), "worker", F.round("mean_load", 6).alias("mean_load"), "n")


def stream_load_batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = monitor.loads(monitor.samples(catalog.load(spark, sf_dir, "events")), "1 day")
    return got.select(F.date_format(F.col("window.start"), "yyyy-MM-dd").alias("window_start"), "worker", F.round("mean_load", 6).alias("mean_load"), "n")


def stream_block(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events as a stream against a static table of workers, partial aggregates a micro-batch."""
    from fragjoin.plans.block import Agg

    dims = spark.range(10).select(F.concat(F.lit("w"), F.col("id").cast("string")).alias("worker"), (F.col("id") % 3).cast("int").alias("rack"))
    got = monitor.block_over_stream(monitor.samples(monitor.source(spark, sf_dir)), dims, "worker", ["rack", "event_type"], (Agg("count_star", "n"), Agg("avg", "mean_load", "load")))
    return got.withColumn("mean_load", F.round("mean_load", 6))


def run_units_fault(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Units as separate jobs, one of which fails at first: the answer is that of all units once."""
    from fragjoin.plans import aggregate

    rows = catalog.rows(spark, sf_dir, W1.tables)
    inputs = {t: catalog.load(spark, sf_dir, t, True) for t in W1.tables}
    units = execute.unit_frames(W1, inputs, execute.ridgrid(W1.tables, {"lineitem": 3, "orders": 1}), rows)

    def fault(wu, attempt, _stop):
        if wu == 1 and attempt == 0:
            raise RuntimeError("worker left")

    report = runtime.run_units(spark, units, ["w0", "w1", "w2"], fault=fault, name="w1")
    return shown(aggregate.final(report.frame, W1.group_by, W1.aggs))


def run_units_load(spark: SparkSession, sf_dir: str, late: tuple[int, ...] = (0, 2), m: int = 5) -> DataFrame:
    """Units as separate jobs while some workers hang: their late units are copied to those that have finished, each counts once."""
    from fragjoin.plans import aggregate

    rows = catalog.rows(spark, sf_dir, W1.tables)
    inputs = {t: catalog.load(spark, sf_dir, t, True) for t in W1.tables}
    units = execute.unit_frames(W1, inputs, execute.ridgrid(W1.tables, {"lineitem": m, "orders": 1}), rows)

    def hang(wu, attempt, stop):
        if wu in late and attempt == 0:
            stop.wait(600)

    report = runtime.run_units(spark, units, [f"w{i}" for i in range(m)], slack=0.1, max_late=len(late), fault=hang, name="w1-load")
    assert sorted(wu for wu, _ in report.copies) == sorted(late)
    return shown(aggregate.final(report.frame, W1.group_by, W1.aggs))


def latest_load(spark: SparkSession, sf_dir: str) -> DataFrame:
    return monitor.latest(monitor.samples(catalog.load(spark, sf_dir, "events"))).select("worker", "load", F.date_format("ts", "yyyy-MM-dd HH:mm:ss").alias("ts"))


_UNIT_SQL = f"""
l AS (SELECT l_orderkey, ((row_number() OVER (ORDER BY {', '.join(_COLS)}) - 1) * 5) // (SELECT count(*) FROM lineitem) AS a FROM lineitem),
o AS (SELECT o_orderkey, o_orderpriority, ((row_number() OVER (ORDER BY {', '.join(_OCOLS)}) - 1) * 2) // (SELECT count(*) FROM orders) AS b FROM orders)"""


def register() -> None:
    from functools import partial

    from fragjoin.workloads import _W1, _W2

    add("alloc_symmetric", alloc_symmetric, f"SELECT m, t.n AS table_name, (CASE WHEN t.n = 'lineitem' THEN p ELSE m // p END)::INT AS p FROM {_ALLOC1} x, (VALUES ('lineitem'), ('orders')) t(n)")
    pair = _BEST1.format(f"round(({_L} + {_O}) / p + {_S} * p / m, 6)")
    add("alloc_pair", alloc_pair, f"SELECT m, t.n AS table_name, (CASE WHEN t.n = 'supplier' THEN m // p ELSE p END)::INT AS p FROM {pair} x, (VALUES ('lineitem'), ('orders'), ('supplier')) t(n)")
    ratio = f"SELECT m, 'ridgrid' AS variant, round(({_L} / p + {_O} * p / m) / (({_L} + {_O}) / m), 6) AS ratio FROM {_ALLOC1} x UNION ALL SELECT m, 'pairgrid', 1.0 FROM {_MS} y"
    add("predicted_ratio", predicted_ratio, ratio)
    add("read_amplification", read_amplification, ratio)
    add("volume_offdiagonal", volume_offdiagonal, f"SELECT m, round({_L} * {_O}, 3) AS grid_volume, round({_L} * {_O} / m, 3) AS diagonal_volume FROM {_MS} x")
    add("redundancy", redundancy, f"SELECT m, 'mirror' AS kind, 2.0::DOUBLE AS factor FROM {_MS} x UNION ALL SELECT m, 'reassign', round((m + 1)::DOUBLE / m, 9) FROM {_MS} x")
    add("hetero_curve", hetero_curve, f"""
WITH c AS (SELECT m::INT AS m, least(m, 2) + (m - 2) / 2.5::DOUBLE AS speed, CASE WHEN m > 2 THEN 2.5::DOUBLE ELSE 1 END AS worst FROM generate_series(2, 9) g(m))
SELECT m, 'asym' AS policy, round(({_L} + m * {_O}) / speed, 3) AS rt FROM c
UNION ALL SELECT m, 'sym', round(worst * ({_L} / m + {_O}), 3) FROM c UNION ALL SELECT m, 'fullpart', round(worst * ({_L} + {_O}) / m, 3) FROM c""")
    add("imbalance", imbalance, f"""
WITH w AS (SELECT 'w' || i AS worker, CASE WHEN i < 2 THEN 1.0::DOUBLE ELSE 2.5 END AS lam FROM generate_series(0, 4) g(i))
SELECT 'sym' AS policy, worker, round(lam * ({_L} / 5 + {_O}), 3) AS t FROM w
UNION ALL SELECT 'asym', worker, round(({_L} + 5 * {_O}) / (SELECT sum(1 / lam) FROM w), 3) FROM w""")
    add("simulate_load", simulate_load, f"""
WITH c AS (SELECT i::INT AS load_pct, i / 100.0::DOUBLE AS x, variant, CASE WHEN variant = 'ridgrid' THEN {_L} / 5 + {_O} ELSE ({_L} + {_O}) / 5 END AS f
           FROM generate_series(0, 100, 5) g(i), (VALUES ('ridgrid'), ('pairgrid'), ('fullpart')) v(variant))
SELECT load_pct, variant, round(CASE WHEN variant = 'fullpart' OR (x < 1 AND 1 / (1 - x) <= 1.5) THEN CASE WHEN x < 1 THEN f / (1 - x) END
  WHEN x = 1 THEN 2.5 * f ELSE least(f / (1 - x), 2.5 * f) END, 3) AS rt FROM c""")
    add("simulate_series", simulate_series, f"""
WITH i AS (SELECT unnest(generate_series(1, 8))::INT AS iteration)
SELECT iteration, 'static' AS policy, round(({_L} + {_O}) / 5 * CASE WHEN iteration >= 3 THEN 4 ELSE 1 END, 3) AS rt FROM i
UNION ALL SELECT iteration, 'dynamic', round(({_L} / 5 + {_O}) * CASE WHEN iteration = 3 THEN 4 ELSE 1 END, 3) FROM i""")
    add("calibrate_lambda", calibrate_lambda, "SELECT 'w' || (user_id % 10) AS worker, round(sum(event_id::DOUBLE * value) / sum(event_id::DOUBLE * event_id) * 1e6, 6) AS lambda_e6, round(regr_slope(value, event_id::DOUBLE) * 1e6, 6) AS slope_e6 FROM events GROUP BY 1")
    add("pick_workers", pick_workers, "SELECT worker, round(1 / (1 - l), 6) AS score FROM (SELECT 'w' || (user_id % 10) AS worker, avg(least(greatest(value / 1000, 0.0), 0.99)) AS l FROM events GROUP BY 1) x ORDER BY 1 / (1 - l), worker LIMIT 4")
    add("segments_lineitem", segments_lineitem, f"SELECT (((r - 1) * 7) // n)::INT AS seg, count(*) AS n_rows, min(l_orderkey) AS min_key, max(l_orderkey) AS max_key FROM (SELECT l_orderkey, row_number() OVER (ORDER BY {', '.join(_COLS)}) AS r, count(*) OVER () AS n FROM lineitem) x GROUP BY 1")
    add("unit_cover", unit_cover, f"""WITH {_UNIT_SQL},
u AS (SELECT a, b FROM (SELECT unnest(range(5)) AS a) x, (SELECT unnest(range(2)) AS b) y),
j AS (SELECT a, b, count(*) AS k FROM l JOIN o ON l_orderkey = o_orderkey GROUP BY 1, 2)
SELECT (u.a * 2 + u.b)::INT AS wu, (SELECT count(*) FROM l WHERE l.a = u.a) AS n_left, (SELECT count(*) FROM o WHERE o.b = u.b) AS n_right, coalesce(k, 0) AS n_joined FROM u LEFT JOIN j USING (a, b)""")
    add("agg_pushdown_rows", agg_pushdown_rows, f"WITH {_UNIT_SQL} SELECT (a * 2 + b)::INT AS wu, count(DISTINCT o_orderpriority) AS n_groups, count(*)::BIGINT AS n_rows FROM l JOIN o ON l_orderkey = o_orderkey GROUP BY 1")
    add("w1_pull", w1_pull, _W1)
    add("w2_pull", partial(w1_pull, block=W2), _W2)
    add("w2_pull_merge", partial(w1_pull, block=W2, join_algo="merge"), _W2)
    add("w4_pull", partial(w1_pull, block=W4_W1), SQL["w4_w1_ridgrid"])
    add("w4_w3_pull", partial(w1_pull, block=W4_W3), SQL["w4_w3_ridgrid"])
    add("w1_asym", w1_asym, _W1)
    add("w2_asym", w2_asym, _W2)
    add("w1_pair_asym", w1_pair_asym, _W1)
    add("w2_pair_asym", partial(w1_pair_asym, block=W2), _W2)
    add("asym_shares", asym_shares, "SELECT 'w' || i AS worker, round((CASE WHEN i < 2 THEN 1.0 ELSE 0.4 END)::DOUBLE / 3.2, 6) AS share FROM generate_series(0, 4) g(i)")
    add("agg_pushdown_bytes", agg_pushdown_bytes, f"""WITH {_UNIT_SQL},
j AS (SELECT a, b, o_orderpriority, octet_length(encode(o_orderpriority)) + 8 AS w FROM l JOIN o ON l_orderkey = o_orderkey)
SELECT 'joined' AS returned, sum(w)::BIGINT AS n_bytes FROM j UNION ALL SELECT 'aggregated', sum(w)::BIGINT FROM (SELECT DISTINCT a, b, o_orderpriority, w FROM j) d""")
    swept = " UNION ALL ".join(f"SELECT {k} AS most, o_orderpriority, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_quantity <= {k} GROUP BY 2" for k in SWEEP)
    for m in ("ridgrid", "pairgrid"):
        add(f"w4_sweep_{m}", partial(w4_sweep, method=m), swept)
        add(f"w12_events_{m}", partial(w12_events, method=m), "SELECT b.user_id AS b_user, count(*) AS n, min(v.event_id) AS first_view FROM events v JOIN events b ON v.user_id = b.user_id AND v.ts < b.ts WHERE v.event_type = 'view' AND b.event_type = 'purchase' GROUP BY 1")
    day = "SELECT strftime(ts, '%Y-%m-%d') AS window_start, 'w' || (user_id % 10) AS worker, round(avg(value), 6) AS mean_load, count(*) AS n FROM events GROUP BY 1, 2"
    add("stream_load", stream_load, day)
    add("stream_load_batch", stream_load_batch, day)
    add("stream_block", stream_block, "SELECT (user_id % 10 % 3)::INT AS rack, event_type, count(*) AS n, round(avg(value), 6) AS mean_load FROM events GROUP BY 1, 2")
    add("run_units_fault", run_units_fault, _W1)
    add("run_units_load", run_units_load, _W1)
    add("latest_load", latest_load, "SELECT 'w' || (user_id % 10) AS worker, arg_max(value, (ts, event_id)) AS load, strftime(max(ts), '%Y-%m-%d %H:%M:%S') AS ts FROM events GROUP BY 1")
