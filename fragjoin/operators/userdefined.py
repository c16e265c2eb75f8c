"""User-defined functions at the three places a block can have them, each beside its native form.

A deterministic scalar function may be pushed; a user-defined aggregate does not decompose, so
only the joined rows are pushed and the host aggregates; a table function makes segment bounds.
"""

from __future__ import annotations

import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

from fragjoin.plans import engine, gate
from fragjoin.plans.block import Agg, Block, Join
from fragjoin.sources import catalog


def slow_down():
    """1 / (1 - load), none at full load. Made here, not at import: functions inside travel by value."""

    def factor(load: pa.Array) -> pa.Array:
        free = pc.subtract(1.0, load)
        return pc.divide(1.0, pc.if_else(pc.greater(free, 0.0), free, pa.scalar(None, pa.float64())))

    return F.arrow_udf(factor, DoubleType())


def slope():
    """Least-squares slope of a group. Holds one group: for groups of bounded size."""

    def of(y: pd.Series, x: pd.Series) -> float:
        dx = x - x.mean()
        spread = float((dx * dx).sum())
        return float((dx * (y - y.mean())).sum()) / spread if spread else None

    return F.pandas_udf(of, DoubleType())


def segment_bounds():
    """Table function (rows, p) -> (seg, low, high): record-id ranges of equal size."""

    @F.udtf(returnType="seg int, low bigint, high bigint")
    class Bounds:
        def eval(self, n: int, p: int):
            for i in range(p):
                yield i, -(-i * n // p), -(-(i + 1) * n // p)

    return Bounds


def udf_slowdown(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Slow-down of each worker's reported load, through a function in Arrow batches."""
    load = F.least(F.greatest(F.col("value") / 1000, F.lit(0.0)), F.lit(1.0))
    return catalog.load(spark, sf_dir, "events").select("event_id", F.round(slow_down()(load), 6).alias("factor"))


def udaf_slope(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds a byte of each of many workers as a user-defined aggregate; the gate keeps it with the host."""
    rows = catalog.load(spark, sf_dir, "events").select("user_id", "value", F.col("event_id").cast("double").alias("x"))
    found = rows.groupBy("user_id").agg((slope()("value", "x") * 1e6).alias("s"))
    assert gate.classify_df(found).ok == "spj_only"
    return found.select("user_id", F.round("s", 5).alias("slope_e6"))


def udtf_segments(spark: SparkSession, sf_dir: str, p: int = 7) -> DataFrame:
    """Record-id ranges of two tables from a table function, applied to a row count each."""
    counted = catalog.rows(spark, sf_dir, ("lineitem", "orders"))
    out = None
    for t in sorted(counted):
        one = segment_bounds()(F.lit(counted[t]), F.lit(p)).select(F.lit(t).alias("table_name"), "seg", "low", "high")
        out = one if out is None else out.unionAll(one)
    return out


def host_holistic(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Aggregates that do not decompose: units return joined rows only, the host computes medians and sets over them."""
    block = Block(("lineitem", "orders"), (Join("lineitem", "orders", (("l_orderkey", "o_orderkey"),)),), project=("o_orderpriority", "l_quantity", "l_suppkey"))
    by = Block(block.tables, block.joins, ("o_orderpriority",), (Agg("median", "median_qty", "l_quantity"),))
    assert gate.classify(by).ok == "spj_only"
    joined = engine.run(spark, sf_dir, block, "pairgrid", 4)
    return joined.groupBy("o_orderpriority").agg(F.median("l_quantity").alias("median_qty"), F.size(F.collect_set("l_suppkey")).alias("suppliers"))


#: One aggregate a row: its name and what the gate says of a block under it.
VERDICTS = (
    ("count", "block"), ("sum", "block"), ("avg", "block"), ("stddev", "block"), ("corr", "block"), ("regr_slope", "block"), ("count_distinct", "block"), ("bool_and", "block"),
    ("collect_set", "spj_only"), ("max_by", "spj_only"), ("kurtosis", "spj_only"), ("skewness", "spj_only"), ("listagg", "spj_only"), ("median", "spj_only"),
    ("sum_distinct", "spj_only"), ("filtered_sum", "spj_only"), ("udaf", "spj_only"), ("rand", "no"), ("outer_join", "no"), ("subquery", "no"),
)


def verdict_of(spark: SparkSession, sf_dir: str, name: str) -> str:
    nation, supplier = catalog.load(spark, sf_dir, "nation"), catalog.load(spark, sf_dir, "supplier")
    joined = supplier.join(nation, F.col("s_nationkey") == F.col("n_nationkey"), "left" if name == "outer_join" else "inner")
    x, y = F.col("s_acctbal"), F.col("s_suppkey")
    aggs = {
        "count": F.count(x), "sum": F.sum(x), "avg": F.avg(x), "stddev": F.stddev(x), "corr": F.corr(x, y), "regr_slope": F.regr_slope(x, y), "count_distinct": F.count_distinct(y),
        "bool_and": F.bool_and(x > 0), "collect_set": F.collect_set(y), "max_by": F.max_by(x, y), "kurtosis": F.kurtosis(x), "skewness": F.skewness(x),
        "listagg": F.listagg("s_name"), "median": F.median(x), "sum_distinct": F.sum_distinct(y), "filtered_sum": F.expr("sum(s_acctbal) FILTER (WHERE s_suppkey > 1)"), "udaf": slope()(x, y.cast("double")),
    }
    if name == "rand":
        joined = joined.where(F.rand(1) < 0.5)
    if name == "subquery":
        supplier.createOrReplaceTempView("_fj_gate")
        joined = spark.sql("SELECT * FROM _fj_gate WHERE s_acctbal > (SELECT avg(s_acctbal) FROM _fj_gate)").withColumn("n_name", F.col("s_name"))
    return gate.classify_df(joined.groupBy("n_name").agg(aggs.get(name, F.count(x)).alias("v"))).ok


def gate_verdicts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the gate says of one block under each kind of aggregate."""
    return spark.createDataFrame([(n, verdict_of(spark, sf_dir, n)) for n, _ in VERDICTS], "name string, verdict string")


def register() -> None:
    from fragjoin.workloads import add

    add("udf_slowdown", udf_slowdown, "SELECT event_id, round(CASE WHEN l < 1 THEN 1 / (1 - l) END, 6) AS factor FROM (SELECT event_id, least(greatest(value / 1000, 0.0), 1.0)::DOUBLE AS l FROM events) x")
    add("udaf_slope", udaf_slope, "SELECT user_id, round(regr_slope(value, event_id::DOUBLE) * 1e6, 5) AS slope_e6 FROM events GROUP BY 1")
    add("udtf_segments", udtf_segments, """
SELECT t AS table_name, i::INT AS seg, ((i * n + 6) // 7)::BIGINT AS low, (((i + 1) * n + 6) // 7)::BIGINT AS high
FROM (SELECT 'lineitem' AS t, count(*) AS n FROM lineitem UNION ALL SELECT 'orders', count(*) FROM orders) x, generate_series(0, 6) g(i)""")
    add("host_holistic", host_holistic, """
SELECT o_orderpriority, median(l_quantity) AS median_qty, count(DISTINCT l_suppkey)::INT AS suppliers
FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1""")
    add("gate_verdicts", gate_verdicts, "SELECT * FROM (VALUES " + ", ".join(f"('{n}', '{v}')" for n, v in VERDICTS) + ") t(name, verdict)")
