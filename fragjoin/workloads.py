"""The experiment workloads, the surrounding operators and the models, as a registry of queries with SQL twins."""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fragjoin.plans import engine, execute
from fragjoin.plans.block import Agg, Block, Join

REV = "cast(l_extendedprice as decimal(18,2)) * (1 - cast(l_discount as decimal(18,2)))"
AGGS = (
    Agg("count_star", "n"), Agg("sum", "rev", REV), Agg("avg", "avg_qty", "l_quantity"),
    Agg("stddev_samp", "sd_qty", "l_quantity"), Agg("min", "min_ship", "l_shipdate"), Agg("max", "max_ship", "l_shipdate"),
)
LO = Join("lineitem", "orders", (("l_orderkey", "o_orderkey"),))
LS = Join("lineitem", "supplier", (("l_suppkey", "s_suppkey"),))
OC = Join("orders", "customer", (("o_custkey", "c_custkey"),))
NR = Join("nation", "region", (("n_regionkey", "r_regionkey"),))
CN = Join("customer", "nation", (("c_nationkey", "n_nationkey"),))
SN = Join("supplier", "nation", (("s_nationkey", "n_nationkey"),))
SIX = ("lineitem", "orders", "customer", "supplier", "nation", "region")

W1 = Block(("lineitem", "orders"), (LO,), ("o_orderpriority",), AGGS)
W2 = Block(("lineitem", "orders", "supplier"), (LO, LS), ("s_name",), AGGS)
W3 = Block(SIX, (LO, LS, OC, CN, NR), ("n_name",), AGGS)
W3S = Block(SIX, (LO, LS, OC, SN, NR), ("n_name",), AGGS)
W3L = Block(SIX, (LO, LS, OC, CN, SN, NR), ("n_name",), AGGS)
FILTER1 = {"lineitem": "l_shipdate >= timestamp_ntz'1995-01-01 00:00:00' AND l_shipdate < timestamp_ntz'1996-01-01 00:00:00' AND l_quantity < 25"}
W4_W1 = Block(W1.tables, W1.joins, W1.group_by, AGGS, FILTER1)
W4_W2 = Block(W2.tables, W2.joins, W2.group_by, AGGS, {"lineitem": "l_quantity BETWEEN 10 AND 12", "orders": "o_orderpriority = '1-URGENT'"})
W4_W3 = Block(W3.tables, W3.joins, W3.group_by, AGGS, {"region": "r_name IN ('ASIA', 'EUROPE') OR r_name LIKE '%1%'", "lineitem": "l_discount > 0.02"})
W4_EMPTY = Block(W1.tables, W1.joins, W1.group_by, AGGS, {"lineitem": "l_quantity < 0"})
LATE = "l_shipdate < o_orderdate + INTERVAL 60 DAYS"
W5_KEY = Block(("lineitem", "orders"), (Join("lineitem", "orders", (("l_orderkey", "o_orderkey"),), LATE),), ("o_orderpriority",), (Agg("count_star", "n"),))
W5 = Block(("customer", "supplier"), (Join("customer", "supplier", (), "c_nationkey = s_nationkey AND c_acctbal < s_acctbal"),), ("c_mktsegment",), (Agg("count_star", "n"),))
W12_PART = Block(("lineitem", "part"), (Join("lineitem", "part", (("l_partkey", "p_partkey"),)),), ("p_brand",), (Agg("count_star", "n"), Agg("sum", "rev", REV), Agg("count_distinct", "sizes", "p_size")))
W12_DOCS = Block(("documents", "marks"), (Join("documents", "marks", (("doc_id", "m_doc_id"),)),), ("lang", "quality"), (Agg("count_star", "n"), Agg("sum", "chars", "n_chars")))


def shown(df: DataFrame) -> DataFrame:
    """Columns in comparable types: exact sums as double, days as text, derived values to six digits."""
    out = {"rev": F.col("rev").cast("double"), "avg_qty": F.round("avg_qty", 6), "sd_qty": F.round("sd_qty", 6), "min_ship": F.date_format("min_ship", "yyyy-MM-dd"), "max_ship": F.date_format("max_ship", "yyyy-MM-dd")}
    return df.withColumns({c: v for c, v in out.items() if c in df.columns})


def _block(block: Block, spark: SparkSession, sf_dir: str, **how) -> DataFrame:
    return shown(engine.run(spark, sf_dir, block, **how))


def _docs(spark: SparkSession, sf_dir: str, **how) -> DataFrame:
    from fragjoin.sources import catalog

    inputs = {"documents": catalog.load(spark, sf_dir, "documents", True).drop("text"), "marks": catalog.load(spark, sf_dir, "labels", True).withColumnRenamed("doc_id", "m_doc_id")}
    rows = {"documents": inputs["documents"].count(), "marks": inputs["marks"].count()}
    return engine.run(spark, sf_dir, W12_DOCS, inputs=inputs, rows=rows, **how)


_SEL = """count(*) AS n, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2)) * (1 - CAST(l_discount AS DECIMAL(18,2)))) AS DOUBLE) AS rev,
 round(avg(l_quantity), 6) AS avg_qty, round(stddev_samp(l_quantity), 6) AS sd_qty,
 strftime(min(l_shipdate), '%Y-%m-%d') AS min_ship, strftime(max(l_shipdate), '%Y-%m-%d') AS max_ship"""
_LO = "lineitem JOIN orders ON l_orderkey = o_orderkey"
_LOS = f"{_LO} JOIN supplier ON l_suppkey = s_suppkey"
_SIX = f"{_LOS} JOIN customer ON o_custkey = c_custkey JOIN nation ON {{}} JOIN region ON n_regionkey = r_regionkey"


def _sql(key: str, tables: str, where: str = "TRUE") -> str:
    return f"SELECT {key}, {_SEL} FROM {tables} WHERE {where} GROUP BY {key}"


QUERIES: dict = {}
SQL: dict = {}


def add(name: str, fn, sql: str | None = None) -> None:
    QUERIES[name] = fn
    if sql:
        SQL[name] = sql


_W1, _W2 = _sql("o_orderpriority", _LO), _sql("s_name", _LOS)
_W3 = _sql("n_name", _SIX.format("c_nationkey = n_nationkey"))
for _m in ("ridgrid", "pairgrid", "fullpart", "exchange", "single", "default"):
    for _name, _b, _q in (("w1", W1, _W1), ("w2", W2, _W2), ("w3", W3, _W3)):
        add(f"{_name}_{_m}", partial(_block, _b, method=_m), _q)
for _name, _b, _q in (("w1", W1, _W1), ("w2", W2, _W2), ("w3", W3, _W3)):
    add(f"{_name}_pairgrid_prepared", partial(_block, _b, method="pairgrid", mode="prepared"), _q)
_CUT = execute.Layout(((("lineitem", "orders"), 3), (("supplier",), 2)))
add("w2_pairgrid_prepared_cut", partial(_block, W2, method="pairgrid", mode="prepared", layout=_CUT), _W2)
add("w1_pairgrid_hash", partial(_block, W1, method="pairgrid", how="hash"), _W1)
add("w1_union", partial(_block, W1, method="ridgrid", mode="union", m=4), _W1)
add("w2_union_pairgrid", partial(_block, W2, method="pairgrid", mode="union", m=4), _W2)
add("w1_merge_join", partial(_block, W1, method="ridgrid", hint="merge"), _W1)
add("w1_auto", partial(_block, W1, method="auto", m=6), _W1)
for _m in ("ridgrid", "pairgrid"):
    add(f"w3s_{_m}", partial(_block, W3S, method=_m), _sql("n_name", _SIX.format("s_nationkey = n_nationkey")))
    add(f"w3l_{_m}", partial(_block, W3L, method=_m), _sql("n_name", _SIX.format("c_nationkey = n_nationkey AND s_nationkey = n_nationkey")))
    add(f"w4_w1_{_m}", partial(_block, W4_W1, method=_m), _sql("o_orderpriority", _LO, "l_shipdate >= TIMESTAMP '1995-01-01' AND l_shipdate < TIMESTAMP '1996-01-01' AND l_quantity < 25"))
    add(f"w4_w2_{_m}", partial(_block, W4_W2, method=_m), _sql("s_name", _LOS, "l_quantity BETWEEN 10 AND 12 AND o_orderpriority = '1-URGENT'"))
    add(f"w4_w3_{_m}", partial(_block, W4_W3, method=_m), _sql("n_name", _SIX.format("c_nationkey = n_nationkey"), "(r_name IN ('ASIA', 'EUROPE') OR r_name LIKE '%1%') AND l_discount > 0.02"))
    add(f"w4_empty_{_m}", partial(_block, W4_EMPTY, method=_m), _sql("o_orderpriority", _LO, "l_quantity < 0"))
    add(f"w5_key_{_m}", partial(_block, W5_KEY, method=_m), f"SELECT o_orderpriority, count(*) AS n FROM {_LO} WHERE l_shipdate < o_orderdate + INTERVAL 60 DAY GROUP BY 1")
    add(f"w12_part_{_m}", partial(_block, W12_PART, method=_m), "SELECT p_brand, count(*) AS n, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2)) * (1 - CAST(l_discount AS DECIMAL(18,2)))) AS DOUBLE) AS rev, count(DISTINCT p_size) AS sizes FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")
    add(f"w12_docs_{_m}", partial(_docs, method=_m), "SELECT lang, quality, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars FROM documents JOIN labels USING (doc_id) GROUP BY 1, 2")
add("w5_theta", partial(_block, W5, method="ridgrid"), "SELECT c_mktsegment, count(*) AS n FROM customer JOIN supplier ON c_nationkey = s_nationkey AND c_acctbal < s_acctbal GROUP BY 1")
