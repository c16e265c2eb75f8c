"""Other file formats under the same operators: byte-range CSV as a block's input, JSON, ORC and text passing through.

Each query writes its own copy to the shared scratch folder first, as the given tables are Parquet.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fragjoin.plans import execute
from fragjoin.plans.scratch import new_path
from fragjoin.sources import catalog, segment_csv


def csv_table(spark: SparkSession, df: DataFrame, name: str, parts: int) -> DataFrame:
    """A table as CSV files read in ``parts`` byte ranges each."""
    segment_csv.register(spark)
    path = new_path(spark, f"csv-{name}")
    segment_csv.export(df, path)
    return spark.read.format("segment_csv").schema(df.schema).option("parts", parts).load(path)


def scan_csv_segments(spark: SparkSession, sf_dir: str, parts: int = 4) -> DataFrame:
    """The two-table block over byte ranges of CSV: the ranges are the units of the large table, the other is joined whole."""
    from fragjoin.workloads import W1, shown

    inputs = {t: catalog.load(spark, sf_dir, t) for t in W1.tables}
    need = {t: [c for c in df.columns if c in W1.names()] for t, df in inputs.items()}
    large = csv_table(spark, inputs["lineitem"].select(*need["lineitem"]), "lineitem", parts)
    return shown(execute.plain(W1, {"lineitem": large, "orders": inputs["orders"]}))


def passed(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    path = new_path(spark, kind)
    df = catalog.load(spark, sf_dir, "supplier")
    if kind == "text":
        df.select(F.concat_ws("|", "s_suppkey", "s_name", "s_nationkey").alias("value")).write.text(path)
        cut = F.split("value", r"\|")
        back = spark.read.text(path).select(cut[0].cast("long").alias("s_suppkey"), cut[1].alias("s_name"), cut[2].cast("int").alias("s_nationkey"))
    else:
        df.write.format(kind).save(path)
        back = spark.read.format(kind).schema(df.schema).load(path)
    return back.select("s_suppkey", "s_name", "s_nationkey")


def register() -> None:
    from functools import partial

    from fragjoin.workloads import _W1, add

    add("scan_csv_segments", scan_csv_segments, _W1)
    for kind in ("json", "orc", "text"):
        add(f"scan_{kind}", partial(passed, kind=kind), "SELECT s_suppkey, s_name, s_nationkey FROM supplier")
