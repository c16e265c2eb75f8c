"""Tables, their fixed schemas and statistics."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Average bytes of a row as text; sizes of tables are rows x width in all cost formulas.
WIDTHS = {"lineitem": 62, "orders": 51, "customer": 46, "supplier": 34, "nation": 14, "region": 10, "part": 42}

SCHEMAS = {
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "region": "r_regionkey int, r_name string",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
}
FILE, ROW = "_fj_file", "_fj_row"


def load(spark: SparkSession, sf_dir: str, name: str, with_rid: bool = False) -> DataFrame:
    """A table as its files are clustered. ``with_rid`` adds file and row index, from which record ids follow."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    if name in SCHEMAS:
        have = {f.name for f in df.schema}
        missing = [c.split(" ")[0] for c in SCHEMAS[name].split(", ") if c.split(" ")[0] not in have]
        if missing:
            raise ValueError(f"{name} lacks {missing}")
    return df.select("*", F.col("_metadata.file_path").alias(FILE), F.col("_metadata.row_index").alias(ROW)) if with_rid else df


#: Row counts by path, length and time of change, so that unchanged tables are counted once.
_COUNTED: dict[tuple, int] = {}


def _stamp(spark: SparkSession, path: str) -> tuple:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    status = p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(p)
    return path, status.getLen(), status.getModificationTime()


def rows(spark: SparkSession, sf_dir: str, names) -> dict[str, int]:
    """Row counts, from file footers where the format keeps them: one small job for all tables not counted yet."""
    stamps = {n: _stamp(spark, f"{sf_dir}/{n}.parquet") for n in names}
    new = [n for n in names if stamps[n] not in _COUNTED]
    if new:
        each = [load(spark, sf_dir, n).agg(F.count("*").alias("rows")).select(F.lit(n).alias("name"), "rows") for n in new]
        for r in reduce(DataFrame.union, each).collect():
            _COUNTED[stamps[r["name"]]] = r["rows"]
    return {n: _COUNTED[stamps[n]] for n in names}


def row_bytes(df: DataFrame) -> Column:
    """Bytes of a row: strings and binaries as they are, nested values as text, eight bytes for any other."""
    parts = [F.lit(0)]
    for f in df.schema.fields:
        c, kind = F.col(f"`{f.name}`"), f.dataType.typeName()
        if kind in ("string", "binary"):
            parts.append(F.coalesce(F.octet_length(c), F.lit(0)))
        elif kind in ("array", "map", "struct"):
            parts.append(F.coalesce(F.octet_length(F.to_json(F.struct(c))), F.lit(0)))
        else:
            parts.append(F.lit(8))
    return reduce(lambda a, b: a + b, parts)


def measured(frames: dict[str, DataFrame]) -> dict[str, int]:
    """Bytes of each frame, measured over all its rows: one small job for all."""
    if not frames:
        return {}
    each = [df.agg(F.coalesce(F.sum(row_bytes(df).cast("long")), F.lit(0)).alias("bytes")).select(F.lit(t).alias("name"), "bytes") for t, df in frames.items()]
    return {r["name"]: r["bytes"] for r in reduce(DataFrame.unionAll, each).collect()}


def sizes(spark: SparkSession, sf_dir: str, names) -> dict[str, int]:
    """Bytes of each table: rows x fixed width, or measured where no width is fixed."""
    counted = rows(spark, sf_dir, names)
    other = measured({n: load(spark, sf_dir, n) for n in names if n not in WIDTHS})
    return {n: counted[n] * WIDTHS[n] if n in WIDTHS else other[n] for n in names}
