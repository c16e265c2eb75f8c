"""Helpers shared by the corpus operators: scratch tables, shipping the package, reading tables.

Internal columns start with ``_fj_`` so that they never meet a caller's column.
"""

from __future__ import annotations

import contextlib
import ctypes
import gc
import uuid

import pyarrow as pa
from py4j.protocol import Py4JError
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from fragjoin.plans.scratch import folder, ship

__all__ = ["LOWER", "SPACES", "UPPER", "WORD", "ascii_lower", "cut", "hot_keys", "scratch", "settle", "ship", "shuffle_width", "table", "tidy", "whole"]

#: Keys that are split beyond the range partitions of the others.
MOST_HOT = 4_000

#: The six ASCII characters that separate words (fixed values of the contracts).
SPACES = " \t\n\x0b\f\r"
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = "abcdefghijklmnopqrstuvwxyz"
WORD = r"[^\x20\x09-\x0D]+"


def scratch(spark: SparkSession) -> str:
    """The folder that driver and executors share; our own only where none is named, and then on a local master only."""
    return folder(spark)


def cut(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared scratch folder and read it back: lineage ends there.

    Losing an executor afterwards costs a re-read and no recomputation. The driver gives back what the plan took.
    """
    path = f"{scratch(df.sparkSession)}/fragjoin-{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    settle(df.sparkSession)
    _drop_at_exit(df.sparkSession, path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def _drop_at_exit(spark: SparkSession, path: str) -> None:
    """The driver's file system removes the table when it ends."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(p)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def whole(col: Column | str) -> Column:
    """A text with null read as empty."""
    return F.coalesce(F.col(col) if isinstance(col, str) else col, F.lit(""))


def ascii_lower(col: Column) -> Column:
    """A-Z to a-z and nothing else; pure ASCII values take the fast path."""
    return F.when(F.length(col) == F.octet_length(col), F.lower(col)).otherwise(F.translate(col, UPPER, LOWER))


def shuffle_width(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def tidy() -> None:
    """At a task's end: give memory that Python workers no longer use back to the system, as workers live on idle."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # a C library without this call keeps what it has
        ctypes.CDLL(None).malloc_trim(0)


def settle(spark: SparkSession) -> None:
    """Between phases: the driver's processes collect their garbage and give back to the system what they no longer use.

    A phase of many exchanges leaves plans, tasks' figures and freed buffers in the driver's JVM, by its number of partitions. Left alone, its heap
    stays wide and the C library keeps what each of its threads has freed.
    """
    tidy()
    spark._jvm.System.gc()
    with contextlib.suppress(Py4JError):  # a JVM without this command keeps what it has
        trim_jvm(spark)


def trim_jvm(spark: SparkSession) -> str:
    """The driver's JVM gives freed native memory back; what it says of that. By reflection, as the server's own class is not exported."""
    jvm, array = spark._jvm, spark.sparkContext._gateway.new_array
    lang, of = jvm.java.lang, jvm.java.lang.Class.forName
    kinds, values = array(lang.Class, 4), array(lang.Object, 4)
    for i, name in enumerate(("javax.management.ObjectName", "java.lang.String", "[Ljava.lang.Object;", "[Ljava.lang.String;")):
        kinds[i] = of(name)
    invoke = of("javax.management.MBeanServerConnection").getMethod("invoke", kinds)
    values[0], values[1] = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand"), "systemTrimNativeHeap"
    values[2], values[3] = array(lang.Object, 0), array(lang.String, 0)
    return invoke.invoke(lang.management.ManagementFactory.getPlatformMBeanServer(), values)


def hot_keys(rows: DataFrame, key: str, id_col: str, one_in: int = 16, least: int = 8) -> list:
    """Keys that seem to hold more than a task's part of all rows, from a hash sample of one row in ``one_in``.

    A task's part follows the number of shuffle partitions, so the rows of a key left whole stay bounded as inputs and
    clusters grow; at most ``MOST_HOT`` keys come back, each above the mean of those looked at. Callers use them only to spread work: results are the same
    whichever keys are named.
    """
    most = min(max(500, shuffle_width(rows.sparkSession)), MOST_HOT)
    seen = rows.where(F.pmod(F.xxhash64(id_col), F.lit(one_in)) == 0).groupBy(key).agg(F.count("*").alias("_fj_n"))
    top = seen.orderBy(F.desc("_fj_n")).limit(most).collect()
    floor = max(least, sum(r["_fj_n"] for r in top) / most)
    return [r[key] for r in top if r["_fj_n"] >= floor]
