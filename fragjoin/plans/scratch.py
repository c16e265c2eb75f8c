"""Written intermediate tables in the folder that driver and executors share."""

from __future__ import annotations

import io
import os
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

#: For a local master only, where driver and executors are one process.
LOCAL = "/tmp/checkpoints"


def folder(spark: SparkSession) -> str:
    """The folder that driver and executors share. A cluster must name one: on a folder of its own each executor would see a part."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named and not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
    return (named or LOCAL).rstrip("/")


def ship(spark: SparkSession) -> None:
    """Give executors this package, once a context: they need not share the driver's folders."""
    sc = spark.sparkContext
    if getattr(sc, "_fragjoin_shipped", False):
        return
    root = Path(__file__).resolve().parents[1]
    held = io.BytesIO()
    with zipfile.ZipFile(held, "w") as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, f"{root.name}/{p.relative_to(root)}")
    at = os.path.join(tempfile.mkdtemp(), "fragjoin_pkg.zip")
    Path(at).write_bytes(held.getvalue())
    sc.addPyFile(at)
    sc._fragjoin_shipped = True


def new_path(spark: SparkSession, name: str) -> str:
    """A path of its own, removed by the driver's file system when the driver ends."""
    path = f"{folder(spark)}/fragjoin-{name}-{uuid.uuid4().hex}"
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    fs = p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    fs.mkdirs(p)
    fs.deleteOnExit(p)
    return f"{path}/t"


def cut(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` and read it back: later stages do not recompute it when an executor is lost."""
    path = new_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
