"""Functions over worker telemetry: calibration, choice of workers, slow-down, segment lists."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def calibrate(samples: DataFrame, fallback: float | None = None) -> DataFrame:
    """(worker, lambda, slope, intercept, r2, throughput) by least squares of seconds on bytes.

    ``lambda`` is through the origin. Fewer than two distinct sizes give no slope; lambda then falls back to ``fallback`` or the median of all workers.
    """
    x, y = F.col("bytes").cast("double"), F.col("seconds").cast("double")
    fit = samples.groupBy("worker").agg(
        F.when(F.countDistinct("bytes") > 1, F.sum(x * y) / F.sum(x * x)).alias("own"), F.regr_slope(y, x).alias("slope"),
        F.regr_intercept(y, x).alias("intercept"), F.regr_r2(y, x).alias("r2"),
    )
    if fallback is None:
        median = fit.agg(F.median("own").alias("med"))
        fit = fit.crossJoin(F.broadcast(median))  # one row
    else:
        fit = fit.withColumn("med", F.lit(fallback))
    return fit.select("worker", F.coalesce("own", "med").alias("lambda"), "slope", "intercept", "r2", F.when(F.col("slope") > 0, 1 / F.col("slope")).alias("throughput"))


def pick(workers: DataFrame, m: int) -> DataFrame:
    """The m fastest idle workers under their present load; a limit, not a full sort."""
    return workers.where("idle AND load < 1").withColumn("score", F.col("lambda") / (1 - F.col("load"))).orderBy("score", "worker").limit(m)


def slowdown_udf():
    """Slow-down of a load as an Arrow function, for models that SQL cannot express."""
    import pandas as pd

    def slow(load):
        return (1.0 / (1.0 - load.where(load < 1))).fillna(float("inf")).where(load.notna())

    slow.__annotations__ = {"load": pd.Series, "return": pd.Series}
    return F.pandas_udf(slow, "double")


def slope_udaf():
    """Through-origin slope as a grouped Arrow aggregate; ``calibrate`` has the built-in twin."""
    import pandas as pd

    def slope(x, y):
        return float((x * y).sum() / (x * x).sum())

    slope.__annotations__ = {"x": pd.Series, "y": pd.Series, "return": float}
    return F.pandas_udf(slope, "double")


def register_segments(spark: SparkSession, name: str = "segments") -> None:
    """SQL table function: segments(n, p) -> (seg, lo, hi), the record-id ranges of p segments."""

    class Segments:
        def eval(self, n: int, p: int):
            for d in range(p):
                yield d, -(-d * n // p), -(-(d + 1) * n // p)

    spark.udtf.register(name, F.udtf(Segments, returnType="seg int, lo bigint, hi bigint"))
