"""Load monitoring over a stream of samples, and blocks over micro-batches."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fragjoin.plans import aggregate
from fragjoin.plans.block import Agg
from fragjoin.plans.scratch import new_path

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def samples(events: DataFrame, n: int = 10) -> DataFrame:
    """Events as load samples: worker, time, load. Times without zone count as UTC."""
    return events.select("event_id", F.col("ts").cast("timestamp").alias("ts"), F.concat(F.lit("w"), F.pmod("user_id", F.lit(n)).cast("string")).alias("worker"), F.col("value").alias("load"), "event_type")


def source(spark: SparkSession, sf_dir: str, per_trigger: int | None = None) -> DataFrame:
    """The events files as a stream: those in place now and those that come."""
    r = spark.readStream.schema(EVENTS).option("pathGlobFilter", "events*")
    return (r.option("maxFilesPerTrigger", per_trigger) if per_trigger else r).parquet(sf_dir)


def loads(of: DataFrame, window: str = "1 hour", slide: str | None = None, late: str = "2 hours") -> DataFrame:
    """Mean load of each worker in tumbling (or sliding) windows; rows later than ``late`` are dropped by the watermark."""
    span = F.window("ts", window, slide) if slide else F.window("ts", window)
    of = of.withWatermark("ts", late) if of.isStreaming else of
    return of.groupBy(span, "worker").agg(F.avg("load").alias("mean_load"), F.count("*").alias("n"))


def sessions(of: DataFrame, gap: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    """Bursts of samples of one worker with no longer pause than ``gap``."""
    of = of.withWatermark("ts", late) if of.isStreaming else of
    return of.groupBy(F.session_window("ts", gap), "worker").agg(F.count("*").alias("n"), F.max("load").alias("peak"))


def once(of: DataFrame, late: str = "2 hours") -> DataFrame:
    """Each event once, state bounded by the watermark."""
    return of.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"]) if of.isStreaming else of.dropDuplicates(["event_id"])


def drain(df: DataFrame, name: str, keys: list[str], mode: str = "update") -> DataFrame:
    """Run a stream over what is there, keep the last version of every key. Batches are files by number, so a replay overwrites itself."""
    spark = df.sparkSession
    path, check = new_path(spark, name), new_path(spark, f"{name}-state")

    def keep(batch: DataFrame, number: int) -> None:
        batch.withColumn("_fj_batch", F.lit(number)).write.mode("overwrite").parquet(f"{path}/n={number}")

    q = df.writeStream.outputMode(mode).option("checkpointLocation", check).foreachBatch(keep).trigger(availableNow=True).start()
    q.awaitTermination()
    schema = df.withColumn("_fj_batch", F.lit(0)).schema
    rows = spark.read.schema(schema).parquet(f"{path}/n=*")
    last = Window.partitionBy(*keys).orderBy(F.desc("_fj_batch"))
    return rows.withColumn("_fj_r", F.row_number().over(last)).where("_fj_r = 1").drop("_fj_r", "_fj_batch")


def latest(of: DataFrame) -> DataFrame:
    """Newest sample of every worker (batch form)."""
    return of.groupBy("worker").agg(F.max_by("load", F.struct("ts", "event_id")).alias("load"), F.max("ts").alias("ts"))


def block_over_stream(events: DataFrame, dims: DataFrame, on: str, group_by: list[str], aggs: tuple[Agg, ...]) -> DataFrame:
    """A stream-static block: each micro-batch is a segment of the stream; its partials are kept, the final aggregate merges them all."""
    spark = dims.sparkSession
    path, check = new_path(spark, "stream-partials"), new_path(spark, "stream-block-state")

    def keep(batch: DataFrame, number: int) -> None:
        aggregate.partial(batch.join(dims, on), group_by, aggs).write.mode("overwrite").parquet(f"{path}/n={number}")

    q = events.writeStream.option("checkpointLocation", check).foreachBatch(keep).trigger(availableNow=True).start()
    q.awaitTermination()
    schema = aggregate.partial(spark.createDataFrame([], events.schema).join(dims, on), group_by, aggs).schema
    return aggregate.final(spark.read.schema(schema).parquet(f"{path}/n=*"), group_by, aggs)
