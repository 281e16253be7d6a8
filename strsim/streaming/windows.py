"""Aggregates over the update feed by time. Each works on a batch and, with a watermark, on a stream."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def event_stream(spark: SparkSession, folder: str, schema, per_trigger: int = 1) -> DataFrame:
    """The event files as a stream; ts is made an instant, as watermarks ask for one."""
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).parquet(folder)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def deduplicated(stream: DataFrame, key: str = "seq", late: str = "10 minutes") -> DataFrame:
    """At-least-once feeds: a key is let through once within the watermark."""
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark([key])


def tumbling(df: DataFrame, width: str = "5 minutes", late: str | None = None) -> DataFrame:
    df = df.withWatermark("ts", late) if late else df
    return df.groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sliding(df: DataFrame, width: str = "1 hour", step: str = "15 minutes", late: str | None = None) -> DataFrame:
    df = df.withWatermark("ts", late) if late else df
    return df.groupBy(F.window("ts", width, step).alias("w")).agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), "n", "total")


def sessions(df: DataFrame, gap: str = "30 minutes", late: str | None = None) -> DataFrame:
    df = df.withWatermark("ts", late) if late else df
    return df.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def split_late(batch: DataFrame, watermark) -> tuple[DataFrame, DataFrame]:
    """(on time, late) rows of a micro-batch against a time; late ones go to a side table and join the next batch."""
    late = F.col("ts") < F.lit(watermark)
    return batch.where(~late), batch.where(late)


def interval_join(left: DataFrame, right: DataFrame, minutes: int = 5, bucket: int = 300) -> DataFrame:
    """(l_id, r_id): events of right in the minutes before an event of left, of the same user.

    Equality on the user and on a bucket of time keeps the join an equi-join; each right row is sent to the buckets it may meet.
    """
    sec = F.unix_micros(F.col("ts").cast("timestamp")) / 1_000_000
    a = left.select(F.col("event_id").alias("l_id"), "user_id", F.col("ts").alias("l_ts"), F.floor(sec / bucket).alias("b"))
    span = (minutes * 60 + bucket - 1) // bucket
    b = right.select(F.col("event_id").alias("r_id"), "user_id", F.col("ts").alias("r_ts"), F.explode(F.sequence(F.floor(sec / bucket), F.floor(sec / bucket) + span)).alias("b"))
    met = a.join(b, ["user_id", "b"])
    return met.where((F.col("r_ts") <= F.col("l_ts")) & (F.col("r_ts") > F.col("l_ts") - F.expr(f"INTERVAL {minutes} MINUTES")) & (F.col("l_id") != F.col("r_id"))).select("l_id", "r_id")


def asof(left: DataFrame, right: DataFrame, key: str = "user_id") -> DataFrame:
    """(event_id, last_id): the last row of right at or before each row of left with the same key, by union and a window."""
    both = left.select(key, "ts", "event_id", F.lit(1).alias("side"), F.lit(None).cast("long").alias("r")).unionByName(
        right.select(key, "ts", F.lit(None).cast("long").alias("event_id"), F.lit(0).alias("side"), F.col("event_id").alias("r"))
    )
    seen = F.last("r", ignorenulls=True).over(Window.partitionBy(key).orderBy("ts", "side").rowsBetween(Window.unboundedPreceding, 0))
    return both.withColumn("last_id", seen).where("side = 1").select("event_id", "last_id")
