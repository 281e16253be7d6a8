"""Keeping a stored index up to date from a stream of updates, and watching token weights drift."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..plans.shipping import ship

UPDATE_SCHEMA = "seq long, ts timestamp, op string, sid long, old_s string, new_s string"


def update_stream(spark: SparkSession, folder: str, per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(UPDATE_SCHEMA).option("maxFilesPerTrigger", per_trigger).parquet(folder)


def run(stream: DataFrame, store, checkpoint: str, trigger: dict | None = None) -> StreamingQuery:
    """Apply each micro-batch to the store, once: a batch that comes again after a failure is known by its number.

    trigger defaults to every five minutes.
    """
    def apply(batch: DataFrame, number: int) -> None:
        if not store.has_epoch(number):
            store.apply(batch.drop("ts"), epoch=number)

    return stream.writeStream.foreachBatch(apply).option("checkpointLocation", checkpoint).trigger(**(trigger or {"processingTime": "5 minutes"})).start()


def deviation_monitor(changes: DataFrame, n: float, rho: float) -> DataFrame:
    """(t, df, deviation): tokens of a stream (t, sign, df0) that have left the band since they were last reported.

    State by token: its frequency and the idf last reported. n is the collection's size in this epoch;
    propagation's own test decides, this only watches.
    """
    ship(changes.sparkSession)

    def step(key, frames, state: GroupState):
        df, held = state.get if state.exists else (None, None)
        for f in frames:
            if df is None:
                df = int(f["df0"].iloc[0])
                held = math.log2(1 + n / df) if df > 0 else None
            df += int(f["sign"].sum())
        out = []
        if df > 0:
            now = math.log2(1 + n / df)
            dev = max(now / held, held / now) if held else 1.0
            if held is None or dev > rho:
                held = now
                out = [(key[0], df, dev)]
        state.update((df, held if held is not None else 0.0))
        yield pd.DataFrame(out, columns=["t", "df", "deviation"])

    return changes.groupBy("t").applyInPandasWithState(step, "t string, df long, deviation double", "df long, held double", "update", GroupStateTimeout.NoTimeout)


def token_changes(updates: DataFrame, tokenize, known: DataFrame) -> DataFrame:
    """(t, sign, df0) of a stream of updates; known (t, df) is the stored table it starts from."""
    side = lambda c, sign: updates.where(F.col(c).isNotNull()).select(F.explode(F.array_distinct(tokenize(F.col(c)))).alias("t"), F.lit(sign).alias("sign"))
    both = side("old_s", -1).unionByName(side("new_s", 1))
    return both.join(known.select("t", F.col("df").alias("df0")), "t", "left").fillna(0, ["df0"])
