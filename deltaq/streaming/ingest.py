"""Versions from a stream: each micro-batch of new rows becomes a delta to the version before."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.records import datafile
from ..sources.store import Store


def windowed_counts(events: DataFrame, every: str = "1 day", late: str = "2 hours") -> DataFrame:
    """Events per window and type; later ones than the watermark allows are dropped."""
    return events.withWatermark("ts", late).groupBy(F.window("ts", every).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))


def commit_batches(events: DataFrame, path: str, checkpoint: str):
    """Writes the delta of each micro-batch: its records that no batch before has, as gained
    by version ``batch``.  A batch that runs again overwrites only its own folder and
    compares with earlier batches only, so a lost executor leaves no doubles.  Versions do
    not change: late rows come in with the batch that brings them."""

    def commit(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        new = datafile(batch)
        if number:
            before = spark.read.parquet(f"{path}/deltas").where(F.col("batch") < number)
            new = new.join(before, "rec_key", "left_anti")
        new.select(F.lit(number + 1).alias("edge_id"), "rec_key", F.lit(1).alias("sign"), "payload").write.mode("overwrite").parquet(f"{path}/deltas/batch={number}")

    return events.writeStream.foreachBatch(commit).option("checkpointLocation", checkpoint)


def stream_store(spark: SparkSession, path: str) -> Store:
    """The batches so far as a store: an empty file, and a chain with one delta a batch."""
    deltas = spark.read.parquet(f"{path}/deltas").drop("batch")
    last = deltas.agg(F.max("edge_id")).first()[0] or 0
    name = lambda i: f"v{i}"
    empty = deltas.select("rec_key", "payload").where(F.lit(False))
    store = Store.measured({name(0): empty}, deltas, {i: (name(i - 1), name(i)) for i in range(1, last + 1)})
    for i in range(1, last + 1):
        store.commit(name(i), [name(i)], (name(i - 1),) if i > 1 else ())
    return store


def enriched(events: DataFrame, version: DataFrame, key: str) -> DataFrame:
    """Live events with the record of a checked-out version (a stream-static join)."""
    return events.join(version, key, "left")
