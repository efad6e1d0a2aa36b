"""Joins, changes and reports over checked-out versions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def changes(before: DataFrame, after: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, change, before, after) of entities that were inserted, deleted or updated.

    Rows that both versions have drop out before the join, so it is between the small sides.
    """
    side = lambda df, s: df.select(F.struct(*df.columns).alias("row"), F.lit(s).alias("s"))
    both = side(before, -1).unionByName(side(after.select(*before.columns), 1))
    net = both.groupBy("row").agg(F.sum("s").alias("s")).where("s <> 0")
    old = net.where("s < 0").select(*[F.col(f"row.{k}").alias(k) for k in keys], F.col("row").alias("before"))
    new = net.where("s > 0").select(*[F.col(f"row.{k}").alias(k) for k in keys], F.col("row").alias("after"))
    change = F.when(F.col("before").isNull(), "inserted").when(F.col("after").isNull(), "deleted").otherwise("updated")
    return old.join(new, keys, "full_outer").select(*keys, change.alias("change"), "before", "after")


def join_dimension(version: DataFrame, dimension: DataFrame, left: str, right: str) -> DataFrame:
    """Equi join with a dimension table; Spark picks the side to broadcast, if any, by size."""
    return version.join(dimension, F.col(left) == F.col(right))


def asof(rows: DataFrame, time: str, valid: DataFrame, start: str) -> DataFrame:
    """Each row with the last of ``valid`` that starts at its time or before.

    Both sides are one ordered stream per day: the last start seen is carried forward, and
    a day's first one comes from the days before, so no task holds more than a day.
    """
    names = [c for c in valid.columns if c != start]
    day = lambda c: F.date_trunc("day", c)
    marks = valid.select(F.col(start).alias("__t"), F.struct(start, *names).alias("__v"))
    bounds = rows.select(day(F.col(time)).alias("__day")).distinct()
    opening = bounds.join(marks, F.col("__t") < F.col("__day"), "left").groupBy("__day").agg(F.max_by("__v", "__t").alias("__open"))
    left = rows.select(F.struct(*rows.columns).alias("__r"), F.col(time).alias("__t"), F.lit(None).cast(marks.schema["__v"].dataType).alias("__v"), F.lit(1).alias("__side"))
    both = left.unionByName(marks.select(F.lit(None).cast(left.schema["__r"].dataType).alias("__r"), "__t", "__v", F.lit(0).alias("__side")))
    order = Window.partitionBy("__day").orderBy("__t", "__side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    seen = both.withColumn("__day", day(F.col("__t"))).withColumn("__last", F.last("__v", ignorenulls=True).over(order)).where("__r is not null")
    full = seen.join(opening, "__day", "left").withColumn("__got", F.coalesce("__last", "__open"))
    return full.select("__r.*", *[F.col(f"__got.{n}").alias(n) for n in [start, *names]])


def interval_join(points: DataFrame, point: str, spans: DataFrame, low: str, high: str, width: int) -> DataFrame:
    """Points with the spans [low, high] that hold them, as an equi join on bins of ``width``."""
    bin_ = lambda c: F.floor(c / width)
    binned = spans.withColumn("__bin", F.explode(F.sequence(bin_(F.col(low)), bin_(F.col(high)))))
    return points.withColumn("__bin", bin_(F.col(point))).join(binned, "__bin").where(F.col(point).between(F.col(low), F.col(high))).drop("__bin")


def islands(rows: DataFrame, keys: list[str], at: str) -> DataFrame:
    """(keys, from_v, to_v): runs of consecutive places of each key."""
    run = F.col(at) - F.row_number().over(Window.partitionBy(*keys).orderBy(at))
    return rows.withColumn("__run", run).groupBy(*keys, "__run").agg(F.min(at).alias("from_v"), F.max(at).alias("to_v")).drop("__run")


def topk_changed(touches: DataFrame, key: str, k: int) -> DataFrame:
    """The k keys with most rows (ties by key)."""
    return touches.groupBy(key).agg(F.count(F.lit(1)).alias("n_changes")).orderBy(F.desc("n_changes"), key).limit(k)


def register(engine, files: list[str], prefix: str = "") -> None:
    """Each file as a temporary view, for SQL."""
    for f in files:
        engine.checkout([f], "tc").select("payload.*").createOrReplaceTempView(f"{prefix}{f}")
