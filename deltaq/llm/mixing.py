"""Mixing sources to target weights by capped water-filling.

A source may be repeated ``max_epochs`` times at most.  Weights share out the wanted
total; a source whose share would pass its cap is clamped there and its excess goes to
the others by weight, until nothing is above its cap.  Every document is then taken
``whole`` times, and the rest of its source's target is filled with documents in the
order of a seeded digest; the document at the boundary gives the words still missing.

The order is never materialised for a whole source: sizes are summed by (source, digest
bucket), which tells the one bucket that holds the boundary, and only that bucket is
sorted.  A hot source therefore spreads over ``BUCKETS`` groups.

Defined results: null text has size 0; the null source is one source, last in order;
repeated rows are documents of their own; an empty table gives no rows; sources without
words get target 0; clashing extra columns stay out of the way.
"""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from .common import words

#: Weights of the production mix, by rank of the source, repeating; fixed values.
WEIGHTS = (5, 2, 1)
MAX_EPOCHS = 3
SEED = "mix-1"
#: Hex digits of the digest that make a bucket.
BUCKET_DIGITS = 3
#: Totals of so many sources are handled on the driver; more stay a table.
MAX_SOURCES = 100_000


def water_fill(sizes: Sequence[int], weights: Sequence[float], total: float, max_epochs: float) -> list[float]:
    """Targets by weight, none above ``max_epochs`` times its size, excess shared out again.

    >>> water_fill([10, 100, 100], [5, 2, 1], 210, 3)
    [30.0, 120.0, 60.0]
    """
    caps = [max_epochs * s for s in sizes]
    open_ = [i for i, w in enumerate(weights) if w > 0]
    target = [0.0] * len(sizes)
    left = float(total)
    while open_:
        weight = sum(weights[i] for i in open_)
        over = [i for i in open_ if left * weights[i] / weight > caps[i]]
        if not over:
            for i in open_:
                target[i] = left * weights[i] / weight
            break
        for i in over:
            target[i] = float(caps[i])
        left -= sum(target[i] for i in over)
        open_ = [i for i in open_ if i not in set(over)]
    return target


SOURCE_ROW = T.StructType([T.StructField("source", T.StringType()), T.StructField("source_size", T.LongType()), T.StructField("target", T.DoubleType()), T.StructField("whole", T.LongType()), T.StructField("rest", T.LongType())])


def plan(sized: DataFrame, weights: Sequence[float] = WEIGHTS, max_epochs: int = MAX_EPOCHS, share: float = 1.0, most: int = MAX_SOURCES) -> DataFrame:
    """One row per source: source_size, target, whole repetitions, words of the rest.

    Up to ``most`` sources are filled on the driver; more stay a table, to the same result.
    """
    totals = sized.groupBy("source").agg(F.coalesce(F.sum("size"), F.lit(0)).alias("source_size"))
    rows = totals.limit(most + 1).collect()
    if len(rows) > most:
        return plan_table(totals, weights, max_epochs, share)
    rows.sort(key=lambda r: (r.source is None, (r.source or "").encode()))
    sizes = [r.source_size for r in rows]
    by_rank = [weights[i % len(weights)] for i in range(len(rows))]
    targets = water_fill(sizes, by_rank, share * sum(sizes), max_epochs)
    out = []
    for row, size, target in zip(rows, sizes, targets):
        whole = min(int(target // size), max_epochs) if size else 0
        out.append((row.source, size, target, whole, max(0, math.floor(target + 0.5) - whole * size)))
    return sized.sparkSession.createDataFrame(out, SOURCE_ROW)


def plan_table(totals: DataFrame, weights: Sequence[float], max_epochs: int, share: float) -> DataFrame:
    """The same with the sources as a table.  The water level (words per unit of weight) only
    rises: each round clamps the sources whose cap lies below it, by one aggregation."""
    at = F.row_number().over(Window.orderBy(F.col("source").isNull(), "source"))
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), F.pmod(at - 1, F.lit(len(weights))).cast("int") + 1)
    rows = totals.withColumn("w", weight).withColumn("cap", (F.col("source_size") * max_epochs).cast("double"))
    total = share * (rows.agg(F.sum("source_size")).first()[0] or 0)
    clamped, n = F.lit(False), -1
    while True:
        row = rows.where("w > 0").agg(F.sum(F.when(clamped, F.col("cap")).otherwise(0.0)), F.sum(F.when(clamped, 0.0).otherwise(F.col("w"))), F.count_if(clamped)).first()
        left, open_weight = total - (row[0] or 0.0), row[1] or 0.0
        if row[2] == n or not open_weight:
            break
        n = row[2]
        clamped = clamped | (F.lit(left) * F.col("w") / F.lit(open_weight) > F.col("cap"))
    shared = F.lit(left) * F.col("w") / F.lit(open_weight or 1.0)
    target = F.when(F.col("w") <= 0, 0.0).when(clamped, F.col("cap")).otherwise(shared)
    rows = rows.withColumn("target", target)
    whole = F.when(F.col("source_size") > 0, F.least(F.lit(max_epochs).cast("long"), F.floor(F.col("target") / F.col("source_size")))).otherwise(F.lit(0).cast("long"))
    rest = F.greatest(F.lit(0).cast("long"), F.floor(F.col("target") + 0.5) - whole * F.col("source_size"))
    return rows.select("source", "source_size", "target", whole.alias("whole"), rest.alias("rest"))


def mix(docs: DataFrame, weights: Sequence[float] = WEIGHTS, max_epochs: int = MAX_EPOCHS, share: float = 1.0, seed: str = SEED, carry: Sequence[str] = (), most: int = MAX_SOURCES) -> DataFrame:
    """doc_id, source, size, source_size, target, whole, extra, taken for every document.

    ``extra`` are the words taken beyond the whole repetitions; ``carry`` names further
    columns to keep.  Texts are read once for the sources' sizes and once for the result;
    they are neither shuffled nor written, but for those of each source's boundary bucket.
    """
    digest = F.md5(F.concat_ws(":", F.lit(seed), F.col("doc_id").cast("string"), F.col("source")))
    sized = docs.select("doc_id", "source", words().alias("size"), digest.alias("digest"), *[c for c in carry if c not in ("doc_id", "source")])
    sources = plan(sized, weights, max_epochs, share, most)
    light = F.broadcast if sources.count() <= most else (lambda x: x)

    bucket = F.substring("digest", 1, BUCKET_DIGITS)
    by_bucket = sized.groupBy("source", bucket.alias("bucket")).agg(F.sum("size").alias("in_bucket"))
    order = Window.partitionBy("source").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    by_bucket = by_bucket.withColumn("before", F.coalesce(F.sum("in_bucket").over(order), F.lit(0)))
    #: of each source, the bucket in which its rest ends (null: the rest takes all)
    edge = (
        by_bucket.join(sources.select(F.col("source").alias("s"), "rest"), F.col("source").eqNullSafe(F.col("s")))
        .where("before <= rest and before + in_bucket > rest")
        .select(F.col("source").alias("s"), F.col("bucket").alias("edge"), "before")
    )
    sources = sources.join(edge, F.col("source").eqNullSafe(F.col("s")), "left").drop("s")
    sources = sources.withColumnRenamed("source", "s")
    rows = sized.withColumn("bucket", bucket).join(light(sources), F.col("source").eqNullSafe(F.col("s"))).drop("s")

    at_edge = F.coalesce(F.col("bucket") == F.col("edge"), F.lit(False))
    ahead = Window.partitionBy("source", "bucket").orderBy("digest", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    inside = rows.where(at_edge).withColumn("ahead", F.col("before") + F.coalesce(F.sum("size").over(ahead), F.lit(0)))
    inside = inside.withColumn("extra", F.greatest(F.lit(0), F.least(F.col("size"), F.col("rest") - F.col("ahead"))))
    clear = rows.where(~at_edge).withColumn("extra", F.when(F.col("edge").isNull() & (F.col("rest") > 0), F.col("size")).when(F.col("bucket") < F.col("edge"), F.col("size")).otherwise(F.lit(0)))
    both = inside.drop("ahead").unionByName(clear)
    return both.select(
        "doc_id", "source", "size", "source_size", "target", "whole", F.col("extra").cast("long").alias("extra"),
        (F.col("whole") * F.col("size") + F.col("extra")).cast("long").alias("taken"), *[c for c in carry if c not in ("doc_id", "source")],
    )


def apply_mix(docs: DataFrame, **parameters) -> DataFrame:
    """The mixed documents, with the columns they came with: each row as often as the mix
    takes it.  The one document of a source that the boundary cuts counts in full if
    half of it or more is taken.  Documents without words are kept once."""
    whole_row = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row")
    taken = mix(docs.select("doc_id", "source", "text", whole_row), carry=["row"], **parameters)
    times = F.when(F.col("size") == 0, 1).otherwise(F.col("whole") + F.when(2 * F.col("extra") >= F.col("size"), 1).otherwise(0))
    counted = taken.select("row", times.cast("int").alias("times")).where("times > 0")
    return counted.select("row", F.explode(F.sequence(F.lit(1), F.col("times"))).alias("n")).select("row.*")
