"""Filtered bitmap index: a universe ordered by key, word-packed membership bitmaps.

A word that is all zero has no row.  Positions come from range partitions and per-partition
offsets, so numbering never sorts everything in one task.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

WORD = 64
#: Key prefixes that number the universe independently.
PREFIXES = 256


def universe(rows: DataFrame) -> DataFrame:
    """(pos, rec_key, payload): gapless places in key order."""
    part = F.conv(F.substring(F.hex("rec_key"), 1, 2), 16, 10).cast("int")
    tagged = rows.dropDuplicates(["rec_key"]).withColumn("part", part)
    counts = tagged.groupBy("part").agg(F.count(F.lit(1)).alias("n"))
    before = F.coalesce(F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = counts.select("part", before.alias("before"))  # PREFIXES rows at most
    place = F.row_number().over(Window.partitionBy("part").orderBy("rec_key"))
    return tagged.withColumn("at", place).join(F.broadcast(offsets), "part").select((F.col("before") + F.col("at") - 1).alias("pos"), "rec_key", "payload")


def bitmaps(owned: DataFrame, numbered: DataFrame) -> DataFrame:
    """(owner, word_id, bits) of (owner, rec_key) rows."""
    at = owned.join(numbered.select("rec_key", "pos"), "rec_key")
    bit = F.expr(f"shiftleft(1L, cast(pos % {WORD} as int))")
    return at.groupBy("owner", F.floor(F.col("pos") / WORD).alias("word_id")).agg(F.bit_or(bit).alias("bits"))


def apply_deltas(base: DataFrame, deltas: DataFrame, paths: dict[str, list[int]]) -> DataFrame:
    """File bitmaps from the full file's and minimal deltas' bitmaps: (owner, word_id, bits).

    ``base`` has (word_id, bits); ``deltas`` (owner = edge, word_id, bits); a delta flips
    exactly the bits it touches, so a file is the XOR along its path."""
    pairs = [F.when(F.col("owner").isin(path), F.lit(f)) for f, path in paths.items()]
    flipped = deltas.select(F.explode(F.array_compact(F.array(*pairs))).alias("owner"), "word_id", "bits")
    everywhere = base.select(F.explode(F.array(*[F.lit(f) for f in paths])).alias("owner"), "word_id", "bits")
    return everywhere.unionByName(flipped).groupBy("owner", "word_id").agg(F.bit_xor("bits").alias("bits")).where("bits <> 0")


def combine(files: DataFrame, k: int, t: int) -> DataFrame:
    """(word_id, bits) of the records in t of k files or more: AND for t = k, OR for t = 1,
    else a count per bit of the word."""
    by_word = files.groupBy("word_id")
    if t == 1:
        return by_word.agg(F.bit_or("bits").alias("bits"))
    if t == k:
        return by_word.agg(F.bit_and("bits").alias("bits"), F.count(F.lit(1)).alias("n")).where(F.col("n") == k).select("word_id", "bits")
    counts = [F.sum(F.getbit("bits", F.lit(i))).alias(f"c{i}") for i in range(WORD)]
    bits: Column = F.lit(0).cast("long")
    for i in range(WORD):
        bits = bits.bitwiseOR(F.when(F.col(f"c{i}") >= t, F.expr(f"shiftleft(1L, {i})")).otherwise(F.lit(0).cast("long")))
    return by_word.agg(*counts).select("word_id", bits.alias("bits"))


def decode(words: DataFrame, numbered: DataFrame) -> DataFrame:
    """The records behind set bits: the fetch that the index defers to the end."""
    bit = F.explode(F.sequence(F.lit(0), F.lit(WORD - 1))).alias("bit")
    places = words.select("word_id", "bits", bit).where(F.getbit("bits", F.col("bit")) == 1)
    return numbered.join(places.select((F.col("word_id") * WORD + F.col("bit")).alias("pos")), "pos").select("rec_key", "payload")
