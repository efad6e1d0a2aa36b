"""Merged archive: every record once, with the files that hold it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def archive(owned: DataFrame, ids: str = "list") -> DataFrame:
    """Of rows (file_no, rec_key, payload): ``list`` gives a sorted array ``vids``,
    ``bitmap`` an array of 64-bit words ``vbits``, ``interval`` one row per run of
    consecutive files (from_v, to_v)."""
    if ids == "interval":
        place = F.row_number().over(Window.partitionBy("rec_key").orderBy("file_no"))
        runs = owned.dropDuplicates(["rec_key", "file_no"]).withColumn("run", F.col("file_no") - place)
        return runs.groupBy("rec_key", "run").agg(F.first("payload").alias("payload"), F.min("file_no").alias("from_v"), F.max("file_no").alias("to_v")).drop("run")
    if ids == "list":
        return owned.groupBy("rec_key").agg(F.first("payload").alias("payload"), F.array_sort(F.collect_set("file_no")).alias("vids"))
    words = owned.groupBy("rec_key", F.floor(F.col("file_no") / 64).cast("int").alias("word")).agg(F.first("payload").alias("payload"), F.bit_or(F.expr("shiftleft(1L, cast(file_no % 64 as int))")).alias("bits"))
    return words.groupBy("rec_key").agg(F.first("payload").alias("payload"), F.map_from_entries(F.collect_list(F.struct("word", "bits"))).alias("vbits"))


def holds(arch: DataFrame, file_no: int):
    """Condition for a record of the archive to be in a file."""
    if "vids" in arch.columns:
        return F.array_contains("vids", file_no)
    if "vbits" in arch.columns:
        return F.getbit(F.coalesce(F.col("vbits")[file_no // 64], F.lit(0).cast("long")), F.lit(file_no % 64)) == 1
    return F.lit(file_no).between(F.col("from_v"), F.col("to_v"))


def archive_checkout(arch: DataFrame, file_no: int) -> DataFrame:
    return arch.where(holds(arch, file_no)).select("rec_key", "payload")


def archive_query(arch: DataFrame, files: list[int], t: int) -> DataFrame:
    """Records in t of the files or more (list and bitmap form)."""
    n = sum((holds(arch, f).cast("int") for f in files), F.lit(0))
    return arch.where(n >= t).select("rec_key", "payload")


def archive_merge(arch: DataFrame, file: DataFrame, file_no: int) -> DataFrame:
    """A further file merged into an archive in list form."""
    new = file.select("rec_key", F.col("payload").alias("p2"))
    both = arch.join(new, "rec_key", "full_outer")
    added = F.when(F.col("p2").isNotNull(), F.array(F.lit(file_no))).otherwise(F.array().cast("array<int>"))
    vids = F.array_sort(F.array_union(F.coalesce("vids", F.array().cast("array<int>")), added))
    return both.select("rec_key", F.coalesce("payload", "p2").alias("payload"), vids.alias("vids"))
