"""Helpers that the training-data operators share."""

from __future__ import annotations

import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word is a run of anything but ASCII blanks; fixed value.
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given Parquet tables, through Spark's own reader only."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share.

    It is the session's checkpoint folder.  Where none is set, a temporary folder serves if
    driver and tasks are one process (as in tests); on a cluster it is an error, since the
    rows would lie on single executors' disks.
    """
    context = spark.sparkContext
    there = context.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None)
    if not there:
        master = context.master
        if not (master == "local" or master.startswith("local[")):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        context.setCheckpointDir(tempfile.mkdtemp(prefix="deltaq-"))
        there = context.getCheckpointDir()
    return there.rstrip("/")


def scratch(spark: SparkSession, name: str) -> str:
    """A new path below the shared folder."""
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


class Scratch:
    """Tables of one run in the shared folder, and when they go.

    ``write`` cuts the lineage: the rows are written with compressed columns and read again;
    a lost executor takes nothing away.  ``drop`` deletes tables that nothing will read any
    more.  The tables that a returned, still lazy, frame reads stay until ``drop_all``.
    """

    def __init__(self, spark: SparkSession):
        self.spark, self.paths = spark, {}

    def write(self, df: DataFrame, name: str) -> DataFrame:
        path = scratch(self.spark, name)
        df.write.option("compression", "zstd").parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        self.paths[id(out)] = (out, path)
        return out

    def drop(self, *tables: DataFrame | None) -> None:
        """Deletes the tables and lets Spark delete the shuffle files of finished jobs."""
        for t in tables:
            if t is not None and id(t) in self.paths:
                delete(self.spark, self.paths.pop(id(t))[1])
        finished(self.spark)

    def drop_all(self) -> None:
        self.drop(*[t for t, _ in self.paths.values()])


def delete(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def finished(spark: SparkSession) -> None:
    """Spark deletes a shuffle's files once the driver has collected the plan that made it;
    this asks for the collection, so that disks hold no more than the running step needs."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def stored(df: DataFrame, name: str) -> DataFrame:
    """The rows written as a table in the shared folder and read again."""
    return Scratch(df.sparkSession).write(df, name)


def words(text: str = "text"):
    """Number of words of a text column; null counts as none."""
    return F.coalesce(F.regexp_count(F.col(text), F.lit(WORD)), F.lit(0)).cast("long")


def own_name(df: DataFrame, stem: str) -> str:
    """A column name that the frame does not have yet."""
    taken = {c.lower() for c in df.columns}
    name, n = f"__{stem}", 0
    while name.lower() in taken:
        n += 1
        name = f"__{stem}{n}"
    return name
