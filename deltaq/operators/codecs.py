"""Deltas of another form: exclusive or of numeric arrays, and changed columns only."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def xor_delta(old: DataFrame, new: DataFrame, key: str, column: str) -> DataFrame:
    """(key, bits): the float array's bits, exclusive or with the old array's where there is
    one of the same length.  Like values give zeros, which compress well."""
    def code(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(key), pa.array([_xor(a, _bits(b)) for a, b in zip(batch.column("__old").to_pylist(), batch.column(column).to_pylist())], pa.binary())], [key, "bits"])

    both = new.select(key, column).join(old.select(key, F.col(column).alias("__old")), key, "left")
    return both.mapInArrow(code, f"{key} {new.schema[key].dataType.simpleString()}, bits binary")


def xor_patch(old: DataFrame, delta: DataFrame, key: str, column: str) -> DataFrame:
    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = [np.frombuffer(_xor(a, np.frombuffer(b, np.uint32)), np.float32) for a, b in zip(batch.column("__old").to_pylist(), batch.column("bits").to_pylist())]
            yield pa.RecordBatch.from_arrays([batch.column(key), pa.array(out, pa.list_(pa.float32()))], [key, column])

    both = delta.join(old.select(key, F.col(column).alias("__old")), key, "left")
    return both.mapInArrow(decode, f"{key} {delta.schema[key].dataType.simpleString()}, {column} array<float>")


def _bits(values: list[float]) -> np.ndarray:
    return np.array(values, np.float32).view(np.uint32)


def _xor(old: list[float] | None, bits: np.ndarray) -> bytes:
    return (bits ^ _bits(old) if old is not None and len(old) == len(bits) else bits).tobytes()


def column_delta(old: DataFrame, new: DataFrame, key: str) -> DataFrame:
    """(key, gone, changed): changed is a struct with a struct (set, value) per column."""
    rest = [c for c in new.columns if c != key]
    a, b = old.select(key, F.struct(*rest).alias("o")), new.select(key, F.struct(*rest).alias("n"))
    cell = lambda c: F.when(F.col("o").isNull() | ~F.col(f"o.{c}").eqNullSafe(F.col(f"n.{c}")), F.struct(F.lit(True).alias("set"), F.col(f"n.{c}").alias("value")))
    both = a.join(b, key, "full_outer").where("o is null or n is null or not (o <=> n)")
    return both.select(key, F.col("n").isNull().alias("gone"), F.struct(*[cell(c).alias(c) for c in rest]).alias("changed"))


def column_patch(old: DataFrame, delta: DataFrame, key: str) -> DataFrame:
    rest = [c for c in old.columns if c != key]
    both = old.withColumn("__here", F.lit(True)).join(delta.withColumn("__there", F.lit(True)), key, "full_outer")
    kept = both.where("__there is null or not gone")
    return kept.select(key, *[F.when(F.col(f"changed.{c}.set"), F.col(f"changed.{c}.value")).otherwise(F.col(c)).alias(c) for c in rest])
