"""Record identity: a key of 20 bytes over a type-stable, null-safe text form of a row."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def canonical(value: Column, kind: T.DataType) -> Column:
    """Length-prefixed text of a value; nulls are marked, nested values keep their borders."""
    if isinstance(kind, T.ArrayType):
        text = F.concat_ws("", F.transform(value, lambda x: canonical(x, kind.elementType)))
    elif isinstance(kind, T.StructType):
        text = F.concat(F.lit(""), *[canonical(value[f.name], f.dataType) for f in kind.fields])
    elif isinstance(kind, T.MapType):
        return canonical(F.array_sort(F.map_entries(value)), T.ArrayType(T.StructType([T.StructField("key", kind.keyType), T.StructField("value", kind.valueType)])))
    elif isinstance(kind, T.BinaryType):
        text = F.hex(value)
    else:
        text = value.cast("string")
    return F.when(value.isNull(), F.lit("n")).otherwise(F.concat(F.length(text).cast("string"), F.lit(":"), text))


def record_key(df: DataFrame, columns: list[str] | None = None) -> Column:
    """SHA-1 over the columns; two rows have one key only if they are equal byte by byte.
    Minus zero and zero differ, all NaN are one value."""
    parts = [canonical(F.col(f"`{c}`"), df.schema[c].dataType) for c in columns or df.columns]
    return F.unhex(F.sha1(F.encode(F.concat(F.lit(""), *parts), "UTF-8")))


def keyed(df: DataFrame, columns: list[str] | None = None) -> DataFrame:
    """(rec_key, payload): what the algebra works on."""
    return df.select(record_key(df, columns).alias("rec_key"), F.struct(*[F.col(f"`{c}`") for c in df.columns]).alias("payload"))


def datafile(df: DataFrame, columns: list[str] | None = None) -> DataFrame:
    """The same as a set: equal records once."""
    return keyed(df, columns).dropDuplicates(["rec_key"])


def lines(df: DataFrame, text: str, separator: str = "\n") -> DataFrame:
    """The distinct, non-empty records of a text column cut at the separator."""
    piece = F.explode(F.split(F.col(text), f"\\Q{separator}\\E"))
    return datafile(df.select(piece.alias("line")).where(F.trim("line") != ""))
