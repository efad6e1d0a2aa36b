"""Sharding by a k-d tree over document metadata, with DataFrame functions only.

A node with ``n`` leaves is cut at the weighted quantile ``floor(n/2)/n`` of its widest
dimension, so that all leaves hold nearly the same bytes.  Weights are bytes.  The cut is
found by radix refinement on a 63-bit key, made of the dimension's value and, where
values tie, of the text's checksum and the document id: one pass sums bytes by (node,
high bits), the next passes look only into the one bin of each node that holds the
quantile.  A pass returns ``BINS`` sums a node at most, whatever the input; ties as large
as a third of all rows are cut through like any other value.

Equal texts with equal metadata have neighbouring keys, so they stay together unless they
hold more than ``WHOLE_GROUP`` of a leaf and a cut goes through them.

Defined results: null text has size 8; nulls in a dimension sort first; repeated rows
take slots of their own; an empty table gives no rows; there may be fewer rows than
shards, some shards are then empty.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import stored

SHARDS = 24
BIN_BITS = 12
#: A cut may miss its quantile by this share of a leaf's bytes.
TOLERANCE = 0.002
#: A cut does not go through a group of equal keys of at most this share of a leaf.
WHOLE_GROUP = 0.02
#: Bits of a dimension's value, of the checksum and of the id's hash in a key.
VALUE_BITS, SUM_BITS, ID_BITS = 24, 24, 12
KEY_BITS = VALUE_BITS + SUM_BITS + ID_BITS
SLOT_BUCKETS = 1024


def default_dimensions() -> dict[str, Column]:
    """Metadata of a document as numbers, the same for equal texts of one language: log
    length, language, checksum of the text."""
    return {
        "length": F.log2(F.col("size").cast("double")),
        "lang": F.conv(F.substring(F.hex(F.rpad(F.coalesce(F.col("lang"), F.lit("")), 4, "\0")), 1, 6), 16, 10).cast("double"),
        "text": F.col("text_crc32").cast("double"),
    }


class _Node:
    def __init__(self, first: int, leaves: int):
        self.first, self.leaves = first, leaves
        self.left = leaves // 2


def _by_shard(values: dict[int, float], shards: int, kind: str) -> Column:
    """The value that belongs to the row's shard (null: none), as one look-up in a constant array."""
    return F.element_at(F.array(*[F.lit(values.get(i)).cast(kind) for i in range(shards)]), F.col("shard") + 1)


def kd_assign(rows: DataFrame, dimensions: list[str], shards: int, weight: str = "size", tie: str = "tie") -> DataFrame:
    """The rows with ``shard``.  ``dimensions`` are double columns, ``tie`` a long of
    SUM_BITS + ID_BITS bits that settles equal values.

    Every level of the tree is written: rows hold numbers only, and an expression over all
    levels would grow with each one.
    """
    span = rows.agg(*[F.struct(F.min(d), F.max(d)).alias(d) for d in dimensions]).first()
    whole = {d: (span[d][0], span[d][1]) for d in dimensions if span[d][0] is not None}
    nodes = [_Node(0, shards)]
    rows = rows.withColumn("shard", F.lit(0))
    while whole and any(n.leaves > 1 for n in nodes):
        split = [n for n in nodes if n.leaves > 1]
        in_split = F.col("shard").isin([n.first for n in split])
        # widest dimension of each node, by its range as a share of the whole range
        found = rows.where(in_split).groupBy("shard").agg(F.sum(weight).alias("w"), *[F.struct(F.min(d), F.max(d)).alias(d) for d in dimensions]).collect()
        at = {r["shard"]: r for r in found}
        split = [n for n in split if n.first in at]
        if split:
            rows = stored(_cut(rows, split, at, whole, dimensions, shards, weight, tie), "kd-level")
        nodes = [x for n in nodes for x in ([_Node(n.first, n.left), _Node(n.first + n.left, n.leaves - n.left)] if n.leaves > 1 else [n])]
    return rows


def _cut(rows: DataFrame, split: list[_Node], at: dict, whole: dict, dimensions: list[str], shards: int, weight: str, tie: str) -> DataFrame:
    wide, start, scale, top = {}, {}, {}, (1 << VALUE_BITS) - 1
    for n in split:
        seen = at[n.first]
        d = max(whole, key=lambda d: ((seen[d][1] - seen[d][0]) / (whole[d][1] - whole[d][0]) if whole[d][1] > whole[d][0] else 0.0))
        low_, high = seen[d]
        wide[n.first], start[n.first] = dimensions.index(d) + 1, low_
        scale[n.first] = top / (high - low_) if high > low_ else 0.0
    value = F.element_at(F.array(*dimensions), _by_shard(wide, shards, "int"))
    place = F.floor((value - _by_shard(start, shards, "double")) * _by_shard(scale, shards, "double"))
    place = F.greatest(F.lit(0), F.least(F.lit(top), place)).cast("long")
    key = F.when(_by_shard(wide, shards, "int").isNotNull(), F.shiftleft(place, SUM_BITS + ID_BITS).bitwiseOR(F.col(tie)))
    keyed = rows.select("shard", weight, key.alias("key"))
    goal = {n.first: at[n.first]["w"] * n.left / n.leaves for n in split}
    slack = {n.first: TOLERANCE * at[n.first]["w"] / n.leaves for n in split}
    low = {n.first: 0 for n in split}  # the quantile's bin starts here; goal counts from here
    cut: dict[int, int] = {}
    bits = KEY_BITS
    while bits > 0 and len(cut) < len(split):
        above, bits = bits, max(0, bits - BIN_BITS)
        bin_ = {first: x >> above for first, x in low.items() if first not in cut}
        inside = keyed.where(F.shiftright("key", above) == _by_shard(bin_, shards, "long"))
        sums = inside.groupBy("shard", F.shiftright("key", bits).alias("bin")).agg(F.sum(weight).alias("w")).collect()
        for first in bin_:
            bins = sorted((r["bin"], r["w"]) for r in sums if r["shard"] == first)
            for b, w in bins:
                if goal[first] <= slack[first] or (bits == 0 and goal[first] <= w / 2):
                    cut[first] = b << bits
                    break
                if bits == ID_BITS and goal[first] < w <= WHOLE_GROUP / TOLERANCE * slack[first]:
                    cut[first] = (b + (2 * goal[first] > w)) << bits  # the nearer end of the group
                    break
                if w > goal[first] + slack[first] and bits:
                    low[first] = b << bits
                    break
                goal[first] -= w
            else:
                cut[first] = (bins[-1][0] + 1) << bits
    left = {n.first: n.left for n in split}
    beyond = key >= _by_shard(cut, shards, "long")
    return rows.withColumn("shard", F.col("shard") + F.when(beyond, _by_shard(left, shards, "int")).otherwise(F.lit(0)))


def shard_documents(docs: DataFrame, shards: int = SHARDS, dimensions: dict[str, Column] | None = None) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard for every document."""
    text = F.col("text")
    size = F.coalesce(F.octet_length(text), F.lit(0)).cast("long") + F.lit(8).cast("long")
    crc = F.crc32(F.coalesce(text, F.lit("")).cast("binary"))
    base = docs.select("doc_id", "lang", "source", size.alias("size"), crc.alias("text_crc32"))
    dimensions = dimensions or default_dimensions()
    base = base.select("doc_id", "size", "text_crc32", *[F.coalesce(c, F.lit(0.0)).alias(f"d_{n}") for n, c in dimensions.items()])
    tie = F.shiftleft(F.shiftright("text_crc32", 32 - SUM_BITS), ID_BITS).bitwiseOR(F.pmod(F.xxhash64("doc_id"), F.lit(1 << ID_BITS)))
    base = stored(base.withColumn("tie", tie), "kd-rows")
    placed = kd_assign(base, [f"d_{n}" for n in dimensions], shards)
    placed = placed.select("doc_id", "size", "text_crc32", "shard", F.pmod(F.xxhash64("doc_id", "text_crc32"), F.lit(SLOT_BUCKETS)).alias("part"))
    ahead = Window.partitionBy("shard").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    counts = placed.groupBy("shard", "part").agg(F.count(F.lit(1)).alias("n")).withColumn("ahead", F.coalesce(F.sum("n").over(ahead), F.lit(0)))
    order = Window.partitionBy("shard", "part").orderBy("doc_id", "text_crc32")
    rows = placed.withColumn("at", F.row_number().over(order)).join(counts.drop("n"), ["shard", "part"])
    return rows.select(
        "doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), F.col("shard").cast("int").alias("shard"),
        (F.col("ahead") + F.col("at") - 1).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"),
    )
