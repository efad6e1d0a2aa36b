"""The algebra of set-backed deltas.

A delta has rows (rec_key, sign): -1 for a record that its target drops, +1 for one that
it gains.  A multiset delta also has ``mult``.  Payloads are not carried through; they are
joined to the surviving keys at the end (``sources.store.Store.rows``).  Every operator is
decided per record key, so each is one aggregation or join on ``rec_key``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Deltas of up to this many rows are broadcast when a file is patched: a key of 20 bytes is
#: about 100 bytes in a join's hash table, so a broadcast takes 100 MB at the most.
BROADCAST_ROWS = 1_000_000


def diff(source: DataFrame, target: DataFrame) -> DataFrame:
    """The minimal delta between two files, in one shuffle."""
    both = source.select("rec_key", F.lit(-1).alias("s")).unionByName(target.select("rec_key", F.lit(1).alias("s")))
    net = both.groupBy("rec_key").agg(F.sum("s").alias("s")).where("s <> 0")
    return net.select("rec_key", F.signum("s").cast("int").alias("sign"))


def invert(delta: DataFrame) -> DataFrame:
    return delta.withColumn("sign", -F.col("sign"))


def inconsistent(delta: DataFrame) -> DataFrame:
    """Keys on both sides of a delta; none in a consistent one."""
    return delta.groupBy("rec_key").agg(F.min("sign").alias("a"), F.max("sign").alias("b")).where("a <> b").select("rec_key")


def not_minimal(source: DataFrame, delta: DataFrame) -> DataFrame:
    """Rows that drop what the source lacks or add what it has."""
    absent = delta.where("sign < 0").join(source, "rec_key", "left_anti")
    present = delta.where("sign > 0").join(source, "rec_key", "left_semi")
    return absent.select("rec_key", "sign").unionByName(present.select("rec_key", "sign"))


def _small(df: DataFrame, n_rows: int | None) -> DataFrame:
    return F.broadcast(df) if n_rows is not None and n_rows <= BROADCAST_ROWS else df


def patch(file: DataFrame, delta: DataFrame, n_delta: int | None = None, order: str = "delete_first") -> DataFrame:
    """Keys (and what else ``file`` has) after the delta; gained keys have null elsewhere.

    ``n_delta`` is an upper bound of the delta's rows, known from the catalog; with it, small
    deltas are broadcast and the file is not shuffled.  Both orders give the same set for
    consistent deltas; ``insert_first`` is kept as a check.
    """
    gained = delta.where("sign > 0").select("rec_key")
    if order == "insert_first":
        everything = file.select("rec_key").unionByName(gained).distinct()
        return everything.join(delta.where("sign < 0"), "rec_key", "left_anti")
    kept = file.join(_small(delta.select("rec_key"), n_delta), "rec_key", "left_anti")
    return kept.unionByName(gained, allowMissingColumns=True)


def contract(first: DataFrame, second: DataFrame, mode: str = "cancel") -> DataFrame:
    """One delta for two in a row.

    ``cancel`` gives the exact difference when the first is minimal; ``last_writer`` keeps
    the later sign of every touched key, which is right as a mapping but not minimal.
    """
    return contract_all([first, second], mode)


def contract_all(deltas: list[DataFrame], mode: str = "cancel") -> DataFrame:
    """The whole chain in one aggregation.  ``cancel`` needs minimal deltas (all but the
    last when it stands for a reduced query)."""
    more = ["payload"] if all("payload" in d.columns for d in deltas) else []
    kept = [F.first(c).alias(c) for c in more]
    tagged = [d.select("rec_key", "sign", F.lit(i).alias("at"), *more) for i, d in enumerate(deltas)]
    rows = tagged[0]
    for d in tagged[1:]:
        rows = rows.unionByName(d)
    if mode == "last_writer":
        return rows.groupBy("rec_key").agg(F.max_by("sign", "at").alias("sign"), *kept)
    if mode != "cancel":
        raise ValueError(f"unknown contraction mode {mode}")
    return rows.groupBy("rec_key").agg(F.sum("sign").alias("s"), *kept).where("s <> 0").select("rec_key", F.signum("s").cast("int").alias("sign"), *more)


def check_chain(edges: list[tuple[str, str]]) -> tuple[str, str]:
    """Source and target of a chain of deltas; an error unless each starts where the one before ends."""
    for (_, end), (start, _) in zip(edges, edges[1:]):
        if end != start:
            raise ValueError(f"a delta from {start} cannot follow one that ends at {end}")
    return edges[0][0], edges[-1][1]


def multiset(delta: DataFrame) -> DataFrame:
    return delta if "mult" in delta.columns else delta.withColumn("mult", F.lit(1))


def msum(deltas: list[DataFrame]) -> DataFrame:
    """Multiplicities of equal (key, sign) add up."""
    rows = multiset(deltas[0])
    for d in deltas[1:]:
        rows = rows.unionByName(multiset(d))
    return rows.groupBy("rec_key", "sign").agg(F.sum("mult").cast("int").alias("mult"))


def restrict(rows: DataFrame, ge: int | None = None, le: int | None = None) -> DataFrame:
    test = F.lit(True)
    if ge is not None:
        test &= F.col("mult") >= ge
    if le is not None:
        test &= F.col("mult") <= le
    return rows.where(test)


def contract_multiset(first: DataFrame, second: DataFrame, p: int) -> DataFrame:
    """A set delta before a multiset delta that stands for ``p`` files, seen from the
    first one's source.  What the first touches turns sides: a file that holds the record
    on one side lacks it on the other.  Rows of multiplicity zero are dropped."""
    a = first.select("rec_key", F.col("sign").alias("x"), F.lit(None).cast("int").alias("y"), F.lit(None).cast("int").alias("c"))
    b = multiset(second).select("rec_key", F.lit(None).cast("int").alias("x"), F.col("sign").alias("y"), F.col("mult").alias("c"))
    rows = a.unionByName(b).groupBy("rec_key").agg(F.max("x").alias("x"), F.max("y").alias("y"), F.max("c").alias("c"))
    mult = F.when(F.col("x").isNull(), F.col("c")).otherwise(F.lit(p) - F.coalesce("c", F.lit(0)))
    return rows.select("rec_key", F.coalesce("x", "y").alias("sign"), mult.cast("int").alias("mult")).where("mult > 0")


def finish_threshold(rows: DataFrame, k: int, t: int) -> DataFrame:
    """The set delta from a multiset one that stands for k files: in t of them or more."""
    need = F.when(F.col("sign") < 0, F.lit(k - t + 1)).otherwise(F.lit(t))
    return rows.where(F.col("mult") >= need).select("rec_key", "sign")


def filtered(file: DataFrame, delta: DataFrame, predicate: Column) -> DataFrame:
    """A filter on the patched file, applied to file and delta before they meet: what it
    drops of the file needs no anti join, and what it drops of the delta no shuffle."""
    kept = file.where(predicate).join(delta.where(predicate).select("rec_key"), "rec_key", "left_anti")
    return kept.unionByName(delta.where(predicate).where("sign > 0").select(*file.columns))


def delta_aggregate(file: DataFrame, delta: DataFrame, **sums: Column) -> DataFrame:
    """count and sums after a minimal delta, from the file's and the delta's alone."""
    a = file.select(F.lit(1).alias("w"), "payload")
    b = delta.select(F.col("sign").alias("w"), "payload")
    named = [F.sum(F.col("w") * v).alias(n) for n, v in sums.items()]
    return a.unionByName(b).agg(F.sum("w").alias("n_records"), *named)
