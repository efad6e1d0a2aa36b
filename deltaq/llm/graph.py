"""Connected components of a link table, by smallest reachable id."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch


def scrambled(x: Column) -> Column:
    """Another name for each id, so that the order of names is not that of ids (one to one)."""
    x = x.bitwiseXOR(F.shiftleft(x, 13))
    x = x.bitwiseXOR(F.shiftrightunsigned(x, 7))
    return x.bitwiseXOR(F.shiftleft(x, 17))


def components(links: DataFrame, space: Scratch) -> DataFrame:
    """(id, component) of every id in links (a, b), any direction.

    Each round every node joins the least of itself and its neighbours (by scrambled name,
    so that lines shrink by a share, not by a node), and links are renamed and made
    distinct; stars are done after one.  Least neighbours are summed up before the shuffle
    and written, so a hub's links meet one row of a table and are split over tasks like
    those of any skewed join.  Rounds grow with the logarithm of the rows.
    """
    edges = space.write(links.where("a <> b").select(scrambled(F.col("a")).alias("a"), scrambled(F.col("b")).alias("b")).distinct(), "links")
    first, joins = edges, []  # type: DataFrame, list[DataFrame]
    while edges.take(1):
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        joins.append(space.write(both.groupBy("a").agg(F.least(F.col("a"), F.min("b")).alias("to")), "links-to"))
        to = joins[-1]
        renamed = edges.join(to, "a").select(F.col("to").alias("x"), "b").join(to.withColumnRenamed("a", "b"), "b").where("x <> to")
        new = space.write(renamed.select(F.least("x", "to").alias("a"), F.greatest("x", "to").alias("b")).distinct(), "links")
        if edges is not first:
            space.drop(edges)
        edges = new
    own = links.select(F.explode(F.array("a", "b")).alias("id")).distinct()
    at = own.select("id", scrambled(F.col("id")).alias("at"))
    for to in joins:
        at = at.join(to.withColumnRenamed("a", "at"), "at", "left").select("id", F.coalesce("to", "at").alias("at"))
    at = space.write(at, "links-at")
    least = at.groupBy("at").agg(F.min("id").alias("component"))
    out = space.write(at.join(least, "at").select("id", "component"), "components")
    space.drop(first, edges, at, *joins)
    return out
