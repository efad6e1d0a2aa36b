"""Generated histories over the given tables.

Edge ``e`` toggles the rows with ``(h * (e + 1) + 7919 * e) % 1009 < q``, so that the
content of every file has a closed form that SQL can state without any delta.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.records import keyed
from .scratch import scratch
from .store import Store

#: table -> (hash of a row, whether the row is in the base file).
BASES = {
    "lineitem": ("(l_orderkey * 31 + l_partkey * 17 + l_suppkey * 13 + l_linenumber)", "((l_orderkey + l_partkey + l_suppkey + l_linenumber) % 10 <> 9)"),
    "orders": ("o_orderkey", "(o_orderkey % 10 <> 9)"),
    "customer": ("c_custkey", "(c_custkey % 10 <> 9)"),
    "part": ("p_partkey", "(p_partkey % 10 <> 9)"),
    "pages": ("page_id", "(page_id % 10 <> 9)"),
}


@dataclass(frozen=True)
class History:
    """``up``: file -> (parent, edge); the root file is M; ``queried`` are asked for."""

    table: str
    up: dict[str, tuple[str, int]]
    queried: tuple[str, ...]
    percent: int = 5
    #: edges that repeat the toggles of another
    same: tuple[tuple[int, int], ...] = ()
    #: further files in full; edges that are stored from child to parent; further deltas
    roots: tuple[str, ...] = ()
    flipped: tuple[int, ...] = ()
    extra: tuple[tuple[str, str], ...] = ()
    #: ``hot``: only rows of the first tenth of hash values are toggled, in every edge
    hot: bool = False
    #: per cent of the table's rows that the history is about (by hash)
    share: int = 100

    def toggles(self, edge: int) -> str:
        e = dict(self.same).get(edge, edge)
        h = BASES[self.table][0]
        share = f"(({h} * {e + 1} + {7919 * e}) % 1009 < {round(10.09 * self.percent)})"
        if self.share < 100:
            share = f"({share} and {self.part()})"
        return f"({share} and {h} % 1009 < 101)" if self.hot else share

    def stored_edges(self) -> dict[int, tuple[str, str]]:
        """edge -> (source, target) as stored; further deltas come after the tree's."""
        out = {e: (c, p) if e in self.flipped else (p, c) for c, (p, e) in self.up.items()}
        for pair in self.extra:
            out[max(out) + 1] = pair
        return out

    def path(self, node: str) -> list[int]:
        out = []
        while node != "M":
            node, edge = self.up[node]
            out.append(edge)
        return out[::-1]

    def present(self, node: str) -> str:
        """SQL condition (Spark and DuckDB) for a row to be in a file."""
        parts = [BASES[self.table][1], *[self.toggles(e) for e in self.path(node)]]
        odd = "((" + " + ".join(f"cast({p} as int)" for p in parts) + ") % 2 = 1)"
        return odd if self.share == 100 else f"({odd} and {self.part()})"

    def part(self) -> str:
        return f"({BASES[self.table][0]} % 1013 < {round(10.13 * self.share)})"


def line(table: str, k: int, n: int, **more) -> History:
    """k queried files, evenly spaced on a chain of n deltas."""
    up = {f"A{i}": ("M" if i == 1 else f"A{i - 1}", i) for i in range(1, n + 1)}
    return History(table, up, tuple(f"A{round(n * (i + 1) / k)}" for i in range(k)), **more)


def star(table: str, k: int, n: int, **more) -> History:
    """k branches of n / k deltas from the root; their ends are queried."""
    up, ends, number = {}, [], 0
    for b in range(k):
        at = "M"
        for i in range(max(1, n // k)):
            number += 1
            up[f"B{b}_{i}"] = (at, number)
            at = f"B{b}_{i}"
        ends.append(at)
    return History(table, up, tuple(ends), **more)


def line_star(table: str, k: int, n: int, **more) -> History:
    """A stem, then branches that each end in a line of two queried files."""
    branches = max(1, k // 2)
    stem = max(1, n // (branches + 1))
    up = {f"S{i}": ("M" if i == 1 else f"S{i - 1}", i) for i in range(1, stem + 1)}
    number, queried = stem, []
    each = max(2, (n - stem) // branches)
    for b in range(branches):
        at = f"S{stem}"
        for i in range(each):
            number += 1
            up[f"B{b}_{i}"] = (at, number)
            at = f"B{b}_{i}"
            if i >= each - 2:
                queried.append(at)
    return History(table, up, tuple(queried), **more)


def sample_tree(table: str, **more) -> History:
    """Twelve files with branches at several depths and a queried inner file."""
    pairs = [(1, 2), (1, 3), (2, 4), (3, 5), (3, 6), (4, 8), (5, 9), (6, 10), (10, 12), (2, 7), (7, 11)]
    name = lambda i: "M" if i == 1 else f"A{i}"
    up = {name(b): (name(a), i + 1) for i, (a, b) in enumerate(pairs)}
    return History(table, up, ("A6", "A8", "A9", "A12"), **more)


def fanout(table: str, depth: int, width: int = 3, **more) -> History:
    up, level, number = {}, ["M"], 0
    for _ in range(depth):
        below = []
        for parent in level:
            for _ in range(width):
                number += 1
                up[f"F{number}"] = (parent, number)
                below.append(f"F{number}")
        level = below
    return History(table, up, tuple(level[:8]), **more)


def two_roots(table: str, **more) -> History:
    """A line and a star with a full file of their own each, an edge stored backwards and
    short cuts, so that which files and deltas to read is a choice."""
    up = {"A1": ("M", 1), "A2": ("A1", 2), "A3": ("A2", 3), "A4": ("A3", 4), "R": ("A2", 5), "B1": ("R", 6), "B2": ("R", 7), "B3": ("B2", 8)}
    return History(table, up, ("A4", "A3", "B1", "B3"), roots=("R",), flipped=(3, 7), extra=(("A1", "A4"), ("R", "B3")), **more)


def reversed_line(table: str, n: int, **more) -> History:
    """A chain whose end is the full file next to the root: half of the deltas are read backwards."""
    up = {f"A{i}": ("M" if i == 1 else f"A{i - 1}", i) for i in range(1, n + 1)}
    return History(table, up, (f"A{n - 2}",), roots=(f"A{n}",), **more)


#: Paths of the stores that a session has written.
_written: dict[tuple[str, str, str], str] = {}


def store_of(spark: SparkSession, sf_dir: str, history: History) -> Store:
    """The history as a written store; a session writes each once."""
    at = (spark.sparkContext.applicationId, sf_dir, repr(history))
    if at not in _written:
        path = scratch(spark, "store")
        generated(spark, sf_dir, history).save(path)
        _written[at] = path
    return Store.load(spark, _written[at])


def generated(spark: SparkSession, sf_dir: str, history: History) -> Store:
    """The history's files and deltas; all deltas come from one pass over the table."""
    table = spark.read.parquet(f"{sf_dir}/{history.table}.parquet")
    rows = keyed(table)
    payload = [F.col(f"payload.{c}").alias(c) for c in table.columns]
    flat = rows.select("rec_key", "payload", *payload)
    full = {n: flat.where(F.expr(history.present(n))).select("rec_key", "payload") for n in ("M", *history.roots)}
    edges = history.stored_edges()
    moved = {e: history.toggles(e) for _, e in history.up.values()}
    entries = []
    for e, (a, b) in edges.items():
        there = F.expr(history.present(a))
        touched = F.expr(moved[e]) if e in moved else there != F.expr(history.present(b))
        entries.append(F.when(touched, F.struct(F.lit(e).alias("edge_id"), F.when(there, -1).otherwise(1).alias("sign"))))
    touched = flat.select("rec_key", "payload", F.explode(F.array_compact(F.array(*entries))).alias("d"))
    deltas = touched.select("d.edge_id", "rec_key", "d.sign", "payload")
    return Store.measured(full, deltas, edges)


def file_of(spark: SparkSession, sf_dir: str, history: History, node: str) -> DataFrame:
    """One file straight from the closed form."""
    return keyed(spark.read.parquet(f"{sf_dir}/{history.table}.parquet").where(F.expr(history.present(node))))


def all_files(spark: SparkSession, sf_dir: str, history: History) -> DataFrame:
    parts = [file_of(spark, sf_dir, history, n).withColumn("file_id", F.lit(n)) for n in history.queried]
    return reduce(DataFrame.unionByName, parts)
