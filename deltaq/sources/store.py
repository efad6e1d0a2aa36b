"""A store of materialized files and deltas, and its catalog."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.algebra import diff
from ..plans.access import EMPTY, StorageGraph
from ..plans.cost import Size


@dataclass
class Store:
    """``files``: name -> (rec_key, payload); ``deltas``: (edge_id, rec_key, sign, payload).

    ``edges`` and ``sizes`` are metadata: one entry per stored delta, never per record.
    """

    files: dict[str, DataFrame]
    deltas: DataFrame
    edges: dict[int, tuple[str, str]]
    n_files: dict[str, int]
    sizes: dict[int, Size]
    #: bytes of full files and deltas as stored: payloads and keys
    bytes_of: dict[str | int, int] = field(default_factory=dict)
    versions: dict[str, list[str]] = field(default_factory=dict)
    parents: dict[str, list[str]] = field(default_factory=dict)

    @staticmethod
    def measured(files: dict[str, DataFrame], deltas: DataFrame, edges: dict[int, tuple[str, str]]) -> Store:
        """With sizes counted: one aggregation over all deltas, one count per full file."""
        counts = deltas.groupBy("edge_id").agg(F.count_if(F.col("sign") < 0).alias("d"), F.count_if(F.col("sign") > 0).alias("i"), _width().alias("w")).collect()
        sizes = {e: Size(0, 0) for e in edges} | {r.edge_id: Size(r.d, r.i) for r in counts if r.edge_id in edges}
        widths: dict[str | int, int] = {e: 0 for e in edges} | {r.edge_id: r.w for r in counts if r.edge_id in edges}
        n_files = {}
        for n, f in files.items():
            n_files[n], widths[n] = f.agg(F.count(F.lit(1)), _width()).first()
        return Store(files, deltas, edges, n_files, sizes, widths)

    def graph(self, directed: bool = False) -> StorageGraph:
        """Weights are stored bytes, and at least one.  ``directed``: deltas are read forwards only."""
        g = StorageGraph()
        for e, (a, b) in self.edges.items():
            g.add(e, a, b, int(self.bytes_of.get(e, 64 * self.sizes[e].n)) + 1, directed)
        for i, name in enumerate(sorted(self.files)):
            g.add(-1 - i, EMPTY, name, int(self.bytes_of.get(name, 64 * self.n_files[name])) + 1, directed)
        return g

    def delta(self, number: int, flip: bool = False, payload: bool = False) -> DataFrame:
        sign = -F.col("sign") if flip else F.col("sign")
        return self.deltas.where(F.col("edge_id") == number).select("rec_key", sign.cast("int").alias("sign"), *(["payload"] if payload else []))

    def add_edge(self, source: str, target: str, a: DataFrame, b: DataFrame) -> Store:
        """A further delta between two files (their rows given), for files that are often
        read together."""
        number = max(self.edges, default=0) + 1
        rows = _net(a, b).select(F.lit(number).alias("edge_id"), "rec_key", F.col("sign").cast("int").alias("sign"), "payload")
        out = Store.measured(self.files, self.deltas.unionByName(rows), {**self.edges, number: (source, target)})
        out.versions, out.parents = self.versions, self.parents
        return out

    def touching(self, keys: DataFrame) -> DataFrame:
        """(edge_id, n) of the deltas that hold some of the keys.  Key ranges and bloom filters
        of the written deltas let a scan skip row groups without a match."""
        return self.deltas.select("edge_id", "rec_key").join(keys.select("rec_key").distinct(), "rec_key", "left_semi").groupBy("edge_id").agg(F.count(F.lit(1)).alias("n"))

    def rows(self, keys: DataFrame, edges: list[int]) -> DataFrame:
        """Records of the keys gained, from the deltas read: payloads are joined last."""
        source = self.deltas.where(F.col("edge_id").isin(edges)).select("rec_key", "payload")
        return source.join(keys.select("rec_key"), "rec_key", "left_semi").dropDuplicates(["rec_key"])

    def commit(self, version: str, files: list[str], parents: tuple[str, ...] = ()) -> None:
        if version in self.versions:
            raise ValueError(f"version {version} is there already: versions do not change")
        self.versions[version], self.parents[version] = list(files), list(parents)

    def log(self, version: str) -> list[str]:
        """A version and all it derives from, nearest first."""
        out, queue = [], [version]
        while queue:
            v = queue.pop(0)
            if v not in out:
                out.append(v)
                queue += self.parents.get(v, [])
        return out

    def save(self, path: str) -> None:
        spark = self.deltas.sparkSession
        self.deltas.repartitionByRange(F.col("edge_id"), F.col("rec_key")).sortWithinPartitions("edge_id", "rec_key").write.mode("error").option("parquet.bloom.filter.enabled#rec_key", "true").parquet(f"{path}/deltas")
        for name, file in self.files.items():
            file.sortWithinPartitions("rec_key").write.mode("error").parquet(f"{path}/files/{name}")
        rows = [(e, a, b, int(self.sizes[e].n_del), int(self.sizes[e].n_ins), int(self.bytes_of.get(e, 0))) for e, (a, b) in self.edges.items()]
        small = lambda rows, schema, name: spark.createDataFrame(rows, schema).coalesce(1).write.parquet(f"{path}/{name}")
        small(rows, "edge_id int, src string, dst string, n_del long, n_ins long, bytes long", "edges")
        small([(n, c, int(self.bytes_of.get(n, 0))) for n, c in sorted(self.n_files.items())], "datafile_id string, n_records long, bytes long", "nodes")
        small([(v, i, f) for v, files in self.versions.items() for i, f in enumerate(files)], "version_id string, at int, datafile_id string", "versions")
        small([(v, i, p) for v, parents in self.parents.items() for i, p in enumerate([*parents, None])], "child string, at int, parent string", "version_edges")

    @staticmethod
    def load(spark: SparkSession, path: str) -> Store:
        edges = spark.read.parquet(f"{path}/edges").collect()
        nodes = spark.read.parquet(f"{path}/nodes").collect()
        files = {r.datafile_id: spark.read.parquet(f"{path}/files/{r.datafile_id}") for r in nodes}
        widths = {r.edge_id: r.bytes for r in edges} | {r.datafile_id: r.bytes for r in nodes}
        out = Store(files, spark.read.parquet(f"{path}/deltas"), {r.edge_id: (r.src, r.dst) for r in edges}, {r.datafile_id: r.n_records for r in nodes}, {r.edge_id: Size(r.n_del, r.n_ins) for r in edges}, widths)
        for r in spark.read.parquet(f"{path}/versions").orderBy("version_id", "at").collect():
            out.versions.setdefault(r.version_id, []).append(r.datafile_id)
        for r in spark.read.parquet(f"{path}/version_edges").orderBy("child", "at").collect():
            out.versions.setdefault(r.child, [])
            out.parents.setdefault(r.child, [])
            if r.parent is not None:
                out.parents[r.child].append(r.parent)
        return out


def _width():
    return F.coalesce(F.sum(F.octet_length(F.to_json("payload")) + 20), F.lit(0))


def _net(a: DataFrame, b: DataFrame) -> DataFrame:
    """(rec_key, sign, payload) of what leads from one file to the other."""
    both = a.select("rec_key", "payload", F.lit(-1).alias("s")).unionByName(b.select("rec_key", "payload", F.lit(1).alias("s")))
    return both.groupBy("rec_key").agg(F.sum("s").alias("sign"), F.first("payload").alias("payload")).where("sign <> 0")


def overlaps(files: dict[str, DataFrame]) -> dict[tuple[str, str], int]:
    """Records that each two files share (and each file has), from one shuffle."""
    rows = None
    for n, f in files.items():
        part = f.select("rec_key", F.lit(n).alias("file"))
        rows = part if rows is None else rows.unionByName(part)
    held = rows.groupBy("rec_key").agg(F.array_sort(F.collect_set("file")).alias("held"))
    groups = held.groupBy("held").agg(F.count(F.lit(1)).alias("n"))
    pairs = groups.select("n", "held", F.explode("held").alias("a")).select("n", "a", F.explode("held").alias("b")).where("a <= b")
    return {(r.a, r.b): r.n for r in pairs.groupBy("a", "b").agg(F.sum("n").alias("n")).collect()}


def layout_tree(names: list[str], shared: dict[tuple[str, str], int], layout: str) -> dict[str, str]:
    """file -> the file it is stored against (EMPTY: in full).  ``min_storage``: a spanning tree
    of least records stored; ``shortest_path``: least records read for each file."""
    n = {a: shared.get((a, a), 0) for a in names}
    gap = lambda a, b: n[a] + n[b] - 2 * shared.get((min(a, b), max(a, b)), 0)
    near, above, done = {a: n[a] for a in names}, dict.fromkeys(names, EMPTY), []
    while len(done) < len(names):
        a = min((x for x in names if x not in done), key=lambda x: (near[x], names.index(x)))
        done.append(a)
        for b in names:
            price = gap(a, b) + (near[a] if layout == "shortest_path" else 0)
            if b not in done and price < near[b]:
                near[b], above[b] = price, a
    return above


def build(files: dict[str, DataFrame], layout: str | dict[str, str] = "chain") -> Store:
    """Store for given files: the first in full, the others as deltas to the one before
    (``chain``), to the first (``star``) or to a parent of three children (``fanout``);
    ``min_storage`` and ``shortest_path`` choose by the records that files share, and a
    mapping file -> parent (or EMPTY) is taken as it is."""
    names = list(files)
    if isinstance(layout, dict):
        above = layout
    elif layout in ("min_storage", "shortest_path"):
        above = layout_tree(names, overlaps(files), layout)
    else:
        before = {"chain": lambda i: i - 1, "star": lambda i: 0, "fanout": lambda i: (i - 1) // 3}[layout]
        above = {n: names[before(i)] if i else EMPTY for i, n in enumerate(names)}
    full = {n: files[n] for n in names if above[n] == EMPTY}
    edges, parts = {}, []
    for n in names:
        if above[n] != EMPTY:
            i = len(edges) + 1
            edges[i] = (above[n], n)
            parts.append(_net(files[above[n]], files[n]).select(F.lit(i).alias("edge_id"), "rec_key", F.col("sign").cast("int").alias("sign"), "payload"))
    if not parts:
        first = files[names[0]]
        parts = [first.select(F.lit(0).alias("edge_id"), "rec_key", F.lit(0).alias("sign"), "payload").limit(0)]
    deltas = parts[0]
    for p in parts[1:]:
        deltas = deltas.unionByName(p)
    return Store.measured(full, deltas, edges)


def storage_ratio(store: Store) -> float:
    """Records of all files kept in full, over records stored."""
    sizes, kept = dict(store.n_files), sum(store.n_files.values()) + sum(s.n for s in store.sizes.values())
    todo = dict(store.edges)
    while todo:
        done = [e for e, (a, _) in todo.items() if a in sizes]
        if not done:
            break
        for e in done:
            a, b = todo.pop(e)
            sizes.setdefault(b, int(sizes[a] - store.sizes[e].n_del + store.sizes[e].n_ins))
    return sum(sizes.values()) / max(1, kept)


__all__ = ["Store", "build", "diff", "storage_ratio"]
