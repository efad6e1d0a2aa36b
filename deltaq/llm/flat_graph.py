"""Near copies of vectors by robust-pruned flat graphs over overlapping cluster shards.

Equal vectors are one node.  Centres are a bounded sample of nodes; every node joins the
shards of its ``OVERLAP`` nearest centres, and shards of more than ``PART`` nodes are cut
into parts, each searched for every node of the shard.  A part's graph links each node to
its nearest ones and to a robust-pruned choice of farther ones.  A greedy search starts at
the part's medoid, and once it is in range of the query it expands over all neighbours in
range.  What it finds is verified by cosine in double precision, and the links of all
shards are united.

Defined results: vectors that are null, zero, or hold null or non-finite components link
with nothing; equal vectors link with each other; repeated rows count as vectors; vectors
of different length never link; an empty table gives no rows.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, stored
from .graph import components

SIMILARITY = 0.9
#: Nodes a shard aims at, nodes of a part at most, nearest centres a node joins.
SHARD, PART, OVERLAP = 1000, 1500, 3
#: Centres are this many at most: a bounded sample that every task holds.
MAX_CENTRES = 4096
NEAREST, PRUNED, ALPHA, BEAM = 12, 12, 1.2, 24
#: Least share of its links that each audited node must have, one audited node among so
#: many, and least number of audited nodes.
RECALL, AUDIT, AUDITED = 0.9, 100, 500
#: Numbers in a block of a sweep, queries compared at once, and blocks that even a small
#: sweep is cut into.
BLOCK, AT_ONCE, BLOCKS = 1 << 20, 512, 6


def build(x: np.ndarray) -> tuple[list[np.ndarray], int]:
    """Adjacency lists and the medoid of unit vectors."""
    n = len(x)
    sims = x @ x.T
    medoid = int(np.argmax(x @ x.mean(axis=0)))
    take = min(n - 1, 64)
    out: list[set[int]] = [set() for _ in range(n)]
    if n > 1:
        np.fill_diagonal(sims, -2.0)
        near = np.argpartition(-sims, take - 1, axis=1)[:, :take]
    for i in range(n if n > 1 else 0):
        around = near[i][np.argsort(-sims[i, near[i]])]
        far = np.arange(i % 7, n, max(1, n // 32))
        pool = np.concatenate([around, far[far != i]])
        chosen = set(around[:NEAREST].tolist())
        dist = 1 - sims[i, pool]
        alive = np.ones(len(pool), bool)
        for _ in range(PRUNED):
            left = np.flatnonzero(alive)
            if not len(left):
                break
            p = left[np.argmin(dist[left])]
            chosen.add(int(pool[p]))
            alive &= ALPHA * (1 - sims[pool[p], pool]) > dist
            alive[p] = False
        for j in chosen:
            out[i].add(j)
            out[j].add(i)
    for j in range(1, n, max(1, n // 16)):  # entries from the medoid into every region
        out[medoid].add(j)
    return [np.fromiter(a, dtype=np.int64, count=len(a)) for a in out], medoid


def search(x: np.ndarray, graph: list[np.ndarray], entry: int, query: np.ndarray, similarity: float) -> np.ndarray:
    """Nodes in range: greedy with a beam, then over all neighbours of what is in range."""
    seen = np.zeros(len(x), bool)
    seen[entry] = True
    s = float(x[entry] @ query)
    frontier, best = [(-s, entry)], [s]
    found = [entry] if s >= similarity - 1e-9 else []
    while frontier:
        s, node = heapq.heappop(frontier)
        s = -s
        if s < similarity - 1e-9 and len(best) >= BEAM and s < best[0]:
            break
        new = graph[node][~seen[graph[node]]]
        if not len(new):
            continue
        seen[new] = True
        for v, j in zip((x[new] @ query).tolist(), new.tolist()):
            if v >= similarity - 1e-9:
                found.append(j)
            elif len(best) >= BEAM and v < best[0]:
                continue
            heapq.heappush(frontier, (-v, j))
            heapq.heappush(best, v) if len(best) < BEAM else heapq.heappushpop(best, v)
    return np.array(found, dtype=np.int64)


def links(nodes: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """(a, b) with a < b, of nodes (node, v: unit vector of doubles)."""
    n = nodes.count()
    wanted = min(MAX_CENTRES, max(1, n // SHARD))
    centres = [np.array(r.v) for r in nodes.orderBy(F.xxhash64("node"), "node").limit(wanted).select("v").collect()]

    def assign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, shards, vs = [], [], []
            for i, v in zip(batch.column("node").to_pylist(), batch.column("v").to_pylist()):
                same = [k for k, c in enumerate(centres) if len(c) == len(v)]
                if not same:
                    ids, shards, vs = [*ids, i], [*shards, -len(v)], [*vs, v]
                    continue
                near = np.argsort(-(np.stack([centres[k] for k in same]) @ np.array(v)), kind="stable")[:OVERLAP]
                for k in near:
                    ids.append(i)
                    shards.append(same[k])
                    vs.append(v)
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(shards, pa.int64()), pa.array(vs, pa.list_(pa.float64()))], ["node", "shard", "v"])

    placed = stored(nodes.mapInArrow(assign, "node long, shard long, v array<double>"), "graph-shards")
    sizes = placed.groupBy("shard").agg(F.ceil(F.count(F.lit(1)) / PART).alias("parts"))
    dealt = placed.join(sizes, "shard")
    own = F.pmod(F.xxhash64("node"), F.col("parts"))
    block = F.pmod(F.xxhash64("node", F.lit(1)), F.col("parts"))
    index = dealt.select("shard", own.alias("part"), F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("block"), "node", "v", F.lit(True).alias("indexed"))
    asked = dealt.select("shard", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), block.alias("block"), "node", "v", F.lit(False).alias("indexed"))

    def search_part(group: pd.DataFrame) -> pd.DataFrame:
        index_, asked_ = group[group["indexed"]], group[~group["indexed"]]
        if index_.empty or asked_.empty:
            return pd.DataFrame({"a": [], "b": []}, dtype="int64")
        x, ids = np.stack(index_["v"].tolist()), index_["node"].to_numpy()
        graph, medoid = build(x)
        out = []
        for q, v in zip(asked_["node"].to_numpy(), asked_["v"]):
            hit = search(x, graph, medoid, np.asarray(v), similarity)
            if len(hit):
                hit = hit[(x[hit] @ np.asarray(v) >= similarity) & (ids[hit] != q)]
                out.append(np.stack([np.minimum(ids[hit], q), np.maximum(ids[hit], q)], axis=1))
        both = np.concatenate(out) if out else np.zeros((0, 2), np.int64)
        return pd.DataFrame(both, columns=["a", "b"])

    found = index.unionByName(asked).groupBy("shard", "part", "block").applyInPandas(search_part, "a long, b long")
    return stored(found.distinct(), "graph-links")


def sweep(asked: DataFrame, nodes: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """(a, b, n, copies) from all pairs of asked and other nodes (node, v, copies).

    Rows without b add up to the links of a and the copies linked; rows with b are a forest
    with the components of the links.
    """
    def cut(rows: DataFrame, name: str) -> DataFrame:
        n = F.count(F.lit(1))
        wanted = F.greatest(F.ceil(n * F.col("dim") / BLOCK), F.least(F.lit(BLOCKS), F.ceil(n / AT_ONCE)))
        return rows.groupBy("dim").agg(wanted.cast("long").alias(name))

    left, right = asked.withColumn("dim", F.size("v")), nodes.withColumn("dim", F.size("v"))
    cuts = F.broadcast(cut(left, "lefts").join(cut(right, "rights"), "dim"))
    every = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.col(n) - 1))
    own = lambda n: F.pmod(F.xxhash64("node"), F.col(n))
    left = left.join(cuts, "dim").select("dim", own("lefts").alias("l"), every("rights").alias("r"), "node", "v", "copies", F.lit(True).alias("asked"))
    right = right.join(cuts, "dim").select("dim", every("lefts").alias("l"), own("rights").alias("r"), "node", "v", "copies", F.lit(False).alias("asked"))

    def compare(group: pa.Table) -> pa.Table:
        def side(asked_: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
            part = group.filter(pc.equal(group.column("asked"), asked_)).combine_chunks()
            ids = part.column("node").to_numpy()
            flat = pc.list_flatten(part.column("v")).to_numpy()
            return ids, flat.reshape(len(ids), -1) if len(ids) else np.zeros((0, 1)), part.column("copies").to_numpy()

        (queries, x, _), (ids, y, copies) = side(True), side(False)
        a, b, n, c = [], [], [], []
        label = np.arange(len(ids))
        for at in range(0, len(queries) if len(ids) else 0, AT_ONCE):
            some = queries[at : at + AT_ONCE]
            hit = (x[at : at + AT_ONCE] @ y.T >= similarity) & (some[:, None] != ids[None, :])
            for q in np.flatnonzero(hit.any(axis=1)):
                linked = np.flatnonzero(hit[q])
                roots = np.unique(label[linked])
                if len(roots) > 1:
                    label[np.isin(label, roots)] = roots[0]
                k = len(roots) + 1
                a += [int(some[q])] * k
                b += [None, *ids[roots].tolist()]
                n += [len(linked), *[0] * (k - 1)]
                c += [int(copies[linked].sum()), *[0] * (k - 1)]
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64()), "n": pa.array(n, pa.int64()), "copies": pa.array(c, pa.int64())})

    return left.unionByName(right).groupBy("dim", "l", "r").applyInArrow(compare, "a long, b long, n long, copies long")


def audit(pairs: DataFrame, nodes: DataFrame, similarity: float = SIMILARITY) -> tuple[int, int, int]:
    """Of the audited nodes: links there are, links found, and nodes that have too few."""
    step = max(1, min(AUDIT, nodes.count() // AUDITED))
    asked = nodes.where(F.pmod(F.xxhash64("node", F.lit(2)), F.lit(step)) == 0)
    there = sweep(asked, nodes, similarity).where("b is null").groupBy(F.col("a").alias("node")).agg(F.sum("n").alias("n"))
    ends = pairs.select(F.col("a").alias("node")).unionByName(pairs.select(F.col("b").alias("node")))
    found = ends.groupBy("node").agg(F.count(F.lit(1)).alias("found"))
    both = there.join(found, "node", "left").select("n", F.coalesce("found", F.lit(0)).alias("found"))
    row = both.agg(F.coalesce(F.sum("n"), F.lit(0)), F.coalesce(F.sum("found"), F.lit(0)), F.count_if(F.col("found") < RECALL * F.col("n"))).first()
    return int(row[0]), int(row[1]), int(row[2])


def linked(nodes: DataFrame, similarity: float = SIMILARITY) -> tuple[DataFrame, DataFrame]:
    """(node, linked) with the copies that each node links with, and links (a, b) that join
    the components; from the graphs if their audit holds, else from a sweep."""
    pairs = links(nodes.select("node", "v"), similarity)
    if audit(pairs, nodes, similarity)[2]:
        swept = stored(sweep(nodes, nodes, similarity), "graph-sweep")
        return swept.where("b is null").groupBy(F.col("a").alias("node")).agg(F.sum("copies").alias("linked")), swept.where("b is not null").select("a", "b")
    ends = pairs.select(F.col("a").alias("node"), F.col("b").alias("other")).unionByName(pairs.select(F.col("b").alias("node"), F.col("a").alias("other")))
    others = nodes.select(F.col("node").alias("other"), F.col("copies").alias("c"))
    return ends.join(others, "other").groupBy("node").agg(F.sum("c").alias("linked")), pairs


def near_vectors(vectors: DataFrame) -> DataFrame:
    """vec_id, n_links, component_id, kept of every row."""
    double = F.transform("embedding", lambda c: c.cast("double"))
    sound = F.forall("v", lambda c: c.isNotNull() & ~F.isnan(c) & (F.abs(c) < float("inf")))
    rows = vectors.select("vec_id", double.alias("v"))
    norm = F.sqrt(F.aggregate("v", F.lit(0.0), lambda t, c: t + c * c))
    rows = rows.withColumn("norm", F.when(F.coalesce(sound, F.lit(False)), norm))
    rows = rows.withColumn("u", F.when(F.col("norm") > 0, F.transform("v", lambda c: c / F.col("norm"))))
    rows = stored(rows.select("vec_id", "u", F.when(F.col("u").isNotNull(), F.xxhash64("u")).alias("h")), "graph-rows")
    nodes = stored(rows.where("u is not null").groupBy("h", "u").agg(F.min("vec_id").alias("node"), F.count(F.lit(1)).alias("copies")), "graph-nodes")
    n, pairs = linked(nodes.select("node", F.col("u").alias("v"), "copies"))
    found = components(pairs, Scratch(vectors.sparkSession)).withColumnRenamed("id", "node")
    full = nodes.join(n, "node", "left").join(found, "node", "left")
    full = full.select("h", "u", (F.coalesce("linked", F.lit(0)) + F.col("copies") - 1).cast("long").alias("n_links"), F.coalesce("component", "node").alias("component_id"))
    out = rows.where("u is not null").join(full, ["h", "u"]).select("vec_id", "n_links", "component_id")
    out = out.unionByName(rows.where("u is null").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id")))
    return out.withColumn("kept", F.col("vec_id") == F.col("component_id"))
