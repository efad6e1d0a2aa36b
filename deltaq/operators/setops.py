"""Set operators on files, and baselines that look at whole files."""

from __future__ import annotations

import heapq
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.cost import cost_difference


def _all(files: list[DataFrame]) -> DataFrame:
    tagged = [f.select("rec_key", F.lit(i).alias("file")) for i, f in enumerate(files)]
    return reduce(DataFrame.unionByName, tagged)


def union(files: list[DataFrame]) -> DataFrame:
    return _all(files).select("rec_key").distinct()


def intersect(files: list[DataFrame], algo: str = "count", n_keys: int | None = None) -> DataFrame:
    """``count``: one shuffle; ``semi``: a chain of semi joins; ``adaptive``: galloping probes."""
    if algo == "semi":
        return reduce(lambda a, b: a.join(b, "rec_key", "left_semi"), (f.select("rec_key") for f in files))
    if algo == "adaptive":
        return _by_bucket(files, len(files), n_keys)
    return threshold(files, len(files))


def threshold(files: list[DataFrame], t: int) -> DataFrame:
    """Keys in t files or more, by counting."""
    return _all(files).groupBy("rec_key").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= t).select("rec_key")


def difference(a: DataFrame, b: DataFrame, n_a: int, n_b: int, algo: str = "auto") -> DataFrame:
    """Probing (broadcast of the smaller right side) or merging, whichever costs less."""
    probe = algo == "gallop" or (algo == "auto" and cost_difference(n_a, n_b) < n_a + n_b and n_b <= n_a and n_b < 4_000_000)
    other = b.select("rec_key")
    return a.join(F.broadcast(other) if probe else other.hint("merge"), "rec_key", "left_anti")


def gallop(keys, wanted, low: int) -> int:
    """First place from ``low`` on whose key is not below the wanted one: steps double,
    then the last step is halved."""
    step, high = 1, low
    while high < len(keys) and keys[high] < wanted:
        low, high = high + 1, high + step
        step *= 2
    high = min(high, len(keys))
    while low < high:
        middle = (low + high) // 2
        if keys[middle] < wanted:
            low = middle + 1
        else:
            high = middle
    return low


def intersect_sorted(runs: list[list[bytes]]) -> list[bytes]:
    """Keys in all runs; the run with least left to read leads the search."""
    at = [0] * len(runs)
    out = []
    while all(a < len(r) for a, r in zip(at, runs)):
        lead = min(range(len(runs)), key=lambda i: len(runs[i]) - at[i])
        key, agree = runs[lead][at[lead]], True
        for i, run in enumerate(runs):
            at[i] = gallop(run, key, at[i])
            if at[i] == len(run) or run[at[i]] != key:
                agree = False
                break
        if agree:
            out.append(key)
        at[lead] += at[lead] < len(runs[lead]) and runs[lead][at[lead]] == key
    return out


def threshold_sorted(runs: list[list[bytes]], t: int) -> list[bytes]:
    """Keys in t runs or more.  A key of t runs is in one of any k - t + 1 of them, so a heap
    holds the heads of the k - t + 1 shortest; its least key is the next candidate, and the
    other t - 1 runs gallop to it as long as it can still reach t."""
    runs = sorted(runs, key=len)
    heads = len(runs) - t + 1
    heap = [(r[0], i, 0) for i, r in enumerate(runs[:heads]) if r]
    heapq.heapify(heap)
    rest, at = runs[heads:], [0] * (t - 1)
    out = []
    while heap:
        key, found = heap[0][0], 0
        while heap and heap[0][0] == key:
            _, i, a = heap[0]
            found += 1
            if a + 1 < len(runs[i]):
                heapq.heapreplace(heap, (runs[i][a + 1], i, a + 1))
            else:
                heapq.heappop(heap)
        for j, run in enumerate(rest):
            if found + len(rest) - j < t:
                break
            at[j] = gallop(run, key, at[j])
            found += at[j] < len(run) and run[at[j]] == key
        if found >= t:
            out.append(key)
    return out


def threshold_adaptive(files: list[DataFrame], t: int, n_keys: int | None = None) -> DataFrame:
    """The galloping heap baseline, per hash bucket of the keys."""
    return _by_bucket(files, t, n_keys)


#: Keys that a bucket of the sorted-run kernels aims at, and buckets where sizes are unknown.
BUCKET_KEYS, BUCKETS = 250_000, 256


def _by_bucket(files: list[DataFrame], t: int, n_keys: int | None = None) -> DataFrame:
    """``n_keys``: keys of all files together, from the catalog; buckets grow with it."""
    k = len(files)
    buckets = BUCKETS if n_keys is None else max(1, -(-n_keys // BUCKET_KEYS))

    def merge(group: pa.Table) -> pa.Table:
        group = group.sort_by([("file", "ascending"), ("rec_key", "ascending")])
        keys, owner = group.column("rec_key").to_pylist(), group.column("file").to_numpy()
        ends = np.searchsorted(owner, np.arange(k + 1))
        runs = [keys[a:b] for a, b in zip(ends, ends[1:])]
        return pa.table({"rec_key": pa.array(intersect_sorted(runs) if t == k else threshold_sorted(runs, t), pa.binary())})

    rows = _all(files).withColumn("bucket", F.pmod(F.xxhash64("rec_key"), F.lit(buckets)))
    return rows.groupBy("bucket").applyInArrow(merge, "rec_key binary")


def subtract_plan(sizes: list[int], n_file: int) -> list[list[int]]:
    """Groups of delete sets, each to be united and then subtracted, largest first: two
    sets are united first while what is left of the file is over three times as large."""
    groups = [([i], n) for i, n in enumerate(sizes)]
    out, left = [], n_file
    while groups:
        groups.sort(key=lambda g: -g[1])
        if len(groups) > 1 and left > 3 * groups[0][1]:
            a, b = groups.pop(0), groups.pop(0)
            groups.append((a[0] + b[0], a[1] + b[1]))
            continue
        ids, n = groups.pop(0)
        out.append(ids)
        left = max(0, left - n)
    return out


def subtract_many(file: DataFrame, deletes: list[DataFrame], sizes: list[int], n_file: int, policy: str = "h1") -> DataFrame:
    plan = {"h1": lambda: subtract_plan(sizes, n_file), "each": lambda: [[i] for i in range(len(deletes))], "merge_all": lambda: [list(range(len(deletes)))]}[policy]()
    for group in plan:
        gone = reduce(DataFrame.unionByName, [deletes[i].select("rec_key") for i in group])
        file = difference(file, gone, n_file, sum(sizes[i] for i in group))
    return file
