"""The experiment grids: one JSON line per point and method.

    python experiments.py SF_DIR [E1 E2 ...]

Each line has the experiment, its parameters, the planned cost (records touched), the
planner's time, the time of the run (median of RUNS) and the rows of the result.
"""

from __future__ import annotations

import json
import sys
import time
from collections.abc import Iterator
from dataclasses import replace
from statistics import median

from pyspark.sql import SparkSession

from deltaq.engine import Engine
from deltaq.plans.access import AccessTree
from deltaq.plans.cost import Size
from deltaq.plans.path import PLANNERS
from deltaq.plans.tree import TreePlanner
from deltaq.sources import workloads as W
from deltaq.sources.store import storage_ratio

RUNS = 3
DELTAS, KS, PERCENTS, SHARES = (10, 25, 50, 75, 100), (2, 4, 6, 8, 10), (1, 2, 3, 4, 5), (20, 40, 60, 80, 100)
SHAPES = {"line": W.line, "star": W.star, "line_star": W.line_star}
PAIRS = ((4, 2), (4, 3), (6, 3), (8, 4), (8, 6))

#: experiment -> (query, methods, points of (shape, k, t, deltas, percent, share of the table))
CHECKOUT, MULTI = ("lr", "rl", "greedy", "pc", "fused"), ("naive", "pc", "greedy_sharing", "tc")
GRIDS = {
    "E1": ("checkout", CHECKOUT, [("line", 1, 1, n, 5, 100) for n in DELTAS]),
    "E2": ("checkout", CHECKOUT, [("line", 1, 1, 100, 1, s) for s in SHARES]),
    "E3": ("checkout", MULTI, [("line_star", 8, 1, n, 5, 100) for n in (*DELTAS, 300)]),
    "E4": ("intersect", ("ctq", "cr"), [(shape, k, k, 100, 1, 100) for shape in SHAPES for k in KS]),
    "E5": ("intersect", ("ctq", "cr"), [("line_star", k, k, n, 1, 100) for k in (4, 8) for n in DELTAS]),
    "E6": ("intersect", ("ctq", "cr"), [("line_star", k, k, 50, 1, s) for k in KS for s in SHARES]),
    "E7": ("intersect", ("ctq", "cr"), [("line_star", k, k, 50, p, 100) for k in KS for p in PERCENTS]),
    "E8": ("union", ("ctq", "cr"), [("line_star", k, 1, 50, p, 100) for k in KS for p in PERCENTS]),
    "E9": ("threshold", ("adaptive", "count", "cr"), [("line_star", k, t, 50, p, 100) for k, t in PAIRS for p in PERCENTS]),
}


def history(shape: str, k: int, n: int, percent: int, share: int, table: str = "lineitem") -> W.History:
    return replace(SHAPES[shape](table, k, n), percent=percent, share=share)


def run(engine: Engine, kind: str, method: str, files: list[str], t: int):
    if kind == "checkout":
        return engine.checkout(files, method)
    return engine.threshold(files, t, method) if kind == "threshold" else getattr(engine, kind)(files, method)


def points(spark: SparkSession, sf_dir: str, name: str) -> Iterator[dict]:
    kind, methods, grid = GRIDS[name]
    for shape, k, t, n, percent, share in grid:
        h = history(shape, k, n, percent, share)
        engine, files = Engine(W.store_of(spark, sf_dir, h)), list(h.queried)
        start = time.perf_counter()
        planned = engine.explain(files)
        seconds = time.perf_counter() - start
        touched = int(sum(s.n for s in engine.store.sizes.values())) + engine.store.n_files["M"]
        for method in methods:
            rows, times = 0, []
            for _ in range(RUNS + 1):  # the first one warms up
                start = time.perf_counter()
                rows = run(engine, kind, method, files, t).count()
                times.append(time.perf_counter() - start)
            cost = planned.get({"lr": "naive", "cr": f"cr_{kind[0]}_fused", "ctq": "tc", "count": "tc", "adaptive": "tc"}.get(method, method))
            yield {"experiment": name, "query": kind, "shape": shape, "k": k, "t": t, "deltas": n, "percent": percent, "share": share, "method": method, "cost": cost, "stored_rows": touched, "plan_s_all": round(seconds, 4), "s": round(median(times[1:]), 3), "rows": rows}


def planner_times() -> Iterator[dict]:
    """E11: planners alone, for a file of three million records."""
    sizes = [Size(0, 3_000_000, True), *[Size(15_000, 15_000)] * 100]
    for name, plan in PLANNERS.items():
        start = time.perf_counter()
        cost = plan(sizes).cost
        yield {"experiment": "E11", "planner": name, "deltas": 100, "cost": cost, "s": round(time.perf_counter() - start, 5)}
    h = W.line_star("lineitem", 8, 300)
    tree = AccessTree("M", {c: (p, e, False) for c, (p, e) in h.up.items()})
    for name in ("plan", "greedy_sharing", "independent"):
        start = time.perf_counter()
        cost = getattr(TreePlanner(tree, list(h.queried), 1_000_000, {e: Size(25_000, 25_000) for _, e in h.up.values()}), name)().cost
        yield {"experiment": "E11", "planner": f"tree {name}", "deltas": 300, "cost": cost, "s": round(time.perf_counter() - start, 5)}


def storage(spark: SparkSession, sf_dir: str) -> Iterator[dict]:
    """E13: records of all files over records stored."""
    for shape in SHAPES:
        for percent in (1, 5):
            store = W.store_of(spark, sf_dir, history(shape, 4, 50, percent, 100, "orders"))
            yield {"experiment": "E13", "shape": shape, "percent": percent, "ratio": round(storage_ratio(store), 2), "bytes": sum(store.bytes_of.values())}


def main(args: list[str]) -> None:
    sf_dir, names = args[0], args[1:] or [*GRIDS, "E11", "E13"]
    spark = None
    for name in names:
        if name == "E11":
            lines = planner_times()
        else:
            spark = spark or SparkSession.builder.master("local[*]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "8g").config("spark.ui.showConsoleProgress", "false").getOrCreate()
            lines = storage(spark, sf_dir) if name == "E13" else points(spark, sf_dir, name)
        for line in lines:
            print(json.dumps(line), flush=True)


if __name__ == "__main__":
    main(sys.argv[1:])
