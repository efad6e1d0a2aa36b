"""DataFrame operators, store and engine against plain Python sets."""

import random

import pytest
from pyspark.sql import functions as F

from deltaq.engine import Engine
from deltaq.functions.records import datafile, record_key
from deltaq.operators import algebra, codecs, setops, versions
from deltaq.plans.access import AccessTree
from deltaq.plans.cost import Size
from deltaq.plans.path import plan_path, priced
from deltaq.plans.ranges import Ranges
from deltaq.plans.tree import TreePlanner
from deltaq.sources import workloads as W
from deltaq.sources.store import Store, build, layout_tree, storage_ratio
from deltaq.streaming.ingest import commit_batches, stream_store


def files(spark, sets):
    return {n: datafile(spark.createDataFrame([(x,) for x in s], "x long")) for n, s in sets.items()}


def values(df):
    return sorted(r.x for r in df.select("payload.x").collect())


def signs(spark, delta, universe=range(40)):
    keys = datafile(spark.createDataFrame([(x,) for x in universe], "x long"))
    return {r.x: r.sign for r in keys.join(delta, "rec_key").select("payload.x", "sign").collect()}


SETS = {"a": {1, 2, 3, 4}, "b": {2, 3, 4, 5, 6}, "c": {2, 3, 7}, "d": {1, 2, 3, 7, 8}}


def test_algebra(spark):
    f = files(spark, SETS)
    ab, bc = algebra.diff(f["a"], f["b"]), algebra.diff(f["b"], f["c"])
    assert signs(spark, ab) == {1: -1, 5: 1, 6: 1}
    assert signs(spark, algebra.invert(ab)) == {1: 1, 5: -1, 6: -1}
    assert signs(spark, algebra.contract(ab, bc)) == signs(spark, algebra.diff(f["a"], f["c"])) == {1: -1, 4: -1, 7: 1}
    assert signs(spark, algebra.contract(ab, bc, "last_writer")) == {1: -1, 5: -1, 6: -1, 4: -1, 7: 1}
    assert algebra.inconsistent(ab).count() == 0 and algebra.inconsistent(ab.unionByName(algebra.invert(ab))).count() == 3
    assert algebra.not_minimal(f["a"], ab).count() == 0 and algebra.not_minimal(f["b"], ab).count() == 3
    for order in ("delete_first", "insert_first"):
        assert algebra.patch(f["a"], ab, order=order).count() == 5
    some = algebra.msum([ab, algebra.diff(f["a"], f["c"])])
    assert sorted((r.sign, r.mult) for r in algebra.restrict(some, ge=2).collect()) == [(-1, 2)]
    assert algebra.restrict(some, le=1).count() == 4
    assert algebra.check_chain([("a", "b"), ("b", "c")]) == ("a", "c")
    with pytest.raises(ValueError):
        algebra.check_chain([("a", "b"), ("c", "d")])


def test_set_operators(spark):
    f = list(files(spark, SETS).values())
    key = {r.k: x for x in range(10) for r in datafile(spark.createDataFrame([(x,)], "x long")).select(F.hex("rec_key").alias("k")).collect()}
    named = lambda df: sorted(key[r.k] for r in df.select(F.hex("rec_key").alias("k")).collect())
    assert named(setops.union(f)) == [1, 2, 3, 4, 5, 6, 7, 8]
    for algo in ("count", "semi", "adaptive"):
        assert named(setops.intersect(f, algo, 20)) == [2, 3]
    assert named(setops.threshold(f, 2)) == named(setops.threshold_adaptive(f, 2, 20)) == [1, 2, 3, 4, 7]
    for algo in ("gallop", "merge"):
        assert named(setops.difference(f[0], f[2], 4, 3, algo)) == [1, 4]


def test_record_keys_tell_values_apart(spark):
    rows = [(None, None), (None, ""), ("", None), ("a", "b"), ("ab", ""), (None, "NULL")]
    df = spark.createDataFrame(rows, "a string, b string").unionByName(spark.createDataFrame(rows[:1], "a string, b string"))
    assert df.select(record_key(df).alias("k")).distinct().count() == len(rows)


@pytest.mark.parametrize("layout", ["chain", "star", "fanout", "min_storage", "shortest_path"])
def test_layouts_give_every_file_back(spark, layout):
    store = build(files(spark, SETS), layout)
    engine = Engine(store)
    for n, s in SETS.items():
        assert values(engine.checkout([n], "pc")) == sorted(s)
    assert storage_ratio(store) > 0


def test_least_storage_tree():
    shared = {("a", "a"): 100, ("b", "b"): 100, ("c", "c"): 100, ("a", "b"): 99, ("b", "c"): 99, ("a", "c"): 10}
    assert layout_tree(["a", "b", "c"], shared, "min_storage") == {"a": "A0", "b": "a", "c": "b"}
    assert layout_tree(["a", "b", "c"], shared, "shortest_path") == {"a": "A0", "b": "A0", "c": "A0"}


def test_versions_survive_saving(spark, tmp_path):
    store = build(files(spark, SETS))
    store.commit("v1", ["a", "b"])
    store.commit("v2", ["c"], ("v1",))
    store.save(str(tmp_path / "s"))
    again = Store.load(spark, str(tmp_path / "s"))
    assert (again.versions, again.parents, again.log("v2")) == ({"v1": ["a", "b"], "v2": ["c"]}, {"v1": [], "v2": ["v1"]}, ["v2", "v1"])
    assert again.bytes_of == store.bytes_of and again.sizes == store.sizes
    with pytest.raises(ValueError):
        again.commit("v1", ["a"])


def test_queries_over_two_roots_and_backwards_deltas(spark, tmp_path):
    spark.range(60).selectExpr("id as o_orderkey").write.parquet(f"{tmp_path}/orders.parquet")
    for h in (W.two_roots("orders", percent=20), W.reversed_line("orders", 6, percent=20), W.line_star("orders", 4, 8, percent=30, hot=True)):
        e, asked = Engine(W.store_of(spark, str(tmp_path), h)), list(h.queried)
        want = {f: {r.o_orderkey for r in W.file_of(spark, str(tmp_path), h, f).select("payload.o_orderkey").collect()} for f in asked}
        got = lambda df: {r.o_orderkey for r in df.select("payload.o_orderkey").collect()}
        for planner in ("tc", "greedy_sharing"):
            rows = e.checkout(asked, planner)
            assert {f: got(rows.where(F.col("file_id") == f)) for f in asked} == want
        assert got(e.intersect(asked)) == set.intersection(*want.values())
        assert got(e.union(asked)) == set.union(*want.values())
        if len(asked) > 2:
            assert got(e.threshold(asked, 2)) == {x for x in range(60) if sum(x in s for s in want.values()) >= 2}
        with pytest.raises(ValueError):
            e.threshold(asked, len(asked) + 1)


def test_runs_that_undo_each_other_are_contracted_first():
    x, y, e = 5, 1000, 1
    half = Size(y / 2, y / 2)
    table = Ranges([0, 0, 1, 2], [None, Size(x, 0), half, half], {(1, 3): Size(e, 0)})
    assert table.cost[3, 3] == x + 3 * y + 2 * e and table.order(3, 3) == (0, (1, 2))
    up = {"A": ("M", 1, False), "B": ("A", 2, False), "C": ("B", 3, False), "D": ("B", 4, False)}
    known = {("A", "C"): Size(e, 0), ("A", "D"): Size(e, 0), ("M", "B"): Size((x + y) / 2, (x + y) / 2)}
    p = TreePlanner(AccessTree("M", up), ["C", "D"], 0, {1: Size(x, 0), 2: half, 3: half, 4: half}, known, patches=False)
    assert p.plan().cost == 2 * x + 6 * y + 4 * e
    assert p.greedy_sharing().cost == 3 * x + 8 * y


def test_plans_cost_what_their_orders_cost():
    rng = random.Random(2)
    for _ in range(60):
        sizes = [Size(0, rng.randint(100, 900), True), *[Size(rng.randint(0, 60), rng.randint(0, 60)) for _ in range(rng.randint(1, 7))]]
        plan = plan_path(sizes)
        assert abs(plan.cost - priced(plan.order, sizes).cost) < 1e-6


def test_tree_plan_is_never_dearer_than_greedy_sharing():
    rng = random.Random(4)
    for _ in range(40):
        up, names = {}, ["M"]
        for i in range(1, rng.randint(3, 12)):
            up[f"A{i}"] = (rng.choice(names), i, rng.random() < 0.3)
            names.append(f"A{i}")
        sizes = {i: Size(rng.randint(0, 90), rng.randint(0, 90)) for i in range(1, 13)}
        p = TreePlanner(AccessTree("M", up), rng.sample(names, min(4, len(names))), 300, sizes)
        plan = p.plan()
        assert plan.cost <= p.greedy_sharing().cost + 1e-9
        made = {("M",), *[("e", c) for c in up]}
        for b in plan.blocks:
            assert set(b.operands) <= made
            made.add(b.name)
        assert all(set(o) <= made for o, _ in plan.files.values()) and set(plan.files) == set(p.targets)


def test_changes_and_codecs(spark):
    old = spark.createDataFrame([(1, "a", 1.0), (2, "b", None), (3, "c", 3.0)], "k long, s string, v double")
    new = spark.createDataFrame([(1, "a", 1.0), (2, "x", None), (4, None, 4.0)], "k long, s string, v double")
    assert sorted((r.k, r.change) for r in versions.changes(old, new, ["k"]).collect()) == [(2, "updated"), (3, "deleted"), (4, "inserted")]
    back = codecs.column_patch(old, codecs.column_delta(old, new, "k"), "k")
    assert sorted(map(tuple, back.collect())) == sorted(map(tuple, new.collect()))


def test_stream_commits_a_delta_a_batch(spark, tmp_path):
    for i, part in enumerate(([1, 2, 3], [3, 4], [5])):
        spark.createDataFrame([(x,) for x in part], "x long").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
        events = spark.readStream.schema("x long").parquet(f"{tmp_path}/in")
        commit_batches(events, f"{tmp_path}/out", f"{tmp_path}/check").trigger(availableNow=True).start().awaitTermination()
    store = stream_store(spark, f"{tmp_path}/out")
    engine = Engine(store)
    assert values(engine.checkout_version("v2").drop("file_id")) == [1, 2, 3, 4]
    assert values(engine.checkout_version("v3").drop("file_id")) == [1, 2, 3, 4, 5]
    assert store.log("v3") == ["v3", "v2", "v1"]


def test_plan_costs_count_the_given_table(spark, tmp_path):
    """the sizes of the chains were made up."""
    import datetime

    from deltaq.queries import plan_costs, window_chain

    days = [i * i % 900 for i in range(400)] + [0, 899]
    dates = [(datetime.date(1995, 1, 1) + datetime.timedelta(d),) for d in days]
    spark.createDataFrame([*dates, (None,)], "l_shipdate date").write.parquet(str(tmp_path / "lineitem.parquet"))
    starts = [i * (900 - 365) // 10 for i in range(11)]
    versions = [{i for i, d in enumerate(days) if s <= d < s + 365} for s in starts]
    sizes = window_chain([(d, 1) for d in days], 10)
    assert [(s.n_del, s.n_ins) for s in sizes] == [(0, len(versions[0])), *((len(a - b), len(b - a)) for a, b in zip(versions, versions[1:]))]
    cost = {(r.n_deltas, r.planner): r.cost for r in plan_costs(spark, str(tmp_path)).collect()}
    assert len(cost) == 20 and cost[10, "lr"] == sum(len(a) + len(a ^ b) for a, b in zip(versions, versions[1:]))
    assert all(cost[m, "pc"] <= min(cost[m, p] for p in ("lr", "rl", "greedy")) + 1e-6 for m in (10, 25, 50, 75, 100))
