"""Planners, access trees and reductions against brute force on small inputs."""

import random
from collections import Counter

from deltaq.operators.setops import intersect_sorted, subtract_plan, threshold_sorted
from deltaq.plans.access import EMPTY, AccessTree, StorageGraph, orient, steiner_access, steiner_exact, tree_cost
from deltaq.plans.cost import Size
from deltaq.plans.path import PathTable, plan_exhaustive, plan_greedy, plan_left_to_right, plan_path
from deltaq.plans.reduce import plan_reduce
from deltaq.plans.tree import TreePlanner


def chain(rng, m):
    return [Size(0, rng.randint(200, 2000), True), *[Size(rng.randint(0, 60), rng.randint(0, 60)) for _ in range(m)]]


def test_path_plan_is_never_above_the_baselines():
    rng = random.Random(3)
    for _ in range(40):
        sizes = chain(rng, rng.randint(1, 12))
        best = plan_path(sizes).cost
        assert best <= plan_left_to_right(sizes).cost + 1e-9


def test_short_chains_match_all_orders_when_sizes_do_not_depend_on_order():
    rng = random.Random(5)
    for _ in range(20):
        sizes = [Size(0, 500, True), *[Size(0, rng.randint(0, 40)) for _ in range(5)]]
        assert abs(plan_path(sizes).cost - plan_exhaustive(sizes).cost) < 1e-6
        assert plan_path(sizes).cost <= plan_greedy(sizes).cost + 1e-9


def test_single_operand():
    assert PathTable([Size(0, 5, True)]).plan().cost == 0


def test_access_tree_within_twice_the_optimum():
    rng = random.Random(11)
    for _ in range(25):
        g, n = StorageGraph(), 9
        for i in range(1, n):
            g.add(i, f"A{rng.randint(1, i)}", f"A{i + 1}", rng.randint(1, 20))
        for i in range(6):
            a, b = rng.sample(range(1, n + 1), 2)
            g.add(100 + i, f"A{a}", f"A{b}", rng.randint(1, 20))
        g.add(-1, EMPTY, "A1", 50)
        g.add(-2, EMPTY, "A4", 50)
        targets = rng.sample([f"A{i}" for i in range(1, n + 1)], 4)
        edges = steiner_access(g, targets)
        orient(g, edges, targets)
        assert steiner_exact(g, targets) <= tree_cost(g, edges) <= 2 * steiner_exact(g, targets)


def test_tree_plan_is_never_above_its_baselines():
    up = {"a": ("M", 1, False), "b": ("a", 2, False), "c": ("b", 3, False), "d": ("b", 4, False), "e": ("d", 5, True)}
    sizes = {i: Size(10 * i, 7 * i) for i in range(1, 6)}
    p = TreePlanner(AccessTree("M", up), ["c", "d", "e"], 1000, sizes)
    assert p.plan().cost <= min(p.independent().cost, p.greedy_sharing().cost)
    assert p.independent("pc").cost <= p.independent("lr").cost
    assert set(p.plan().files) == {"c", "d", "e"}


def evaluate(x, deltas):
    """A reduced expression over Counters: key -> (sign, multiplicity)."""
    if x.op == "edge":
        number, flip = x.args
        return {k: (-s if flip else s, 1) for k, s in deltas[number].items()}
    parts = [evaluate(a, deltas) for a in x.args if not isinstance(a, int)]
    out = {}
    if x.op == "contract":
        for k in {*parts[0], *parts[1]}:
            s = sum(p[k][0] for p in parts if k in p)
            if s:
                out[k] = (1 if s > 0 else -1, 1)
    elif x.op == "contract_ms":
        a, b = parts
        for k in {*a, *b}:
            m = x.args[2] - (b[k][1] if k in b else 0) if k in a else b[k][1]
            if m:
                out[k] = ((a if k in a else b)[k][0], m)
    elif x.op in ("i_line", "u_line"):
        side = -1 if x.op == "i_line" else 1
        out = {k: (side, 1) for p in parts for k, (s, _) in p.items() if s == side}
    elif x.op == "t_star":
        total = Counter()
        for p in parts:
            for k, (s, m) in p.items():
                total[k, s] += m
        out = {k: (s, m) for (k, s), m in total.items()}
    else:
        every, some = (1, -1) if x.op == "i_star" else (-1, 1)
        for k in {k for p in parts for k in p}:
            signs = [p[k][0] for p in parts if k in p]
            if some in signs:
                out[k] = (some, 1)
            elif signs.count(every) == len(parts):
                out[k] = (every, 1)
    return out


def test_reduction_answers_queries_on_random_trees():
    rng = random.Random(17)
    for _ in range(400):
        n = rng.randint(3, 9)
        files, up, deltas = {"M": set(rng.sample(range(8), 4))}, {}, {}
        names = ["M"]
        for i in range(1, n + 1):
            parent, name = rng.choice(names), f"A{i}"
            files[name] = set(rng.sample(range(8), rng.randint(1, 7)))
            deltas[i] = {k: 1 if k in files[name] else -1 for k in files[name] ^ files[parent]}
            up[name] = (parent, i, False)
            names.append(name)
        asked = rng.sample(names, rng.randint(3, min(5, len(names))))
        if asked == ["M"]:
            continue
        sizes = {i: Size(sum(s < 0 for s in d.values()), sum(s > 0 for s in d.values())) for i, d in deltas.items()}
        count = Counter(k for f in asked for k in files[f])
        for kind, t in (("i", len(asked)), ("u", 1), ("t", 2)):
            plan = plan_reduce(AccessTree("M", up), asked, kind, sizes)
            got = evaluate(plan.delta, deltas)
            if kind == "t":
                assert plan.delta.p == plan.k
                got = {k: v for k, v in got.items() if v[1] >= (plan.k - t + 1 if v[0] < 0 else t)}
            answer = {k for k in files["M"] if k not in got} | {k for k, v in got.items() if v[0] > 0}
            assert answer == {k for k, c in count.items() if c >= t}, (kind, asked, up)


def test_sorted_run_kernels():
    rng = random.Random(23)
    for _ in range(200):
        runs = [sorted({bytes([rng.randint(0, 40)]) for _ in range(rng.randint(0, 30))}) for _ in range(4)]
        count = Counter(k for r in runs for k in r)
        assert intersect_sorted(runs) == sorted(k for k, c in count.items() if c == 4)
        for t in (2, 3):
            assert threshold_sorted(runs, t) == sorted(k for k, c in count.items() if c >= t)


def test_subtraction_plan_covers_every_set():
    assert sorted(i for g in subtract_plan([5, 9, 2], 1000) for i in g) == [0, 1, 2]
    assert subtract_plan([5, 9], 10) == [[1], [0]]


def test_prefixes_of_every_turn_hold_the_whole_table(spark, tmp_path):
    from deltaq.queries import QUERIES

    rows = [(c, t, "user", f"{c} {t}") for c in range(3) for t in range(1, 8)]
    spark.createDataFrame([*rows, rows[0]], "conv_id long, turn long, role string, text string").write.parquet(f"{tmp_path}/conversations.parquet")
    got = QUERIES["conversation_all_prefixes_union"](spark, str(tmp_path)).collect()
    assert sorted(tuple(r) for r in got) == rows
