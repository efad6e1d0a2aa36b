"""Queries over stored versions: plan by metadata, then one DataFrame."""

from __future__ import annotations

from collections import Counter
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .operators import algebra, setops
from .plans.access import AccessTree, orient, paths_access, shortest_access, steiner_access, tree_cost
from .plans.reduce import Node, plan_reduce
from .plans.tree import TreePlan, TreePlanner, orders
from .sources.scratch import stored
from .sources.store import Store


class Engine:
    def __init__(self, store: Store):
        self.store = store

    # -- planning ----------------------------------------------------------------------

    def access(self, files: list[str], method: str = "steiner") -> list[AccessTree]:
        graph = self.store.graph()
        if len(files) == 1:
            edges = shortest_access(graph, files[0])
        else:
            edges = {"steiner": steiner_access, "paths": paths_access}[method](graph, files)
        return orient(graph, edges, files)

    def tree_plan(self, tree: AccessTree, files: list[str], planner: str) -> TreePlan:
        p = TreePlanner(tree, files, self.store.n_files[tree.root], self.store.sizes)
        if planner == "tc":
            return p.plan()
        if planner == "greedy_sharing":
            return p.greedy_sharing()
        return p.independent({"naive": "lr"}.get(planner, planner))

    # -- expressions to DataFrames -----------------------------------------------------

    def delta(self, x: Node, fused: bool = True) -> DataFrame:
        """A reduced expression; contractions pair by pair as planned, or ``fused``: all
        deltas of a run in one shuffle."""
        if x.op == "edge":
            return self.store.delta(*x.args)
        if x.op == "contract":
            return algebra.contract_all(self._chain(x)) if fused else algebra.contract(*[self.delta(a, False) for a in x.args])
        if x.op == "contract_ms":
            a, b, p = x.args
            return algebra.contract_multiset(self.delta(a, fused), self.delta(b, fused), p)
        parts = [self.delta(a, fused) for a in x.args]
        if x.op == "t_star":
            return algebra.msum(parts)
        rows = reduce(DataFrame.unionByName, parts)
        if x.op in ("i_line", "u_line"):
            return rows.where(F.col("sign") == (-1 if x.op == "i_line" else 1)).distinct()
        n, all_of, any_of = len(parts), *((1, -1) if x.op == "i_star" else (-1, 1))
        sides = rows.groupBy("rec_key").agg(F.count_if(F.col("sign") == all_of).alias("a"), F.count_if(F.col("sign") == any_of).alias("b"))
        sign = F.when(F.col("b") > 0, F.lit(any_of)).when(F.col("a") == n, F.lit(all_of))
        return sides.select("rec_key", sign.alias("sign")).where("sign is not null")

    def _chain(self, x: Node) -> list[DataFrame]:
        """Contractions of contractions as one list: Spark combines them in one shuffle."""
        if x.op != "contract":
            return [self.delta(x)]
        return self._chain(x.args[0]) + self._chain(x.args[1])

    def _finish(self, root: str, delta: DataFrame, n: float, edges: list[int]) -> DataFrame:
        file = self.store.files[root]
        kept = file.join(algebra._small(delta.select("rec_key"), int(n)), "rec_key", "left_anti")
        return kept.unionByName(self.store.rows(delta.where("sign > 0"), edges))

    # -- queries -----------------------------------------------------------------------

    def checkout(self, files: list[str], planner: str = "tc", where: Column | str | None = None) -> DataFrame:
        """(file_id, rec_key, payload) of all asked files, or of their records that pass a
        condition on ``payload``, which is then applied before anything is patched."""
        parts = [rows.withColumn("file_id", F.lit(f)) for f, rows in self._checkouts(files, planner, where).items()]
        return reduce(DataFrame.unionByName, parts)

    def checkout_version(self, version: str, planner: str = "tc") -> DataFrame:
        return self.checkout(self.store.versions[version], planner)

    def _checkouts(self, files: list[str], planner: str = "tc", where: Column | str | None = None) -> dict[str, DataFrame]:
        out = {}
        for tree in self.access(files):
            own = [f for f in dict.fromkeys(files) if f == tree.root or f in tree.up]
            if own:
                out |= self._checkout_tree(tree, own, planner, where)
        return {f: out[f] for f in dict.fromkeys(files)}

    def _checkout_tree(self, tree: AccessTree, files: list[str], planner: str, where: Column | str | None = None) -> dict[str, DataFrame]:
        kept = (lambda df: df) if where is None else (lambda df: df.where(where))
        whole = kept(self.store.files[tree.root]).select("rec_key", "payload")
        step = lambda child: kept(self.store.delta(*tree.up[child][1:], payload=True))
        for f in files:
            names = [tree.root, *tree.path(f)]
            algebra.check_chain([(a, b) for a, b in zip(names, names[1:])] or [(f, f)])
        edges = [e for _, e, _ in tree.up.values()]
        n = int(sum(self.store.sizes[e].n for e in edges))

        def patched(file: DataFrame, delta: DataFrame) -> DataFrame:
            gone = file.join(algebra._small(delta.select("rec_key"), n), "rec_key", "left_anti")
            gained = delta.where("sign > 0")  # of contracted deltas, payloads are joined to what is left
            return gone.unionByName(gained.select("rec_key", "payload") if "payload" in delta.columns else self.store.rows(gained, edges))

        def contracted(deltas: list[DataFrame]) -> DataFrame:
            return deltas[0] if len(deltas) == 1 else algebra.contract_all([d.select("rec_key", "sign") for d in deltas])

        if planner == "fused":
            out = {}
            for f in files:
                chain = [step(c) for c in tree.path(f)]
                out[f] = patched(whole, contracted(chain)) if chain else whole
            return out
        plan = self.tree_plan(tree, files, planner)
        used = Counter(o for operands in [b.operands for b in plan.blocks] + [f[0] for f in plan.files.values()] for o in set(operands))
        made: dict[tuple, DataFrame] = {}

        def leaf(operand):
            if operand == ("M",):
                return True, whole
            if operand[0] == "e":
                return False, step(operand[1])
            return len(operand) == 2, made[operand]

        def pair(a, b):
            return (True, patched(a[1], b[1])) if a[0] else (False, contracted([a[1], b[1]]))

        for block in plan.blocks:  # what several use is written once
            if used[block.name]:
                rows = orders(block.order, block.operands, leaf, pair)[1]
                made[block.name] = stored(rows, "shared") if used[block.name] > (block.name[1] not in plan.files) else rows
        out = {}
        for f in files:
            operands, order = plan.files[f]
            own = ("b", f)
            out[f] = made[own] if own in made else orders(order, operands, leaf, pair)[1]
        return out

    def _each(self, files: list[str], planner: str = "tc") -> list[DataFrame]:
        return list(self._checkouts(files, planner).values())

    def _reduced(self, tree: AccessTree, files: list[str], kind: str, t: int = 0, fused: bool = True) -> DataFrame:
        plan = plan_reduce(tree, files, kind, self.store.sizes)
        root = self.store.files[tree.root]
        if plan.delta is None:
            return root
        x = plan.delta
        used = [e for _, e, _ in tree.up.values()]
        n = int(sum(self.store.sizes[e].n for e in used))
        if kind == "i" and x.op in ("i_line", "i_star"):
            return self._subtracted(root, x, self.store.n_files[tree.root], n, used, fused)
        delta = self.delta(x, fused)
        if kind == "t":
            if x.p != plan.k:
                raise AssertionError(f"the reduced delta stands for {x.p} of {plan.k} files")
            delta = algebra.finish_threshold(algebra.multiset(delta), plan.k, t)
        return self._finish(tree.root, stored(delta, "reduced"), n, used)

    def _subtracted(self, root: DataFrame, x: Node, n_root: int, n: int, used: list[int], fused: bool) -> DataFrame:
        """The last line or star of an intersection: its delete sets leave the root in the
        order of the greedy rule, and what all branches of a star gain comes in."""
        parts = [self.delta(a, fused) for a in x.args]
        gone = [p.where("sign < 0").select("rec_key") for p in parts]
        kept = setops.subtract_many(root, gone, [int(a.size.n_del) for a in x.args], n_root)
        if x.op == "i_line":
            return kept
        gained = reduce(DataFrame.unionByName, [p.where("sign > 0").select("rec_key") for p in parts])
        every = gained.groupBy("rec_key").agg(F.count(F.lit(1)).alias("c")).where(F.col("c") == len(parts)).select("rec_key")
        return kept.unionByName(self.store.rows(every, used))

    def _rows(self, keys: DataFrame, files: list[DataFrame]) -> DataFrame:
        rows = reduce(DataFrame.unionByName, files).dropDuplicates(["rec_key"])
        return rows.join(keys, "rec_key", "left_semi")

    def n_keys(self, files: list[str]) -> int:
        """At most so many keys are in the files together, by the catalog."""
        return len(files) * int(max(self.store.n_files.values()) + sum(s.n_ins for s in self.store.sizes.values()))

    def intersect(self, files: list[str], method: str = "cr") -> DataFrame:
        """``method``: cr (contractions fused), cr_pairs (as planned), ctq (checkout by tree
        contraction, then count), adaptive (the same, then galloping)."""
        if method in ("cr", "cr_pairs"):
            parts = [self._reduced(tree, own, "i", fused=method == "cr") for tree, own in self._per_root(files)]
            return reduce(lambda a, b: a.join(b.select("rec_key"), "rec_key", "left_semi"), parts)
        each = self._each(files)
        return each[0].join(setops.intersect(each, "adaptive" if method == "adaptive" else "count", self.n_keys(files)), "rec_key", "left_semi")

    def union(self, files: list[str], method: str = "cr") -> DataFrame:
        if method in ("cr", "cr_pairs"):
            parts = [self._reduced(tree, own, "u", fused=method == "cr") for tree, own in self._per_root(files)]
            return parts[0] if len(parts) == 1 else reduce(DataFrame.unionByName, parts).dropDuplicates(["rec_key"])
        return reduce(DataFrame.unionByName, self._each(files)).dropDuplicates(["rec_key"])

    def _per_root(self, files: list[str]) -> list[tuple[AccessTree, list[str]]]:
        both = [(tree, [f for f in dict.fromkeys(files) if f == tree.root or f in tree.up]) for tree in self.access(files)]
        return [(tree, own) for tree, own in both if own]

    def threshold(self, files: list[str], t: int, method: str = "cr") -> DataFrame:
        """Records in t of the files or more; ``method``: cr, cr_pairs, count, adaptive or trace."""
        if not 0 < t <= len(set(files)):
            raise ValueError(f"t is {t}, of {len(set(files))} files")
        if method == "trace":
            return self.merge_roots(files, t)
        if method in ("cr", "cr_pairs"):
            if t == 1 or t == len(set(files)):
                return self.union(files, method) if t == 1 else self.intersect(files, method)
            roots = self._per_root(files)
            if len(roots) > 1:
                return self.merge_roots(files, t)
            return self._reduced(*roots[0], "t", t, method == "cr")
        each = self._each(files)
        return self._rows(setops.threshold_adaptive(each, t, self.n_keys(files)) if method == "adaptive" else setops.threshold(each, t), each)

    def membership(self, files: list[str]) -> DataFrame:
        """Every record with the asked files that hold it; files below several full files
        are traced from each, and a record's lists are joined."""
        parts = [self._members(tree, own) for tree, own in self._per_root(files)]
        if len(parts) == 1:
            return parts[0]
        rows = reduce(DataFrame.unionByName, parts)
        return rows.groupBy("rec_key").agg(F.first("payload").alias("payload"), F.flatten(F.collect_list("members")).alias("members"))

    def _members(self, tree: AccessTree, files: list[str]) -> DataFrame:
        """From one shuffle of all deltas of the access tree and the full file: a record's
        state is its base state turned by each delta on the path that touches it."""
        edges = [e for _, e, _ in tree.up.values()]
        base = self.store.files[tree.root].select("rec_key", "payload", F.lit(0).alias("edge_id"))
        rows = base.unionByName(self.store.deltas.where(F.col("edge_id").isin(edges)).select("rec_key", "payload", "edge_id"))
        seen = rows.groupBy("rec_key").agg(F.first("payload").alias("payload"), F.collect_set("edge_id").alias("seen"))
        members = []
        for f in files:
            path = F.array(*[F.lit(e) for e in [0, *[tree.up[c][1] for c in tree.path(f)]]])
            members.append(F.when(F.size(F.array_intersect("seen", path)) % 2 == 1, F.lit(f)))
        found = seen.select("rec_key", "payload", F.array_compact(F.array(*members)).alias("members"))
        return found.where(F.size("members") > 0)

    def merge_roots(self, files: list[str], t: int) -> DataFrame:
        """Any threshold over files below several full files: members per root, counted."""
        return self.membership(files).where(F.size("members") >= t).drop("members")

    def evolution(self, files: list[str]) -> DataFrame:
        """Records by the number of files that hold them."""
        return self.membership(files).groupBy(F.size("members").alias("n_files")).agg(F.count(F.lit(1)).alias("n_records"))

    def explain(self, files: list[str]) -> dict[str, float]:
        """Bytes to read and the planned costs of every way to check out, over all roots."""
        graph = self.store.graph()
        out = {m: float(tree_cost(graph, f(graph, files))) for m, f in (("bytes_steiner", steiner_access), ("bytes_paths", paths_access))}
        roots = self._per_root(files)
        for planner in ("naive", "rl", "greedy", "pc", "greedy_sharing", "tc"):
            out[planner] = sum(self.tree_plan(tree, own, planner).cost for tree, own in roots)
        for kind in ("i", "u", "t"):
            plans = [plan_reduce(tree, own, kind, self.store.sizes).delta for tree, own in roots]
            out[f"cr_{kind}"] = sum(x.cost for x in plans if x is not None)
            out[f"cr_{kind}_fused"] = float(sum(sum(self.store.sizes[e].n for _, e, _ in tree.up.values()) for tree, _ in roots))
        return out
