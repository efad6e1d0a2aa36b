"""Queries of the version engine with the SQL that states their answers."""

from __future__ import annotations

from collections.abc import Callable
from itertools import accumulate

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .engine import Engine
from .functions.records import datafile, keyed, lines
from .operators import algebra, archive, bitmap, setops
from .plans.cost import Size
from .plans.path import PLANNERS
from .sources import workloads as W
from .sources.store import build

Query = Callable[[SparkSession, str], DataFrame]

CHECKOUT = W.line("lineitem", 1, 10)
MULTI = W.line_star("orders", 8, 20)
SHAPES = {
    "line": W.line("orders", 4, 12),
    "star": W.star("orders", 4, 12),
    "linestar": W.line_star("orders", 4, 12),
    "tree": W.sample_tree("orders"),
    "undo": W.line("orders", 4, 12, same=((4, 3), (8, 7))),
}
#: Histories with something to choose, or of another kind.
TWO_ROOTS, BACKWARDS = W.two_roots("orders"), W.reversed_line("orders", 8)
HOT = W.line_star("orders", 4, 12, hot=True)
LONG = W.line_star("orders", 4, 100, percent=1)
UNDO_TREE = W.line_star("orders", 4, 12, same=((4, 3), (6, 5)))


def flat(rows: DataFrame, *more: str) -> DataFrame:
    return rows.select("payload.*", *more)


def engine(spark: SparkSession, sf_dir: str, history: W.History) -> Engine:
    return Engine(W.store_of(spark, sf_dir, history))


def in_at_least(history: W.History, t: int) -> str:
    n = " + ".join(f"cast({history.present(f)} as int)" for f in history.queried)
    return f"select * from {history.table} where {n} >= {t}"


def _registry() -> tuple[dict[str, Query], dict[str, str]]:
    made: dict[str, Query] = {}
    sql: dict[str, str] = {}

    def add(name: str, query: Query, text: str | None = None) -> None:
        made[name] = query
        if text:
            sql[name] = text

    # checkout of one file and of several
    one = f"select * from lineitem where {CHECKOUT.present(CHECKOUT.queried[0])}"
    for p in ("lr", "rl", "greedy", "pc", "fused"):
        add(f"checkout_{p}_lineitem", lambda s, d, p=p: flat(engine(s, d, CHECKOUT).checkout(list(CHECKOUT.queried), p)), one)
    several = " union all ".join(f"select *, '{f}' as file_id from orders where {MULTI.present(f)}" for f in MULTI.queried)
    for p in ("naive", "pc", "greedy_sharing", "tc"):
        add(f"checkout_multi_{p}_orders", lambda s, d, p=p: flat(engine(s, d, MULTI).checkout(list(MULTI.queried), p), "file_id"), several)

    # intersection, union and threshold on every shape
    for shape, h in SHAPES.items():
        files, k = list(h.queried), len(h.queried)
        for m in ("cr", "ctq", "adaptive"):
            add(f"intersect_{shape}_{m}", lambda s, d, h=h, f=files, m=m: flat(engine(s, d, h).intersect(f, m)), in_at_least(h, k))
        for m in ("cr", "ctq"):
            add(f"union_{shape}_{m}", lambda s, d, h=h, f=files, m=m: flat(engine(s, d, h).union(f, m)), in_at_least(h, 1))
        for m in ("cr", "count", "adaptive", "trace"):
            for t in (2, 3):
                add(f"threshold{t}_{shape}_{m}", lambda s, d, h=h, f=files, m=m, t=t: flat(engine(s, d, h).threshold(f, t, m)), in_at_least(h, t))

    rooted = W.line_star("orders", 4, 12)
    with_root = ["M", *rooted.queried]
    n_root = " + ".join(f"cast({rooted.present(f)} as int)" for f in with_root)
    add("threshold_queried_root", lambda s, d: flat(engine(s, d, rooted).threshold(with_root, 3)), f"select * from orders where {n_root} >= 3")
    add("intersect_queried_root", lambda s, d: flat(engine(s, d, rooted).intersect(with_root)), f"select * from orders where {n_root} >= {len(with_root)}")
    add("merge_roots_threshold_orders", lambda s, d: flat(engine(s, d, SHAPES["star"]).merge_roots(list(SHAPES["star"].queried), 2)), in_at_least(SHAPES["star"], 2))
    add("evolution_orders", lambda s, d: engine(s, d, SHAPES["linestar"]).evolution(list(SHAPES["linestar"].queried)),
        "select cast(n as int) as n_files, count(*) as n_records from (select " + " + ".join(f"cast({SHAPES['linestar'].present(f)} as int)" for f in SHAPES["linestar"].queried) + " as n from orders) where n > 0 group by n")

    for shape in ("linestar", "undo", "star"):
        h, files = SHAPES[shape], list(SHAPES[shape].queried)
        add(f"intersect_{shape}_cr_pairs", lambda s, d, h=h, f=files: flat(engine(s, d, h).intersect(f, "cr_pairs")), in_at_least(h, len(files)))
        add(f"union_{shape}_cr_pairs", lambda s, d, h=h, f=files: flat(engine(s, d, h).union(f, "cr_pairs")), in_at_least(h, 1))
        add(f"threshold2_{shape}_cr_pairs", lambda s, d, h=h, f=files: flat(engine(s, d, h).threshold(f, 2, "cr_pairs")), in_at_least(h, 2))

    # several full files, deltas read backwards, short cuts; hot rows; many deltas
    for name, h in (("two_roots", TWO_ROOTS), ("hot", HOT), ("long", LONG)):
        files, k = list(h.queried), len(h.queried)
        add(f"{name}_intersect", lambda s, d, h=h, f=files: flat(engine(s, d, h).intersect(f)), in_at_least(h, k))
        add(f"{name}_union", lambda s, d, h=h, f=files: flat(engine(s, d, h).union(f)), in_at_least(h, 1))
        add(f"{name}_threshold2", lambda s, d, h=h, f=files: flat(engine(s, d, h).threshold(f, 2)), in_at_least(h, 2))
    for name, h in (("two_roots", TWO_ROOTS), ("reversed", BACKWARDS), ("undo_tree", UNDO_TREE), ("long", LONG)):
        text = " union all ".join(f"select *, '{f}' as file_id from orders where {h.present(f)}" for f in h.queried)
        for p in ("pc", "tc"):
            add(f"checkout_{name}_{p}", lambda s, d, h=h, p=p: flat(engine(s, d, h).checkout(list(h.queried), p), "file_id"), text)
    add("two_roots_membership", lambda s, d: engine(s, d, TWO_ROOTS).evolution(list(TWO_ROOTS.queried)),
        "select cast(n as int) as n_files, count(*) as n_records from (select " + " + ".join(f"cast({TWO_ROOTS.present(f)} as int)" for f in TWO_ROOTS.queried) + " as n from orders) where n > 0 group by n")
    cheap = "payload.o_totalprice < 100000"
    add("checkout_filtered_orders", lambda s, d: flat(engine(s, d, MULTI).checkout(list(MULTI.queried), "tc", cheap), "file_id"),
        " union all ".join(f"select *, '{f}' as file_id from orders where o_totalprice < 100000 and {MULTI.present(f)}" for f in MULTI.queried))

    # the delta algebra
    h = SHAPES["line"]
    ends = [f for f in h.queried if f != "M"][:2]
    f_of = lambda s, d, n: W.file_of(s, d, h, n)
    sign = f"select o_orderkey, case when {h.present(ends[1])} then 1 else -1 end as sign from orders where {h.present(ends[0])} <> {h.present(ends[1])}"

    def signed(s: SparkSession, d: str, delta: DataFrame) -> DataFrame:
        names = keyed(s.read.parquet(f"{d}/orders.parquet"))
        return names.join(delta, "rec_key").select("payload.o_orderkey", "sign")

    def steps(s: SparkSession, d: str) -> list[DataFrame]:
        store = W.store_of(s, d, h)
        return [store.delta(e) for e in h.path(ends[1]) if e not in h.path(ends[0])]

    add("diff_orders", lambda s, d: signed(s, d, algebra.diff(f_of(s, d, ends[0]), f_of(s, d, ends[1]))), sign)
    add("contract_cancel_orders", lambda s, d: signed(s, d, algebra.contract_all(steps(s, d))), sign)
    add("contract_last_writer_orders", lambda s, d: flat(W.keyed(s.read.parquet(f"{d}/orders.parquet")).join(algebra.patch(f_of(s, d, ends[0]), algebra.contract_all(steps(s, d), "last_writer")).select("rec_key"), "rec_key", "left_semi")), f"select * from orders where {h.present(ends[1])}")
    star = SHAPES["star"]
    add("subtract_many_orders", lambda s, d: flat(_subtract(s, d, star)), f"select * from orders where {star.present('M')} and " + " and ".join(f"not ({star.present('M')} and not {star.present(f)})" for f in star.queried))

    def aggregate(s: SparkSession, d: str) -> DataFrame:
        store = W.store_of(s, d, h)
        delta = store.deltas.where(F.col("edge_id").isin(h.path(ends[0])))
        return algebra.delta_aggregate(store.files["M"], delta, keys=F.col("payload.o_orderkey"))

    add("delta_aggregate_orders", aggregate, f"select count(*) as n_records, cast(sum(o_orderkey) as bigint) as keys from orders where {h.present(ends[0])}")

    # index and archive
    for table in ("customer", "part"):
        hist = W.line_star(table, 4, 8)
        for name, t in (("union", 1), ("threshold", 2), ("intersect", len(hist.queried))):
            add(f"{name}_bitmap_{table}", lambda s, d, hist=hist, t=t: flat(_bitmap(s, d, hist, t)), in_at_least(hist, t))
    windows = lambda i: f"ts >= timestamp '2024-01-{i + 1:02d}' and ts < timestamp '2024-01-{i + 8:02d}'"

    def owned(s: SparkSession, d: str) -> DataFrame:
        rows = keyed(s.read.parquet(f"{d}/events.parquet"))
        day = F.dayofmonth("payload.ts") - 1
        first, last = F.greatest(F.lit(0), day - 6), F.least(F.lit(23), day)
        own = F.when(first <= last, F.sequence(first, last))
        return rows.where("date_trunc('month', payload.ts) = timestamp_ntz '2024-01-01'").select(F.explode(own).alias("file_no"), "rec_key", "payload")

    for ids in ("list", "bitmap", "interval"):
        add(f"archive_{ids}_checkout_events", lambda s, d, ids=ids: flat(archive.archive_checkout(archive.archive(owned(s, d), ids), 5)), f"select * from events where {windows(5)}")
    n = " + ".join(f"cast(({windows(i)}) as int)" for i in (3, 5, 7, 9))
    for ids in ("list", "bitmap"):
        add(f"archive_{ids}_threshold_events", lambda s, d, ids=ids: flat(archive.archive_query(archive.archive(owned(s, d), ids), [3, 5, 7, 9], 3)), f"select * from events where {n} >= 3")

    # histories that the tables hold themselves
    def natural(s: SparkSession, d: str) -> Engine:
        rows = s.read.parquet(f"{d}/events.parquet")
        return Engine(build({f"w{i}": keyed(rows.where(F.expr(windows(i).replace("timestamp ", "timestamp_ntz ")))) for i in (3, 5, 7, 9)}))

    add("events_window_checkout", lambda s, d: flat(natural(s, d).checkout(["w9"], "pc")), f"select * from events where {windows(9)}")
    add("events_window_threshold", lambda s, d: flat(natural(s, d).threshold(["w3", "w5", "w7", "w9"], 3)), f"select * from events where {n} >= 3")

    def by_source(s: SparkSession, d: str) -> DataFrame:
        docs = s.read.parquet(f"{d}/documents.parquet")
        pieces = docs.select("source", F.explode(F.split("text", "\n")).alias("line")).where("trim(line) <> ''").distinct()
        return pieces.groupBy("line").agg(F.count(F.lit(1)).alias("n_sources")).where("n_sources >= 3")

    add("source_lines_threshold", by_source, "select line, count(*) as n_sources from (select distinct source, unnest(string_split(text, chr(10))) as line from documents) where trim(line) <> '' group by line having count(*) >= 3")

    def contamination(s: SparkSession, d: str) -> DataFrame:
        a, b = (lines(s.read.parquet(f"{d}/{t}.parquet"), "text") for t in ("documents", "benchmark"))
        return flat(a.join(setops.intersect([a, b]), "rec_key", "left_semi"))

    add("benchmark_lines_intersect", contamination, "select line from (select unnest(string_split(text, chr(10))) as line from documents intersect select unnest(string_split(text, chr(10))) from benchmark) where trim(line) <> ''")

    def prefixes(s: SparkSession, d: str) -> DataFrame:
        rows = s.read.parquet(f"{d}/conversations.parquet")
        files = {f"t{i}": datafile(rows.where(F.col("turn") <= i)) for i in (1, 2, 3)}
        return flat(Engine(build(files)).union(list(files)))

    add("conversation_prefix_union", prefixes, "select distinct * from conversations where turn <= 3")

    def all_prefixes(s: SparkSession, d: str) -> DataFrame:
        rows = s.read.parquet(f"{d}/conversations.parquet")
        turns = [r.turn for r in rows.select("turn").where("turn is not null").distinct().orderBy("turn").collect()]
        files = {f"t{i}": datafile(rows.where(F.col("turn") <= i)) for i in turns}
        if len(files) < 2:  # no delta to store
            return flat(datafile(rows.where("turn is not null")))
        return flat(Engine(build(files)).union(list(files)))

    add("conversation_all_prefixes_union", all_prefixes, "select distinct * from conversations where turn is not null")
    add("plan_costs", plan_costs)
    add("access_tree_costs", access_tree_costs)
    from . import surface

    made.update(surface.QUERIES)
    sql.update(surface.ORACLE)
    return made, sql


def _subtract(s: SparkSession, d: str, h: W.History) -> DataFrame:
    """What the root keeps in all files, by subtracting one delete set after another."""
    store = W.store_of(s, d, h)
    root = store.files["M"]
    gone = [algebra.contract_all([store.delta(e) for e in h.path(f)]).where("sign < 0") for f in h.queried]
    sizes = [int(sum(store.sizes[e].n_del for e in h.path(f))) for f in h.queried]
    return setops.subtract_many(root, gone, sizes, store.n_files["M"])


def _bitmap(s: SparkSession, d: str, h: W.History, t: int) -> DataFrame:
    numbered = bitmap.universe(keyed(s.read.parquet(f"{d}/{h.table}.parquet")))
    store = W.store_of(s, d, h)
    base = bitmap.bitmaps(store.files["M"].select("rec_key", F.lit(0).alias("owner")), numbered).select("word_id", "bits")
    deltas = bitmap.bitmaps(store.deltas.select("rec_key", F.col("edge_id").alias("owner")), numbered)
    files = bitmap.apply_deltas(base, deltas, {f: h.path(f) for f in h.queried})
    return bitmap.decode(bitmap.combine(files, len(h.queried), t), numbered)


def access_tree_costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes and planned costs of every method, for each history with something to choose."""
    rows = []
    for name, h in (("two_roots", TWO_ROOTS), ("reversed", BACKWARDS), ("undo_tree", UNDO_TREE)):
        rows += [(name, k, float(v)) for k, v in engine(spark, sf_dir, h).explain(list(h.queried)).items()]
    return spark.createDataFrame(rows, "history string, measure string, cost double")


def window_chain(days: list[tuple[int, int]], m: int, width: int = 365) -> list[Size]:
    """Sizes of a file and m deltas: the file holds the records of the first ``width`` days,
    each delta moves the window on, the last to the end.  ``days`` are (day, records)."""
    if not days:
        return [Size(0, 0, True), *[Size(0, 0)] * m]
    first = min(d for d, _ in days)
    span = max(d for d, _ in days) - first + 1
    width = min(width, span)
    upto = [0] * (span + 1)
    for d, n in days:
        upto[d - first + 1] += n
    upto = list(accumulate(upto))
    starts = [i * (span - width) // m for i in range(m + 1)]
    count = lambda a, b: upto[b] - upto[a]
    deltas = [Size(count(a, min(b, a + width)), count(max(b, a + width), b + width)) for a, b in zip(starts, starts[1:])]
    return [Size(0, count(0, width), True), *deltas]


def plan_costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Planned cost of each order (records touched) as chains grow: the year of shipments of
    lineitem that moves over the whole table in so many steps."""
    day = F.datediff("l_shipdate", F.lit("1970-01-01").cast("date")).alias("day")
    rows = spark.read.parquet(f"{sf_dir}/lineitem.parquet").select(day).where("day is not null")
    days = [(r.day, r.n) for r in rows.groupBy("day").agg(F.count(F.lit(1)).alias("n")).collect()]
    costs = []
    for m in (10, 25, 50, 75, 100):
        sizes = window_chain(days, m)
        costs += [(m, name, float(p(sizes).cost)) for name, p in PLANNERS.items()]
    return spark.createDataFrame(costs, "n_deltas int, planner string, cost double")


QUERIES, ORACLE = _registry()
