"""What a user does around the version methods: joins, aggregates and changes over versions."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .engine import Engine
from .functions.records import datafile, keyed, lines
from .operators import codecs, versions
from .sources import workloads as W
from .sources.store import build

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE: dict[str, str] = {}
CHAIN = W.line("orders", 4, 8)
FILES = list(CHAIN.queried)
A, B = FILES[0], FILES[-1]


def query(sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if sql:
            ORACLE[f.__name__] = sql
        return f

    return add


def at(s: SparkSession, d: str, *files: str) -> DataFrame:
    """Rows of the asked files with the file's name."""
    return Engine(W.store_of(s, d, CHAIN)).checkout(list(files), "tc").select("payload.*", "file_id")


def table(s: SparkSession, d: str, name: str) -> DataFrame:
    return s.read.parquet(f"{d}/{name}.parquet")


def has(f: str) -> str:
    return CHAIN.present(f)


EVERY = " union all ".join(f"select *, '{f}' as file_id from orders where {has(f)}" for f in FILES)

# -- natural histories -----------------------------------------------------------------

PIPELINES = {"good": "quality = 1", "mild": "toxic = 0", "english": "lang = 'en'", "long": "n_chars >= 500"}
JOINED = "(select distinct d.doc_id, d.lang, d.n_chars, l.quality, l.toxic from documents d left join labels l on d.doc_id = l.doc_id)"
IN_PIPELINES = " + ".join(f"coalesce(cast({p} as int), 0)" for p in PIPELINES.values())


def pipelines(s: SparkSession, d: str) -> Engine:
    """Four filters of the documents as files of doc_id, stored with least records."""
    rows = table(s, d, "documents").select("doc_id", "lang", "n_chars").join(table(s, d, "labels"), "doc_id", "left").distinct()
    return Engine(build({n: datafile(rows.where(p).select("doc_id")) for n, p in PIPELINES.items()}, "min_storage"))


def _pipelines(t: int) -> None:
    @query(f"select doc_id from {JOINED} group by doc_id having max({IN_PIPELINES}) >= {t}")
    def run(s: SparkSession, d: str) -> DataFrame:
        return pipelines(s, d).threshold(list(PIPELINES), t, "trace").select("payload.*")

    QUERIES[f"pipelines_threshold{t}"], ORACLE[f"pipelines_threshold{t}"] = QUERIES.pop("run"), ORACLE.pop("run")


_pipelines(2)
_pipelines(3)


@query("select line, count(*) as n_sources from (select distinct source, unnest(string_split(text, chr(10))) as line from documents) where trim(line) <> '' and source is not null group by line having count(*) >= 3")
def source_lines_engine(s: SparkSession, d: str) -> DataFrame:
    """Each source's distinct lines are a file; lines of three files or more, by membership."""
    docs = table(s, d, "documents")
    sources = [r.source for r in docs.select("source").where("source is not null").distinct().orderBy("source").collect()]
    files = {n: lines(docs.where(F.col("source") == n), "text") for n in sources}
    found = Engine(build(files, "star")).membership(sources).where(F.size("members") >= 3)
    return found.select("payload.line", F.size("members").cast("long").alias("n_sources"))


@query("select vec_id, label from embeddings where label is not null and (" + " + ".join(f"cast(label <> {i} as int)" for i in range(4)) + ") >= 4")
def embeddings_without_labels(s: SparkSession, d: str) -> DataFrame:
    """File i holds the vectors of other labels than i: a star of deltas that only drop."""
    rows = table(s, d, "embeddings").select("vec_id", "label")
    files = {"all": datafile(rows)} | {f"not{i}": datafile(rows.where(F.col("label") != i)) for i in range(4)}
    return Engine(build(files, "star")).intersect([f"not{i}" for i in range(4)]).select("payload.*")


@query("select o_orderkey, case when o_orderstatus = 'P' and o_orderdate < timestamp '1996-01-01' then 'F' else o_orderstatus end as o_orderstatus from orders")
def orders_corrections(s: SparkSession, d: str) -> DataFrame:
    """Yearly corrections of a status: each file updates the one before; the last is read."""
    rows = table(s, d, "orders").select("o_orderkey", "o_orderstatus", "o_orderdate")
    fixed = lambda y: F.when((F.col("o_orderstatus") == "P") & (F.col("o_orderdate") < F.lit(f"{y}-01-01").cast("timestamp_ntz")), "F").otherwise(F.col("o_orderstatus"))
    files = {f"y{y}": datafile(rows.select("o_orderkey", fixed(y).alias("o_orderstatus"))) for y in (1993, 1994, 1995, 1996)}
    return Engine(build(files)).checkout(["y1996"], "pc").select("payload.*")


PAGES = W.line_star("pages", 4, 8)


@query(f"select page_id, url from pages where {' or '.join(PAGES.present(f) for f in PAGES.queried)}")
def pages_crawls_union(s: SparkSession, d: str) -> DataFrame:
    return Engine(W.store_of(s, d, PAGES)).union(list(PAGES.queried)).select("payload.page_id", "payload.url")


@query("select key, name from (select n_nationkey as key, n_name as name from nation union select r_regionkey, r_name from region)")
def nation_region_union(s: SparkSession, d: str) -> DataFrame:
    """Two files in full, no delta between them: results per root are merged."""
    nation = datafile(table(s, d, "nation").select(F.col("n_nationkey").alias("key"), F.col("n_name").alias("name")))
    region = datafile(table(s, d, "region").select(F.col("r_regionkey").alias("key"), F.col("r_name").alias("name")))
    return Engine(build({"nation": nation, "region": region}, {"nation": "A0", "region": "A0"})).union(["nation", "region"]).select("payload.*")


WINDOWS = " union all ".join(f"select {i} as file_no, * from events where ts >= timestamp '2024-01-01' + interval {i} day and ts < timestamp '2024-01-01' + interval {i + 7} day" for i in range(24))


@query(f"select n_files, count(*) as n_records from (select event_id, count(*) as n_files from ({WINDOWS}) group by event_id) group by n_files")
def events_all_windows_evolution(s: SparkSession, d: str) -> DataFrame:
    """All 24 windows as a chain of deltas, and records by the number of windows."""
    rows = table(s, d, "events")
    day = lambda i: F.lit(f"2024-01-{i + 1:02d}").cast("timestamp_ntz")
    files = {f"w{i}": keyed(rows.where((F.col("ts") >= day(i)) & (F.col("ts") < day(i + 7)))) for i in range(24)}
    return Engine(build(files)).evolution(list(files)).select(F.col("n_files").cast("long").alias("n_files"), "n_records")


# -- layouts, codecs, index ------------------------------------------------------------


@query(f"select '{B}' as file_id, count(*) as n from orders where {has(B)}")
def saved_versions(s: SparkSession, d: str) -> DataFrame:
    """A version committed, saved and loaded again, then checked out by its name."""
    from .sources.scratch import scratch
    from .sources.store import Store

    store = W.store_of(s, d, CHAIN)
    store.commit("v1", [A])
    store.commit("v2", [B], ("v1",))
    path = scratch(s, "saved")
    store.save(path)
    again = Store.load(s, path)
    if again.log("v2") != ["v2", "v1"]:
        raise AssertionError("a saved version lost its parents")
    return Engine(again).checkout_version("v2").groupBy("file_id").agg(F.count(F.lit(1)).alias("n"))


@query("select vec_id, cast(len(embedding) as int) as n, embedding[1] as first, list_max(embedding) as most from embeddings where embedding is not null")
def xor_delta_embeddings(s: SparkSession, d: str) -> DataFrame:
    """Vectors sent as exclusive or of their bits with another version's, and put back."""
    new = table(s, d, "embeddings").where("embedding is not null").select("vec_id", "embedding")
    old = new.select("vec_id", F.transform("embedding", lambda x: (x * 0.5).cast("float")).alias("embedding"))
    back = codecs.xor_patch(old, codecs.xor_delta(old, new, "vec_id", "embedding"), "vec_id", "embedding")
    return back.select("vec_id", F.size("embedding").alias("n"), F.try_element_at("embedding", F.lit(1)).alias("first"), F.array_max("embedding").alias("most"))


@query("select o_orderkey, o_totalprice, case when o_orderkey % 7 = 0 then 'X' else o_orderstatus end as o_orderstatus from orders where o_orderkey % 11 <> 0")
def column_delta_orders(s: SparkSession, d: str) -> DataFrame:
    """Only changed columns of changed rows are kept, and put back."""
    old = table(s, d, "orders").select("o_orderkey", "o_totalprice", "o_orderstatus")
    new = old.where("o_orderkey % 11 <> 0").withColumn("o_orderstatus", F.when(F.col("o_orderkey") % 7 == 0, "X").otherwise(F.col("o_orderstatus")))
    return codecs.column_patch(old, codecs.column_delta(old, new, "o_orderkey"), "o_orderkey")


@query(" union all ".join(f"select cast({e} as int) as edge_id, count(*) as n from orders where o_custkey % 97 = 0 and {CHAIN.toggles(e)} having count(*) > 0" for _, e in CHAIN.up.values()))
def deltas_touching(s: SparkSession, d: str) -> DataFrame:
    """Which deltas touch the orders of some customers."""
    return W.store_of(s, d, CHAIN).touching(keyed(table(s, d, "orders")).where("payload.o_custkey % 97 = 0"))


# -- joins and changes -----------------------------------------------------------------


@query(f"""select coalesce(a.o_orderkey, b.o_orderkey) as o_orderkey, case when a.o_orderkey is null then 'inserted' when b.o_orderkey is null then 'deleted' else 'updated' end as change
from (select * from orders where {has(A)}) a full join (select o_orderkey, case when o_orderkey % 50 = 0 then 0 else o_totalprice end as o_totalprice from orders where {has(B)}) b on a.o_orderkey = b.o_orderkey
where a.o_orderkey is null or b.o_orderkey is null or a.o_totalprice <> b.o_totalprice""")
def changes_orders(s: SparkSession, d: str) -> DataFrame:
    new = at(s, d, B).withColumn("o_totalprice", F.when(F.col("o_orderkey") % 50 == 0, 0.0).otherwise(F.col("o_totalprice"))).drop("file_id")
    return versions.changes(at(s, d, A).drop("file_id"), new, ["o_orderkey"]).select("o_orderkey", "change")


@query(f"select c.c_mktsegment, v.file_id, count(*) as n from ({EVERY}) v join customer c on v.o_custkey = c.c_custkey group by all")
def versions_join_customer(s: SparkSession, d: str) -> DataFrame:
    joined = versions.join_dimension(at(s, d, *FILES), table(s, d, "customer"), "o_custkey", "c_custkey")
    return joined.groupBy("c_mktsegment", "file_id").agg(F.count(F.lit(1)).alias("n"))


@query(f"select a.o_orderpriority, count(*) as n from orders a where {has(A)} and exists (select 1 from orders b where {has(B).replace('o_orderkey', 'b.o_orderkey')} and b.o_custkey = a.o_custkey and b.o_totalprice > 2 * a.o_totalprice) group by all")
def theta_join_versions(s: SparkSession, d: str) -> DataFrame:
    """Orders of one version that another has at over twice the price for the same customer."""
    a, b = at(s, d, A).alias("a"), at(s, d, B).alias("b")
    met = a.join(b, (F.col("a.o_custkey") == F.col("b.o_custkey")) & (F.col("b.o_totalprice") > 2 * F.col("a.o_totalprice")), "left_semi")
    return met.groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


STARTS = [(f"w{i}", f"2024-01-{1 + 5 * i:02d}") for i in range(5)]


@query("select e.event_id, (select max(x.name) from (values " + ", ".join(f"('{n}', timestamp '{t}')" for n, t in STARTS) + ") x(name, t) where x.t <= e.ts) as version from events e")
def asof_version_events(s: SparkSession, d: str) -> DataFrame:
    """The version that was current at each event."""
    valid = s.createDataFrame(STARTS, "version string, t string").select("version", F.col("t").cast("timestamp_ntz").alias("valid_from"))
    return versions.asof(table(s, d, "events"), "ts", valid, "valid_from").select("event_id", "version")


@query(f"select v.file_no, count(*) as n from ({WINDOWS}) v where v.file_no in (3, 9) group by v.file_no")
def interval_join_events(s: SparkSession, d: str) -> DataFrame:
    """Files asked for by number, joined with the archive's intervals by bin."""
    from .operators.archive import archive

    rows, day = keyed(table(s, d, "events")), F.datediff("payload.ts", F.lit("2024-01-01").cast("timestamp_ntz"))
    own = F.sequence(F.greatest(F.lit(0), day - 6), F.least(F.lit(23), day))
    owned = rows.where((day >= 0) & (day < 30)).select(F.explode(own).alias("file_no"), "rec_key", "payload")
    asked = s.createDataFrame([(3,), (9,)], "file_no int")
    return versions.interval_join(asked, "file_no", archive(owned, "interval"), "from_v", "to_v", 8).groupBy("file_no").agg(F.count(F.lit(1)).alias("n"))


# -- aggregates, windows, SQL ----------------------------------------------------------


@query(f"select file_id, o_orderstatus, count(*) as n, min(o_totalprice) as low, max(o_totalprice) as high from ({EVERY}) group by cube (file_id, o_orderstatus)")
def versions_cube(s: SparkSession, d: str) -> DataFrame:
    return at(s, d, *FILES).cube("file_id", "o_orderstatus").agg(F.count(F.lit(1)).alias("n"), F.min("o_totalprice").alias("low"), F.max("o_totalprice").alias("high"))


@query(f"select o_orderstatus, " + ", ".join(f"count(*) filter (file_id = '{f}') as {f}" for f in FILES) + f" from ({EVERY}) group by o_orderstatus")
def versions_pivot(s: SparkSession, d: str) -> DataFrame:
    return at(s, d, *FILES).groupBy("o_orderstatus").pivot("file_id", FILES).count().na.fill(0)


@query(f"select o_orderkey, count(*) as n_changes from (" + " union all ".join(f"select o_orderkey from orders where {CHAIN.toggles(e)}" for _, e in CHAIN.up.values()) + ") group by o_orderkey order by n_changes desc, o_orderkey limit 20")
def topk_changed_orders(s: SparkSession, d: str) -> DataFrame:
    """The 20 records that most deltas touch (a top-k report)."""
    deltas = W.store_of(s, d, CHAIN).deltas
    return versions.topk_changed(deltas.select(F.col("payload.o_orderkey").alias("o_orderkey")), "o_orderkey", 20)


SPAN = " union all ".join(f"select {i} as place, o_orderkey from orders where {has(f)}" for i, f in enumerate(FILES))


@query(f"select o_orderkey, cast(min(place) as int) as from_v, cast(max(place) as int) as to_v from (select o_orderkey, place, place - row_number() over (partition by o_orderkey order by place) as run from ({SPAN})) group by o_orderkey, run")
def version_islands(s: SparkSession, d: str) -> DataFrame:
    """Runs of consecutive versions that hold a record."""
    number = F.create_map(*[x for i, f in enumerate(FILES) for x in (F.lit(f), F.lit(i))])
    return versions.islands(at(s, d, *FILES).select("o_orderkey", number[F.col("file_id")].alias("at")), ["o_orderkey"], "at")


@query(f"select o_orderpriority, count(*) as n from orders where {has(B)} and not {has(A)} group by o_orderpriority")
def sql_over_versions(s: SparkSession, d: str) -> DataFrame:
    """Versions as views of their own names in plain SQL."""
    versions.register(Engine(W.store_of(s, d, CHAIN)), [A, B], "orders_")
    return s.sql(f"select o_orderpriority, count(*) as n from (select * from orders_{B} except select * from orders_{A}) group by o_orderpriority")


@query("select event_type, count(*) as n, count(json_extract_string(props, '$.page')) as n_page from events group by event_type")
def events_json(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "events").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.count(F.get_json_object("props", "$.page")).alias("n_page"))
