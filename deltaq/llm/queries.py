"""Queries and SQL of the training-data operators.

Every query applies its operator, with production parameters, to a whole table.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import bpe, flat_graph, kd_shards, mixing, order_minhash, pii, quality, suffix_dedup, url_filter, warc
from .common import table

Query = Callable[[SparkSession, str], DataFrame]


def op1_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.round_trip(table(spark, sf_dir, "pages"))


def op2_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")).drop("broken")


def op3_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.digests(table(spark, sf_dir, "documents"))


def op4_order_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return order_minhash.near_copies(table(spark, sf_dir, "documents"))


def op5_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op6_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.digests(table(spark, sf_dir, "documents"))


def op7_contextual_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.find(table(spark, sf_dir, "documents"))


def op8_flat_graph(spark: SparkSession, sf_dir: str) -> DataFrame:
    return flat_graph.near_vectors(table(spark, sf_dir, "embeddings"))


def op9_kd_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return kd_shards.shard_documents(table(spark, sf_dir, "documents"))


def op10_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages")
    return url_filter.filter_urls(pages, url_filter.listed(pages)).drop("listed")


def queries() -> dict[str, Query]:
    return {f.__name__: f for f in (op1_warc, op2_quality_rules, op3_byte_bpe, op4_order_minhash, op5_mixing, op6_suffix_dedup, op7_contextual_pii, op8_flat_graph, op9_kd_sharding, op10_url_filter)}


_BITS = "unhex(sha1(encode(coalesce(html, ''))))::BIT::VARCHAR"

SQL: dict[str, str] = {
    "op1_warc": f"""
with p as (select page_id, coalesce(html, '') as body, {_BITS} as bits from pages),
d as (select page_id, octet_length(encode(body)) as payload_bytes,
        array_to_string(list_transform(range(32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
          1 + 16 * cast(substr(bits, 5 * i + 1, 1) as int) + 8 * cast(substr(bits, 5 * i + 2, 1) as int)
            + 4 * cast(substr(bits, 5 * i + 3, 1) as int) + 2 * cast(substr(bits, 5 * i + 4, 1) as int)
            + cast(substr(bits, 5 * i + 5, 1) as int), 1)), '') as payload_digest,
        max(page_id) over (partition by body) as last
      from p)
select page_id, cast(payload_bytes as bigint) as payload_bytes, payload_digest,
  case when page_id < last then 'revisit' else 'response' end as record_type,
  case when page_id < last then last end as refers_to
from d""",
    "op5_mixing": """
with recursive d as (
  select doc_id, source, cast(coalesce(len(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+')), 0) as bigint) as size,
    md5(concat_ws(':', 'mix-1', cast(doc_id as varchar), source)) as digest
  from documents),
s as (
  select source, cast(sum(size) as bigint) as source_size,
    case (row_number() over (order by source is null, source) - 1) % 3 when 0 then 5 when 1 then 2 else 1 end as w
  from d group by source),
r as (
  select source, source_size, w, false as capped, 0 as step from s
  union all
  select source, source_size, w,
    capped or ((select sum(source_size) from s) - coalesce(sum(case when capped then 3 * source_size end) over (), 0))
      * cast(w as double) / nullif(sum(case when not capped then w end) over (), 0) > 3 * source_size,
    step + 1
  from r where step < 40),
f as (select * from r where step = 40),
t as (
  select source, source_size,
    case when capped then 3.0 * source_size
      else cast((select sum(source_size) from s) - coalesce(sum(case when capped then 3 * source_size end) over (), 0) as double)
        * w / sum(case when not capped then w end) over () end as target
  from f),
u as (
  select source, source_size, cast(target as double) as target,
    case when source_size > 0 then least(3, cast(floor(target / source_size) as bigint)) else 0 end as whole
  from t),
v as (
  select d.doc_id, d.size, u.source_size, u.target, u.whole,
    greatest(0, cast(floor(u.target + 0.5) as bigint) - u.whole * u.source_size) as rest,
    coalesce(sum(d.size) over (partition by d.source order by d.digest, d.doc_id, d.size
      rows between unbounded preceding and 1 preceding), 0) as ahead
  from d join u on d.source is not distinct from u.source)
select doc_id, size, source_size, target,
  cast(whole * size + greatest(0, least(size, rest - ahead)) as bigint) as taken
from v""",
    "op8_flat_graph": """
with recursive v as (
  select vec_id, embedding::double[] as e from embeddings
  where embedding is not null and len(embedding) > 0
    and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0
    and len(list_filter(embedding, lambda x: x <> 0)) > 0),
l as (
  select a.vec_id as a, b.vec_id as b from v a join v b on a.vec_id <> b.vec_id and len(a.e) = len(b.e)
  where list_cosine_similarity(a.e, b.e) >= 0.9),
r as (
  select vec_id as a, vec_id as c from embeddings
  union
  select l.b, r.c from r join l on l.a = r.a),
m as (select a, min(c) as component_id from r group by a)
select e.vec_id, (select count(*) from l where l.a = e.vec_id) as n_links, m.component_id, e.vec_id = m.component_id as kept
from embeddings e join m on m.a = e.vec_id""",
    "op10_url_filter": r"""
with p as (
  select page_id, url, coalesce(position('://' in url), 0) as mark from pages),
q as (
  select page_id, url,
    case when mark > 0 then translate(regexp_extract(substr(url, mark + 3), '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') else '' end as host,
    case when mark > 0 then regexp_extract(substr(url, mark + 3), '^[^/?#]*([^?#]*)', 1) else '' end as path,
    '&' || regexp_extract(url, '^[^?#]*\?([^#]*)', 1) as query
  from p),
c as (
  select page_id, host, path,
    regexp_replace(host, ':(80|443)\z', '') || regexp_replace(path, '(/index\.html?)?/*\z', '') as place,
    regexp_replace(regexp_replace(regexp_replace(query, '&(utm_[a-z]+|ref|gclid|fbclid)=[^&]*', '', 'g'), '&+', '&', 'g'), '^&|&\z', '', 'g') as kept
  from q),
e as (
  select page_id, host, path, coalesce(case when kept = '' then place else place || '?' || kept end, '') as canon from c),
l as (
  select distinct canon from e where regexp_matches(host, '(^|\.)(casino-win|free-bets|ads-track|spam-farm|cheap-pills)\.')),
m as (
  select e.*, l.canon is not null as listed,
    case when (host = 'example.com' or suffix(host, '.example.com')) and prefix(path, '/de/') then 'example.com/de/'
         when (host = 'example.net' or suffix(host, '.example.net')) and prefix(path, '/en/') then 'example.net/en/'
         when (host = 'org' or suffix(host, '.org')) and prefix(path, '/fr/') then 'org/fr/'
         when (host = 'net' or suffix(host, '.net')) and prefix(path, '/') then 'net/' end as rule
  from e left join l on e.canon = l.canon)
select page_id, host, path, rule,
  case when rule in ('example.com/de/', 'net/') then 'block' when rule is not null then 'allow'
       when listed then 'block' else 'allow' end as verdict
from m""",
}


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
