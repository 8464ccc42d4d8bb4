"""Thin queries over the operators of this subpackage, with SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import additive_quant, decontaminate, html_extract, licenses, mixing, pii, secret_scan, simhash, toxicity, url_filter
from .common import table

#: Rules of the URL query (host, path, verdict), then the listed sites of the method.
URL_RULES = [("net", "/", "block"), ("example.net", "/en/", "allow"), ("example.com", "/de/", "block"), ("org", "/fr/", "allow")]
LISTED_SITES = [("spam-farm.example.org", "/"), ("cheap-pills.example.com", "/"), ("ads-track.example.org", "/")]


def digest(spans: str, kinds: tuple[str, ...]):
    """kind:start:end joined by commas, of the spans whose kind is listed; they come in order."""
    keep = F.filter(F.col(spans), lambda s: s["kind"].isin(*kinds))
    return F.array_join(F.transform(keep, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def span_report(found: DataFrame, base: tuple[str, ...], every: tuple[str, ...]) -> DataFrame:
    def count(kind: str):
        return F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")

    return found.select("doc_id", *map(count, base), F.sha2(digest("spans", base), 256).alias("base_sha256"), digest("spans", every).alias("spans"))


def op1_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return span_report(pii.find_pii(table(spark, sf_dir, "documents")), pii.BASE, pii.KINDS)


def op2_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = html_extract.extract(table(spark, sf_dir, "pages").select("page_id", "url", "html"))
    return found.select("page_id", "url", "text", F.length("text").cast("long").alias("n_chars"))


def op3_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents as files of projects: source/language/project/file, a project for each 1000 ids. By a hash of the id one in ten is a licence file of its project,
    as far as it names a licence, and one in a hundred one of all projects of its source and language."""
    part = lambda c: F.coalesce(F.col(c), F.lit("none"))
    key = F.col("doc_id").cast("string")
    draw, project = F.crc32(key.cast("binary")) % 100, F.floor(F.col("doc_id") / 1000).cast("string")
    name = F.when(draw == 0, F.lit("LICENSE")).when(draw < 10, F.concat_ws("/", project, F.lit("LICENSE"))).otherwise(F.concat_ws("/", project, F.concat(key, F.lit(".txt"))))
    docs = table(spark, sf_dir, "documents").select("doc_id", F.concat_ws("/", part("source"), part("lang"), name).alias("path"), "text")
    return licenses.scan_licenses(docs).select("doc_id", "path", "license", "origin", "score")


def op4_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.find_contained(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op5_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def held_out(key: str):
    """The fold that no label is learnt from."""
    return F.crc32(F.col(key).cast("string").cast("binary")) % 5 == 0


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    model = toxicity.fit_on(docs, labels.where(~held_out("doc_id")))
    scored = toxicity.score_documents(docs, model)
    return scored.select("doc_id", F.coalesce(held_out("doc_id"), F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op7_additive_quantisation(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    return additive_quant.nearest(vectors, F.col("vec_id") % 100 == 0)


def op8_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op9_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    listed = [(h, p, v, 0) for h, p, v in URL_RULES] + [(h, p, "block", 1) for h, p in LISTED_SITES]
    found = url_filter.filter_urls(table(spark, sf_dir, "pages").select("page_id", "url"), spark.createDataFrame(listed, url_filter.LIST_SCHEMA))
    return found.select("page_id", "host", "path", "rule", "verdict")


def op10_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = secret_scan.scan_secrets(table(spark, sf_dir, "documents"))
    return span_report(found, secret_scan.KINDS[:3], secret_scan.KINDS)


_VALUES = ", ".join(f"('{h}', '{p}', '{v}', 0)" for h, p, v in URL_RULES) + ", " + ", ".join(f"('{h}', '{p}', 'block', 1)" for h, p in LISTED_SITES)

OP4_SQL = r"""
with items as (select item_id, regexp_extract_all(lower(coalesce(text, '')), '[\p{L}\p{N}]+') as w from benchmark),
docs as (select doc_id, regexp_extract_all(lower(coalesce(text, '')), '[\p{L}\p{N}]+') as w from documents),
i as (select distinct item_id, array_to_string(w[p : p + 4], ' ') as s from (select item_id, w, unnest(range(1, greatest(len(w) - 4, 1) + 1)) as p from items where len(w) > 0)),
d as (select distinct doc_id, array_to_string(w[p : p + 4], ' ') as s from (select doc_id, w, unnest(range(1, greatest(len(w) - 4, 1) + 1)) as p from docs where len(w) > 0)),
n as (select item_id, count(*) as n_item from i group by item_id)
select doc_id, item_id, n_item, count(*) as n_shared, count(*) / n_item as containment
from d join i using (s) join n using (item_id) group by doc_id, item_id, n_item having count(*) >= 0.8 * n_item
"""

OP5_SQL = r"""
with base as (select doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::bigint as size from documents),
ranked as (select source, sum(size)::bigint as source_size, row_number() over (order by source nulls last) as sid from base group by source),
s as (select *, ([5.0, 2.0, 1.0])[((sid - 1) % 3 + 1)::int]::double as weight, 2.0::double * source_size as cap, sum(source_size) over ()::double * 1.5 as budget from ranked),
-- Sources fill up in the order of cap over weight; the first k are full for the smallest k that leaves the rest below their caps.
o as (select *, row_number() over w as k, sum(cap) over w as full_caps, sum(weight) over () - sum(weight) over w as free_weight, lead(cap / weight) over w as next_ratio from s window w as (order by cap / weight, sid rows unbounded preceding)),
levels as (select 0 as k, 0.0::double as full_caps, sum(weight) as free_weight, min(cap / weight) as next_ratio, max(budget) as budget from s
  union all select k, full_caps, free_weight, next_ratio, budget from o where free_weight > 0),
pick as (select * from levels where (budget - full_caps) / free_weight <= next_ratio order by k limit 1),
t as (select o.source, o.sid, o.source_size, o.budget, case when o.k <= pick.k then o.cap else (pick.budget - pick.full_caps) * weight / pick.free_weight end as target from o, pick),
r as (select b.*, t.sid, t.source_size, t.target, t.budget,
  ('0x' || substr(md5(coalesce(doc_id::varchar, 'null') || '/0'), 1, 13))::bigint as u0, ('0x' || substr(md5(coalesce(doc_id::varchar, 'null') || '/1'), 1, 13))::bigint as u1
  from base b join t on b.source is not distinct from t.source),
f as (select *, case when size > 0 and target > 0 then (sum(size) over (partition by sid order by u0, doc_id rows unbounded preceding))::double / target end as f0,
  case when size > 0 and target > 0 then (sum(size) over (partition by sid order by u1, doc_id rows unbounded preceding) + source_size)::double / target end as f1 from r),
e as (select doc_id, f0 as f, u0 as u, size, budget, sid from f where f0 is not null union all select doc_id, f1, u1, size, budget, sid from f where f1 is not null),
g as (select *, sum(size) over (order by f, u, doc_id rows unbounded preceding) as upto from e),
took as (select doc_id, sid, sum(size)::bigint as taken from g where upto <= budget group by doc_id, sid)
select f.doc_id, f.size, f.source_size::bigint as source_size, f.target, coalesce(k.taken, 0)::bigint as taken from f left join took k on f.doc_id = k.doc_id and f.sid = k.sid
"""

#: All pairs of queries and rows; the approximate search must find the same rows.
OP7_SQL = """
with e as materialized (select row_number() over () as row_no, vec_id, list_transform(embedding, lambda x: x::double) as v from embeddings
  where vec_id is not null and embedding is not null and len(list_filter(embedding, lambda x: x is null or isnan(x) or isinf(x))) = 0 and len(list_filter(embedding, lambda x: x <> 0)) > 0),
d as (select q.row_no as query_no, q.vec_id as query_id, c.vec_id, c.row_no, sqrt(list_reduce(list_transform(list_zip(c.v, q.v), lambda p: (p[1] - p[2]) * (p[1] - p[2])), lambda a, b: a + b)) as score
  from e q join e c on q.vec_id % 100 = 0 and c.row_no <> q.row_no)
select query_id, rank::int as rank, vec_id, score from (select *, row_number() over (partition by query_no order by score, vec_id, row_no) as rank from d) where rank <= 10
"""

OP9_SQL = rf"""
with listed(l_host, l_path, verdict, rnk) as (values {_VALUES}),
cutted as (select row_number() over () as row_no, page_id,
  translate(regexp_extract(coalesce(url, ''), '(?s)^.*?://([^/?#]*)([^?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as host,
  regexp_extract(coalesce(url, ''), '(?s)^.*?://([^/?#]*)([^?#]*)', 2) as path from pages),
hits as (select row_no, arg_max({{'r': rnk, 'v': l.verdict, 'e': l_host || l_path}}, length(l_host || l_path) - 100000 * rnk) as best
  from cutted c join listed l on (c.host = l_host or ends_with(c.host, '.' || l_host)) and starts_with(c.path, l_path) group by row_no)
select page_id, host, path, case when best.r = 0 then best.e end as rule, coalesce(best.v, 'allow') as verdict from cutted left join hits using (row_no)
"""


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {k: v for k, v in globals().items() if k.startswith("op") and callable(v)}


def oracle_sql() -> dict[str, str]:
    return {"op4_decontamination": OP4_SQL, "op5_mixing": OP5_SQL, "op7_additive_quantisation": OP7_SQL, "op9_url_filter": OP9_SQL}
