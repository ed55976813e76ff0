"""The queries over this subpackage's operators and, where SQL can express one, the same in SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from undertow.llm import cover_tree, fingerprints, language_id, line_dedup, mixing, packing, simhash, token_counts, toxicity, warc


def _read(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet").select(*columns)


def op1_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.edited_pairs(_read(spark, sf_dir, "documents", "doc_id", "text"))


def op2_cover_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cover_tree.linked(_read(spark, sf_dir, "embeddings", "vec_id", "embedding", "label"))


def op3_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.token_counts(_read(spark, sf_dir, "documents", "doc_id", "text"))


def op4_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    bundles = warc.write_bundles(_read(spark, sf_dir, "pages", "page_id", "url", "html"))
    return warc.read_bundles(bundles).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _read(spark, sf_dir, "documents", "doc_id", "text", "lang")
    model = toxicity.fit(docs, _read(spark, sf_dir, "labels", "doc_id", "toxic"))
    scored = toxicity.score(docs.select("doc_id", "text"), model)
    held = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0
    return scored.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op6_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    names, table = language_id.fit(_read(spark, sf_dir, "documents", "text", "lang"))
    return language_id.identify(_read(spark, sf_dir, "pages", "page_id", "url", "html"), names, table)


def op7_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(_read(spark, sf_dir, "documents", "doc_id", "text"))


def op8_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_read(spark, sf_dir, "documents", "doc_id", "text"))


def op9_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    account = mixing.mix(_read(spark, sf_dir, "documents", "doc_id", "source", "text"))[1]
    return account.select("doc_id", "size", "source_size", "target", "taken")


def op10_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = line_dedup.deduplicated(_read(spark, sf_dir, "documents", "doc_id", "text"))
    return out.select("doc_id", "n_lines", "n_dropped", F.sha2(F.encode("kept_text", "UTF-8"), 256).alias("kept_sha256"))


OP2_SQL = """
with recursive v as (
  select vec_id, label, embedding::double[] as e from embeddings
  where label is not null and embedding is not null and list_dot_product(embedding::double[], embedding::double[]) > 0),
links as (
  select a.vec_id as x, b.vec_id as y from v a join v b on a.label = b.label and a.vec_id <> b.vec_id
  where list_cosine_similarity(a.e, b.e) >= 0.93),
reach(x, y) as (select x, y from links union select r.x, l.y from reach r join links l on r.y = l.x),
n as (select x, count(*) as n_links from links group by x),
c as (select x, least(min(x), min(y)) as component_id from reach group by x)
select vec_id, coalesce(n_links, 0) as n_links, coalesce(component_id, vec_id) as component_id,
       vec_id = coalesce(component_id, vec_id) as kept
from embeddings left join n on vec_id = n.x left join c on vec_id = c.x
"""

OP4_SQL = """
with p as (select page_id, coalesce(html, '') as html from pages),
d as (select page_id, octet_length(encode(html)) as payload_bytes, sha1(html) as payload_digest from p),
g as (select *, max(page_id) over (partition by payload_digest) as top from d)
select page_id, cast(payload_bytes as bigint) as payload_bytes, payload_digest,
       case when payload_bytes >= 1000 and page_id < top then 'revisit' else 'response' end as record_type,
       case when payload_bytes >= 1000 and page_id < top then top end as refers_to
from g
"""

OP10_SQL = r"""
with lines as (
  select doc_id, i, list_extract(l, i) as line
  from (select doc_id, string_split(coalesce(text, ''), chr(10)) as l from documents), unnest(range(1, len(l) + 1)) as u(i)),
keyed as (
  select *, translate(regexp_replace(line, '^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$', '', 'g'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as key
  from lines),
owned as (select *, min(doc_id) over (partition by key) as owner from keyed),
flagged as (select *, length(key) >= 10 and doc_id > owner as gone from owned)
select doc_id, count(*) as n_lines, count(*) filter (where gone) as n_dropped,
       sha256(coalesce(string_agg(line, chr(10) order by i) filter (where not gone), '')) as kept_sha256
from flagged group by doc_id
"""


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_fingerprints, op2_cover_tree, op3_token_counts, op4_warc, op5_toxicity, op6_language_id, op7_simhash, op8_packing, op9_mixing, op10_line_dedup)}


def oracle_sql() -> dict[str, str]:
    return {"op2_cover_tree": OP2_SQL, "op4_warc": OP4_SQL, "op10_line_dedup": OP10_SQL}
