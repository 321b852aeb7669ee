"""The registered queries of the corpus operators: (spark, sf_dir) -> DataFrame."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from refaudit.llm import chat, exact_dedup, language_id, language_model, mixing, near_dedup, packing, quality_model, quality_rules, toxicity
from refaudit.llm.ship import ship


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return ship(spark).read.parquet(f"{sf_dir}/{name}.parquet")


def tokenizer_path() -> str:
    from refaudit import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op1_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_groups(_table(spark, sf_dir, "documents"))


def op2_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    return quality_rules.judge(docs, quality_rules.fit(docs, _table(spark, sf_dir, "labels")))


def op3_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    return quality_model.score(docs, quality_model.fit(docs, _table(spark, sf_dir, "labels")))


def op4_entropy_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = mixing.mix(_table(spark, sf_dir, "documents"))
    return mixed.select("doc_id", "size", "source_size", "target", "taken", "copies", "rate")


def op5_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_groups(_table(spark, sf_dir, "documents"))


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    return toxicity.score(docs, toxicity.fit(docs, _table(spark, sf_dir, "labels")))


def op7_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_model.score(_table(spark, sf_dir, "documents"))


def op8_chat_rotation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.digest(chat.rotate(_table(spark, sf_dir, "conversations")))


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    return language_id.identify(docs, language_id.fit(docs))


def op10_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_table(spark, sf_dir, "documents"), tokenizer_path(), with_ids=False)


QUERIES = {f.__name__: f for f in (op1_minhash_near_dedup, op2_quality_rules, op3_quality_classifier, op4_entropy_mixing, op5_exact_dedup, op6_toxicity, op7_language_model, op8_chat_rotation, op9_language_id, op10_packing)}

ORACLES = {
    "op5_exact_dedup": """
select d.doc_id, g.keep_id, g.group_size, d.doc_id = g.keep_id as kept, sha256(coalesce(d.text, '')) as text_sha256
from documents d join (
  select coalesce(text, '') as text, max(doc_id) as keep_id, count(*) as group_size from documents group by 1) g
on coalesce(d.text, '') = g.text
""",
    "op1_minhash_near_dedup": r"""
with recursive w as (
  select row_number() over () as rid, doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as w
  from documents),
s as (
  select rid, doc_id, list_sort(list_distinct(case when len(w) >= 5 then [array_to_string(w[i:i + 4], ' ') for i in range(1, len(w) - 3)] when len(w) > 0 then [array_to_string(w, ' ')] else [] end)) as s
  from w),
node as (select s, row_number() over () as node, min(doc_id) as least, len(s) as n from s where len(s) > 0 and doc_id is not null group by s),
gram as (select node, n, unnest(s) as g from node),
pair as (select x.node as a, y.node as b, x.n as na, y.n as nb, count(*) as shared from gram x join gram y on x.g = y.g and x.node <> y.node group by all),
link as (select a, b from pair where 100 * shared >= 85 * (na + nb - shared)),
reach as (select node as a, node as b from node union select reach.a, link.b from reach join link on link.a = reach.b),
least as (select reach.a as node, min(node.least) as component_id from reach join node on node.node = reach.b group by 1)
select s.doc_id, cast(len(s.s) as bigint) as n_shingles, coalesce(least.component_id, s.doc_id) as component_id, coalesce(least.component_id, s.doc_id) is not distinct from s.doc_id as kept
from s left join node on node.s = s.s and s.doc_id is not null left join least on least.node = node.node
""",
    "op8_chat_rotation": chat.ORACLE_SQL,
}
