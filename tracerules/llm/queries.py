"""Registered queries of the text operators: thin tables derived from each operator's real output."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tracerules.llm.session import prepare


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    prepare(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tracerules.llm.exact_dedup import exact_duplicates

    return exact_duplicates(_table(spark, sf_dir, "documents"))


OP1_SQL = """
SELECT doc_id, max(doc_id) OVER (PARTITION BY coalesce(text, '')) AS keep_id,
       count(*) OVER (PARTITION BY coalesce(text, '')) AS group_size,
       doc_id = max(doc_id) OVER (PARTITION BY coalesce(text, '')) AS kept,
       sha256(coalesce(text, '')) AS text_sha256
FROM documents
"""

def op2_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tracerules.sources.scratch import Scratch
    from tracerules.llm.token_store import TokenStore

    store = TokenStore(spark, Scratch(spark, "tokens").path("store"))
    return store.write(_table(spark, sf_dir, "documents")).read(with_ids=False)


def op3_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tracerules.llm.decontaminate import contamination

    found = contamination(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), "contaminated")


def op4_sentence_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tracerules.llm.sentence_spans import PASSAGES, without_repeats

    found = without_repeats(_table(spark, sf_dir, "documents"), PASSAGES)
    n_removed = F.size("removed").cast("long")
    return found.select("doc_id", "n_sentences", n_removed.alias("n_removed"), (n_removed > 0).alias("repeats"), "first_ids", F.sha2("text", 256).alias("text_sha256"))


#: The rules of the URL contract.
URL_RULES = (("allow", "com/"), ("block", "example.com/en/"), ("allow", "www.example.com/en/"), ("block", "net/es/"), ("block", "net/fr/"))


def op5_url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tracerules.llm.url_rules import UrlRule, judge_urls

    return judge_urls(_table(spark, sf_dir, "pages"), [UrlRule.parse(*r) for r in URL_RULES])


OP5_SQL = r"""
WITH parts AS (
  SELECT page_id, CASE WHEN contains(url, '://') THEN substr(url, strpos(url, '://') + 3) END AS rest FROM pages
), judged AS (
  SELECT page_id,
    coalesce(translate(regexp_extract(rest, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '') AS host,
    coalesce(regexp_extract(rest, '^[^/?#]*([^?#]*)', 1), '') AS path
  FROM parts
)
SELECT page_id, host, path, rule, CASE WHEN rule IN ('example.com/en/', 'net/es/', 'net/fr/') THEN 'block' ELSE 'allow' END AS verdict
FROM (
  SELECT page_id, host, path,
    CASE WHEN (host = 'www.example.com' OR ends_with(host, '.www.example.com')) AND starts_with(path, '/en/') THEN 'www.example.com/en/'
         WHEN (host = 'example.com' OR ends_with(host, '.example.com')) AND starts_with(path, '/en/') THEN 'example.com/en/'
         WHEN (host = 'net' OR ends_with(host, '.net')) AND starts_with(path, '/es/') THEN 'net/es/'
         WHEN (host = 'net' OR ends_with(host, '.net')) AND starts_with(path, '/fr/') THEN 'net/fr/'
         WHEN (host = 'com' OR ends_with(host, '.com')) AND starts_with(path, '/') THEN 'com/'
    END AS rule
  FROM judged
)
"""


def op6_toxicity_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tracerules.llm import toxicity

    docs = _table(spark, sf_dir, "documents")
    model = toxicity.fit(docs, toxicity.chain_labels(_table(spark, sf_dir, "labels")))
    return toxicity.score(docs, model)


def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tracerules.llm import language
    from tracerules.llm.linear import held_out_by_crc

    docs = _table(spark, sf_dir, "documents")
    held_out = held_out_by_crc("doc_id", 3, 1)
    model = language.fit(docs, use=~held_out)
    return language.predict(docs, model).select("doc_id", held_out.alias("held_out"), "lang_pred", "score")


def op8_genetic_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tracerules.llm.packing import packed

    return packed(_table(spark, sf_dir, "documents"))


def op9_quality_discriminant(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tracerules.llm import quality
    from tracerules.llm.linear import held_out_by_crc

    docs, held_out = _table(spark, sf_dir, "documents"), held_out_by_crc("doc_id", 4, 2)
    model = quality.fit(docs, _table(spark, sf_dir, "labels"), use=~held_out)
    return quality.score(docs, model).select("doc_id", held_out.alias("held_out"), "score", "predicted")


def op10_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tracerules.llm.near_dedup import NearConfig, near_duplicates

    return near_duplicates(_table(spark, sf_dir, "documents"), NearConfig(shingle=3, num=85, den=100))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (op1_exact_dedup, op2_token_store, op3_decontamination, op4_sentence_spans, op5_url_rules, op6_toxicity_chain, op7_language_id, op8_genetic_packing, op9_quality_discriminant, op10_minhash_near_dedup)
}
ORACLES: dict[str, str] = {
    "op1_exact_dedup": OP1_SQL,
    "op5_url_rules": OP5_SQL,
}
