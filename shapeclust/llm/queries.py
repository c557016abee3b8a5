"""Queries of the subpackage, with production parameters over whole tables, and SQL where SQL can say the same."""

from __future__ import annotations

import os
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import ann, bpe, fingerprints, near_dedup, ngram_lm, packing, rule_ensemble, substring_dedup, toxicity, url_filter

CAPACITY = 2048
RULES = [url_filter.UrlRule("block", "net", "/"), url_filter.UrlRule("allow", "example.net", "/en/"), url_filter.UrlRule("block", "example.com", "/de/"), url_filter.UrlRule("allow", "org", "/fr/")]


def vocabulary(name: str) -> str:
    """A file of the public tokenizers; SHAPECLUST_TOKENIZERS may name another folder."""
    from shapeclust import _tokenizer_assets

    folder = os.environ.get("SHAPECLUST_TOKENIZERS")
    return os.path.join(folder, name) if folder else _tokenizer_assets.path(name)


def pattern() -> str:
    from shapeclust import _tokenizer_assets

    return _tokenizer_assets.PATTERN


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_fingerprints(spark, d):
    return fingerprints.fingerprint_documents(table(spark, d, "documents"))


def op2_url_filter(spark, d):
    return url_filter.filter_urls(table(spark, d, "pages"), RULES)


def op3_ngram_lm(spark, d):
    return ngram_lm.score_documents(table(spark, d, "documents"))


def op4_quality_rules(spark, d):
    return rule_ensemble.score_quality(table(spark, d, "documents"), table(spark, d, "labels"))


def op5_nearest_vectors(spark, d):
    return ann.search_vectors(table(spark, d, "embeddings"))


def op6_substring_dedup(spark, d):
    return substring_dedup.remove_repeats(table(spark, d, "documents"))


def op7_simhash_dedup(spark, d):
    return near_dedup.near_duplicates(table(spark, d, "documents"))


def op8_toxicity_chain(spark, d):
    return toxicity.score_toxicity(table(spark, d, "documents"), table(spark, d, "labels"))


def op9_bin_packing(spark, d):
    return packing.pack_documents(table(spark, d, "documents"), CAPACITY, vocabulary("byte_bpe_50k.json"), vocabulary("byte_bpe_50k.tiktoken"), pattern())


def op10_bpe_codec(spark, d):
    return bpe.encode_and_decode(table(spark, d, "documents"), vocabulary("byte_bpe_50k.tiktoken"), pattern())


def simhash_block_tables(spark, d, radius=6):
    """Every document's fingerprint, the least doc_id that links of at most `radius` bits reach, and the number of other
    fingerprints within the radius: the part of op1 that the block tables give."""
    return fingerprints.fingerprint_documents(table(spark, d, "documents"), radius).select("doc_id", "fingerprint", "near_class", "near_links")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = [op1_fingerprints, op2_url_filter, op3_ngram_lm, op4_quality_rules, op5_nearest_vectors, op6_substring_dedup, op7_simhash_dedup, op8_toxicity_chain, op9_bin_packing, op10_bpe_codec, simhash_block_tables]
    return {f.__name__: f for f in found}


def oracle_sql() -> dict[str, str]:
    host = "translate(regexp_extract(coalesce(url, ''), '(?s)^.*?://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    path = "regexp_extract(coalesce(url, ''), '(?s)^.*?://[^/?#]*([^?#]*)', 1)"
    rules = ", ".join(f"('{r.host}', '{r.path}', '{r.verdict}')" for r in RULES)
    return {
        "op2_url_filter": f"""
            WITH rules(rule_host, rule_path, said) AS (VALUES {rules}),
            parts AS (SELECT page_id, {host} AS host, {path} AS path FROM pages),
            fits AS (
                SELECT p.page_id, r.rule_host || r.rule_path AS rule, r.said,
                       row_number() OVER (PARTITION BY p.page_id ORDER BY length(r.rule_host || r.rule_path) DESC) AS nth
                FROM parts p JOIN rules r
                  ON (p.host = r.rule_host OR ends_with(p.host, '.' || r.rule_host)) AND starts_with(p.path, r.rule_path))
            SELECT p.page_id, p.host, p.path, f.rule, coalesce(f.said, 'allow') AS verdict
            FROM parts p LEFT JOIN fits f ON p.page_id = f.page_id AND f.nth = 1
        """,
    }
