"""The operators' queries over whole tables, with production parameters, and SQL for those that SQL can express."""

from __future__ import annotations

from tilelake import _tokenizer_assets
from pyspark.sql import functions as F

from tilelake.llm import (
    byte_bpe,
    exact_dedup,
    license_scan,
    lm_score,
    mixing,
    near_dedup,
    quality_rules,
    token_counts,
    token_records,
    url_filter,
)
from tilelake.llm.common import table

MULTI_RANKS = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
LIBRARY_FILE = _tokenizer_assets.path("byte_bpe_50k.json")
#: The part of all tokens that op8 selects.
MIX_SHARE = 0.5


def op1_token_counts(spark, sf_dir):
    return token_counts.count_tokens(table(spark, sf_dir, "documents"), MULTI_RANKS, _tokenizer_assets.PATTERN)


def op2_minhash_near_dedup(spark, sf_dir):
    return near_dedup.near_duplicates(table(spark, sf_dir, "documents"))


def op3_license_scans(spark, sf_dir):
    return license_scan.scan_licenses(table(spark, sf_dir, "documents")).drop("matches")


def license_matches(spark, sf_dir):
    """The matches that op3_license_scans counts, one row each; the columns of op3 are those of its SQL."""
    found = license_scan.scan_licenses(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.explode("matches").alias("m")).select("doc_id", "m.*")


def op4_exact_dedup(spark, sf_dir):
    return exact_dedup.exact_duplicates(table(spark, sf_dir, "documents"))


def op5_lm_scoring(spark, sf_dir):
    return lm_score.score_documents(table(spark, sf_dir, "documents"), MULTI_RANKS)


def op6_quality_rules(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    return quality_rules.judged(docs, quality_rules.fit(docs, table(spark, sf_dir, "labels")))


def op7_url_filters(spark, sf_dir):
    rules = url_filter.rule_table(spark, url_filter.PAGE_RULES)
    return url_filter.filter_urls(table(spark, sf_dir, "pages"), rules)


def op8_source_mixing(spark, sf_dir):
    return mixing.mixed(table(spark, sf_dir, "documents"), mixing.weight_table(spark), share=MIX_SHARE, epochs=2)


def op9_byte_level_bpe(spark, sf_dir):
    return byte_bpe.bpe_round_trip(table(spark, sf_dir, "documents"), MULTI_RANKS, _tokenizer_assets.PATTERN)


def op10_token_records(spark, sf_dir):
    return token_records.token_records(table(spark, sf_dir, "documents"), LIBRARY_FILE)


QUERIES = {
    f.__name__: f
    for f in (
        op1_token_counts,
        op2_minhash_near_dedup,
        op3_license_scans,
        license_matches,
        op4_exact_dedup,
        op5_lm_scoring,
        op6_quality_rules,
        op7_url_filters,
        op8_source_mixing,
        op9_byte_level_bpe,
        op10_token_records,
    )
}

ORACLES = {
    "op2_minhash_near_dedup": near_dedup.ORACLE,
    "op3_license_scans": license_scan.oracle(),
    "op4_exact_dedup": exact_dedup.ORACLE,
    "op7_url_filters": url_filter.ORACLE,
}
