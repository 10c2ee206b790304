"""The corpus pipeline: documents through quality rules, two kinds of deduplication, mixing and tokenisation.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; whoever runs the stages writes each result as Parquet
and reads it again as the next one's docs. All but the last return the columns of documents.
"""

from __future__ import annotations

import uuid

from tilelake import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from tilelake.llm import byte_bpe, exact_dedup, mixing, near_dedup, quality_rules
from tilelake.llm.common import passing, shared_folder, table

RANKS = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
#: Near-duplicate links of the pipeline: percent of shared five-word shingles.
NEAR_PERCENT = 80
#: The mixture's budget as a part of the tokens that reach it.
MIX_SHARE = 0.8


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Without the documents that the base rules or the learned decision list reject."""
    rules = quality_rules.fit(docs, table(spark, sf_dir, "labels"))
    return quality_rules.drop_poor(docs, rules)


def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each text (A-Z lower-cased): that of the largest doc_id."""
    return exact_dedup.drop_exact_duplicates(docs)


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates: that of the smallest doc_id."""
    return near_dedup.drop_near_duplicates(docs, percent=NEAR_PERCENT)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The token-prefix of each leaf of the source tree that the target weights ask for."""
    return mixing.select_mixed(docs, mixing.weight_table(spark), share=MIX_SHARE)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, digests of ids and of their decoding, and the ids."""
    return byte_bpe.bpe_round_trip(docs, RANKS, _tokenizer_assets.PATTERN, keep_ids=True, forget=True)


STAGES = [("quality", quality), ("exact", exact), ("near", near), ("mix", mix), ("tokens", tokens)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each result written to the shared folder and read again."""
    docs = table(spark, sf_dir, "documents")
    base = passing(spark, f"{shared_folder(spark)}/corpus-pipeline-{uuid.uuid4().hex}")
    for name, stage in STAGES[:-1]:
        stage(spark, docs, sf_dir).write.parquet(f"{base}/{name}")
        docs = spark.read.parquet(f"{base}/{name}")
    name, stage = STAGES[-1]
    return stage(spark, docs, sf_dir)


#: The learned rules, the sketches and the merges cannot be put in SQL; tests hold run() against brute force.
ORACLE_SQL = None
