"""Exact duplicates by deterministic block naming.

A text is cut into blocks of a fixed size. The distinct blocks are sorted and numbered; adjacent pairs of numbers
are sorted and numbered again, level by level, until each text is one number. Equal numbers at one level mean equal
texts and nothing else does: no hash decides equality.

Moving every text through a shuffle to find that most of them are unique would be the main cost at 100 TB. Texts
whose (length, 64-bit hash) occurs once differ from all others for certain, so they get their identity without
moving; the naming runs over every text that shares its (length, hash) with another.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilelake.llm.common import ascii_lower, durable, free_name, join_apart, maybe_among, without


def _named(keys: DataFrame, columns: list[str]) -> DataFrame:
    """Distinct keys in a global sort order with an integer name that grows with the order.

    The order is by a hash of the key and then by the key itself, so that the sample that finds the ranges is of hashes
    and not of blocks, and blocks that begin alike are spread. Keys of one hash differ in name all the same.
    """
    ordered = keys.distinct().withColumn("_h", F.xxhash64(*columns))
    ordered = ordered.repartitionByRange("_h").sortWithinPartitions("_h", *columns).drop("_h")
    return durable(ordered.withColumn("name", F.monotonically_increasing_id()))


def block_names(texts: DataFrame, block: int = 4096) -> DataFrame:
    """(row_key, text) -> (row_key, level, name): equal (level, name) exactly where texts are equal.

    A null text counts as the empty one. Texts of one block end at level 0; a text of b blocks ends at level
    ceil(log2 b). The pair that ends an odd level has -1 on its right, which is no name.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    # One pass of a pattern over the text; substring() by position would start from its beginning for each block.
    cut = F.when(text == "", F.array(F.lit(""))).otherwise(F.regexp_extract_all(text, F.lit(f"(?s).{{1,{block}}}"), F.lit(0)))
    blocks = durable(
        texts.select("row_key", cut.alias("cut")).select(
            "row_key", F.posexplode("cut").alias("pos", "block"), (F.size("cut") - 1).alias("last")
        )
    )
    widest = blocks.agg(F.max("last")).first()[0]
    if widest is None:
        return texts.select("row_key", F.lit(0).alias("level"), F.lit(0).cast("long").alias("name"))
    level = join_apart(blocks, _named(blocks.select("block"), ["block"]), ["block"])
    level = durable(level.select("row_key", "pos", "last", "name"))
    done = level.where("last = 0").select("row_key", F.lit(0).alias("level"), "name")
    for depth in range(1, math.ceil(math.log2(widest + 1)) + 1):
        pairs = durable(
            level.where("last > 0")
            .groupBy("row_key", F.expr("pos div 2").alias("pos"), F.expr("cast(last div 2 as int)").alias("last"))
            .agg(
                F.max(F.when(F.col("pos") % 2 == 0, F.col("name"))).alias("left"),
                F.coalesce(F.max(F.when(F.col("pos") % 2 == 1, F.col("name"))), F.lit(-1)).alias("right"),
            )
        )
        names = _named(pairs.select("left", "right"), ["left", "right"])
        level = durable(join_apart(pairs, names, ["left", "right"]).select("row_key", "pos", "last", "name"))
        done = done.union(level.where("last = 0").select("row_key", F.lit(depth).alias("level"), "name"))
    return done


def exact_duplicates(docs: DataFrame, block: int = 4096) -> DataFrame:
    """One row per row of docs: doc_id, keep_id, group_size, kept, text_sha256.

    Block naming runs over the texts that share their (length, 64-bit hash) with another; where that occurs once, the
    text differs from all others for certain and is named by it.

    Texts are equal when identical after lower-casing A-Z only; a null text is the empty one. Of equal texts the
    row with the largest doc_id stays. Rows are told apart by doc_id: repeated doc_ids with one text count each in
    group_size and are kept or dropped together; a null doc_id is smaller than any other and is kept only where its
    whole group has none.
    """
    folded = ascii_lower(F.coalesce(F.col("text"), F.lit("")))
    rows = docs.select("doc_id", folded.alias("text")).select(
        "doc_id",
        F.length("text").alias("n"),
        F.xxhash64("text").alias("h"),
        F.sha2("text", 256).alias("text_sha256"),
    )
    # Rows are followed by (doc_id, length, hash); a null doc_id is not equal to itself in a join, so 0 stands in.
    id_ = F.struct(F.coalesce("doc_id", F.lit(0)).alias("id"), "n", "h").alias("row_key")
    rows = durable(rows.select("*", id_))
    shared = rows.groupBy("n", "h").agg(F.count(F.lit(1)).alias("c")).where("c > 1").select("n", "h")
    candidates = durable(rows.join(shared, ["n", "h"], "left_semi").select("row_key").distinct())
    # Texts are folded again only where their doc_id may be a candidate's.
    texts = docs.select(F.coalesce("doc_id", F.lit(0)).alias("id"), "text")
    texts = maybe_among(texts, candidates.select("row_key.id"), "id").withColumn("text", folded)
    moved = texts.select(F.struct("id", F.length("text").alias("n"), F.xxhash64("text").alias("h")).alias("row_key"), "text")
    moved = durable(moved.join(candidates, "row_key", "left_semi").distinct())
    named = block_names(moved, block)
    marked = durable(rows.join(named, "row_key", "left").select("doc_id", "text_sha256", "level", "name"))
    # Texts that were never moved are unique, so they are groups of their own.
    groups = marked.where("level is not null").groupBy("level", "name").agg(
        F.max("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("group_size")
    )
    groups = groups.where("group_size > 1")
    out = join_apart(marked.where("level is not null"), groups, ["level", "name"], "left")
    out = out.unionByName(marked.where("level is null"), allowMissingColumns=True)
    keep = F.when(F.col("group_size").isNull(), F.col("doc_id")).otherwise(F.col("keep_id"))
    return out.select(
        "doc_id",
        keep.alias("keep_id"),
        F.coalesce("group_size", F.lit(1).cast("long")).alias("group_size"),
        F.col("doc_id").eqNullSafe(keep).alias("kept"),
        "text_sha256",
    )


def drop_exact_duplicates(docs: DataFrame, block: int = 4096) -> DataFrame:
    """The rows of docs that stay, with all their columns, whatever those are called.

    Repeated rows of one doc_id and text collapse to one.
    """
    judged = durable(exact_duplicates(docs, block))
    name, sha = free_name(docs, "_lost"), free_name(docs, "_sha")
    digest = F.sha2(ascii_lower(F.coalesce(docs["text"], F.lit(""))), 256)
    lost = judged.where("not kept").select(F.col("doc_id").alias(name), F.col("text_sha256").alias(sha)).distinct()
    same = lambda d, x: d["doc_id"].eqNullSafe(x[name]) & (F.sha2(ascii_lower(F.coalesce(d["text"], F.lit(""))), 256) == x[sha])
    kept = without(docs, durable(lost), name, same)
    # Texts move once more only where rows are repeated at all.
    again = judged.where("kept").groupBy("doc_id", "text_sha256").count().where("count > 1").limit(1).count()
    return kept.withColumn(sha, digest).dropDuplicates(["doc_id", sha]).drop(sha) if again else kept


ORACLE = """
WITH folded AS (
  SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS t
  FROM documents)
SELECT doc_id, max(doc_id) OVER (PARTITION BY t) AS keep_id, count(*) OVER (PARTITION BY t) AS group_size,
       doc_id = max(doc_id) OVER (PARTITION BY t) AS kept, sha256(t) AS text_sha256
FROM folded
"""
