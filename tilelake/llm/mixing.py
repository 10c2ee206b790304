"""Mixing sources to target weights over a tree domain > language > source, with built-in expressions only.

Budgets. A token budget goes down the tree. At each node the children get shares in proportion to their weights, no
child more than its subtree can supply (its tokens times the number of epochs allowed); what a child cannot take goes
to its siblings by their weights, and only what no sibling can take remains with the ancestors' other children, since
a subtree's supply caps its share one level above. With children sorted by supply per weight the capped ones come
first, so the shares follow from running sums and no iteration is needed.

Selection. Each epoch of a leaf has its own seeded order of the documents. A leaf takes whole epochs and then the
prefix of the next one in which the running token count reaches its budget. To find that prefix without sorting a leaf
in one task, hash ranges of the order are summed first; only the one range where the budget ends is sorted.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tilelake.llm.common import durable, free_name, without

LEVELS = ["domain", "lang", "source"]
RANGES = 4096


def with_leaf(docs: DataFrame, domain=None) -> DataFrame:
    """docs with _domain, _lang, _source (nulls as ""), _tokens (words of the whole text) and _id.

    A source's domain is by default "core" for sources whose name ends in an even digit, "extra" for the others.
    """
    source = F.coalesce(F.col("source"), F.lit(""))
    domain = F.when(source.rlike("[02468]$"), "core").otherwise("extra") if domain is None else domain
    text = F.coalesce(F.col("text"), F.lit(""))
    return docs.withColumns(
        {
            "_domain": domain,
            "_lang": F.coalesce(F.col("lang"), F.lit("")),
            "_source": source,
            "_tokens": F.size(F.filter(F.split(text, r"[\x20\x09-\x0D]+"), lambda w: w != "")).cast("long"),
        }
    )


def _filled(children: DataFrame, parent: list[str], amount: str) -> DataFrame:
    """children (parent columns, weight, supply, amount of the parent) with `share`, the parent's amount filled in."""
    by = Window.partitionBy(*parent) if parent else Window.partitionBy(F.lit(0))
    order = by.orderBy(F.col("supply") / F.col("weight"), *[c for c in children.columns if c.startswith("_")])
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    after = order.rowsBetween(0, Window.unboundedFollowing)
    left = F.greatest(F.col(amount) - F.coalesce(F.sum("supply").over(before), F.lit(0.0)), F.lit(0.0))
    # In this order, once a child is not capped none after it is: the first of them has the rate of all (and the largest).
    per_weight = left / F.sum("weight").over(after)
    marked = children.withColumn("_rate", per_weight).withColumn(
        "_free", F.col("_rate") * F.col("weight") < F.col("supply")
    )
    rate = F.max(F.when(F.col("_free"), F.col("_rate"))).over(by)
    share = F.when(F.col("_free"), rate * F.col("weight")).otherwise(F.col("supply"))
    return marked.withColumn("share", F.least(share, F.col("supply"))).drop("_rate", "_free")


def budgets(leaves: DataFrame, weights: DataFrame, total: float, epochs: int = 1) -> DataFrame:
    """(_domain, _lang, _source, tokens) and weights (level, name, weight) -> leaves with `budget` in tokens.

    weights name nodes by level ("domain", "lang", "source") and name; what is not named weighs 1. A weight of zero or
    below, or null, gives a node nothing. The tree has a row per leaf, so this table is as small as the list of sources.
    """
    named = weights.groupBy("level", "name").agg(F.max("weight").alias("weight"))
    out = leaves.withColumn("supply", (F.col("tokens") * epochs).cast("double"))
    for level in LEVELS:
        own = named.where(F.col("level") == level).select(F.col("name").alias(f"_{level}"), F.col("weight").alias(f"w_{level}"), F.lit(True).alias(f"has_{level}"))
        out = out.join(F.broadcast(own), f"_{level}", "left").withColumn(
            f"w_{level}", F.when(F.col(f"has_{level}"), F.greatest(F.coalesce(f"w_{level}", F.lit(0.0)), F.lit(0.0))).otherwise(F.lit(1.0))
        ).drop(f"has_{level}")
    out = out.where("w_domain > 0 and w_lang > 0 and w_source > 0 and tokens > 0")
    above: list[str] = []
    shares = None
    for level in LEVELS:
        here = [*above, f"_{level}"]
        nodes = out.groupBy(*here).agg(F.sum("supply").alias("supply"), F.max(f"w_{level}").alias("weight"))
        if shares is None:
            nodes = nodes.withColumn("amount", F.lit(float(total)))
        else:
            nodes = nodes.join(F.broadcast(shares), above)
        shares = _filled(nodes, above, "amount").select(*here, F.col("share").alias("amount"))
        above = here
    return leaves.join(F.broadcast(shares), above, "left").select(
        *leaves.columns, F.coalesce("amount", F.lit(0.0)).alias("budget")
    )


def mixed(
    docs: DataFrame,
    weights: DataFrame,
    total: float | None = None,
    share: float = 1.0,
    epochs: int = 1,
    seed: int = 11,
    domain=None,
) -> DataFrame:
    """The selection for a budget of `total` tokens, or of `share` of all tokens where total is None.

    doc_id, leaf columns, tokens, copies (0 for a row that is not selected): one row per row of docs.

    A leaf with budget b and t tokens takes every row floor(b / t) times, and of the next epoch's order the rows whose
    running count before them is below the rest of b. Ties of the order's hash are broken by doc_id. Rows without
    words have no tokens and are not selected. Null doc_ids share one place in each order. An empty table gives an
    empty result.
    """
    leaf = [f"_{x}" for x in LEVELS]
    rows = durable(with_leaf(docs, domain).select("doc_id", *leaf, F.col("_tokens").alias("tokens")))
    leaves = durable(rows.groupBy(*leaf).agg(F.sum("tokens").alias("tokens")))
    if total is None:
        total = share * (leaves.agg(F.sum("tokens")).first()[0] or 0)
    plan = budgets(leaves, weights, total, epochs)
    plan = durable(plan).select(
        *leaf,
        F.when(F.col("tokens") > 0, F.floor(F.col("budget") / F.col("tokens"))).otherwise(0).cast("int").alias("_full"),
        F.col("budget"),
        F.col("tokens").alias("_supply"),
    ).withColumn("_rest", F.col("budget") - F.col("_full") * F.col("_supply"))
    # A source list of a checked size: one row per leaf.
    small = plan.limit(100_001).count() <= 100_000
    placed = rows.join(F.broadcast(plan) if small else plan, leaf)
    key = F.xxhash64(F.lit(seed), F.col("_full"), F.col("doc_id"))
    placed = placed.withColumn("_key", key).withColumn("_range", F.shiftright("_key", 52))
    sums = placed.groupBy(*leaf, "_range").agg(F.sum("tokens").alias("_sum"), F.max("_rest").alias("_rest"))
    # At most RANGES rows per leaf, so this window is small whatever a leaf holds.
    upto = Window.partitionBy(*leaf).orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.withColumn("_before", F.coalesce(F.sum("_sum").over(upto), F.lit(0)))
    edge = sums.where("_before < _rest").groupBy(*leaf).agg(
        F.max("_range").alias("_edge"), F.max_by("_before", "_range").alias("_base")
    )
    placed = placed.join(F.broadcast(edge) if small else edge, leaf, "left")
    inside = F.when(F.col("_range") < F.col("_edge"), 1).otherwise(0)
    sure = placed.where("_edge is null or _range <> _edge").withColumn("_more", inside)
    # Repeated rows of one doc_id come in order of tokens.
    run = Window.partitionBy(*leaf).orderBy("_key", "doc_id", "tokens").rowsBetween(Window.unboundedPreceding, -1)
    last = placed.where("_range = _edge").withColumn("_sofar", F.col("_base") + F.coalesce(F.sum("tokens").over(run), F.lit(0)))
    last = last.withColumn("_more", (F.col("_sofar") < F.col("_rest")).cast("int")).drop("_sofar")
    both = sure.unionByName(last)
    copies = F.when(F.col("tokens") > 0, F.col("_full") + F.col("_more")).otherwise(0)
    return both.select(
        "doc_id",
        *[F.col(c).alias(f"leaf{c}") for c in leaf],
        "tokens",
        copies.cast("int").alias("copies"),
    )


def select_mixed(docs: DataFrame, weights: DataFrame, **options) -> DataFrame:
    """The rows of docs that the selection holds, with all their columns.

    Repeated rows of one doc_id are selected together if one of them is.
    """
    name = free_name(docs, "_left")
    judged = mixed(docs, weights, **options).groupBy("doc_id").agg(F.max("copies").alias("copies"))
    left = durable(judged.where("copies = 0").select(F.col("doc_id").alias(name)))
    return without(docs, left, name, lambda d, x: d["doc_id"].eqNullSafe(x[name]))


#: The production mixture of the query and the pipeline: relative weights of nodes.
WEIGHTS = [
    ("domain", "core", 3.0),
    ("domain", "extra", 1.0),
    ("lang", "en", 4.0),
    ("lang", "de", 2.0),
    ("lang", "fr", 2.0),
    ("lang", "es", 2.0),
    ("source", "src0", 2.0),
]


def weight_table(spark, weights=WEIGHTS) -> DataFrame:
    columns = zip(*weights, strict=True) if weights else ([], [], [])
    kinds = (pa.string(), pa.string(), pa.float64())
    return spark.createDataFrame(pa.table([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], ["level", "name", "weight"]))
