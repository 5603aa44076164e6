"""Mixing sources to target weights by hierarchical budgets.

A token budget flows down a domain - language - source tree by integer weights.  A node whose whole
subtree cannot supply its share (``max_epochs`` passes over its tokens) gives all it has; what it
lacks goes to its siblings first, by their weights, and only what all siblings cannot take shows up
one level higher.  Each source then yields the token-prefix of its seeded epochs: whole passes, and of
the last pass the documents in seeded order until the allotment is spent.

Levelling is a window over siblings (nodes, not documents).  The cut inside a source needs no sort of
the source: documents fall into hash-range buckets, bucket sums locate the one bucket that holds the
cut, and only that bucket is ordered.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ._support import materialise

LEVELS = ("domain", "lang", "source")
#: Hex digits of the seeded hash that form a bucket: 65,536 ranges per source.
BUCKET_DIGITS = 4


def word_tokens(text: Column) -> Column:
    """Whitespace-separated words of a text; none for null."""
    return F.coalesce(F.regexp_count(text, F.lit("[^\\x20\\x09-\\x0D]+")), F.lit(0)).cast("long")


def weight_of(column: str, weights: dict[str, int], default: int) -> Column:
    value = F.lit(default)
    for name, w in weights.items():
        value = F.when(F.col(column) == name, w).otherwise(value)
    return value.cast("long")


def level_budgets(nodes: DataFrame, parent: list[str], child: str) -> DataFrame:
    """Adds ``share``: the part of the parent's ``budget`` that each node with ``weight`` and ``capacity`` gets."""
    ratio = F.when(F.col("weight") == 0, 1e300).otherwise(F.col("capacity").cast("double") / F.col("weight").cast("double"))
    by = Window.partitionBy(*parent) if parent else Window.partitionBy(F.lit(0))
    order = by.orderBy("ratio", child)
    before = F.coalesce(F.sum("capacity").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    left = F.sum("weight").over(order.rowsBetween(0, Window.unboundedFollowing))
    rate = F.when(left > 0, (F.col("budget") - before).cast("double") / left.cast("double"))
    return (
        nodes.withColumn("ratio", ratio).withColumn("rate", rate)
        .withColumn("short", F.col("capacity").cast("double") <= F.col("weight") * F.col("rate"))
        .withColumn("common", F.max(F.when(~F.col("short"), F.col("rate"))).over(by))
        .withColumn("share", F.when(F.col("weight") == 0, 0).when(F.col("short"), F.col("capacity")).otherwise(F.floor(F.col("weight") * F.col("common"))).cast("long"))
        .drop("ratio", "rate", "short", "common")
    )


def leaf_budgets(leaves: DataFrame, budget: Column, weights: dict[str, dict[str, int]], max_epochs: int) -> DataFrame:
    """``leaves`` (the level columns and ``tokens``) with ``share``; ``budget`` is over the sum of tokens, ``total``."""
    now = leaves.withColumn("capacity", F.col("tokens") * max_epochs)
    total = leaves.agg(F.sum("tokens").alias("total")).select(budget.cast("long").alias("budget"))
    above: DataFrame | None = None
    for depth, level in enumerate(LEVELS):
        keys = list(LEVELS[: depth + 1])
        nodes = now.groupBy(*keys).agg(F.sum("capacity").alias("capacity"), F.sum("tokens").alias("tokens"))
        nodes = nodes.withColumn("weight", weight_of(level, weights.get(level, {}), weights.get(level, {}).get("*", 1)))
        nodes = nodes.crossJoin(F.broadcast(total)) if above is None else nodes.join(above, keys[:-1])  # total: one row
        above = level_budgets(nodes, keys[:-1], level).select(*keys, F.col("share").alias("budget"), "tokens")
        if depth < len(LEVELS) - 1:
            above = above.drop("tokens")
    return above.withColumnRenamed("budget", "share")


def _seeded(seed: int, epoch: Column, id_col: str) -> Column:
    return F.md5(F.concat_ws(":", F.lit(str(seed)), epoch.cast("string"), F.coalesce(F.col(id_col).cast("string"), F.lit(""))))


def mixing_plan(df: DataFrame, domain: Column, tokens: Column, budget: Column, weights: dict[str, dict[str, int]], max_epochs: int, seed: int, id_col: str) -> tuple[DataFrame, DataFrame]:
    """(slim documents, plan by source: share, whole epochs, rest of the last, and the seeded key that ends it)."""
    blank = lambda c: F.coalesce(F.col(c).cast("string"), F.lit(""))
    docs = materialise(df.select(F.col(id_col).alias("doc_id"), F.coalesce(domain, F.lit("")).alias("domain"), blank("lang").alias("lang"), blank("source").alias("source"), tokens.alias("n_tokens")), "mix-documents")
    leaves = docs.groupBy(*LEVELS).agg(F.sum("n_tokens").alias("tokens"))
    plan = leaf_budgets(leaves, budget, weights, max_epochs)
    plan = plan.withColumn("whole", F.when(F.col("tokens") > 0, F.floor(F.col("share") / F.col("tokens"))).otherwise(0).cast("int"))
    plan = materialise(plan.withColumn("rest", F.col("share") - F.col("whole") * F.col("tokens")), "mix-plan")

    open_ = docs.join(plan.filter("rest > 0").select(*LEVELS, "whole", "rest"), list(LEVELS)).withColumn("key", _seeded(seed, F.col("whole"), "doc_id"))
    open_ = open_.withColumn("bucket", F.substring("key", 1, BUCKET_DIGITS))
    sums = open_.groupBy(*LEVELS, "rest", "bucket").agg(F.sum("n_tokens").alias("tokens"))
    ends = Window.partitionBy(*LEVELS).orderBy("bucket")
    sums = sums.withColumn("upto", F.sum("tokens").over(ends)).filter("upto >= rest and upto - tokens < rest")
    cut = sums.select(*LEVELS, "bucket", (F.col("upto") - F.col("tokens")).alias("before"))
    inside = Window.partitionBy(*LEVELS).orderBy("key", "doc_id", "n_tokens").rowsBetween(Window.unboundedPreceding, -1)
    last = open_.join(cut, [*LEVELS, "bucket"]).withColumn("start", F.col("before") + F.coalesce(F.sum("n_tokens").over(inside), F.lit(0)))
    last = last.filter("start < rest").groupBy(*LEVELS).agg(
        F.max(F.struct("key", F.coalesce("doc_id", F.lit(-(2**63))).alias("id"), "n_tokens", "start")).alias("last")
    )
    # Written, so that its size is known: one row per source is broadcast while it is small, and merge-joined beyond.
    return docs, materialise(plan.join(last, list(LEVELS), "left"), "mix-cuts")


def _order_key(seed: int) -> Column:
    return F.struct(_seeded(seed, F.col("whole"), "doc_id").alias("key"), F.coalesce("doc_id", F.lit(-(2**63))).alias("id"), F.col("n_tokens").alias("n_tokens"))


def mix_sources(
    df: DataFrame, domain: Column, tokens: Column, budget: Column, weights: dict[str, dict[str, int]], max_epochs: int = 4, seed: int = 11, id_col: str = "doc_id"
) -> DataFrame:
    """One row per document and epoch taken: doc_id, domain, lang, source, epoch, n_tokens, take_tokens.

    ``budget`` is an expression over ``total``, the sum of all tokens; ``weights`` has integers by level and
    name, ``*`` for the unnamed ones (else 1).  Null levels are the empty name; null ids come first among
    equal keys; repeated rows are separate documents.  Documents without tokens come with each whole epoch
    of their source.  ``take_tokens`` is less than ``n_tokens`` only for the document at which a source's
    allotment ends.  Shares are rounded down to tokens, so that a source may miss its exact share by less
    than one token per level.  A source without tokens yields nothing; an empty table gives no rows; a very
    long text is one document like others, cut where the allotment ends; other columns are not read.
    """
    docs, plan = mixing_plan(df, domain, tokens, budget, weights, max_epochs, seed, id_col)
    mine = docs.join(plan.select(*LEVELS, "whole", "rest", "last"), list(LEVELS)).withColumn("at", _order_key(seed))
    end = F.struct(F.col("last.key").alias("key"), F.col("last.id").alias("id"), F.col("last.n_tokens").alias("n_tokens"))
    part = F.col("last").isNotNull() & (F.col("at") <= end)
    copies = F.col("whole") + F.when(part, 1).otherwise(0)
    rows = mine.filter(copies > 0).withColumn("epoch", F.explode(F.sequence(F.lit(0), copies - 1)))
    take = F.when((F.col("epoch") == F.col("whole")) & (F.col("at") == end), F.least(F.col("n_tokens"), F.col("rest") - F.col("last.start"))).otherwise(F.col("n_tokens"))
    return rows.select("doc_id", *LEVELS, "epoch", "n_tokens", take.alias("take_tokens"))


def mixed_documents(df: DataFrame, domain: Column, tokens: Column, budget: Column, weights: dict[str, dict[str, int]], seed: int = 11, id_col: str = "doc_id") -> DataFrame:
    """The rows of ``df`` that a single seeded epoch takes, whole and with their own columns, whatever these are called.

    The document at which a source's allotment ends stays whole.  Nulls, ties, repeated rows, documents without
    tokens and the empty table are as in ``mix_sources``; repeated rows of one id are taken or left together."""
    _, plan = mixing_plan(df, domain, tokens, budget, weights, 1, seed, id_col)
    blank = lambda c: F.coalesce(F.col(c).cast("string"), F.lit(""))
    row = F.struct(*(F.col(f"`{c}`") for c in df.columns)).alias("row")
    keyed = df.select(row, F.col(id_col).alias("doc_id"), F.coalesce(domain, F.lit("")).alias("domain"), blank("lang").alias("lang"), blank("source").alias("source"), tokens.alias("n_tokens"))
    joined = keyed.join(plan.select(*LEVELS, "whole", "last"), list(LEVELS))
    end = F.struct(F.col("last.key").alias("key"), F.col("last.id").alias("id"), F.col("last.n_tokens").alias("n_tokens"))
    return joined.filter((F.col("whole") >= 1) | (F.col("last").isNotNull() & (_order_key(seed) <= end))).select("row.*")
