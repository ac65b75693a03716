"""Token budgets for a domain-language-source tree, DataFrame operations only."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from .common import written

LEVELS = ("domain", "language", "source")
SEED = 17
#: Hex digits of the shuffle key that make a bucket: 4,096 buckets a leaf and epoch.
DIGITS = 3
#: A text's tokens: its words, and one for the end.
WORDS = r"[^\x20\x09-\x0D]+"


def token_count(text: Column) -> Column:
    return (F.coalesce(F.regexp_count(text, F.lit(WORDS)), F.lit(0)) + 1).cast("long")


def weight_of(name: Column, weights: Mapping[str, int], other: int = 1) -> Column:
    """A whole-number weight by name; names not listed get `other`."""
    out = F.lit(other)
    for key, value in weights.items():
        out = F.when(name == key, F.lit(value)).otherwise(out)
    return out.cast("long")


def share(nodes: DataFrame, parent: list[str], name: str) -> DataFrame:
    """Split each parent's `budget` among its children by weight, up to each child's `capacity`.

    Children are ordered by capacity a unit of weight; those that fall short give what they cannot
    use to their siblings, and only what all siblings together cannot use is left to the level above.
    Whole tokens are granted: floor of the share. Adds `grant`."""
    order = W.partitionBy(*parent).orderBy(F.col("capacity") / F.col("weight"), F.col(name))
    before = F.coalesce(F.sum("capacity").over(order.rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    rest = F.sum("weight").over(order.rowsBetween(W.currentRow, W.unboundedFollowing))
    out = nodes.withColumn("level", F.greatest(F.lit(0), F.col("budget") - before) / rest)
    # The first child that is not short fixes the rate for itself and all after it.
    short = F.col("capacity") <= F.col("level") * F.col("weight")
    out = out.withColumn("short", short)
    rate = F.min(F.when(~F.col("short"), F.struct(F.col("capacity") / F.col("weight"), F.col(name), F.col("level").alias("rate")))).over(W.partitionBy(*parent))
    return out.withColumn("grant", F.when(F.col("short"), F.col("capacity")).otherwise(F.floor(rate["rate"] * F.col("weight"))).cast("long")).drop("level", "short")


def leaf_budgets(leaves: DataFrame, budget: int | Column, weights: Mapping[str, Mapping[str, int]], max_epochs: int) -> DataFrame:
    """leaves: (domain, language, source, tokens). Adds quota, full_epochs and prefix_tokens.

    Budgets go down the tree level by level; a node's capacity is the tokens below it times max_epochs."""
    tree = leaves.withColumn("capacity", F.col("tokens") * max_epochs)
    path: list[str] = []
    above = None
    for name in LEVELS:
        path.append(name)
        nodes = tree.groupBy(*path).agg(F.sum("capacity").alias("capacity")).withColumn("weight", weight_of(F.col(name), weights.get(name, {})))
        if above is None:
            nodes = nodes.withColumn("budget", budget if isinstance(budget, Column) else F.lit(budget).cast("long")).withColumn("root", F.lit(0))
            nodes = share(nodes, ["root"], name).drop("root")
        else:
            nodes = share(nodes.join(above, path[:-1]), path[:-1], name)
        above = nodes.select(*path, F.col("grant").alias("budget"))
    out = leaves.join(above.withColumnRenamed("budget", "quota"), list(LEVELS))
    full = F.floor(F.col("quota") / F.col("tokens")).cast("long")
    return out.select(*LEVELS, "tokens", "quota", full.alias("full_epochs"), (F.col("quota") - full * F.col("tokens")).alias("prefix_tokens"))


def epoch_key(seed: int, epoch: Column, doc_id: Column) -> Column:
    return F.md5(F.concat_ws("|", F.lit(str(seed)), epoch.cast("string"), F.coalesce(doc_id.cast("string"), F.lit(""))).cast("binary"))


def mix_sources(docs: DataFrame, fraction: float | None = None, budget: int | None = None, weights: Mapping[str, Mapping[str, int]] | None = None, max_epochs: int = 1, seed: int = SEED, domain: Column | None = None, text: str = "text", doc_id: str = "doc_id", keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, domain, language, source, n_tokens, quota, full_epochs, taken_tokens, and the columns in keep, for every row.

    The budget is `budget` tokens, or `fraction` of all tokens. It is shared down the tree of
    domain, language and source by the target weights. A leaf takes its quota from seeded
    epochs: full_epochs times all its documents, then a token-prefix of the next epoch, whose order is the md5
    of seed, epoch and doc_id. taken_tokens is what a row contributes; the one document that
    crosses the prefix's end contributes the part before it.

    The prefix is found in two steps, so that no leaf is sorted in one task: token sums of
    4,096 hash buckets a leaf, then the order inside the one bucket that holds the end.

    Null language and source are named 'none'; null texts have the end token alone. Repeated
    rows are separate documents that tie in order, which is settled by their length. An empty table gives no
    rows. Extra columns are ignored."""
    weights = weights or {}
    where = F.coalesce(domain, F.lit("none")) if domain is not None else F.lit("all")
    rows = docs.select(
        F.col(doc_id).cast("long").alias("doc_id"), where.alias("domain"), F.coalesce("lang", F.lit("none")).alias("language"),
        F.coalesce("source", F.lit("none")).alias("source"), token_count(F.col(text)).alias("n_tokens"), *keep,
    )
    rows = written(rows, "mix-rows")
    leaves = rows.groupBy(*LEVELS).agg(F.sum("n_tokens").alias("tokens"))
    if budget is None:
        total = rows.agg(F.coalesce(F.sum("n_tokens"), F.lit(0))).head()[0]
        budget = int(total * (1.0 if fraction is None else fraction))
    plan = written(leaf_budgets(leaves, budget, weights, max_epochs), "mix-plan")
    keyed = rows.join(plan.select(*LEVELS, "quota", "full_epochs", "prefix_tokens"), list(LEVELS))
    keyed = keyed.withColumn("key", epoch_key(seed, F.col("full_epochs"), F.col("doc_id"))).withColumn("bucket", F.substring("key", 1, DIGITS))
    sums = keyed.groupBy(*LEVELS, "bucket").agg(F.sum("n_tokens").alias("held"))
    run = W.partitionBy(*LEVELS).orderBy("bucket").rowsBetween(W.unboundedPreceding, -1)
    sums = written(sums.select(*LEVELS, "bucket", F.coalesce(F.sum("held").over(run), F.lit(0)).alias("before"), "held"), "mix-buckets")
    spot = keyed.join(sums, [*LEVELS, "bucket"])
    ends = (F.col("before") < F.col("prefix_tokens")) & (F.col("before") + F.col("held") > F.col("prefix_tokens"))
    inner = W.partitionBy(*LEVELS, "bucket").orderBy("key", "doc_id", "n_tokens").rowsBetween(W.unboundedPreceding, -1)
    edge = spot.where(ends).withColumn("ahead", F.col("before") + F.coalesce(F.sum("n_tokens").over(inner), F.lit(0)))
    edge = edge.withColumn("part", F.greatest(F.lit(0), F.least("n_tokens", F.col("prefix_tokens") - F.col("ahead"))))
    rest = spot.where(~ends).withColumn("part", F.when(F.col("before") + F.col("held") <= F.col("prefix_tokens"), F.col("n_tokens")).otherwise(F.lit(0)))
    cols = ["doc_id", *LEVELS, "n_tokens", "quota", "full_epochs", (F.col("full_epochs") * F.col("n_tokens") + F.col("part")).cast("long").alias("taken_tokens"), *keep]
    return edge.select(*cols).unionByName(rest.select(*cols))
