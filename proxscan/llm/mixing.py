"""A training mix with target weights: budgets down a domain-language-source tree, then token prefixes.

Each node's budget is divided among its children by weight. A child that can't use its part (all
its documents, EPOCHS times) leaves the rest to its siblings, so a shortage is made up among sources of one
language first, then among the languages of the domain, then among domains. Every leaf then
takes whole epochs and, of one more epoch in its own seeded order, the longest prefix that fits.

Budgets are exact integers; a prefix is found by sums over the 65,536 buckets of the order's key,
and rows are selected where they are, by comparing their key with their leaf's cut.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .storage import written

SEED, EPOCHS = "mix-1", 2
#: Weights of domains and languages (others weigh OTHER); sources of one language weigh the same.
DOMAINS = {"domain0": 40, "domain1": 30, "domain2": 20, "domain3": 10}
LANGUAGES = {"en": 50, "de": 20, "fr": 20, "es": 10}
OTHER = 5
#: A table of leaves is broadcast up to so many rows.
BROADCAST_LEAVES = 100_000
_TREE = ["domain", "language", "origin"]


def default_domain() -> Column:
    """A stand-in for a domain, which the tables lack: one of four, by the first digit of md5(source)."""
    return F.expr("concat('domain', (instr('0123456789abcdef', substring(md5(coalesce(source, '')), 1, 1)) - 1) div 4)")


def _weight(name: str, weights: dict[str, int]) -> Column:
    w = F.lit(OTHER)
    for key, value in weights.items():
        w = F.when(F.col(name) == key, value).otherwise(w)
    return w.cast("decimal(38,0)")


def _whole(name: str) -> Column:
    return F.col(name).cast("decimal(38,0)")


def divided(children: DataFrame, parent: list[str], child: str) -> DataFrame:
    """``children`` (parent columns, child, weight, capacity, total: the parent's budget) with each child's budget.

    Those that reach their capacity are the first in order of capacity / weight; the rest of the
    total goes to the others by weight, rounded down (fewer tokens than siblings are lost).
    """
    by = Window.partitionBy(*parent) if parent else Window.partitionBy(F.lit(0))
    order = by.orderBy((F.col("capacity").cast("double") / F.col("weight").cast("double")), child)
    upto, after = order.rowsBetween(Window.unboundedPreceding, -1), order.rowsBetween(Window.currentRow, Window.unboundedFollowing)
    c = children.withColumn("_used", F.coalesce(F.sum("capacity").over(upto), F.lit(0)).cast("decimal(38,0)")).withColumn("_open", F.sum("weight").over(after).cast("decimal(38,0)"))
    c = c.withColumn("_full", F.col("capacity").cast("decimal(24,0)") * F.col("_open").cast("decimal(14,0)") <= (F.col("total") - F.col("_used")).cast("decimal(24,0)") * F.col("weight").cast("decimal(14,0)"))
    spare = F.col("total") - F.coalesce(F.sum(F.when(F.col("_full"), F.col("capacity"))).over(by), F.lit(0)).cast("decimal(38,0)")
    open_weight = F.sum(F.when(~F.col("_full"), F.col("weight"))).over(by).cast("decimal(38,0)")
    c = c.withColumn("_spare", spare.cast("decimal(24,0)")).withColumn("_share", open_weight.cast("decimal(14,0)"))
    part = F.expr("cast((_spare * cast(weight as decimal(14,0))) div greatest(_share, 1) as decimal(38,0))")
    budget = F.when(F.col("_full"), F.col("capacity")).otherwise(F.coalesce(part, F.lit(0)))
    return c.withColumn("budget", budget.cast("decimal(38,0)")).drop("_used", "_open", "_full", "_spare", "_share")


def leaf_budgets(leaves: DataFrame, budget: int | None, epochs: int) -> DataFrame:
    """``leaves`` (domain, language, origin, tokens) with each leaf's budget; ``budget`` None: all tokens there are."""
    usable = leaves.where("tokens > 0").withColumn("capacity", (_whole("tokens") * epochs).cast("decimal(38,0)"))
    all_of = F.sum("capacity").cast("decimal(38,0)").alias("capacity")
    domains = usable.groupBy("domain").agg(all_of, F.sum("tokens").alias("tokens")).withColumn("weight", _weight("domain", DOMAINS))
    whole = F.sum("tokens").over(Window.partitionBy(F.lit(0))) if budget is None else F.lit(budget)
    domains = divided(domains.withColumn("total", whole.cast("decimal(38,0)")), [], "domain").select("domain", F.col("budget").alias("total"))
    languages = usable.groupBy("domain", "language").agg(all_of).withColumn("weight", _weight("language", LANGUAGES))
    languages = divided(languages.join(domains, "domain"), ["domain"], "language").select("domain", "language", F.col("budget").alias("total"))
    origins = usable.withColumn("weight", F.lit(1).cast("decimal(38,0)")).join(languages, ["domain", "language"])
    return divided(origins, ["domain", "language"], "origin").select(*_TREE, F.col("tokens").cast("bigint").alias("leaf_tokens"), F.col("budget").cast("bigint").alias("budget"))


def mixed(docs: DataFrame, budget: int | None = None, epochs: int = EPOCHS, seed: str = SEED, domain: Column | None = None) -> DataFrame:
    """The rows of the mix, with all columns of ``docs`` and _domain, _tokens, _budget (of the leaf), _epoch.

    ``docs`` has doc_id, text, lang and source. A row's tokens are the pieces between blanks (null and
    empty texts: 0). Null languages and sources are leaves named ''. Rows are ordered by md5 of seed, epoch
    and doc_id, then doc_id; rows with the same doc_id count together. An empty table, or one without
    tokens, gives no rows.
    """
    tokens = F.expr("if(coalesce(text, '') = '', 0L, cast(length(text) - length(replace(text, ' ', '')) + 1 as bigint))")
    tree = [(default_domain() if domain is None else domain).alias("domain"), F.coalesce("lang", F.lit("")).alias("language"), F.coalesce("source", F.lit("")).alias("origin")]
    slim = docs.select("doc_id", *tree, tokens.alias("tokens"))
    leaves = slim.groupBy(*_TREE).agg(F.sum("tokens").alias("tokens"))
    plan = leaf_budgets(leaves, budget, epochs).select(
        *_TREE, "budget", F.expr("budget div leaf_tokens").alias("whole"), F.expr("budget % leaf_tokens").alias("rest")
    )
    key = F.md5(F.concat_ws(":", F.lit(seed), F.col("whole").cast("string"), F.coalesce(F.col("doc_id").cast("string"), F.lit(""))).cast("binary"))
    plan = written(plan, "mixing-plan")
    few = plan.count() <= BROADCAST_LEAVES
    if few:
        plan = F.broadcast(plan)
    keyed = slim.join(plan, _TREE).select(*_TREE, "rest", "doc_id", "tokens", key.alias("key")).withColumn("bucket", F.substring("key", 1, 4))
    sums = keyed.groupBy(*_TREE, "rest", "bucket").agg(F.sum("tokens").alias("n"))
    upto = Window.partitionBy(*_TREE).orderBy("bucket").rowsBetween(Window.unboundedPreceding, 0)
    # the bucket in which a leaf's prefix ends
    cut = sums.withColumn("upto", F.sum("n").over(upto)).where("upto > rest").groupBy(*_TREE).agg(
        F.min(F.struct("bucket", (F.col("upto") - F.col("n")).alias("before"))).alias("at")
    ).select(*_TREE, F.col("at.bucket").alias("bucket"), F.col("at.before").alias("before"))
    # a line a leaf, like the plan
    inside = keyed.join(F.broadcast(cut) if few else cut, [*_TREE, "bucket"]).groupBy(*_TREE, "rest", "before", "key", "doc_id").agg(F.sum("tokens").alias("n"))
    row = Window.partitionBy(*_TREE).orderBy("key", "doc_id").rowsBetween(Window.unboundedPreceding, 0)
    over = inside.withColumn("upto", F.col("before") + F.sum("n").over(row)).where("upto > rest").groupBy(*_TREE).agg(F.min(F.struct("key", "doc_id")).alias("first_out"))
    cuts = plan.join(over, _TREE, "left").select(*_TREE, "budget", "whole", "first_out")
    if few:
        cuts = F.broadcast(cuts)
    names = {c: f"_{c}" for c in ("budget", "whole", "first_out")}
    marked = docs.withColumns({f"_{t}": c for t, c in zip(_TREE, tree)} | {"_tokens": tokens})
    marked = marked.join(cuts.select(*[F.col(t).alias(f"_{t}") for t in _TREE], *[F.col(c).alias(n) for c, n in names.items()]), [f"_{t}" for t in _TREE])
    own = F.md5(F.concat_ws(":", F.lit(seed), F.col("_whole").cast("string"), F.coalesce(F.col("doc_id").cast("string"), F.lit(""))).cast("binary"))
    last = F.when(F.col("_first_out").isNotNull() & (F.struct(own.alias("key"), F.col("doc_id").alias("doc_id")) < F.col("_first_out")), F.col("_whole") + 1).otherwise(F.col("_whole"))
    chosen = marked.withColumn("_epochs", last.cast("int")).where("_epochs > 0").withColumn("_epoch", F.explode(F.expr("sequence(0, _epochs - 1)")))
    return chosen.select(*docs.columns, "_domain", "_tokens", "_budget", "_epoch")
