"""Accuracy of clusterings and rankings: mutual information, Rand index, average precision, votes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def contingency(pred: DataFrame, gold: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """``by, found, gold, n`` over the items of both tables (``item, cluster``); ``pred`` may hold several clusterings, told apart by ``by``."""
    met = pred.select(*by, "item", F.col("cluster").alias("found")).join(gold.select("item", F.col("cluster").alias("gold")), "item")
    return met.groupBy(*by, "found", "gold").agg(F.count("*").alias("n"))


def _marginals(table: DataFrame, by: tuple[str, ...]) -> tuple[DataFrame, DataFrame, DataFrame]:
    f = table.groupBy(*by, "found").agg(F.sum("n").alias("nf"))
    g = table.groupBy(*by, "gold").agg(F.sum("n").alias("ng"))
    return f, g, table.groupBy(*by).agg(F.sum("n").alias("total"))


def _beside(a: DataFrame, b: DataFrame, by: tuple[str, ...]) -> DataFrame:
    return a.join(F.broadcast(b), list(by) if by else F.lit(True))


def nmi(pred: DataFrame, gold: DataFrame, norm: str = "sqrt", by: tuple[str, ...] = ()) -> DataFrame:
    """One row, ``nmi``: mutual information over the root of both entropies (or their mean, least, greatest, or joint entropy).

    If one clustering is a single cluster the value is 0, if both are it is 1. A row for each value of ``by``.
    """
    table = contingency(pred, gold, by)
    f, g, t = _marginals(table, by)
    entropy = lambda df, n, name: _beside(df, t, by).groupBy(*by).agg(F.sum(-F.col(n) / F.col("total") * F.log(F.col(n) / F.col("total"))).alias(name))
    cells = _beside(table.join(f, [*by, "found"]).join(g, [*by, "gold"]), t, by)
    share = F.col("n") / F.col("total")
    info = cells.groupBy(*by).agg(F.sum(share * F.log(F.col("n") * F.col("total") / (F.col("nf") * F.col("ng")))).alias("i"), F.sum(-share * F.log(share)).alias("hj"))
    row = _beside(_beside(info, entropy(f, "nf", "hf"), by), entropy(g, "ng", "hg"), by)
    scale = {"sqrt": F.sqrt(F.col("hf") * F.col("hg")), "arith": (F.col("hf") + F.col("hg")) / 2, "min": F.least("hf", "hg"), "max": F.greatest("hf", "hg"), "joint": F.col("hj")}
    if norm not in scale:
        raise ValueError(f"norm must be one of {', '.join(scale)}")
    value = F.when((F.col("hf") < 1e-12) & (F.col("hg") < 1e-12), 1.0).when((F.col("hf") < 1e-12) | (F.col("hg") < 1e-12), 0.0).otherwise(F.col("i") / scale[norm])
    return row.select(*by, value.alias("nmi"))


def rand_index(pred: DataFrame, gold: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """One row, ``agreeing, pairs, rand_index``, from counts of clusters without forming pairs. A row for each value of ``by``."""
    table = contingency(pred, gold, by)
    f, g, t = _marginals(table, by)
    two = lambda n: F.col(n) * (F.col(n) - 1) / 2
    a = table.groupBy(*by).agg(F.coalesce(F.sum(two("n")), F.lit(0.0)).alias("a"))
    p = f.groupBy(*by).agg(F.coalesce(F.sum(two("nf")), F.lit(0.0)).alias("p"))
    q = g.groupBy(*by).agg(F.coalesce(F.sum(two("ng")), F.lit(0.0)).alias("q"))
    row = _beside(_beside(_beside(a, p, by), q, by), t, by)
    agree = two("total") + 2 * F.col("a") - F.col("p") - F.col("q")
    return row.select(*by, agree.cast("long").alias("agreeing"), two("total").cast("long").alias("pairs"), F.try_divide(agree, two("total")).alias("rand_index"))


def hits(ranked: DataFrame, gold: DataFrame, query: list[str]) -> DataFrame:
    """``query, rank, item, hit`` of ranked lists against relevant items."""
    good = gold.select(*query, "item").distinct().withColumn("_good", F.lit(True))
    return ranked.join(good, [*query, "item"], "left").select(*query, "rank", "item", F.coalesce("_good", F.lit(False)).alias("hit"))


def precision_at(ranked: DataFrame, gold: DataFrame, query: list[str]) -> DataFrame:
    """``query, rank, item, hit, precision``: the share of relevant items among the first ``rank``."""
    w = Window.partitionBy(*query).orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)
    met = hits(ranked, gold, query)
    return met.withColumn("precision", F.sum(F.col("hit").cast("int")).over(w) / F.count("*").over(w))


def average_precision(ranked: DataFrame, gold: DataFrame, query: list[str], positives: int = 10) -> DataFrame:
    """``query, ap``: precisions at the hits, summed, over ``positives``; a query without hits has 0."""
    got = precision_at(ranked, gold, query).groupBy(*query).agg((F.sum(F.when(F.col("hit"), F.col("precision")).otherwise(0.0)) / positives).alias("ap"))
    return gold.select(*query).distinct().join(got, query, "left").select(*query, F.coalesce("ap", F.lit(0.0)).alias("ap"))


def mean_average_precision(ranked: DataFrame, gold: DataFrame, query: list[str], positives: int = 10) -> DataFrame:
    return average_precision(ranked, gold, query, positives).agg(F.avg("ap").alias("map"))


def pool(rankings: list[DataFrame], query: list[str], depth: int = 50) -> DataFrame:
    """``query, item``: the union of several methods' best."""
    out = None
    for r in rankings:
        part = r.where(F.col("rank") <= depth).select(*query, "item")
        out = part if out is None else out.unionByName(part)
    return out.distinct()


def same_events(a: DataFrame, b: DataFrame, least: float = 0.5) -> DataFrame:
    """``a, b, jaccard`` of events of two methods (``event, tag``) whose members overlap by ``least`` or more."""
    na, nb = (x.groupBy("event").agg(F.count("*").alias("n")) for x in (a, b))
    both = a.select(F.col("event").alias("a"), "tag").join(b.select(F.col("event").alias("b"), "tag"), "tag").groupBy("a", "b").agg(F.count("*").alias("i"))
    met = both.join(na.select(F.col("event").alias("a"), F.col("n").alias("na")), "a").join(nb.select(F.col("event").alias("b"), F.col("n").alias("nb")), "b")
    return met.withColumn("jaccard", F.col("i") / (F.col("na") + F.col("nb") - F.col("i"))).where(F.col("jaccard") >= least).select("a", "b", "jaccard")


def majority_vote(votes: DataFrame, query: list[str], n: int = 10, rule: str = "votes") -> DataFrame:
    """``query, rank, item, votes, mean_rank``: the ``n`` items that most voters rank among their first ``n``.

    Ties go to the better mean rank, then to the item. With ``rule="borda"`` votes are weighted by place.
    """
    inside = votes.where(F.col("rank") <= n)
    counted = inside.groupBy(*query, "item").agg(F.count_distinct("voter").alias("votes"), F.avg("rank").alias("mean_rank"), F.sum(n + 1 - F.col("rank")).alias("points"))
    first = F.desc("points") if rule == "borda" else F.desc("votes")
    place = F.row_number().over(Window.partitionBy(*query).orderBy(first, "mean_rank", "item"))
    return counted.withColumn("rank", place).where(F.col("rank") <= n).select(*query, "rank", "item", "votes", "mean_rank")


def simulated_votes(relevance: DataFrame, query: list[str], voters: int = 10) -> DataFrame:
    """``query, voter, item, rank``: raters who order items by relevance, each with a jitter of its own.

    ``relevance`` has ``query, item, item_no, relevance``; the jitter is ((voter * 31 + item_no * 17) mod 7) / 10.
    """
    each = relevance.join(relevance.sparkSession.range(voters).select(F.col("id").alias("voter")), F.lit(True))
    jitter: Column = ((F.col("voter") * 31 + F.col("item_no") * 17) % 7) / 10.0
    rank = F.row_number().over(Window.partitionBy(*query, "voter").orderBy(F.desc(F.col("relevance") + jitter), "item"))
    return each.select(*query, "voter", "item", rank.alias("rank"))
