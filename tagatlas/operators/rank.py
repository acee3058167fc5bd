"""Scores, learned weights, and the top events of a cell by three sorted lists with an early stop."""

from __future__ import annotations

from typing import NamedTuple

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

FACTORS = ("pop", "burst", "local")
PRESETS = {
    "equal": (1.0, 1.0, 1.0), "popularity": (1.0, 0.0, 0.0), "burst": (0.0, 1.0, 0.0), "local": (0.0, 0.0, 1.0), "burst_local": (0.0, 1.0, 1.0),
}


def score(weights: tuple[float, float, float]) -> Column:
    """The linear score of the three factors; null factors count as 0."""
    terms = [F.lit(float(w)) * F.coalesce(F.col(c), F.lit(0.0)) for w, c in zip(weights, FACTORS, strict=True)]
    return terms[0] + terms[1] + terms[2]


def full_topk(factors: DataFrame, weights: tuple[float, float, float], k: int, cell: list[str] = (), key: str = "event_id") -> DataFrame:
    """``cell, rank, key, score`` of the ``k`` best by sorting all; ties by key."""
    scored = factors.withColumn("score", score(weights))
    if not cell:
        best = scored.orderBy(F.desc("score"), key).limit(k)
        return best.select(F.row_number().over(Window.orderBy(F.desc("score"), key)).alias("rank"), key, "score")
    place = F.row_number().over(Window.partitionBy(*cell).orderBy(F.desc("score"), key))
    return scored.withColumn("rank", place).where(F.col("rank") <= k).select(*cell, "rank", key, "score")


def sorted_lists(factors: DataFrame, cell: list[str] = (), key: str = "event_id", weights: tuple[float, float, float] = (1.0, 1.0, 1.0)) -> DataFrame:
    """``cell, factor, rank, key, value``: each factor's list, from the best; from the least value where its weight is negative.

    Factors of weight 0 have no list.
    """
    out = None
    for name, w in zip(FACTORS, weights, strict=True):
        if w:
            value = F.coalesce(F.col(name), F.lit(0.0))
            order = [F.desc("value") if w > 0 else F.asc("value"), F.col(key)]
            part = factors.select(*cell, F.lit(name).alias("factor"), key, value.alias("value"))
            part = part.withColumn("rank", F.row_number().over(Window.partitionBy(*cell, "factor").orderBy(*order)))
            out = part if out is None else out.union(part)
    if out is None:
        raise ValueError("some weight must differ from 0")
    return out.select(*cell, "factor", "rank", key, "value")


class TopK(NamedTuple):
    rows: list[tuple[str, float]]
    depth: int
    sorted_accesses: int
    random_accesses: int
    stopped_early: bool


def threshold_topk(lists: DataFrame, factors: DataFrame, weights: tuple[float, float, float], k: int, block: int = 64, key: str = "event_id", stop: str = "gt") -> TopK:
    """The ``k`` best of one cell, reading prefixes of the lists that double until no unseen event can enter.

    Only prefixes reach the driver; with lists stored in order of rank the filter on ``rank`` skips the
    rest. With ``stop="gt"`` the answer is that of sorting all, ties by key; ``"ge"`` stops earlier and may
    differ in ties.
    """
    if k < 1:
        raise ValueError("k must be 1 or more")
    used = [(c, w) for c, w in zip(FACTORS, weights, strict=True) if w]
    n = factors.count()
    upto, depth, scores = 0, 0, {}
    while depth < n:
        lo, upto = upto, min(n, max(block, upto * 2))
        part = lists.where((F.col("rank") > lo) & (F.col("rank") <= upto))
        rows = part.select("rank", "factor", key, "value").collect()
        fresh = {r[key] for r in rows} - scores.keys()
        if fresh:
            ids = factors.sparkSession.createDataFrame([(x,) for x in sorted(fresh)], f"{key} string")
            got = factors.join(F.broadcast(ids), key, "left_semi").select(key, score(weights).alias("score")).collect()
            held = {r[key]: r["score"] for r in got}
        by_rank: dict[int, list] = {}
        for r in rows:
            by_rank.setdefault(r["rank"], []).append(r)
        for d in range(lo + 1, upto + 1):
            for r in by_rank[d]:
                scores.setdefault(r[key], held.get(r[key]))
            depth = d
            bound = sum(w * next(r["value"] for r in by_rank[d] if r["factor"] == c) for c, w in used)
            best = sorted(scores.values(), reverse=True)[:k]
            if len(best) == k and (best[-1] > bound or (stop == "ge" and best[-1] >= bound)):
                break
        else:
            continue
        break
    answer = sorted(scores.items(), key=lambda x: (-x[1], x[0]))[:k]
    return TopK(answer, depth, depth * len(used), len(scores) * (len(used) - 1), depth < n)


def _walked(factors: DataFrame, grid: list[tuple[float, float, float]], cell: list[str], key: str) -> DataFrame:
    """``cell, w_id, weights, key, score, seen, due, n``: where the walk under each triple of weights meets an event.

    ``seen`` is the depth at which a list first shows the event, ``due`` the depth from which it is seen and
    its score is over the bound; the bound never rises, so an event that is due stays so, and the walk stops
    at the k-th least ``due``. ``n`` is the lists' length. Everything is dealt by cell and weights once and
    sorted there; a list under a weight of 0 isn't walked, one under a negative weight is walked from its
    least value.
    """
    part = [*cell, "w_id"]
    options = F.array(*(F.struct(F.lit(n).alias("w_id"), F.array(*(F.lit(float(x)) for x in w)).alias("w")) for n, w in enumerate(grid)))
    rows = factors.select(*cell, key, *(F.coalesce(c, F.lit(0.0)).alias(c) for c in FACTORS), F.explode(options).alias("o")).select(*cell, key, *FACTORS, "o.w_id", F.col("o.w").alias("weights"))
    gains = [F.get("weights", i) * F.col(c) for i, c in enumerate(FACTORS)]
    rows = rows.withColumn("score", gains[0] + gains[1] + gains[2])
    ranks = [F.when(F.get("weights", i) != 0, F.row_number().over(Window.partitionBy(*part).orderBy(F.desc(g), key))) for i, g in enumerate(gains)]
    rows = rows.select(*part, "weights", key, "score", *(r.alias(f"at{i}") for i, r in enumerate(ranks)), *(g.alias(f"gain{i}") for i, g in enumerate(gains)))
    spots = [F.struct(F.lit(0).alias("kind"), F.col(f"at{i}").alias("depth"), F.lit(None).cast("string").alias("who"), F.lit(i).alias("of"), F.col(f"gain{i}").alias("v")) for i in range(3)]
    spots.append(F.struct(F.lit(1).alias("kind"), F.least("at0", "at1", "at2").alias("depth"), F.col(key).cast("string").alias("who"), F.lit(3).alias("of"), F.col("score").alias("v")))
    each = rows.select(*part, "weights", F.explode(F.array(*spots)).alias("x")).select(*part, "weights", "x.*").where("depth is not null")
    # one row for the bound at each depth, one for each event
    sums = [F.coalesce(F.sum(F.when(F.col("of") == i, F.col("v"))), F.lit(0.0)) for i in range(3)]
    each = each.groupBy(*part, "weights", "kind", "depth", "who").agg(F.when(F.col("kind") == 0, sums[0] + sums[1] + sums[2]).otherwise(F.max("v")).alias("v"))
    over = F.sum(1 - F.col("kind")).over(Window.partitionBy(*part).orderBy(F.desc("v"), "kind", "depth", "who").rowsBetween(Window.unboundedPreceding, 0))
    n = F.sum(F.col("kind")).over(Window.partitionBy(*part))
    met = each.withColumn("due", F.greatest("depth", over + 1)).withColumn("n", n).where("kind = 1")
    return met.select(*part, "weights", F.col("who").alias(key), F.col("v").alias("score"), F.col("depth").alias("seen"), "due", "n")


def _stops(walked: DataFrame, ks: list[int], part: list[str]) -> DataFrame:
    place = F.row_number().over(Window.partitionBy(*part).orderBy("due"))
    picks = [F.least(F.coalesce(F.max(F.when(F.col("_p") == k, F.col("due"))), F.max("n")), F.max("n")).alias(f"_k{k}") for k in ks]
    depths = walked.withColumn("_p", place).groupBy(*part).agg(*picks)
    return depths.select(*part, F.explode(F.array(*(F.struct(F.lit(k).alias("k"), F.col(f"_k{k}").alias("depth")) for k in ks))).alias("s")).select(*part, "s.k", "s.depth")


def topk_grid(factors: DataFrame, grid: list[tuple[float, float, float]], ks: list[int], cell: list[str] = (), key: str = "event_id") -> DataFrame:
    """``cell, weights, k, n, depth, sorted_accesses, random_accesses, stopped_early`` of the early-stopping walk under many weights and for many k, in one plan."""
    if not all(any(w) for w in grid) or min(ks) < 1:
        raise ValueError("some weight must differ from 0, and k must be 1 or more")
    part = [*cell, "w_id"]
    walked = _walked(factors, grid, cell, key)
    counted = walked.join(_stops(walked, ks, part), part).groupBy(*part, "weights", "k", "n", "depth").agg(F.sum((F.col("seen") <= F.col("depth")).cast("long")).alias("events"))
    used = F.size(F.filter("weights", lambda w: w != 0))
    return counted.select(*cell, "weights", "k", F.col("n").cast("long").alias("n"), F.col("depth").cast("long").alias("depth"), (F.col("depth") * used).cast("long").alias("sorted_accesses"), (F.col("events") * (used - 1)).cast("long").alias("random_accesses"), (F.col("depth") < F.col("n")).alias("stopped_early"))


def topk_accesses(factors: DataFrame, weights: tuple[float, float, float], k: int, cell: list[str] = (), key: str = "event_id") -> DataFrame:
    """``cell, n, depth, sorted_accesses, random_accesses, stopped_early`` of the early-stopping walk, for many cells in one plan.

    A single large cell is better served by :func:`threshold_topk`, which reads prefixes of stored lists.
    """
    return topk_grid(factors, [weights], [k], cell, key).drop("weights", "k")


def threshold_topk_sql(factors: DataFrame, weights: tuple[float, float, float], k: int, cell: list[str] = (), key: str = "event_id") -> DataFrame:
    """``cell, rank, key, score``: the ``k`` best among the events that the walk sees, for many cells at once."""
    part = [*cell, "w_id"]
    walked = _walked(factors, [weights], cell, key)
    seen = walked.join(_stops(walked, [k], part), part).where("seen <= depth")
    place = F.row_number().over(Window.partitionBy(*part).orderBy(F.desc("score"), key))
    return seen.withColumn("rank", place).where(F.col("rank") <= k).select(*cell, "rank", key, "score")


def learn_weights(labelled: DataFrame, label: str = "label", standardise: bool = False, negative_ratio: float | None = None) -> tuple[tuple[float, float, float], float]:
    """Factor weights and intercept by logistic regression over rows of factors and a 0/1 label; nulls count as 0.

    All rows of label 0 are negatives, or about ``negative_ratio`` for each positive one, picked by hash.
    """
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.feature import VectorAssembler

    rows = labelled.select(*(F.coalesce(F.col(c), F.lit(0.0)).alias(c) for c in FACTORS), F.col(label).cast("double").alias("label"))
    if negative_ratio is not None:
        n = rows.agg(F.sum("label").alias("up"), F.count("*").alias("n")).first()
        share = negative_ratio * (n.up or 0) / max(1, n.n - (n.up or 0))
        rows = rows.where((F.col("label") == 1) | (F.pmod(F.xxhash64(*FACTORS), F.lit(1 << 20)) < share * (1 << 20)))
    vectors = VectorAssembler(inputCols=list(FACTORS), outputCol="features").transform(rows)
    model = LogisticRegression(standardization=standardise, maxIter=200, tol=1e-9).fit(vectors)
    return tuple(float(x) for x in model.coefficients), float(model.intercept)


def refresh(ranked: DataFrame, changed: DataFrame, factors: DataFrame, weights: tuple[float, float, float], k: int, cell: list[str], key: str = "event_id") -> DataFrame:
    """``ranked`` with the cells in ``changed`` ranked anew from ``factors``; the others stay as they are."""
    touched = changed.select(*cell).distinct()
    anew = full_topk(factors.join(touched, cell, "left_semi"), weights, k, cell, key)
    return ranked.join(touched, cell, "left_anti").select(*anew.columns).union(anew)
