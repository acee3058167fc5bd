"""Ranking factors: popularity, burstiness in time and localness in space.

Inputs are mentions, ``region, frame_id, msg_id, tag``, and totals, ``region, frame_id, total``, which
count all messages, those without tags too.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def mentions(msgs: DataFrame, region: str | Column = "region", frame: Column | None = None) -> DataFrame:
    region = F.col(region) if isinstance(region, str) else region
    return msgs.select(region.alias("region"), frame.alias("frame_id"), "msg_id", F.explode(F.array_distinct("tags")).alias("tag"))


def totals(msgs: DataFrame, region: str | Column = "region", frame: Column | None = None) -> DataFrame:
    region = F.col(region) if isinstance(region, str) else region
    return msgs.groupBy(region.alias("region"), frame.alias("frame_id")).agg(F.count("*").alias("total"))


def popularity(mentioned: DataFrame, total: DataFrame, owner: str = "tag", freq: str = "messages") -> DataFrame:
    """``region, frame_id, owner, freq, total, pop``: the share of the cell's messages that hold the tag.

    ``owner`` may be an event; then a message that holds several of its tags counts once, or once for each
    tag with ``freq="sum"``.
    """
    counted = F.count("msg_id") if freq == "sum" else F.count_distinct("msg_id")
    return shares(mentioned.groupBy("region", "frame_id", owner).agg(counted.alias("freq")), total)


def shares(freq: DataFrame, total: DataFrame) -> DataFrame:
    """``freq`` of ``region, frame_id, owner`` with the cell's ``total`` and ``pop``, the share of it."""
    return freq.join(total, ["region", "frame_id"]).withColumn("pop", F.try_divide(F.col("freq").cast("double"), F.col("total")))


def dense(pop: DataFrame, total: DataFrame, owner: str = "tag") -> DataFrame:
    """``pop`` with a row of zeros for each owner in each cell where it wasn't seen.

    Owners should have passed the gate before: the grid has owners times cells rows.
    """
    grid = pop.select(owner).distinct().join(total, F.lit(True))
    seen = pop.select("region", "frame_id", owner, "freq", "pop")
    return grid.join(seen, ["region", "frame_id", owner], "left").select("region", "frame_id", owner, F.coalesce("freq", F.lit(0)).alias("freq"), "total", F.coalesce("pop", F.lit(0.0)).alias("pop"))


def _score(value: Column, mean: Column, deviation: Column, floor: Column | None) -> Column:
    """Deviations above the mean. With none, 0 at the mean, else in units of ``floor``, or null without it."""
    flat = F.when(value == mean, 0.0).otherwise((value - mean) / floor) if floor is not None else F.lit(None).cast("double")
    return F.when(deviation > 1e-12, (value - mean) / deviation).when(deviation.isNotNull(), flat)


def burstiness(grid: DataFrame, k: int = 7, min_history: int | None = None, ddof: int = 0, owner: str = "tag", sd_floor: str | None = "1/N") -> DataFrame:
    """``grid`` with ``burst``: popularity against the ``k`` frames before, region by region.

    Fewer than ``min_history`` (``k`` by default) frames before give null. A history without deviation is
    measured in units of one message of the cell, or gives null with ``sd_floor=None``.
    """
    w = Window.partitionBy("region", owner).orderBy("frame_id").rowsBetween(-k, -1)
    p = F.col("pop")
    spread = (F.stddev_pop(p) if ddof == 0 else F.stddev_samp(p)).over(w)
    mean, n = F.avg(p).over(w), F.count(p).over(w)
    unit = None if sd_floor is None else 1 / F.col("total")
    out = grid.withColumn("_m", mean).withColumn("_s", spread).withColumn("_n", n)
    near = F.when(F.abs(p - F.col("_m")) < 1e-15, F.col("_m")).otherwise(p)
    score = F.when(F.col("_n") >= (k if min_history is None else min_history), _score(near, F.col("_m"), F.col("_s"), unit))
    return out.withColumn("burst", score).drop("_m", "_s", "_n")


def localness(grid: DataFrame, ddof: int = 0, owner: str = "tag", parent: Column | None = None, exclude_self: bool = False) -> DataFrame:
    """``grid`` with ``local``: popularity against the same frame in all regions of the level, or those under ``parent`` only.

    With ``exclude_self`` the region itself is left out of mean and deviation. No deviation gives 0.
    """
    keys = ["frame_id", owner, *([parent] if parent is not None else [])]
    w = Window.partitionBy(*keys)
    p = F.col("pop")
    if exclude_self:
        n, s, q = F.count(p).over(w) - 1, F.sum(p).over(w) - p, F.sum(p * p).over(w) - p * p
        mean = F.try_divide(s, n)
        spread = F.sqrt(F.greatest(F.lit(0.0), F.try_divide(q, n) - mean * mean))
    else:
        mean, spread = F.avg(p).over(w), (F.stddev_pop(p) if ddof == 0 else F.stddev_samp(p)).over(w)
    out = grid.withColumn("_m", mean).withColumn("_s", spread)
    return out.withColumn("local", F.when(F.col("_s") > 1e-12, (p - F.col("_m")) / F.col("_s")).otherwise(0.0)).drop("_m", "_s")


def burst_of_seen(pop: DataFrame, total: DataFrame, k: int = 7, min_history: int | None = None, ddof: int = 0, owner: str = "tag", sd_floor: str | None = "1/N") -> DataFrame:
    """``pop`` with ``burst``, as :func:`burstiness` has it on the dense grid, for the rows that were seen alone.

    Frames of a region are numbered by their totals, a table of cells. The window of an owner holds the at
    most ``k`` popularities that were seen; those that weren't are zeros, so mean and deviation follow
    without a row for them.
    """
    numbered = total.select("region", "frame_id", F.row_number().over(Window.partitionBy("region").orderBy("frame_id")).alias("_at"))
    w = Window.partitionBy("region", owner).orderBy("_at").rangeBetween(-k, -1)
    rows = pop.join(numbered, ["region", "frame_id"]).withColumn("_h", F.collect_list("pop").over(w)).withColumn("_n", F.least(F.lit(k), F.col("_at") - 1))
    add = lambda xs: F.aggregate(xs, F.lit(0.0), lambda a, x: a + x)
    rows = rows.withColumn("_m", F.try_divide(add(F.col("_h")), F.col("_n")))
    m = F.col("_m")
    square = add(F.transform("_h", lambda x: (x - m) * (x - m))) + (F.col("_n") - F.size("_h")) * m * m
    spread = F.sqrt(F.try_divide(square, F.col("_n") - ddof))
    near = F.when(F.abs(F.col("pop") - m) < 1e-15, m).otherwise(F.col("pop"))
    score = F.when(F.col("_n") >= (k if min_history is None else min_history), _score(near, m, spread, None if sd_floor is None else 1 / F.col("total")))
    return rows.withColumn("burst", score).drop("_h", "_n", "_m", "_at")


def local_of_seen(pop: DataFrame, total: DataFrame, ddof: int = 0, owner: str = "tag") -> DataFrame:
    """``pop`` with ``local``, as :func:`localness` has it on the dense grid, for the rows that were seen alone."""
    regions = total.groupBy("frame_id").agg(F.count("*").alias("_r"))
    w = Window.partitionBy("frame_id", owner)
    p = F.col("pop")
    rows = pop.join(regions, "frame_id").withColumn("_m", F.sum(p).over(w) / F.col("_r"))
    m = F.col("_m")
    square = F.sum((p - m) * (p - m)).over(w) + (F.col("_r") - F.count(p).over(w)) * m * m
    rows = rows.withColumn("_s", F.sqrt(F.try_divide(square, F.col("_r") - ddof)))
    return rows.withColumn("local", F.when(F.col("_s") > 1e-12, (p - m) / F.col("_s")).otherwise(0.0)).drop("_m", "_s", "_r")


def coarse_burst(fine: DataFrame, frame: Column, owner: str = "tag", how: str = "max") -> DataFrame:
    """``region, frame_id, owner, burst`` of coarse frames without a history of their own: the greatest (or mean) of their frames'."""
    pick = F.max("burst") if how == "max" else F.avg("burst")
    return fine.groupBy("region", frame.alias("frame_id"), owner).agg(pick.alias("burst"))


def event_factors(tag_factors: DataFrame, members: DataFrame) -> DataFrame:
    """``region, frame_id, event_id, n_msgs, pop, burst, local``: means over an event's tags, weighted by their messages.

    ``members`` has ``region, frame_id, event_id, tag, n_msgs``; factors that are null count as 0.
    """
    met = members.join(tag_factors.select("region", "frame_id", "tag", "pop", "burst", "local"), ["region", "frame_id", "tag"], "left")
    weighted = lambda c: (F.sum(F.col("n_msgs") * F.coalesce(c, F.lit(0.0))) / F.sum("n_msgs")).alias(c)
    return met.groupBy("region", "frame_id", "event_id").agg(F.sum("n_msgs").alias("n_msgs"), weighted("pop"), weighted("burst"), weighted("local"))


def event_mentions(mentioned: DataFrame, members: DataFrame, cell: list[str] = ()) -> DataFrame:
    """Mentions of events instead of tags, for factors of the event itself; ``members`` has ``cell, event_id, tag``."""
    return mentioned.join(members.select(*cell, "event_id", "tag"), [*cell, "tag"]).select("region", "frame_id", "msg_id", "event_id", "tag")
