"""Costs: wall time, sizes of what a method keeps, work counters, and what a corpus looks like to the search."""

from __future__ import annotations

import time
from collections.abc import Callable
from statistics import median

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def timed(run: Callable[[], DataFrame], repeats: int = 3, warm: int = 1) -> float:
    """The median of the seconds that a plan takes, its rows going nowhere."""
    spent = []
    for k in range(warm + repeats):
        began = time.perf_counter()
        run().write.format("noop").mode("overwrite").save()
        if k >= warm:
            spent.append(time.perf_counter() - began)
    return median(spent)


def throughput(messages: int, seconds: float) -> float:
    return messages / seconds if seconds else float("inf")


def index_size(**parts: DataFrame) -> DataFrame:
    """``part, n_rows, n_bytes`` of the tables that a method keeps; bytes of their values, strings as UTF-8."""
    out = None
    for name, df in parts.items():
        one = df.agg(F.lit(name).alias("part"), F.count("*").alias("n_rows"), F.coalesce(F.sum(_width(df)), F.lit(0)).cast("long").alias("n_bytes"))
        out = one if out is None else out.union(one)
    return out


_FIXED = {"bigint": 8, "double": 8, "int": 4, "float": 4, "boolean": 1, "timestamp": 8, "timestamp_ntz": 8, "date": 4}


def _width(df: DataFrame) -> Column:
    total: Column = F.lit(0).cast("long")
    for c, kind in df.dtypes:
        if kind in _FIXED:
            total = total + _FIXED[kind]
        elif kind == "string":
            total = total + F.coalesce(F.octet_length(c), F.lit(0))
        else:
            total = total + F.coalesce(F.octet_length(F.to_json(F.struct(c))), F.lit(0))
    return total


def cooccurrence_profile(msgs: DataFrame) -> DataFrame:
    """One row: messages, tags, tags that share a message with another one, their share, mean and greatest numbers of such tags."""
    tags = msgs.select("msg_id", F.array_distinct("tags").alias("tags"))
    each = tags.select(F.explode("tags").alias("tag"), "tags")
    others = each.select("tag", F.explode("tags").alias("other")).where("tag <> other").distinct().groupBy("tag").agg(F.count("*").alias("n"))
    every = each.select("tag").distinct().join(others, "tag", "left").withColumn("n", F.coalesce("n", F.lit(0)))
    row = every.agg(F.count("*").alias("n_tags"), F.sum((F.col("n") > 0).cast("long")).alias("n_with_cotag"), F.avg("n").alias("mean_cotags"), F.max("n").alias("max_cotags"))
    return row.join(msgs.agg(F.count("*").alias("n_messages")), F.lit(True)).select("n_messages", "n_tags", "n_with_cotag", (F.col("n_with_cotag") / F.col("n_tags")).alias("share_with_cotag"), "mean_cotags", "max_cotags")


def pruning_recall(exact: DataFrame, pruned: DataFrame, cell: list[str] = ()) -> DataFrame:
    """One row: searches, those whose pruned answer is the exact one, and their share."""
    met = exact.select(*cell, "tag", F.col("event_id").alias("e")).join(pruned.select(*cell, "tag", F.col("event_id").alias("p")), [*cell, "tag"], "left")
    row = met.agg(F.count("*").alias("searches"), F.sum(F.coalesce((F.col("e") == F.col("p")).cast("long"), F.lit(0))).alias("same"))
    return row.withColumn("recall", F.try_divide(F.col("same"), F.col("searches")))
