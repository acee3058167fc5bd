"""Connected components of a link table by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import dropped, written


def _state(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.bit_xor(F.xxhash64("a", "b")), F.max(F.col("a") * 1)).first())


def _toward_least(edges: DataFrame, upward: bool) -> DataFrame:
    """Hang neighbours on the least node of their neighbourhood: the greater ones, or else the smaller ones and the node."""
    both = edges.union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    side = both if upward else both.where("b < a")
    least = side.groupBy("a").agg(F.min("b").alias("m")).withColumn("m", F.least("a", "m"))
    if upward:
        hung = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
    else:
        hung = side.join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).union(least.select("a", F.col("m").alias("b")))
    return hung.where("a <> b").distinct()


def components(links: DataFrame, a: str = "a", b: str = "b", label: str = "links") -> DataFrame:
    """``node, component`` for every node of ``links``, the component being its least node.

    Two kinds of star contraction take turns until no edge moves; each turn is a few shuffles of the
    edge table and is written to the shared folder, so neither the driver nor one task ever holds the
    graph. Rows with a null end and loops are ignored. An empty table gives an empty table.
    """
    edges = written(links.select(F.col(a).alias("a"), F.col(b).alias("b")).where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), label)
    before = _state(edges)
    while before[0]:
        turned = written(_toward_least(_toward_least(edges, True), False), label)
        dropped(edges)
        edges, after = turned, _state(turned)
        if after == before:
            break
        before = after
    roots = edges.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct()
    return edges.select(F.col("a").alias("node"), F.col("b").alias("component")).union(roots)
