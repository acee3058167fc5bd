"""Reading stored cells: zooming in space and time, and the best events of a place and a time."""

from __future__ import annotations

import json
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from ..functions import geo, timegrid
from ..operators import rank
from ..operators.nearest import search_steps


class Atlas:
    """Cells stored by time level and frame: ``members`` and ``factors`` tables of one folder.

    Frames are partitions, so a read of one cell opens one partition and prunes the rest; regions are
    found by statistics inside it.
    """

    def __init__(self, spark: SparkSession, folder: str) -> None:
        self.spark, self.folder = spark, folder.rstrip("/")

    def store(self, name: str, cells: DataFrame) -> None:
        """Add cells, or replace whole frames that are there already."""
        ordered = cells.repartition("frame_level", "frame_id").sortWithinPartitions("region_code")
        ordered.write.partitionBy("frame_level", "frame_id").mode("overwrite").option("partitionOverwriteMode", "dynamic").parquet(f"{self.folder}/{name}")

    def cell(self, name: str, level: str, frame: int, region: str) -> DataFrame:
        df = self.spark.read.parquet(f"{self.folder}/{name}")
        return df.where((F.col("frame_level") == level) & (F.col("frame_id") == frame) & (F.col("region_code") == region))

    def zoom_in(self, name: str, level: str, frame: int, region: str) -> DataFrame:
        """The four cells below in space."""
        df = self.spark.read.parquet(f"{self.folder}/{name}")
        return df.where((F.col("frame_level") == level) & (F.col("frame_id") == frame) & F.col("region_code").isin(*(region + str(d) for d in range(1, 5))))

    def zoom_out(self, name: str, level: str, frame: int, region: str) -> DataFrame:
        if region == geo.ROOT:
            raise ValueError("nothing lies above the globe")
        return self.cell(name, level, frame, region[:-1])

    def longer(self, name: str, level: str, frame: int, region: str, to: str) -> DataFrame:
        """The cell of the coarser frame of level ``to`` that holds this one."""
        up = self.spark.range(1).select(timegrid.above(F.lit(frame), level, to)).first()[0]
        return self.cell(name, to, up, region)

    def shorter(self, name: str, level: str, frame: int, region: str) -> DataFrame:
        """The cells of the frames that make up this one."""
        below = timegrid.below(level)
        df = self.spark.read.parquet(f"{self.folder}/{name}").where((F.col("frame_level") == below) & (F.col("region_code") == region))
        return df.where(timegrid.above(F.col("frame_id"), below, level) == frame)

    def top_events(self, level: str, frame: int, region: str, weights: tuple[float, float, float] = (1.0, 1.0, 1.0), k: int = 10) -> DataFrame:
        return rank.full_topk(self.cell("factors", level, frame, region), weights, k)


class ExplainSearch:
    """A row per term that a nearest search reads, from a query ``{term: weight}`` and lists ``{term: {event: weight}}`` in JSON."""

    def eval(self, query: str, lists: str) -> Iterator[tuple]:
        postings = {("", t): v for t, v in json.loads(lists).items() if v}
        most = {t: max(v.values()) for t, v in postings.items()}
        for n, s in enumerate(search_steps({("", t): w for t, w in json.loads(query).items()}, postings, most)):
            yield n + 1, s.term[1], s.leader, s.leader_sim, s.runner_sim, s.remainder


def register_sql(spark: SparkSession, **tables_by_name: DataFrame) -> None:
    """Temporary views, SQL functions ``quad_code, frame_id, tag_cosine, event_score``, and the table function ``explain_search``."""
    spark.udtf.register("explain_search", udtf(ExplainSearch, returnType="step int, term string, leader string, leader_sim double, runner_sim double, remainder double"))
    for name, df in tables_by_name.items():
        df.createOrReplaceTempView(name)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION frame_id(ts TIMESTAMP_NTZ) RETURNS BIGINT RETURN CAST(floor(timestampdiff(SECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', ts) / 21600) AS BIGINT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION event_score(pop DOUBLE, burst DOUBLE, local DOUBLE, a DOUBLE, b DOUBLE, c DOUBLE) RETURNS DOUBLE RETURN a * coalesce(pop, 0D) + b * coalesce(burst, 0D) + c * coalesce(local, 0D)")
    digits = "transform(sequence(level - 1, 0, -1), k -> CAST(1 + (shiftright(least((1 << level) - 1, greatest(0, CAST(floor((lon + 180) / 360 * (1 << level)) AS INT))), k) & 1) + 2 * (shiftright(least((1 << level) - 1, greatest(0, CAST(floor((90 - lat) / 180 * (1 << level)) AS INT))), k) & 1) AS STRING))"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION quad_code(lon DOUBLE, lat DOUBLE, level INT) RETURNS STRING RETURN IF(lon IS NULL OR lat IS NULL, NULL, IF(level < 1, '1', concat('1', array_join({digits}, ''))))")
    total = "aggregate(transform(map_values({m}), x -> x * x), 0D, (s, x) -> s + x)"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION tag_cosine(a MAP<STRING, DOUBLE>, b MAP<STRING, DOUBLE>) RETURNS DOUBLE RETURN coalesce(try_divide(aggregate(transform(map_keys(a), k -> a[k] * coalesce(try_element_at(b, k), 0D)), 0D, (s, x) -> s + x), sqrt({total.format(m='a')} * {total.format(m='b')})), 0D)")
