"""The streaming form: messages in, closed frames out, late messages set aside, alerts once.

Watermarks ask for times with zone, so streams cast ``ts``; sessions should run in UTC.
"""

from __future__ import annotations

import json
from collections.abc import Iterator
from typing import Any

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..functions import timegrid
from ..operators.cluster import MEMBER, CellState, _named
from ..plans.config import EngineConfig
from ..sources.tables import MESSAGE

FRAME_MS = timegrid.BASE_SECONDS * 1000


def read_messages(spark: SparkSession, folder: str, kind: str = "json", files_per_trigger: int | None = None) -> DataFrame:
    """A stream of message files under the fixed schema."""
    reader = spark.readStream.schema(MESSAGE)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.format(kind).load(folder)


def rate_messages(spark: SparkSession, per_second: int = 1000, tags: int = 100, regions: int = 5) -> DataFrame:
    """A made-up stream for load tests: message ids count up, tags and regions follow from them."""
    made = spark.readStream.format("rate").option("rowsPerSecond", per_second).load()
    i = F.col("value")
    text = F.concat_ws(" ", F.lit("load"), F.concat(F.lit("w"), (i % 17).cast("string")))
    return made.select(i.alias("msg_id"), F.col("timestamp").cast("timestamp_ntz").alias("ts"), i.alias("user_id"), F.lit("made").alias("place"), F.concat(F.lit("R"), (i % regions).cast("string")).alias("region"), F.lit(None).cast("int").alias("nation"), F.lit(None).cast("double").alias("lon"), F.lit(None).cast("double").alias("lat"), text.alias("text"), F.array(F.concat(F.lit("t"), (i % tags).cast("string"))).alias("tags"))


def ranked_frames(frames: DataFrame, k: int, folder: str, checkpoint: str):
    """Keep the ``k`` most frequent events of each closed frame and region as a table, anew for every batch's cells."""
    from pyspark.sql import Window

    def write(batch: DataFrame, number: int) -> None:
        events = batch.groupBy("frame_level", "frame_id", "region_code", "event_id").agg(F.sum("n_msgs").alias("n"))
        place = F.row_number().over(Window.partitionBy("frame_level", "frame_id", "region_code").orderBy(F.desc("n"), "event_id"))
        top = events.withColumn("rank", place).where(F.col("rank") <= k).withColumn("batch", F.lit(number))
        top.write.partitionBy("frame_level", "frame_id", "batch").mode("overwrite").option("partitionOverwriteMode", "dynamic").parquet(folder)

    return frames.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def timed(msgs: DataFrame, lateness: str = "6 hours") -> DataFrame:
    """Messages with a zoned ``ts`` and a watermark; rows without a time are dropped, and so are ids seen within the watermark."""
    zoned = msgs.where("ts is not null").withColumn("ts", F.col("ts").cast("timestamp"))
    return zoned.withWatermark("ts", lateness).dropDuplicatesWithinWatermark(["msg_id"])


def tag_counts(msgs: DataFrame, width: str = "6 hours", slide: str | None = None) -> DataFrame:
    """``start, region, tag, n`` of tumbling (or sliding) windows of a watermarked stream."""
    each = msgs.select("ts", "region", F.explode(F.array_distinct("tags")).alias("tag"))
    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    return each.groupBy(window.alias("w"), "region", "tag").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "region", "tag", "n")


def tag_bursts(msgs: DataFrame, gap: str = "1 hour") -> DataFrame:
    """``tag, start, stop, n``: sessions of a tag's mentions that are less than ``gap`` apart."""
    each = msgs.select("ts", F.explode(F.array_distinct("tags")).alias("tag"))
    return each.groupBy(F.session_window("ts", gap).alias("s"), "tag").agg(F.count("*").alias("n")).select("tag", F.col("s.start").alias("start"), F.col("s.end").alias("stop"), "n")


def tags_together(msgs: DataFrame, within: str = "6 hours") -> DataFrame:
    """Interval join of a stream with itself: pairs of tags of one region whose messages lie within a frame of each other."""
    a = msgs.select(F.col("ts").alias("ta"), F.col("region").alias("ra"), F.explode("tags").alias("a"))
    b = msgs.select(F.col("ts").alias("tb"), F.col("region").alias("rb"), F.explode("tags").alias("b"))
    return a.join(b, F.expr(f"ra = rb AND a < b AND tb >= ta AND tb <= ta + interval {within}")).select("ta", "tb", F.col("ra").alias("region"), "a", "b")


class FrameClusters(StatefulProcessor):
    """Clusters of one leaf region, a six-hour frame at a time.

    Only messages of open frames are held, packed as text. When the watermark passes a frame's end, its messages are
    clustered in order of time and id, its members go out, and it is forgotten; so the result doesn't
    depend on how messages were batched.
    """

    def __init__(self, cfg: EngineConfig) -> None:
        self.cfg = cfg

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.held = handle.getMapState("frames", "frame long", "messages string")

    def handleInputRows(self, key: Any, rows: Iterator[pd.DataFrame], timerValues: Any) -> Iterator[pd.DataFrame]:
        fresh: dict[int, list] = {}
        for batch in rows:
            for r in batch.itertuples():
                fresh.setdefault(int(r.frame), []).append([int(r.us), int(r.msg_id), list(r.words), list(r.tags)])
        for frame, messages in fresh.items():
            if self.held.containsKey((frame,)):
                messages = json.loads(self.held.getValue((frame,))[0]) + messages
            else:
                self.handle.registerTimer((frame + 1) * FRAME_MS)
            self.held.updateValue((frame,), (json.dumps(messages),))
        yield from ()

    def handleExpiredTimer(self, key: Any, timerValues: Any, expiredTimerInfo: Any) -> Iterator[pd.DataFrame]:
        frame = expiredTimerInfo.getExpiryTimeInMs() // FRAME_MS - 1
        if self.held.containsKey((frame,)):
            state = CellState(self.cfg)
            for _, _, words, tags in sorted(json.loads(self.held.getValue((frame,))[0]), key=lambda m: (m[0], m[1])):
                state.message(words, tags)
            self.held.removeKey((frame,))
            out = pd.DataFrame(_named(state), columns=[c.split(" ")[0] for c in MEMBER.split(", ")])
            out.insert(0, "region_code", key[0])
            out.insert(0, "frame_id", frame)
            out.insert(0, "frame_level", "6h")
            yield out

    def close(self) -> None:
        pass


def cluster_stream(msgs: DataFrame, cfg: EngineConfig | None = None, region: str = "region") -> DataFrame:
    """The members of each leaf region's closed frames, from a watermarked stream with ``words``.

    The state store must be one that keeps several states by key (RocksDB).
    """
    source = msgs.where(F.size("tags") > 0).select(F.col(region).alias("region_code"), "ts", F.unix_micros("ts").alias("us"), "msg_id", "words", "tags", F.floor(F.unix_seconds("ts") / timegrid.BASE_SECONDS).cast("long").alias("frame"))
    schema = f"frame_level string, frame_id long, region_code string, {MEMBER}"
    return source.groupBy("region_code").transformWithStateInPandas(FrameClusters(cfg or EngineConfig()), schema, "Append", "EventTime")


def flush_closed_frames(frames: DataFrame, folder: str, checkpoint: str, once: bool = True):
    """Write closed frames as Parquet by frame; a batch that is run again replaces its own files only."""
    def write(batch: DataFrame, number: int) -> None:
        out = batch.withColumn("batch", F.lit(number))
        out.write.partitionBy("frame_level", "frame_id", "batch").mode("overwrite").option("partitionOverwriteMode", "dynamic").parquet(folder)

    writer = frames.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint)
    return writer.trigger(availableNow=True).start() if once else writer.start()


def late_messages(msgs: DataFrame, closed: DataFrame) -> DataFrame:
    """Messages of frames that are written already: the corrections for which those frames are run again, in batch."""
    frames = closed.select(F.col("frame_id").alias("_f")).distinct()
    return msgs.join(frames, timegrid.frame_id(F.col("ts")) == F.col("_f"), "left_semi")


def corrected(members: DataFrame, again: DataFrame, cell: list[str]) -> DataFrame:
    """``members`` with the cells of ``again`` in place of their former state."""
    touched = again.select(*cell).distinct()
    return members.join(touched, cell, "left_anti").select(*again.columns).union(again)


def alerts(scored: DataFrame, sent: DataFrame | None, least: float, key: list[str]) -> DataFrame:
    """Events whose score reaches ``least`` and for which no alert has gone out."""
    due = scored.where(F.col("score") >= least)
    return due if sent is None else due.join(sent.select(*key).distinct(), key, "left_anti")
