"""Time frames: six hours, twelve, a day, a week, a month, a year; and the cells of space and time."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .geo import ancestors

#: Levels by name, finest first. A level's frames are whole unions of the frames of the level below, but
#: for months, whose frames are unions of days.
LEVELS = ("6h", "12h", "day", "week", "month", "year")
BASE_SECONDS = 6 * 3600
_BELOW = {"12h": "6h", "day": "12h", "week": "day", "month": "day", "year": "month"}


def epoch_seconds(ts: Column) -> Column:
    """Seconds since 1970, for times with and without zone alike, whatever the session's zone."""
    return F.timestamp_diff("SECOND", F.lit("1970-01-01 00:00:00").cast("timestamp_ntz"), ts.cast("timestamp_ntz"))


def frame_id(ts: Column, level: str = "6h") -> Column:
    """The number of the frame that holds a time. Weeks start on Mondays; months count from year 0."""
    base = F.floor(epoch_seconds(ts) / BASE_SECONDS)
    if level == "month":
        return (F.year(ts) * 12 + F.month(ts) - 1).cast("long")
    if level == "year":
        return F.year(ts).cast("long")
    return _from_base(base, level)


def _from_base(base: Column, level: str) -> Column:
    return {"6h": base, "12h": F.floor(base / 2), "day": F.floor(base / 4), "week": F.floor((F.floor(base / 4) + 3) / 7)}[level].cast("long")


def frame_start(frame: Column, level: str) -> Column:
    """The first moment of a frame, without zone."""
    day = {"6h": frame * 6, "12h": frame * 12, "day": frame * 24, "week": (frame * 7 - 3) * 24}
    if level in day:
        return F.lit("1970-01-01 00:00:00").cast("timestamp_ntz") + F.make_dt_interval(F.lit(0), day[level].cast("int"), F.lit(0), F.lit(0.0))
    year, month = (F.floor(frame / 12), frame % 12 + 1) if level == "month" else (frame, F.lit(1))
    return F.make_date(year.cast("int"), month.cast("int"), F.lit(1)).cast("timestamp_ntz")


def below(level: str) -> str:
    """The level whose frames make up those of ``level``."""
    return _BELOW[level]


def above(frame: Column, level: str, to: str) -> Column:
    """The frame of the coarser level ``to`` that holds a frame of ``level``."""
    return frame_id(frame_start(frame, level), to)


def frames_in(level: str) -> int | None:
    """How many frames of the level below make one; None where it varies."""
    return {"12h": 2, "day": 2, "week": 7, "year": 12}.get(level)


def cells(msgs: DataFrame, code: str = "code", levels: tuple[str, ...] = ("6h", "12h", "day"), topic: str | None = None) -> DataFrame:
    """A row per message and cell it counts in: ``frame_level, frame_id, region_code, msg_id`` (and a topic)."""
    frames = F.array(*(F.struct(F.lit(x).alias("frame_level"), frame_id(F.col("ts"), x).alias("frame_id")) for x in levels))
    rows = msgs.select("msg_id", *([topic] if topic else []), F.explode(frames).alias("f"), code)
    return rows.select("f.frame_level", "f.frame_id", F.explode(ancestors(F.col(code))).alias("region_code"), "msg_id", *([topic] if topic else []))


def cell_counts(msgs: DataFrame, code: str, space_levels: int, levels: tuple[str, ...] = ("6h", "12h", "day")) -> DataFrame:
    """``frame_level, frame_id, region_code, n`` for all cells, by grouping sets over finest-cell counts.

    Messages are counted once, at the finest cell; only those counts are rolled up.
    """
    space = {f"s{k}": F.substring(code, 1, k + 1) for k in range(space_levels + 1)}
    finest = msgs.where(F.col(code).isNotNull() & F.col("ts").isNotNull()).groupBy(F.substring(code, 1, space_levels + 1).alias(code), frame_id(F.col("ts")).alias("base")).agg(F.count("*").alias("n"))
    times = {f"t_{x}": (_from_base(F.col("base"), x) if x in ("6h", "12h", "day", "week") else above(F.col("base"), "6h", x)) for x in levels}
    wide = finest.select("n", *(c.alias(k) for k, c in space.items()), *(c.alias(k) for k, c in times.items()))
    sets = [[F.col(s), F.col(t)] for s in space for t in times]
    rolled = wide.groupingSets(sets, *(F.col(c) for c in (*space, *times))).agg(F.sum("n").alias("n"), *(F.grouping(t).alias(f"g_{t}") for t in times))
    level = F.coalesce(*(F.when(F.col(f"g_{t}") == 0, F.lit(t[2:])) for t in times))
    return rolled.select(level.alias("frame_level"), F.coalesce(*times).alias("frame_id"), F.coalesce(*space).alias("region_code"), "n")
