"""The experiments, on the given tables: top events by month, place and week; quality, cost and ablations."""

from __future__ import annotations

import functools
import time
import uuid
from collections.abc import Callable
from concurrent.futures import FIRST_EXCEPTION, ThreadPoolExecutor, wait
from dataclasses import replace
from functools import partial

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.util import inheritable_thread_target

from ..functions import geo, timegrid
from ..functions.text import stems, tokens
from ..operators import baselines, cluster, cost, factors, nearest, quality, rank, rollup, vectors
from ..sources import tables
from . import explore, sql
from .config import EngineConfig
from .store import folder, kept

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
#: Six-hour cells hold few messages on the small tables; order cells hold enough for the usual gate.
SMALL_CELLS = EngineConfig(activation=3, check_every=3)
USUAL = EngineConfig()
WORLD = "world"
FOUR = tuple(f"NATION_{n}" for n in range(4))


def query(f):
    QUERIES[f.__name__] = f
    return f


def r6(c: str | Column) -> Column:
    """Six digits; the nudge keeps values that lie between two of them from turning on the last bit."""
    return F.round((F.col(c) if isinstance(c, str) else c) + 1e-9, 6) + 0.0


def once(df: DataFrame) -> DataFrame:
    """``df``, computed once though several parts of a workload read it; lost blocks are computed again."""
    return df.persist(StorageLevel.MEMORY_AND_DISK)


def together(spark: SparkSession, *lanes: dict[str, Callable[[], DataFrame]]) -> dict[str, DataFrame]:
    """What steps that don't need each other give, stored: lanes run at once, the steps of a lane in turn.

    One lane's jobs take the cores that another's leave idle. If a lane fails, the others' jobs are cancelled.
    """
    sc, tag = spark.sparkContext, f"lanes-{uuid.uuid4().hex}"

    def run(lane: dict[str, Callable[[], DataFrame]]) -> dict[str, DataFrame]:
        sc.addJobTag(tag)
        return {name: kept(step()) for name, step in lane.items()}

    with ThreadPoolExecutor(len(lanes)) as pool:
        begun = [pool.submit(inheritable_thread_target(spark)(partial(run, lane))) for lane in lanes]
        failed = next((x.exception() for x in wait(begun, return_when=FIRST_EXCEPTION).done if x.exception()), None)
        while failed and wait(begun, timeout=0.2).not_done:
            sc.cancelJobsWithTag(tag)
    if failed:
        raise failed
    return {name: df for x in begun for name, df in x.result().items()}


def coarse_factors(msgs: DataFrame, level: str, region: Column, members: DataFrame | None = None, how: str = "max", k: int = 7) -> DataFrame:
    """``region, frame_id, tag, freq, pop, burst, local`` for frames coarser than a day, of the tags that were seen.

    Such frames rarely have a history of their own, so their burstiness is the greatest (or the mean) of the days'
    on which the tag was seen; with ``how="own"`` it is that against ``k`` frames before. With ``members``
    (``event_id, tag``) the factors are those of events, which take the tags' place.
    """

    def seen(frame: str) -> tuple[DataFrame, DataFrame]:
        at = timegrid.frame_id(F.col("ts"), frame)
        found, total = factors.mentions(msgs, region, at), factors.totals(msgs, region, at)
        if members is not None:
            found = factors.event_mentions(found, members).select("region", "frame_id", "msg_id", F.col("event_id").alias("tag"))
        return factors.popularity(found, total), total

    return _of_seen(seen, level, how, k)


def _of_seen(seen: Callable[[str], tuple[DataFrame, DataFrame]], level: str, how: str = "max", k: int = 7) -> DataFrame:
    """The factors of ``coarse_factors`` from popularities and totals in the frames of a level, which ``seen`` gives."""
    pop, total = seen(level)
    grid = factors.local_of_seen(pop, total)
    if how == "own":
        return factors.burst_of_seen(grid, total, k).select("region", "frame_id", "tag", "freq", "pop", "burst", "local")
    fine = factors.burst_of_seen(*seen("day"), k)
    burst = factors.coarse_burst(fine, timegrid.above(F.col("frame_id"), "day", level), how=how)
    return grid.join(burst, ["region", "frame_id", "tag"], "left").select("region", "frame_id", "tag", "freq", "pop", "burst", "local")


def day_counts(msgs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """``region, place, day, tag, again, n`` and ``region, place, day, n``: mentions and messages, from which all coarser cells are counted.

    A message counts once in a cell however often its id comes, so ids that come again are kept in ``again``; messages
    of all others are numbers alone.
    """
    at, again = timegrid.frame_id(F.col("ts"), "day").alias("day"), F.count("msg_id").over(Window.partitionBy("msg_id")) > 1
    each = msgs.select("region", "place", at, "msg_id", "tags", again.alias("_again"))
    each = each.select("region", "place", "day", F.explode(F.array_distinct("tags")).alias("tag"), F.when(F.col("_again"), F.col("msg_id")).alias("again"), (~F.col("_again") & F.col("msg_id").isNotNull()).cast("long").alias("n"))
    return each.groupBy("region", "place", "day", "tag", "again").agg(F.sum("n").alias("n")), msgs.groupBy("region", "place", at).agg(F.count("*").alias("n"))


def counted_factors(counts: tuple[DataFrame, DataFrame], level: str, region: Column) -> DataFrame:
    """``coarse_factors`` of the messages that ``day_counts`` counted."""
    mentioned, messages = counts

    def seen(frame: str) -> tuple[DataFrame, DataFrame]:
        cell = region.alias("region"), (F.col("day") if frame == "day" else timegrid.above(F.col("day"), "day", frame)).alias("frame_id")
        total = messages.groupBy(*cell).agg(F.sum("n").alias("total"))
        return factors.shares(mentioned.groupBy(*cell, "tag").agg((F.sum("n") + F.count_distinct("again")).alias("freq")), total), total

    return _of_seen(seen, level)


def month_factors(msgs: DataFrame) -> DataFrame:
    return coarse_factors(msgs, "month", F.lit(WORLD))


def _top(f: DataFrame, weights: tuple[float, float, float], k: int = 5) -> DataFrame:
    f = f.select("region", "frame_id", F.col("tag").alias("event_id"), *(r6(F.coalesce(F.col(c), F.lit(0.0))).alias(c) for c in rank.FACTORS))
    return rank.full_topk(f, weights, k, ["region", "frame_id"]).select("region", "frame_id", "rank", "event_id", r6("score").alias("score"))


@query
def w1_global_month(spark, sf_dir):
    """The month's best worldwide, by all factors and by popularity alone, side by side."""
    f = month_factors(tables.messages_from_events(spark, sf_dir))
    both = _top(f, rank.PRESETS["equal"]).withColumn("method", F.lit("all_factors")).union(_top(f, rank.PRESETS["popularity"]).withColumn("method", F.lit("popularity")))
    return both.groupBy("region", "frame_id", "rank").pivot("method", ["all_factors", "popularity"]).agg(F.first("event_id"))


@query
def w2_local_regions(spark, sf_dir):
    return _top(coarse_factors(tables.messages_from_events(spark, sf_dir), "month", F.col("region")), rank.PRESETS["equal"])


@query
def w2_local_nations(spark, sf_dir):
    f = coarse_factors(tables.messages_from_events(spark, sf_dir), "month", F.col("place"))
    return _top(f, rank.PRESETS["burst_local"]).where(F.col("region").isin(*(f"NATION_{n}" for n in range(4))))


def _four_weeks(msgs: DataFrame) -> DataFrame:
    return msgs.where((F.col("ts") >= F.lit("2024-01-01").cast("timestamp_ntz")) & (F.col("ts") < F.lit("2024-01-29").cast("timestamp_ntz")))


def _four_weeks_days(counts: DataFrame) -> DataFrame:
    first, end = (timegrid.frame_id(F.lit(d).cast("timestamp_ntz"), "day") for d in ("2024-01-01", "2024-01-29"))
    return counts.where((F.col("day") >= first) & (F.col("day") < end))


@query
def w3_global_weeks(spark, sf_dir):
    return _top(coarse_factors(_four_weeks(tables.messages_from_events(spark, sf_dir)), "week", F.lit(WORLD)), rank.PRESETS["equal"])


@query
def w3_region_weeks(spark, sf_dir):
    return _top(coarse_factors(_four_weeks(tables.messages_from_events(spark, sf_dir)), "week", F.col("region")), rank.PRESETS["equal"])


# clustering in cells and the pyramid


def event_messages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Messages from events with their pieces of text, as stemmed words."""
    return tables.messages_from_events(spark, sf_dir, with_text=True, words=lambda piece: stems(tokens(piece))).drop("text")


def event_cells(spark: SparkSession, sf_dir: str, level: str = "day", space: int = 1) -> DataFrame:
    m = event_messages(spark, sf_dir)
    return m.withColumn("frame_level", F.lit(level)).withColumn("frame_id", timegrid.frame_id(F.col("ts"), level)).withColumn("region_code", geo.quad_code(F.col("lon"), F.col("lat"), space))


def order_cells(spark: SparkSession, sf_dir: str, noise: int = 3) -> DataFrame:
    """Messages with planted topics, a leaf for each region."""
    m = vectors.with_words(tables.planted_topics(spark, sf_dir, noise))
    m = m.withColumn("words", stems(F.col("words")))
    return m.withColumn("frame_level", F.lit("all")).withColumn("frame_id", F.lit(0).cast("long")).withColumn("region_code", F.col("region"))


def _members(df: DataFrame) -> DataFrame:
    return df.select(*vectors.CELL, "event_id", "tag", "n_msgs", "active", r6("threshold").alias("threshold"))


@query
def cluster_dynamic(spark, sf_dir):
    return _members(cluster.cluster_dynamic(order_cells(spark, sf_dir), USUAL))


@query
def cluster_delta(spark, sf_dir):
    return _members(cluster.cluster_dynamic(order_cells(spark, sf_dir), replace(USUAL, mode="delta")))


@query
def cluster_static(spark, sf_dir):
    m = order_cells(spark, sf_dir)
    counts = m.select(*vectors.CELL, F.explode("tags").alias("tag")).groupBy(*vectors.CELL, "tag").agg(F.count("*").alias("n"))
    return _members(cluster.cluster_static(vectors.bags(m, vectors.CELL), counts, USUAL))


@query
def cluster_six_hours(spark, sf_dir):
    return _members(cluster.cluster_dynamic(kept(event_cells(spark, sf_dir, "6h")), SMALL_CELLS))


@query
def cluster_work(spark, sf_dir):
    return cluster.cluster_dynamic(order_cells(spark, sf_dir), USUAL, work=True)


@query
def spatial_merge(spark, sf_dir):
    leaves = map(kept, rollup.leaf_tables(kept(event_cells(spark, sf_dir, "week")), USUAL, packed=True))
    return _members(rollup.spatial_merge(*leaves, USUAL)[0])


@query
def temporal_merge(spark, sf_dir):
    """Weeks from days, only where all seven days are there."""
    m = kept(event_cells(spark, sf_dir))
    closed = m.select("frame_id").distinct()
    return _members(rollup.temporal_merge(*map(kept, rollup.leaf_tables(m, USUAL, packed=True)), "week", USUAL, closed)[0])


@query
def sliding_merge(spark, sf_dir):
    """Windows of two days at every day, by merging neighbours."""
    m = kept(event_cells(spark, sf_dir))
    return _members(rollup.sliding_merge(*map(kept, rollup.leaf_tables(m, USUAL, packed=True)), "two_days", USUAL)[0])


@query
def pairwise_merge(spark, sf_dir):
    cfg = replace(USUAL, merge_order="pairwise_best")
    leaves = map(kept, rollup.leaf_tables(kept(event_cells(spark, sf_dir, "week")), cfg, packed=True))
    return _members(rollup.spatial_merge(*leaves, cfg)[0])


@query
def fold_merge(spark, sf_dir):
    """Quad cells merged upwards child by child instead of all four at once."""
    cfg = replace(USUAL, merge_arity="fold")
    leaves = map(kept, rollup.leaf_tables(kept(event_cells(spark, sf_dir, "week")), cfg, packed=True))
    return _members(rollup.spatial_merge(*leaves, cfg)[0])


@query
def frames_ready(spark, sf_dir):
    """Weeks that can be made of the days there are, and days that wait."""
    closed = tables.messages_from_events(spark, sf_dir).select(timegrid.frame_id(F.col("ts"), "day").alias("frame_id")).distinct()
    return rollup.DyadicLedger.ready(closed, "week").select(F.lit("ready").alias("state"), "frame_id").union(rollup.DyadicLedger.waiting(closed, "week").select(F.lit("waiting"), "frame_id"))


@query
def w12_week_from_days(spark, sf_dir):
    """A week by merging its days against clustering its messages again: messages kept, agreement of the clusters, and both times.

    Merging starts from the days' stored cells, as it would when a week ends; the seconds differ from run to run.
    """
    m = kept(event_cells(spark, sf_dir))
    days = tuple(map(kept, rollup.leaf_tables(m, USUAL, packed=True)))
    began = time.perf_counter()
    merged = kept(rollup.temporal_merge(*days, "week", USUAL)[0])
    between = time.perf_counter()
    weekly = m.withColumn("frame_level", F.lit("week")).withColumn("frame_id", timegrid.frame_id(F.col("ts"), "week"))
    again = kept(rollup.recompute(weekly, USUAL)[0])
    took = {"merge_seconds": between - began, "again_seconds": time.perf_counter() - between}
    counts = merged.groupBy("frame_id").agg(F.sum("n_msgs").alias("merged")).join(again.groupBy("frame_id").agg(F.sum("n_msgs").alias("again")), "frame_id")
    item = F.concat_ws("|", "frame_id", "region_code", "tag")
    name = F.concat_ws("|", "frame_id", "region_code", "event_id")
    agree = quality.rand_index(merged.select(item.alias("item"), name.alias("cluster")), again.select(item.alias("item"), name.alias("cluster")))
    return counts.join(agree.select(r6("rand_index").alias("rand_index")), F.lit(True)).select("*", *(F.lit(v).alias(k) for k, v in took.items()))


# the four methods


def _gold(spark, sf_dir) -> DataFrame:
    names = spark.range(1, 26).select(F.concat(F.lit("Brand#"), F.col("id").cast("string")).alias("item"), ((F.col("id") - 1) % 5).cast("string").alias("cluster"))
    seen = tables.table(spark, sf_dir, "part").select(F.col("p_brand").alias("item")).distinct()
    return names.join(seen, "item", "left_semi")


def found_clusters(spark: SparkSession, sf_dir: str, noise: int = 3, cfg: EngineConfig = USUAL) -> dict[str, DataFrame]:
    """``item, cluster`` of the planted tags by method."""
    m = order_cells(spark, sf_dir, noise).withColumn("frame_id", timegrid.frame_id(F.col("ts"), "month"))
    leaves = order_cells(spark, sf_dir, noise)
    own = rollup.to_root(*rollup.leaf_tables(leaves, cfg), cfg)[0].select(F.col("tag").alias("item"), F.col("event_id").alias("cluster"))

    def of_messages(assigned: DataFrame) -> DataFrame:
        votes = assigned.join(m.select("msg_id", F.explode("tags").alias("item")), "msg_id").groupBy("item", "cluster").agg(F.count("*").alias("n"))
        r = F.row_number().over(Window.partitionBy("item").orderBy(F.desc("n"), "cluster"))
        return votes.withColumn("r", r).where("r = 1").select("item", "cluster")

    by_message = of_messages(baselines.message_clusters(m, stale=24).select("msg_id", F.concat_ws("|", "region", "cluster").alias("cluster")))
    _, seeded = baselines.tag_seeded_clusters(m, "1998-01-01", dims=128)
    words = once(baselines.burst_keywords(m))
    groups = baselines.burst_groups(words, baselines.keyword_pairs(m, words)).where(F.col("keyword").startswith("#"))
    latest = groups.groupBy("keyword").agg(F.max_by("group", "frame_id").alias("cluster")).select(F.expr("substring(keyword, 2)").alias("item"), "cluster")
    bursts = _gold(spark, sf_dir).select("item").join(latest, "item", "left").select("item", F.coalesce("cluster", "item").alias("cluster"))
    return {"pyramid": own, "messages": by_message, "seeded_tags": seeded.select(F.col("tag").alias("item"), F.col("cluster").cast("string").alias("cluster")), "burst_words": bursts}


def _scored(found: dict[str, DataFrame], gold: DataFrame) -> DataFrame:
    """``method, nmi, rand_index`` of all methods' clusters in one plan over their stored rows."""
    by = ("method",)
    pred = kept(functools.reduce(DataFrame.unionByName, (p.select("item", "cluster", F.lit(name).alias("method")) for name, p in found.items())))
    gold = kept(gold)
    names = gold.sparkSession.createDataFrame([(name,) for name in found], "method string")
    row = names.join(quality.nmi(pred, gold, by=by), "method", "left").join(quality.rand_index(pred, gold, by=by), "method", "left")
    return row.select("method", r6("nmi").alias("nmi"), r6("rand_index").alias("rand_index"))


@query
def w4_four_methods(spark, sf_dir):
    """Mutual information and Rand index of the four methods on planted topics."""
    return _scored(found_clusters(spark, sf_dir), _gold(spark, sf_dir))


@query
def w4_embeddings(spark, sf_dir):
    """The same measures for single-pass clusters of labelled vectors, with exhaustive search."""
    e = tables.table(spark, sf_dir, "embeddings").where("embedding is not null")
    gold = e.select(F.col("vec_id").alias("item"), F.col("label").cast("string").alias("cluster"))
    return _scored({"single_pass": single_pass_vectors(e, 0.5)}, gold)


def single_pass_vectors(table: DataFrame, floor: float, block_rows: int = 1000) -> DataFrame:
    """``item, cluster``: vectors in order of id, each joining its nearest cluster at a cosine of ``floor`` or more.

    Weights may be negative, so no early stop is sound. Blocks of consecutive ids are clustered apart; then
    their clusters, block by block, join the nearest cluster of the blocks before by the same floor, so
    that clusters hold over the whole table. Only clusters' sums go to that second pass.
    """
    import numpy as np
    import pandas as pd

    class Sums:
        """Clusters' sums and their unit vectors, in arrays that double."""

        def __init__(self, dim: int) -> None:
            self.n, self.sums, self.units = 0, np.zeros((16, dim)), np.zeros((16, dim))

        def nearest(self, v: np.ndarray, among: int) -> int:
            sims = self.units[:among] @ (v / (np.linalg.norm(v) or 1))
            best = int(np.argmax(sims)) if among else -1
            return best if best >= 0 and sims[best] >= floor else -1

        def add(self, v: np.ndarray, at: int) -> int:
            if at < 0:
                at, self.n = self.n, self.n + 1
                if at == len(self.sums):
                    self.sums, self.units = (np.concatenate([x, np.zeros_like(x)]) for x in (self.sums, self.units))
            self.sums[at] += v
            self.units[at] = self.sums[at] / (np.linalg.norm(self.sums[at]) or 1)
            return at

    def run(group: pd.DataFrame) -> pd.DataFrame:
        group = group.sort_values("vec_id")
        found, own = Sums(len(group["embedding"].iloc[0])), []
        for v in group["embedding"]:
            v = np.asarray(v, float)
            v = v / (np.linalg.norm(v) or 1)
            own.append(found.add(v, found.nearest(v, found.n)))
        firsts = {c: k for k, c in reversed(list(enumerate(own)))}
        held = [found.sums[c].tolist() if firsts[c] == k else None for k, c in enumerate(own)]
        return pd.DataFrame({"item": group["vec_id"], "block": group["block"], "part": own, "total": held})

    def join(parts: pd.DataFrame) -> pd.DataFrame:
        found, names, out = Sums(len(parts["total"].iloc[0])), [], []
        for block, group in parts.sort_values(["block", "part"]).groupby("block"):
            before = found.n
            for part, total in zip(group["part"], group["total"], strict=True):
                v = np.asarray(total, float)
                at = found.add(v, found.nearest(v, before))
                if at == len(names):
                    names.append(f"{block}-{part}")
                out.append((block, part, names[at]))
        return pd.DataFrame(out, columns=["block", "part", "cluster"])

    blocks = table.select("vec_id", "embedding", F.floor(F.col("vec_id") / block_rows).alias("block")).groupBy("block")
    own = once(blocks.applyInPandas(run, "item long, block long, part long, total array<double>"))
    joined = own.where("total is not null").select("block", "part", "total").groupBy().applyInPandas(join, "block long, part long, cluster string")
    return own.join(joined, ["block", "part"]).select("item", "cluster")


# events: the pyramid's clusters and those of the methods to compare with, ranked cell by cell

CELL_KEY = ["part", "region", "frame_id"]


def area(name: str) -> Column:
    """The code of a message's nation, region or globe, as the administrative pyramid has it."""
    return {"nation": F.concat_ws("/", "region", "place"), "region": F.col("region"), "world": F.lit(geo.ROOT)}[name]


AREAS = ("nation", "region", "world")


def admin_pyramid(msgs: DataFrame, cfg: EngineConfig = USUAL, levels: tuple[str, ...] = ("week", "month"), top: str = "world") -> dict[tuple[str, str], DataFrame]:
    """Members by time level and area, merged up from the nations' days to the area ``top``; nothing above it is made."""
    leaves = msgs.withColumn("frame_level", F.lit("day")).withColumn("frame_id", timegrid.frame_id(F.col("ts"), "day")).withColumn("region_code", area("nation"))
    days = tuple(kept(x) for x in rollup.leaf_tables(leaves, cfg, packed=True))
    out = {}
    for level in levels:
        members, bag = rollup.temporal_merge(*days, level, cfg)
        for name in AREAS:
            out[level, name] = members = kept(members)
            if name == top:  # no merge reads the bags of the last area
                break
            members, bag = rollup.admin_merge(members, kept(bag), cfg)
    return out


def ranked_events(msgs: DataFrame, members: DataFrame, level: str, name: str, weights: tuple[float, float, float], k: int, score_mode: str = "tag_weighted", counts: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
    """``region, frame_id, rank, event_id, score, tags``: the best events of each cell, with their tags, the most frequent first.

    Factors are means over an event's tags, weighted by their messages, or those of the event itself with
    ``score_mode="event_level"``; then an event is followed through all frames and areas by its tags. Where several
    levels are ranked, ``counts`` of ``msgs`` by day spare the means reading the messages for each.
    """
    mem = once(members.select(F.col("region_code").alias("region"), "frame_id", "event_id", "tag", "n_msgs"))
    if score_mode == "event_level":
        own = mem.select(F.concat_ws("|", "region", F.col("frame_id").cast("string"), "event_id").alias("event_id"), "tag")
        f = coarse_factors(msgs, level, area(name), own).withColumnRenamed("tag", "_own")
        here = mem.select("region", "frame_id", "event_id").distinct().withColumn("_own", F.concat_ws("|", "region", F.col("frame_id").cast("string"), "event_id"))
        f = f.join(here, ["region", "frame_id", "_own"])
    else:
        f = factors.event_factors(coarse_factors(msgs, level, area(name)) if counts is None else counted_factors(counts, level, area(name)), mem)
    f = f.select("region", "frame_id", "event_id", *(r6(F.coalesce(F.col(c), F.lit(0.0))).alias(c) for c in rank.FACTORS))
    top = rank.full_topk(f, weights, k, ["region", "frame_id"])
    tags = mem.groupBy("region", "frame_id", "event_id").agg(F.transform(F.array_sort(F.collect_list(F.struct((-F.col("n_msgs")).alias("n"), "tag"))), lambda x: x["tag"]).alias("tags"))
    return top.join(tags, ["region", "frame_id", "event_id"]).select("region", "frame_id", "rank", "event_id", r6("score").alias("score"), "tags")


def _shown(events: DataFrame) -> DataFrame:
    return events.withColumn("tags", F.array_join(F.slice("tags", 1, 8), " "))


@query
def w2_events_regions(spark, sf_dir):
    """The best events of each region in the month, by clusters of the pyramid."""
    m = kept(event_messages(spark, sf_dir))
    return _shown(ranked_events(m, admin_pyramid(m, levels=("month",), top="region")["month", "region"], "month", "region", rank.PRESETS["equal"], 5))


@query
def w2_events_nations(spark, sf_dir):
    """The same for four nations, by the factors of the events themselves."""
    m = kept(event_messages(spark, sf_dir))
    members = admin_pyramid(m, levels=("month",), top="nation")["month", "nation"].where(F.substring_index("region_code", "/", -1).isin(*FOUR))
    return _shown(ranked_events(m, members, "month", "nation", rank.PRESETS["equal"], 5, "event_level"))


@query
def w3_events_weeks(spark, sf_dir):
    """The best events of the world in each of the four weeks."""
    m = kept(_four_weeks(event_messages(spark, sf_dir)))
    return _shown(ranked_events(m, admin_pyramid(m, levels=("week",))["week", "world"], "week", "world", rank.PRESETS["equal"], 5))


@query
def pyramid_mentions(spark, sf_dir):
    """The whole run from leaves through all levels of space and time: mentions held by each cell's events."""
    m = kept(event_cells(spark, sf_dir, "6h", 1))
    cells = rollup.build_pyramid(m, 1, ("6h", "12h", "day"), kept, USUAL)
    out = None
    for members, _ in cells.values():
        part = members.groupBy(*vectors.CELL).agg(F.sum("n_msgs").alias("n_mentions"), F.count_distinct("tag").alias("n_tags"))
        out = part if out is None else out.union(part)
    return out


_PYRAMID_SQL = " UNION ALL ".join(
    f"SELECT '{x}' AS frame_level, frame_id, region_code, count(*) AS n_mentions, count(DISTINCT tag) AS n_tags FROM (SELECT {sql.FRAMES[x]} AS frame_id, left(code, {n}) AS region_code, unnest(list_distinct(tags)) AS tag FROM coded) GROUP BY 2, 3" for x in ("6h", "12h", "day") for n in (1, 2)
)
SQL["pyramid_mentions"] = f"WITH {sql.EVENTS}, coded AS (SELECT *, {sql.quad(1)} AS code FROM evt) {_PYRAMID_SQL}"


@query
def w13_zoom_stored(spark, sf_dir):
    """A session over stored cells, from the first day of the globe: four quarters, halves, six hours, their quarters, and back out."""
    m = kept(event_cells(spark, sf_dir, "6h", 1))
    cells = rollup.build_pyramid(m, 1, ("6h", "12h", "day"), kept, USUAL)
    atlas = explore.Atlas(spark, f"{folder(spark)}/atlas-{uuid.uuid4().hex}")
    atlas.store("members", functools.reduce(DataFrame.unionByName, (members for members, _ in cells.values())))
    day = cells["day", 0][0].agg(F.min("frame_id")).first()[0] or 0
    half, six, first = 2 * day, 4 * day, geo.ROOT + "1"
    steps = [
        atlas.cell("members", "day", day, geo.ROOT), atlas.zoom_in("members", "day", day, geo.ROOT), atlas.shorter("members", "day", day, geo.ROOT),
        atlas.shorter("members", "12h", half, geo.ROOT), atlas.zoom_in("members", "6h", six, geo.ROOT), atlas.zoom_out("members", "6h", six, first),
        atlas.longer("members", "6h", six, geo.ROOT, "day"),
    ]
    seen = functools.reduce(DataFrame.unionByName, (c.withColumn("step", F.lit(n)) for n, c in enumerate(steps)))
    return seen.groupBy("step", "frame_level", F.col("frame_id").cast("long").alias("frame_id"), F.col("region_code").cast("string").alias("region_code")).agg(F.sum("n_msgs").alias("n_mentions"), F.count_distinct("tag").alias("n_tags"))


SQL["w13_zoom_stored"] = (
    f"WITH {sql.EVENTS}, coded AS (SELECT *, {sql.quad(1)} AS code FROM evt), cells AS ({_PYRAMID_SQL}), start AS (SELECT min(frame_id) AS d FROM cells WHERE frame_level = 'day') "
    "SELECT step, frame_level, frame_id, region_code, n_mentions, n_tags FROM cells, start, LATERAL (VALUES "
    "(0, 'day', d, d, 1), (1, 'day', d, d, 2), (2, '12h', 2 * d, 2 * d + 1, 1), (3, '6h', 4 * d, 4 * d + 1, 1), (4, '6h', 4 * d, 4 * d, 2), (5, '6h', 4 * d, 4 * d, 1), (6, 'day', d, d, 1)"
    ") AS path(step, level, lo, hi, digits) WHERE frame_level = level AND frame_id BETWEEN lo AND hi AND length(region_code) = digits"
)


#: The 25 cells that are asked for, in parts: time level and area.
PARTS = {"month": ("month", "world"), "nation": ("month", "nation"), "week": ("week", "world"), "nation_week": ("week", "nation")}


def query_cells(msgs: DataFrame, names: tuple[str, ...] = tuple(PARTS)) -> DataFrame:
    """``msg_id`` with the cells of the 25 that it falls into: the month, four nations, four weeks, and four nations in four weeks."""
    four = F.col("place").isin(*FOUR)
    weeks = _four_weeks(msgs)
    of_part = {"month": msgs, "nation": msgs.where(four), "week": weeks, "nation_week": weeks.where(four)}
    out = None
    for part in names:
        (level, name), m = PARTS[part], of_part[part]
        m = m.select("msg_id", F.lit(part).alias("part"), area(name).alias("region"), timegrid.frame_id(F.col("ts"), level).alias("frame_id"))
        out = m if out is None else out.union(m)
    return out


def _placed(rated: DataFrame, depth: int) -> DataFrame:
    """``part, region, frame_id, rank, item`` by falling ``score``; an item that comes twice keeps its better place."""
    best = rated.groupBy(*CELL_KEY, "item").agg(F.max("score").alias("score"))
    place = F.row_number().over(Window.partitionBy(*CELL_KEY).orderBy(F.desc("score"), "item"))
    return best.withColumn("rank", place).where(F.col("rank") <= depth).select(*CELL_KEY, "rank", "item")


def _by_size(assigned: DataFrame, msgs: DataFrame, cells: DataFrame, depth: int) -> DataFrame:
    """Clusters of messages (``msg_id, cluster``) in each cell by their messages there, called by their most frequent tag."""
    here = kept(assigned.join(cells, "msg_id"))
    sizes = here.groupBy(*CELL_KEY, "cluster").agg(F.count("*").cast("double").alias("score"))
    tags = here.join(msgs.select("msg_id", F.explode("tags").alias("tag")), "msg_id").groupBy(*CELL_KEY, "cluster", "tag").agg(F.count("*").alias("n"))
    label = tags.groupBy(*CELL_KEY, "cluster").agg(F.max_by("tag", F.struct("n", "tag")).alias("item"))
    return _placed(sizes.join(label, [*CELL_KEY, "cluster"]), depth)


def method_rankings(msgs: DataFrame, depth: int = 50, cfg: EngineConfig = USUAL, parts: tuple[str, ...] = tuple(PARTS)) -> dict[str, DataFrame]:
    """``part, region, frame_id, rank, item`` by method: each clusters the messages itself and ranks its own clusters.

    An event goes by its most frequent tag, which is how events of different methods are told to be the same.
    Message clusters and seeded clusters are ranked by size, groups of bursting keywords by how much they burst;
    those know nothing of places, so that a cell lists the groups of its days with a keyword that occurs there.
    Only the cells of ``parts`` are ranked; the pyramid ends at what they ask for.
    """
    cells = kept(query_cells(msgs, parts))
    daily = msgs.withColumn("frame_id", timegrid.frame_id(F.col("ts"), "day"))

    def pyramid() -> DataFrame:
        levels, areas = zip(*(PARTS[part] for part in parts), strict=True)
        tree, own = admin_pyramid(msgs, cfg, tuple(x for x in ("week", "month") if x in levels), max(areas, key=AREAS.index)), None
        counts = tuple(kept(x) for x in day_counts(msgs))
        for part in parts:
            level, name = PARTS[part]
            m, c = (_four_weeks(msgs), tuple(map(_four_weeks_days, counts))) if level == "week" else (msgs, counts)
            found = ranked_events(m, tree[level, name], level, name, rank.PRESETS["equal"], depth, counts=c)
            found = found.select(F.lit(part).alias("part"), "region", "frame_id", F.get("tags", 0).alias("item"), "score")
            own = found if own is None else own.union(found)
        return _placed(own.join(cells.select(*CELL_KEY).distinct(), CELL_KEY, "left_semi"), depth)

    def by_message() -> DataFrame:
        found = baselines.message_clusters(daily, stale=7).select("msg_id", F.concat_ws("|", "region", "cluster").alias("cluster"))
        return _by_size(found, msgs, cells, depth)

    def seeded() -> DataFrame:
        found, _ = baselines.tag_seeded_clusters(msgs, "2024-01-08", dims=128)
        return _by_size(found.select("msg_id", F.col("cluster").cast("string").alias("cluster")), msgs, cells, depth)

    def bursts() -> DataFrame:
        words = kept(baselines.burst_keywords(daily))
        groups = baselines.burst_groups(words, baselines.keyword_pairs(daily, words)).join(words.select("frame_id", "keyword", "z"), ["frame_id", "keyword"])
        tagged = F.col("keyword").startswith("#")
        label = groups.groupBy(F.col("frame_id").alias("day"), "group", "score").agg(F.max_by("keyword", F.struct(tagged.cast("int").alias("t"), "z", "keyword")).alias("keyword"))
        terms = F.concat("words", F.transform("tags", lambda t: F.concat(F.lit("#"), t)))
        held = daily.select("msg_id", F.col("frame_id").alias("day"), F.explode(terms).alias("keyword")).join(F.broadcast(label.select("day", "keyword").distinct()), ["day", "keyword"], "left_semi")
        here = held.join(cells, "msg_id").select(*CELL_KEY, "day", "keyword").distinct().join(label, ["day", "keyword"])
        return _placed(here.withColumn("item", F.regexp_replace("keyword", "^#", "")), depth)

    # message clusters, a task for each region, come last, beside the pyramid's many short jobs
    found = together(msgs.sparkSession, {"pyramid": pyramid}, {"seeded_tags": seeded, "burst_words": bursts, "messages": by_message})
    return {name: found[name] for name in METHODS}


@query
def w1_four_methods(spark, sf_dir):
    """The month's best events in the world by the four methods, side by side."""
    m = kept(event_messages(spark, sf_dir))
    out = None
    for name, r in method_rankings(m, 5, parts=("month",)).items():
        r = r.select("rank", "item", F.lit(name).alias("method"))
        out = r if out is None else out.union(r)
    return out.groupBy("rank").pivot("method", list(METHODS)).agg(F.first("item"))


def _relevance(items: DataFrame, msgs: DataFrame, values: DataFrame, cell: list[str]) -> DataFrame:
    """What raters see and no method does: planted events where and when they are planted, else how high the items' messages are valued.

    ``items`` has ``cell, item``, ``msgs`` ``cell, msg_id, tags``, ``values`` ``msg_id, value``; the last cell column is a week or a month.
    """
    week = lambda d: F.expr(f"timestamp_ntz'{d}'")
    coarse = F.col("frame_id") >= 2024 * 12  # months count from year 0, weeks from 1970
    on = lambda d: coarse | (F.col("frame_id") == timegrid.frame_id(week(d), "week"))
    at = lambda name: (F.col("region") == geo.ROOT) | F.col("region").startswith(name)
    true = ((F.col("item") == "planted_burst") & on("2024-01-08")) | ((F.col("item") == "planted_both") & on("2024-01-15") & at("ASIA")) | ((F.col("item") == "planted_local") & F.col("region").startswith("AMERICA"))
    worth = msgs.join(values, "msg_id").select(*cell, "value", F.explode("tags").alias("item")).groupBy(*cell, "item").agg(F.avg("value").alias("value"))
    w = Window.partitionBy(*cell)
    met = items.join(worth, [*cell, "item"], "left").withColumn("share", F.percent_rank().over(w.orderBy(F.col("value").asc_nulls_first())))
    return met.select(*cell, "item", (F.when(true, 3.0).otherwise(0.0) + F.col("share")).alias("relevance"), F.row_number().over(w.orderBy("item")).alias("item_no"))


@query
def w5_ranking_quality(spark, sf_dir):
    """Mean average precision of the four methods over 25 cells, against ten simulated raters of the pool of all methods' best 50."""
    m = kept(event_messages(spark, sf_dir))
    ranked = method_rankings(m)
    values = tables.table(spark, sf_dir, "events").select(F.col("event_id").alias("msg_id"), "value")
    rated = _relevance(quality.pool(list(ranked.values()), CELL_KEY, 50), query_cells(m).join(m.select("msg_id", "tags"), "msg_id"), values, CELL_KEY)
    gold = kept(quality.majority_vote(quality.simulated_votes(rated, CELL_KEY), CELL_KEY).select(*CELL_KEY, "item"))
    out = None
    for name, r in ranked.items():
        row = quality.mean_average_precision(r.where("rank <= 10"), gold, CELL_KEY).select(F.lit(name).alias("method"), r6("map").alias("map"))
        out = row if out is None else out.union(row)
    return out


# costs


def _slices(spark, sf_dir) -> list[tuple[int, DataFrame]]:
    """Shares of the messages, which are made and stored once for all of them."""
    m = kept(order_cells(spark, sf_dir)).withColumn("frame_id", timegrid.frame_id(F.col("ts"), "month"))
    return [(25 * q, m.where(F.col("msg_id") % 4 < q)) for q in range(1, 5)]


def _run_method(name: str, m: DataFrame) -> DataFrame:
    if name == "pyramid":
        leaves = m.withColumn("frame_id", F.lit(0).cast("long"))
        return cluster.cluster_dynamic(leaves, replace(USUAL, mode="delta"))
    if name == "messages":
        return baselines.message_clusters(m, stale=24)
    if name == "seeded_tags":
        return baselines.tag_seeded_clusters(m, "1998-01-01", dims=128)[0]
    words = baselines.burst_keywords(m)
    return baselines.burst_groups(words, baselines.keyword_pairs(m, words))


METHODS = ("pyramid", "messages", "seeded_tags", "burst_words")


@query
def w6_running_time(spark, sf_dir):
    """Seconds and messages a second of each method by the share of messages it gets, after a warm-up; figures differ from run to run."""
    rows, warm = [], 1
    for share, m in _slices(spark, sf_dir):
        m = once(m)
        n = m.count()
        for name in METHODS:
            seconds = cost.timed(partial(_run_method, name, m), 1, warm)
            rows.append((share, name, n, seconds, cost.throughput(n, seconds)))
        m.unpersist()
        warm = 0
    return spark.createDataFrame(rows, "share int, method string, n_messages long, seconds double, messages_per_second double")


@query
def w7_index_size(spark, sf_dir):
    """Rows and bytes that each method keeps, by the share of messages.

    The event index of the pyramid's active tags; the terms of message clusters that haven't expired; the
    words of seeded tags; and the similarities of all keywords that occur together, which burst detection
    holds for every pair.
    """
    out = None
    for share, m in _slices(spark, sf_dir):
        leaves = m.withColumn("frame_id", F.lit(0).cast("long"))
        members = cluster.cluster_dynamic(leaves, replace(USUAL, mode="delta"))
        bag = vectors.event_bag(members.where("active"), vectors.bags(leaves, vectors.CELL, owners=vectors.frequent_tags(leaves, USUAL.activation)), vectors.CELL).select("region_code", "event_id", "space", "term", "cnt")
        assigned = baselines.message_clusters(m, stale=24).join(m.select("msg_id", "frame_id", "words", "tags"), "msg_id")
        last = assigned.groupBy("region").agg(F.max("frame_id").alias("last"))
        alive = assigned.groupBy("region", "cluster").agg(F.max("frame_id").alias("f")).join(last, "region").where("f >= last - 24").select("region", "cluster")
        terms = assigned.join(alive, ["region", "cluster"], "left_semi").select("region", "cluster", F.explode(F.concat("words", "tags")).alias("term"))
        pairs = baselines.keyword_pairs(m, baselines.keyword_rates(m)).groupBy("a", "b").agg(F.max("jaccard").alias("similarity"))
        parts = cost.index_size(pyramid=bag, messages=terms.groupBy("region", "cluster", "term").agg(F.count("*").alias("cnt")), seeded_tags=vectors.word_bag(m), burst_words=pairs).select(F.lit(share).alias("share"), F.col("part").alias("method"), "n_rows", "n_bytes")
        out = parts if out is None else out.union(parts)
    return out


@query
def w15_search_ablation(spark, sf_dir):
    """Searches among names as tags: exhaustive, pruned, term by term, and both, with what each reads and how often it is right."""
    m = vectors.with_words(tables.messages_from_orders(spark, sf_dir, "name"))
    owners = vectors.frequent_tags(m, USUAL.activation)
    v = kept(vectors.joint(vectors.bags(m, [], owners=owners)))
    together = once(vectors.tag_bag(m, [], False, owners).select("tag", F.col("term").alias("event_id")))
    exact = kept(nearest.exhaustive(v, v))
    lists = v.groupBy("space", "term").agg(F.count("*").alias("n"))
    every = v.join(lists, ["space", "term"]).agg(F.count("*").alias("terms_read"), (F.sum("n") - F.count("*")).alias("postings_read"))
    near = together.join(v.select(F.col("owner").alias("tag")).distinct(), "tag", "left_semi").join(v.select(F.col("owner").alias("event_id"), "space", "term"), "event_id").join(v.select(F.col("owner").alias("tag"), "space", "term"), ["tag", "space", "term"]).agg(F.lit(None).cast("long").alias("terms_read"), F.count("*").alias("postings_read"))
    walks = {f"early_stop_{o}": nearest.early_stop(v, v, [], o) for o in nearest.ORDERS} | {"early_stop_pruned": nearest.early_stop(v, v, together=together)}
    out = None
    for name, found, reads in [("exhaustive", exact, every), ("pruned", nearest.pruned_by_cooccurrence(v, v, together), near), *((n, w := kept(f), w.agg(F.sum("terms_read").alias("terms_read"), F.sum("postings_read").alias("postings_read"))) for n, f in walks.items())]:
        right = cost.pruning_recall(exact, found.select("tag", "event_id")).select("searches", "same")
        row = right.join(reads, F.lit(True)).select(F.lit(name).alias("search"), "searches", "same", "terms_read", "postings_read")
        out = row if out is None else out.union(row)
    return out


# learning, choosing and zooming


@query
def w8_learned_weights(spark, sf_dir):
    """Weights of the factors by logistic regression: the ten tags of a region's two weeks that raters vote for, against its others."""
    m = once(_four_weeks(tables.messages_from_events(spark, sf_dir)).where("region = 'AMERICA'"))
    f = once(coarse_factors(_four_weeks(tables.messages_from_events(spark, sf_dir)), "week", F.col("region")).where("region = 'AMERICA'"))
    two = f.withColumn("w", F.dense_rank().over(Window.orderBy("frame_id"))).where("w <= 2")
    cell = ["region", "frame_id"]
    values = tables.table(spark, sf_dir, "events").select(F.col("event_id").alias("msg_id"), "value")
    held = m.select("region", timegrid.frame_id(F.col("ts"), "week").alias("frame_id"), "msg_id", "tags")
    rated = _relevance(two.select(*cell, F.col("tag").alias("item")), held, values, cell)
    best = quality.majority_vote(quality.simulated_votes(rated, cell), cell).select(*cell, F.col("item").alias("tag"), F.lit(1).alias("label"))
    labelled = two.join(best, [*cell, "tag"], "left").withColumn("label", F.coalesce("label", F.lit(0)))
    weights, intercept = rank.learn_weights(labelled)
    return spark.createDataFrame([(n, float(w)) for n, w in zip((*rank.FACTORS, "intercept"), (*weights, intercept), strict=True)], "name string, weight double")


@query
def w9_worked_search(spark, sf_dir):
    """The small two-event search: one term is read before it stops."""
    lists = {("w", "1"): {"e1": 0.8, "e2": 0.1}, ("w", "2"): {"e1": 0.1, "e2": 0.2}}
    most = {t: max(v.values()) for t, v in lists.items()}
    rows = [(n + 1, s.term[1], s.leader, round(s.leader_sim, 6), round(s.runner_sim, 6), round(s.remainder, 6)) for n, s in enumerate(nearest.search_steps({("w", "1"): 0.8, ("w", "2"): 0.2}, lists, most))]
    return spark.createDataFrame(rows, "step int, term string, leader string, leader_sim double, runner_sim double, remainder double")


@query
def w11_weight_grid(spark, sf_dir):
    """The early-stopping walk under 63 triples of weights and four k on the regions' months: depth, accesses, and whether its best are those of sorting all."""
    f = coarse_factors(tables.messages_from_events(spark, sf_dir), "month", F.col("region"))
    f = once(f.select("region", F.col("tag").alias("event_id"), *(r6(F.coalesce(F.col(c), F.lit(0.0))).alias(c) for c in rank.FACTORS)))
    ks = [1, 5, 10, 50]
    walked = once(rank._walked(f, sql.GRID, ["region"], "event_id"))
    part = ["region", "w_id"]
    depths = rank._stops(walked, ks, part)
    # the best among the events seen at the stop against the best of all
    met = walked.join(depths, part)
    best = lambda df, name: df.withColumn("r", F.row_number().over(Window.partitionBy(*part, "k").orderBy(F.desc("score"), "event_id"))).where("r <= k").groupBy(*part, "k").agg(F.bit_xor(F.xxhash64("r", "event_id")).alias(name))
    same = best(met.where("seen <= depth"), "a").join(best(met, "b"), [*part, "k"]).select("region", "w_id", "k", (F.col("a") == F.col("b")).alias("same_as_full"))
    weights = spark.createDataFrame([(n, *map(float, w)) for n, w in enumerate(sql.GRID)], "w_id int, w_pop double, w_burst double, w_local double")
    counts = rank.topk_grid(f, sql.GRID, ks, ["region"])
    named = counts.select("*", *(F.get("weights", i).alias(c) for i, c in enumerate(("w_pop", "w_burst", "w_local")))).drop("weights")
    return named.join(F.broadcast(weights), ["w_pop", "w_burst", "w_local"]).join(same, ["region", "w_id", "k"]).drop("w_id")


@query
def w13_zoom_session(spark, sf_dir):
    """One path in and out of space and time: messages and best tag of each cell on it."""
    m = tables.messages_from_events(spark, sf_dir)
    path = [("month", F.lit(WORLD)), ("month", F.col("region")), ("month", F.col("place")), ("week", F.col("place")), ("day", F.col("place"))]
    out = None
    for n, (level, region) in enumerate(path):
        frame = timegrid.frame_id(F.col("ts"), level)
        counts = m.select(region.alias("region"), frame.alias("frame_id"), F.explode("tags").alias("tag")).groupBy("region", "frame_id", "tag").agg(F.count("*").alias("n"))
        w = Window.partitionBy("region", "frame_id").orderBy(F.desc("n"), "tag")
        best = counts.withColumn("r", F.row_number().over(w)).where("r = 1").select(F.lit(n).alias("step"), F.lit(level).alias("frame_level"), "region", "frame_id", "tag", "n")
        out = best if out is None else out.union(best)
    return out


@query
def w14_stemming(spark, sf_dir):
    """Vocabulary before and after stemming, by language."""
    from ..functions.text import WORD, stemmed

    words = tables.table(spark, sf_dir, "documents").select("lang", F.explode(F.regexp_extract_all(F.lower("text"), F.lit(WORD), 1)).alias("word")).distinct()
    return stemmed(words).groupBy("lang").agg(F.count_distinct("word").alias("words"), F.count_distinct("stem").alias("stems"))


ABLATIONS = {
    "no_split": {"enable": ("merge",)}, "no_merge": {"enable": ("split",)}, "no_checks": {"enable": ()}, "no_gate": {"activation": 0},
    "words_only": {"word_weight": 1.0, "tag_weight": 0.0}, "tags_only": {"word_weight": 0.0, "tag_weight": 1.0}, "without_self": {"include_self": False},
    "floor_0": {"floor": 0.0}, "floor_30": {"floor": 0.3}, "strict": {"strict": True}, "all_candidates": {"candidates": "all"}, "cooccur": {"prune": "cooccur"},
}


@query
def w16_ablations(spark, sf_dir):
    """Quality with one setting changed at a time.

    Messages and bags are stored once for all settings, and what each setting finds is stored before the next
    one starts, so that no plan holds more than one of them.
    """
    m, bags, found = kept(order_cells(spark, sf_dir)), {}, {}
    for name, change in ABLATIONS.items():
        cfg = replace(USUAL, **change)
        if cfg.include_self not in bags:
            bags[cfg.include_self] = kept(vectors.bags(m, vectors.CELL, cfg.include_self))
        leaves = kept(cluster.cluster_dynamic(m, cfg))
        found[name] = kept(rollup.to_root(leaves, bags[cfg.include_self], cfg)[0].select(F.col("tag").alias("item"), F.col("event_id").alias("cluster")))
    return _scored(found, _gold(spark, sf_dir))


@query
def b_messages(spark, sf_dir):
    """Message-level clusters of each region, the largest first, with labels."""
    m = order_cells(spark, sf_dir).withColumn("frame_id", timegrid.frame_id(F.col("ts"), "month"))
    return baselines.cluster_labels(baselines.message_clusters(m, stale=24), m).select("region", "cluster", "size", F.array_join("label", " ").alias("label"))


@query
def b_seeded_tags(spark, sf_dir):
    return baselines.tag_seeded_clusters(order_cells(spark, sf_dir), "1998-01-01", dims=128)[0].groupBy("cluster").agg(F.count("*").alias("n"))
