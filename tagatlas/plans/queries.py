"""Registered queries over the given tables, one for each operator, variant, measure or workload."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import geo, timegrid
from ..operators import baselines, cluster, cost, factors, nearest, quality, rank, vectors
from ..sources import tables
from . import workloads
from .config import EngineConfig

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
DAYS, K, TOP = "day", 7, 5
WEIGHTS = (1.0, 1.0, 1.0)


def query(f: Query) -> Query:
    QUERIES[f.__name__] = f
    return f


def r6(c: str | Column) -> Column:
    """Six digits; the nudge keeps values that lie between two of them from turning on the last bit."""
    c = F.col(c) if isinstance(c, str) else c
    return F.round(c + 1e-9, 6) + 0.0


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tables.messages_from_events(spark, sf_dir)


def orders(spark: SparkSession, sf_dir: str, level: str = "brand") -> DataFrame:
    return vectors.with_words(tables.messages_from_orders(spark, sf_dir, level))


def order_bags(spark: SparkSession, sf_dir: str, include_self: bool = True) -> DataFrame:
    return vectors.bags(orders(spark, sf_dir), [], include_self)


def order_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return vectors.joint(order_bags(spark, sf_dir))


def day_factors(msgs: DataFrame, region: str | Column = "region", members: DataFrame | None = None) -> DataFrame:
    """All three factors of every tag, by region and day, where it was seen; of events, if ``members`` tells their tags."""
    day = timegrid.frame_id(F.col("ts"), DAYS)
    total, found = factors.totals(msgs, region, day), factors.mentions(msgs, region, day)
    owner = "tag"
    if members is not None:
        found, owner = factors.event_mentions(found, members), "event_id"
    pop = factors.popularity(found, total, owner)
    return factors.local_of_seen(factors.burst_of_seen(pop, total, K, owner=owner), total, owner=owner)


# messages, places and frames


@query
def messages_events(spark, sf_dir):
    return events(spark, sf_dir).select("msg_id", "ts", "user_id", "place", "region", "nation", "lon", "lat", F.array_join("tags", ",").alias("tags"))


@query
def messages_orders(spark, sf_dir):
    return tables.messages_from_orders(spark, sf_dir).select("msg_id", "ts", "user_id", "place", "region", F.array_join("tags", ",").alias("tags"), "text")


@query
def messages_orders_names(spark, sf_dir):
    return tables.messages_from_orders(spark, sf_dir, "name_brand").select("msg_id", F.array_join("tags", ",").alias("tags"))


@query
def messages_documents(spark, sf_dir):
    return tables.messages_from_documents(spark, sf_dir).select("msg_id", "ts", "region", "place", F.array_join("tags", ",").alias("tags"))


@query
def planted_topics(spark, sf_dir):
    return tables.planted_topics(spark, sf_dir, 3).select("msg_id", F.array_join("tags", ",").alias("tags"), "text")


@query
def quad_codes(spark, sf_dir):
    m = events(spark, sf_dir)
    return m.select("msg_id", *(geo.quad_code(F.col("lon"), F.col("lat"), n).alias(f"code_{n}") for n in (1, 3)), geo.quad_code(F.col("lon"), F.col("lat"), 3, "mercator").alias("code_mercator"))


@query
def admin_codes(spark, sf_dir):
    m = events(spark, sf_dir)
    return m.groupBy(geo.admin_code(F.col("region"), F.col("place")).alias("code")).agg(F.count("*").alias("n"))


@query
def frame_ids(spark, sf_dir):
    m = events(spark, sf_dir)
    return m.select("msg_id", *(timegrid.frame_id(F.col("ts"), x).alias(f"f_{x}") for x in timegrid.LEVELS))


@query
def cell_counts_cube(spark, sf_dir):
    m = events(spark, sf_dir).withColumn("code", geo.quad_code(F.col("lon"), F.col("lat"), 2))
    return timegrid.cell_counts(m, "code", 2, ("6h", "12h", "day", "week", "month"))


@query
def cells_of_messages(spark, sf_dir):
    """The same counts through a row per message and cell, as a check of the rolled-up form."""
    m = events(spark, sf_dir).withColumn("code", geo.quad_code(F.col("lon"), F.col("lat"), 1))
    return timegrid.cells(m, "code", ("6h", "day")).groupBy("frame_level", "frame_id", "region_code").agg(F.count("*").alias("n"))


@query
def adaptive_leaves(spark, sf_dir):
    m = events(spark, sf_dir).withColumn("code", geo.quad_code(F.col("lon"), F.col("lat"), 4))
    return geo.adaptive_leaves(m, "code", 400).groupBy("leaf").agg(F.count("*").alias("n"))


def _hidden(spark, sf_dir) -> DataFrame:
    odd = F.col("user_id") % 2 == 1
    return events(spark, sf_dir).withColumn("lon", F.when(~odd, F.col("lon"))).withColumn("lat", F.when(~odd, F.col("lat")))


@query
def place_density(spark, sf_dir):
    d = geo.fit_place_density(_hidden(spark, sf_dir), 3)
    return d.select("place", "cell", "n", r6("prob").alias("prob"), r6("cum_lo").alias("cum_lo"), r6("cum_hi").alias("cum_hi"))


@query
def impute_coordinates(spark, sf_dir):
    hidden = _hidden(spark, sf_dir)
    return geo.impute_coordinates(hidden, geo.fit_place_density(hidden, 3), 7).where("imputed").select("msg_id", "place", "cell", "lon", "lat")


# bags, vectors and similarity


@query
def word_bags(spark, sf_dir):
    return vectors.word_bag(orders(spark, sf_dir)).select("tag", "term", "cnt")


@query
def cotag_bags(spark, sf_dir):
    return vectors.tag_bag(orders(spark, sf_dir)).select("tag", "term", "cnt")


@query
def bag_norms(spark, sf_dir):
    return order_bags(spark, sf_dir).groupBy("tag", "space").agg(F.sum(F.col("cnt") * F.col("cnt")).cast("long").alias("squares"), r6(F.sqrt(F.sum(F.col("cnt") * F.col("cnt")))).alias("norm"))


@query
def bag_weights(spark, sf_dir):
    w = vectors.weigh(order_bags(spark, sf_dir), "tf_idf").select("tag", "space", "term", r6("w").alias("tf_idf"))
    return w.join(vectors.weigh(order_bags(spark, sf_dir), "log_tf").select("tag", "space", "term", r6("w").alias("log_tf")), ["tag", "space", "term"])


@query
def tag_similarity(spark, sf_dir):
    v = order_vectors(spark, sf_dir)
    return vectors.similarity(v, v).where("a < b").select("a", "b", r6("sim").alias("sim"))


@query
def tag_similarity_without_self(spark, sf_dir):
    v = vectors.joint(order_bags(spark, sf_dir, False))
    return vectors.similarity(v, v).where("a < b").select("a", "b", r6("sim").alias("sim"))


def _one_space(spark, sf_dir, word: float) -> DataFrame:
    v = vectors.joint(order_bags(spark, sf_dir), word, 1 - word)
    return vectors.similarity(v, v).where("a < b").select("a", "b", r6("sim").alias("sim"))


QUERIES["tag_similarity_words_only"] = partial(_one_space, word=1.0)
QUERIES["tag_similarity_tags_only"] = partial(_one_space, word=0.0)


@query
def top_cotags(spark, sf_dir):
    return vectors.top_cotags(vectors.tag_bag(orders(spark, sf_dir)), TOP)


@query
def top_terms(spark, sf_dir):
    return vectors.top_terms(vectors.word_bag(orders(spark, sf_dir)), TOP)


@query
def cooccurrence_profile(spark, sf_dir):
    p = cost.cooccurrence_profile(events(spark, sf_dir))
    return p.select("n_messages", "n_tags", "n_with_cotag", r6("share_with_cotag").alias("share_with_cotag"), r6("mean_cotags").alias("mean_cotags"), "max_cotags")


# nearest search


@query
def index_max_partial(spark, sf_dir):
    _, most = nearest.build_index(order_vectors(spark, sf_dir))
    return most.select("space", "term", r6("max_w").alias("max_w"))


@query
def nearest_exhaustive(spark, sf_dir):
    v = order_vectors(spark, sf_dir)
    return nearest.exhaustive(v, v).select("tag", "event_id", r6("sim").alias("sim"))


def _together(spark, sf_dir) -> DataFrame:
    return vectors.tag_bag(orders(spark, sf_dir), [], False).select("tag", F.col("term").alias("event_id"))


@query
def nearest_pruned(spark, sf_dir):
    v = order_vectors(spark, sf_dir)
    return nearest.pruned_by_cooccurrence(v, v, _together(spark, sf_dir)).select("tag", "event_id", r6("sim").alias("sim"))


def _early(spark, sf_dir, order: str) -> DataFrame:
    v = order_vectors(spark, sf_dir)
    return nearest.early_stop(v, v, [], order).select("tag", "event_id", r6("sim").alias("sim"))


for _order in nearest.ORDERS:
    QUERIES[f"nearest_early_stop_{_order}"] = partial(_early, order=_order)


@query
def nearest_work(spark, sf_dir):
    """Terms and postings read by the early stop, for each order of terms, beside all there are."""
    v = order_vectors(spark, sf_dir)
    parts = [nearest.early_stop(v, v, [], o).agg(F.lit(o).alias("term_order"), F.sum("terms_read").alias("terms_read"), F.sum("postings_read").alias("postings_read")) for o in nearest.ORDERS]
    lists, _ = nearest.build_index(v)
    every = v.join(lists.groupBy("space", "term").agg(F.count("*").alias("n")), ["space", "term"]).agg(F.lit("exhaustive").alias("term_order"), F.count("*").alias("terms_read"), (F.sum("n") - F.count("*")).alias("postings_read"))
    out = every
    for p in parts:
        out = out.union(p)
    return out


@query
def pruning_recall(spark, sf_dir):
    v = order_vectors(spark, sf_dir)
    return cost.pruning_recall(nearest.exhaustive(v, v), nearest.pruned_by_cooccurrence(v, v, _together(spark, sf_dir)))


@query
def event_thresholds(spark, sf_dir):
    return cluster.thresholds(order_vectors(spark, sf_dir)).select("event_id", r6("threshold").alias("threshold"))


# factors, scores and lists


@query
def popularity(spark, sf_dir):
    m, day = events(spark, sf_dir), timegrid.frame_id(F.col("ts"), DAYS)
    return factors.popularity(factors.mentions(m, "region", day), factors.totals(m, "region", day)).select("region", "frame_id", "tag", "freq", "total", r6("pop").alias("pop"))


@query
def burstiness(spark, sf_dir):
    return day_factors(events(spark, sf_dir)).select("region", "frame_id", "tag", r6("burst").alias("burst"))


@query
def localness(spark, sf_dir):
    return day_factors(events(spark, sf_dir)).select("region", "frame_id", "tag", r6("local").alias("local"))


@query
def score_full(spark, sf_dir):
    f = day_factors(events(spark, sf_dir)).withColumn("score", rank.score(WEIGHTS))
    return f.select("region", "frame_id", "tag", r6("score").alias("score"))


def _rounded(spark, sf_dir) -> DataFrame:
    """Factors rounded before they are ranked, so that engines agree on ties."""
    f = day_factors(events(spark, sf_dir))
    return f.select("region", "frame_id", F.col("tag").alias("event_id"), r6("pop").alias("pop"), r6(F.coalesce("burst", F.lit(0.0))).alias("burst"), r6("local").alias("local"))


CELL_DAY = ["region", "frame_id"]


def _topk(spark, sf_dir, how: Callable, weights: tuple[float, float, float], k: int) -> DataFrame:
    return how(_rounded(spark, sf_dir), weights, k, CELL_DAY).select(*CELL_DAY, "rank", "event_id", r6("score").alias("score"))


for _name, _weights in rank.PRESETS.items():
    QUERIES[f"topk_full_{_name}"] = partial(_topk, how=rank.full_topk, weights=_weights, k=TOP)
    QUERIES[f"topk_threshold_{_name}"] = partial(_topk, how=rank.threshold_topk_sql, weights=_weights, k=TOP)
QUERIES["topk_threshold_negative"] = partial(_topk, how=rank.threshold_topk_sql, weights=(1.0, 1.0, -1.0), k=3)


@query
def sorted_lists(spark, sf_dir):
    """The lists to their ends."""
    return rank.sorted_lists(_rounded(spark, sf_dir), CELL_DAY)


@query
def sorted_lists_whole(spark, sf_dir):
    """The lists to any depth, as the top-k walk reads them."""
    return rank.sorted_lists(_rounded(spark, sf_dir), CELL_DAY)


def rule_events(msgs: DataFrame) -> DataFrame:
    """``event_id, tag``: events by rule instead of clustering, so that SQL can follow."""
    t = F.col("tag")
    name = F.when(t.rlike("^k[0-9]+$"), F.concat(F.lit("keys"), F.right(t, F.lit(1)))).when(t.startswith("planted"), "planted").otherwise("types")
    return msgs.select(F.explode("tags").alias("tag")).distinct().select(name.alias("event_id"), "tag")


@query
def event_factors_weighted(spark, sf_dir):
    """Factors of events as means over their tags, weighted by the tags' messages."""
    m = events(spark, sf_dir)
    f = day_factors(m)
    members = f.select("region", "frame_id", "tag", F.col("freq").alias("n_msgs")).join(rule_events(m), "tag")
    return factors.event_factors(f, members).select("region", "frame_id", "event_id", "n_msgs", r6("pop").alias("pop"), r6("burst").alias("burst"), r6("local").alias("local"))


@query
def event_factors_own(spark, sf_dir):
    """Factors of the events themselves, whose messages count once."""
    m = events(spark, sf_dir)
    return day_factors(m, members=rule_events(m)).select("region", "frame_id", "event_id", "freq", r6("pop").alias("pop"), r6("burst").alias("burst"), r6("local").alias("local"))


@query
def event_factors_summed(spark, sf_dir):
    """Popularity of events by the sum of their tags' mentions."""
    m, day = events(spark, sf_dir), timegrid.frame_id(F.col("ts"), DAYS)
    found = factors.event_mentions(factors.mentions(m, "region", day), rule_events(m))
    return factors.popularity(found, factors.totals(m, "region", day), "event_id", "sum").select("region", "frame_id", "event_id", "freq", r6("pop").alias("pop"))


@query
def top_events_own(spark, sf_dir):
    """The best events of each region and week by their own factors."""
    m = events(spark, sf_dir)
    return workloads._top(workloads.coarse_factors(m, "week", F.col("region"), members=rule_events(m)), WEIGHTS)


@query
def coarse_burst_mean(spark, sf_dir):
    return workloads.coarse_factors(events(spark, sf_dir), "week", F.col("region"), how="mean").select("region", "frame_id", F.col("tag").alias("event_id"), r6(F.coalesce("burst", F.lit(0.0))).alias("burst"))


@query
def coarse_burst_own(spark, sf_dir):
    """Burstiness of weeks against two weeks before, instead of their days'."""
    return workloads.coarse_factors(events(spark, sf_dir), "week", F.col("region"), how="own", k=2).select("region", "frame_id", F.col("tag").alias("event_id"), r6(F.coalesce("burst", F.lit(0.0))).alias("burst"))


@query
def topic_cells(spark, sf_dir):
    """Counts of cells with the topic (here the type of event) as a fourth dimension."""
    m = events(spark, sf_dir).withColumn("code", geo.quad_code(F.col("lon"), F.col("lat"), 1)).withColumn("topic", F.get("tags", 0))
    return timegrid.cells(m, "code", ("day",), topic="topic").groupBy("topic", "frame_level", "frame_id", "region_code").agg(F.count("*").alias("n"))


@query
def w10_factor_illustration(spark, sf_dir):
    """A history that bursts and a profile that is local, as small series."""
    total = lambda rows: spark.createDataFrame(rows, "region string, frame_id long, total long")
    pops = lambda rows: spark.createDataFrame(rows, "region string, frame_id long, tag string, pop double, total long")
    series = [0.10, 0.12, 0.08, 0.10, 0.20]
    b = factors.burst_of_seen(pops([("r", k, "t", p, 100) for k, p in enumerate(series)]), total([("r", k, 100) for k in range(5)]), 4)
    profile = [0.4, 0.01, 0.01, 0.01]
    loc = factors.local_of_seen(pops([(f"r{k}", 0, "t", p, 100) for k, p in enumerate(profile)]), total([(f"r{k}", 0, 100) for k in range(4)]))
    return b.select(F.lit("burst").alias("factor"), F.col("frame_id").alias("pos"), r6("burst").alias("value")).union(loc.select(F.lit("local"), F.substring("region", 2, 1).cast("long"), r6("local")))


@query
def week_tag_sets(spark, sf_dir):
    """Set operations: tags of each place that the first two weeks share, that went and that came."""
    t = events(spark, sf_dir).select(timegrid.frame_id(F.col("ts"), "week").alias("w"), "place", F.explode("tags").alias("tag")).distinct()
    first = t.agg(F.min("w").alias("first"))
    week = lambda n: t.join(F.broadcast(first), F.col("w") == F.col("first") + n).select("place", "tag")
    a, b = week(0), week(1)
    parts = {"both": a.intersect(b), "gone": a.exceptAll(b), "new": b.subtract(a)}
    out = None
    for kind, df in parts.items():
        df = df.select(F.lit(kind).alias("kind"), "place", "tag")
        out = df if out is None else out.unionByName(df)
    return out


@query
def bag_sums_by_udaf(spark, sf_dir):
    """A user-defined aggregate beside the built-in sum: squares of a bag's counts by Arrow batches."""

    @F.pandas_udf("double")
    def squares(counts: pd.Series) -> float:
        return float((counts.astype(float) ** 2).sum())

    return order_bags(spark, sf_dir).groupBy("tag").agg(squares("cnt").alias("q")).join(order_bags(spark, sf_dir).groupBy("tag").agg(F.sum("cnt").alias("n")), "tag").select("tag", "n", r6("q").alias("squares"))


@query
def cells_in_boxes(spark, sf_dir):
    """Theta join: messages of the places' counts against a few boxes of the map, which overlap."""
    boxes = spark.createDataFrame([("west", -180, -60, -90, 90), ("north", -180, 180, 30, 90), ("middle", -60, 60, -30, 30)], "box string, x0 int, x1 int, y0 int, y1 int")
    m = events(spark, sf_dir).groupBy("lon", "lat", "place").agg(F.count("*").alias("n"))
    inside = (F.col("lon") >= F.col("x0")) & (F.col("lon") < F.col("x1")) & (F.col("lat") >= F.col("y0")) & (F.col("lat") < F.col("y1"))
    return m.join(F.broadcast(boxes), inside).groupBy("box", "place").agg(F.sum("n").alias("n"))


@query
def topk_accesses(spark, sf_dir):
    return rank.topk_accesses(_rounded(spark, sf_dir), WEIGHTS, TOP, CELL_DAY)


@query
def topk_rounds(spark, sf_dir):
    """The walk in rounds over prefixes, for the whole month and globe as one cell."""
    f = workloads.month_factors(events(spark, sf_dir))
    f = f.select(F.col("tag").alias("event_id"), r6("pop").alias("pop"), r6("burst").alias("burst"), r6("local").alias("local"))
    got = rank.threshold_topk(rank.sorted_lists(f), f, WEIGHTS, 10, 16)
    rows = [(n + 1, e, float(s), got.depth, got.sorted_accesses) for n, (e, s) in enumerate(got.rows)]
    return spark.createDataFrame(rows, "rank int, event_id string, score double, depth int, sorted_accesses int")


# the space-time pyramid of counts


@query
def spatial_counts(spark, sf_dir):
    m = events(spark, sf_dir).withColumn("code", geo.quad_code(F.col("lon"), F.col("lat"), 3))
    leaf = m.select("code", F.explode("tags").alias("tag")).groupBy("code", "tag").agg(F.count("*").alias("n"))
    return leaf.select(F.explode(geo.ancestors(F.col("code"))).alias("region_code"), "tag", "n").groupBy("region_code", "tag").agg(F.sum("n").alias("n"))


@query
def temporal_counts(spark, sf_dir):
    m = events(spark, sf_dir)
    base = m.select(timegrid.frame_id(F.col("ts")).alias("b"), F.explode("tags").alias("tag")).groupBy("b", "tag").agg(F.count("*").alias("n"))
    day = base.groupBy(timegrid.above(F.col("b"), "6h", "day").alias("frame_id"), "tag").agg(F.sum("n").alias("n"))
    week = day.groupBy(timegrid.above(F.col("frame_id"), "day", "week").alias("frame_id"), "tag").agg(F.sum("n").alias("n"))
    return day.select(F.lit("day").alias("frame_level"), "frame_id", "tag", "n").union(week.select(F.lit("week"), "frame_id", "tag", "n"))


# measures of quality


def _clusterings(spark, sf_dir) -> tuple[DataFrame, DataFrame]:
    """Embedding labels as gold, and clusters by the sign of three components as a found clustering."""
    e = tables.table(spark, sf_dir, "embeddings").where("embedding is not null")
    sign = lambda i, w: F.when(F.get("embedding", i) > 0, w).otherwise(0)
    pred = e.select(F.col("vec_id").alias("item"), (sign(0, 1) + sign(1, 2) + sign(2, 4)).cast("string").alias("cluster"))
    return pred, e.select(F.col("vec_id").alias("item"), F.col("label").cast("string").alias("cluster"))


def _nmi(spark, sf_dir, norm: str) -> DataFrame:
    return quality.nmi(*_clusterings(spark, sf_dir), norm).select(r6("nmi").alias("nmi"))


QUERIES |= {f"nmi_{n}": partial(_nmi, norm=n) for n in ("sqrt", "arith", "min", "max", "joint")}


@query
def rand_index(spark, sf_dir):
    return quality.rand_index(*_clusterings(spark, sf_dir)).select("agreeing", "pairs", r6("rand_index").alias("rand_index"))


def _ranked_and_gold(spark, sf_dir) -> tuple[DataFrame, DataFrame]:
    f = _rounded(spark, sf_dir)
    ranked = rank.full_topk(f, rank.PRESETS["burst"], 10, CELL_DAY).select(*CELL_DAY, "rank", F.col("event_id").alias("item"))
    return ranked, rank.full_topk(f, rank.PRESETS["equal"], 10, CELL_DAY).select(*CELL_DAY, F.col("event_id").alias("item"))


@query
def precision_at(spark, sf_dir):
    return quality.precision_at(*_ranked_and_gold(spark, sf_dir), CELL_DAY).select(*CELL_DAY, "rank", "item", "hit", r6("precision").alias("precision"))


@query
def average_precision(spark, sf_dir):
    return quality.average_precision(*_ranked_and_gold(spark, sf_dir), CELL_DAY).select(*CELL_DAY, r6("ap").alias("ap"))


@query
def map_score(spark, sf_dir):
    return quality.mean_average_precision(*_ranked_and_gold(spark, sf_dir), CELL_DAY).select(r6("map").alias("map"))


@query
def pool_union(spark, sf_dir):
    f = _rounded(spark, sf_dir)
    lists = [rank.full_topk(f, w, 10, CELL_DAY).select(*CELL_DAY, "rank", F.col("event_id").alias("item")) for w in rank.PRESETS.values()]
    return quality.pool(lists, CELL_DAY, 10)


@query
def majority_vote(spark, sf_dir):
    f = workloads.month_factors(events(spark, sf_dir))
    items = f.select(F.lit("month").alias("q"), F.col("tag").alias("item"), r6(rank.score(WEIGHTS)).alias("relevance"))
    items = items.withColumn("item_no", F.row_number().over(Window.partitionBy("q").orderBy("item")))
    return quality.majority_vote(quality.simulated_votes(items, ["q"]), ["q"]).select("q", "rank", "item", "votes", r6("mean_rank").alias("mean_rank"))


# methods to compare with


def _daily(spark, sf_dir) -> DataFrame:
    """Tags as keywords, which SQL can follow; the workloads have words, too."""
    return events(spark, sf_dir).withColumn("words", F.array().cast("array<string>")).withColumn("frame_id", timegrid.frame_id(F.col("ts"), DAYS))


@query
def burst_keywords(spark, sf_dir):
    return baselines.burst_keywords(_daily(spark, sf_dir)).select("frame_id", "keyword", "n", r6("z").alias("z"))


@query
def keyword_pairs(spark, sf_dir):
    m = _daily(spark, sf_dir)
    return baselines.keyword_pairs(m, baselines.burst_keywords(m)).select("frame_id", "a", "b", "together", r6("jaccard").alias("jaccard"))


@query
def burst_groups(spark, sf_dir):
    m = _daily(spark, sf_dir)
    words = workloads.once(baselines.burst_keywords(m))
    return baselines.burst_groups(words, baselines.keyword_pairs(m, words)).select("frame_id", "group", "keyword", r6("score").alias("score"))


@query
def direct_tag_assignment(spark, sf_dir):
    m = tables.planted_topics(spark, sf_dir, 3)
    tags = m.select(F.explode("tags").alias("tag")).distinct().select("tag", ((F.regexp_extract("tag", r"(\d+)$", 1).cast("long") - 1) % 5).alias("cluster"))
    return baselines.direct_assignment(m, tags)


# supporting operators in the form that the methods use them


@query
def latest_closed_frame(spark, sf_dir):
    """As-of join by union and window: for each event, the last order frame of its user that began no later, by day of year."""
    e = tables.table(spark, sf_dir, "events").select("user_id", F.dayofyear("ts").alias("d"), F.col("event_id").alias("e"), F.lit(None).cast("long").alias("o"), F.lit(1).alias("side"))
    o = tables.table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("user_id"), F.dayofyear("o_orderdate").alias("d"), F.lit(None).cast("long").alias("e"), F.col("o_orderkey").alias("o"), F.lit(0).alias("side"))
    w = Window.partitionBy("user_id").orderBy("d", "side", "o", "e").rowsBetween(Window.unboundedPreceding, 0)
    return e.union(o).withColumn("last_order", F.last("o", ignorenulls=True).over(w)).where("side = 1").select(F.col("e").alias("event_id"), F.coalesce("last_order", F.lit(-1).cast("long")).alias("last_order"))


@query
def sliding_frames(spark, sf_dir):
    """Day-long windows that slide by six hours."""
    m = events(spark, sf_dir)
    w = m.groupBy(F.window("ts", "1 day", "6 hours").alias("w"), "region").agg(F.count("*").alias("n"))
    return w.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "region", "n")


@query
def tag_sessions(spark, sf_dir):
    """Bursts of a tag as sessions: mentions less than an hour apart belong together."""
    m = events(spark, sf_dir).select("ts", F.explode("tags").alias("tag"))
    gap = F.coalesce((timegrid.epoch_seconds(F.col("ts")) - F.lag(timegrid.epoch_seconds(F.col("ts"))).over(Window.partitionBy("tag").orderBy("ts"))) >= 3600, F.lit(True))
    number = F.sum(F.col("new").cast("long")).over(Window.partitionBy("tag").orderBy("ts").rangeBetween(Window.unboundedPreceding, 0))
    s = m.withColumn("new", gap).withColumn("session", number).groupBy("tag", "session").agg(F.count("*").alias("n"), F.min("ts").alias("first_ts"), F.max("ts").alias("last_ts"))
    return s.select("tag", "n", "first_ts", "last_ts")


@query
def newly_seen_tags(spark, sf_dir):
    """Anti join: tags of each day that no earlier day has."""
    m = events(spark, sf_dir)
    days = m.select(timegrid.frame_id(F.col("ts"), DAYS).alias("frame_id"), F.explode("tags").alias("tag")).distinct()
    first = days.groupBy("tag").agg(F.min("frame_id").alias("frame_id"))
    return days.join(first, ["tag", "frame_id"], "left_semi").groupBy("frame_id").agg(F.count("*").alias("n_new"))


@query
def approximate_reach(spark, sf_dir):
    """Users of each tag over the month by merging the days' sketches, rounded to tens of the exact count's size."""
    m = events(spark, sf_dir).select(timegrid.frame_id(F.col("ts"), DAYS).alias("d"), "user_id", F.explode("tags").alias("tag"))
    sketches = m.groupBy("d", "tag").agg(F.hll_sketch_agg("user_id", 12).alias("s"))
    merged = sketches.groupBy("tag").agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("about"))
    exact = m.groupBy("tag").agg(F.count_distinct("user_id").alias("n_users"))
    return exact.join(merged, "tag").select("tag", "n_users", (F.abs(F.col("about") - F.col("n_users")) <= F.greatest(F.lit(2.0), F.col("n_users") * 0.1)).alias("sketch_close"))


from . import sql as _sql  # noqa: E402

SQL = _sql.SQL
QUERIES |= workloads.QUERIES
SQL = SQL | workloads.SQL
