"""Hand-computed cases for similarity, search, clustering, merging, factors, ranking and measures."""

from collections import Counter
from dataclasses import replace

import pytest
from pyspark.sql import functions as F

from tagatlas.functions import geo, text, timegrid
from tagatlas.operators import factors, nearest, quality, rank, rollup, vectors
from tagatlas.operators.cluster import Bag, CellState, dot
from tagatlas.plans.config import EngineConfig

TWO_EVENTS = {("w", "1"): {"e1": 0.8, "e2": 0.1}, ("w", "2"): {"e1": 0.1, "e2": 0.2}}
MOST = {t: max(v.values()) for t, v in TWO_EVENTS.items()}


def test_search_stops_after_one_term():
    found = nearest.term_at_a_time({("w", "1"): 0.8, ("w", "2"): 0.2}, TWO_EVENTS, MOST)
    assert (found.event, found.terms_read, found.postings_read) == ("e1", 1, 2)
    assert found.similarity == pytest.approx(0.66)
    step = next(nearest.search_steps({("w", "1"): 0.8, ("w", "2"): 0.2}, TWO_EVENTS, MOST))
    assert (step.leader_sim, step.runner_sim, step.remainder) == pytest.approx((0.64, 0.08, 0.04))


def test_negative_weights_are_refused():
    with pytest.raises(ValueError):
        nearest.term_at_a_time({("w", "1"): -1.0}, TWO_EVENTS, MOST)


MESSAGES = [(1, ["x", "y"], ["a", "b"]), (2, ["x"], ["a", "c"]), (3, ["y", "z"], ["b"])]


@pytest.mark.parametrize(("kept", "want"), [(True, {"xy": 0.730297, "xz": 0.343834, "yz": 0.874546}), (False, {"xy": 0.219089, "xz": 0.822474, "yz": 0.268328})])
def test_similarity_of_three_tags(spark, kept, want):
    m = spark.createDataFrame([(i, t, w) for i, t, w in MESSAGES], "msg_id long, tags array<string>, words array<string>")
    v = vectors.joint(vectors.bags(m, [], kept))
    got = {r.a + r.b: r.sim for r in vectors.similarity(v, v).where("a < b").collect()}
    assert got == pytest.approx(want, abs=1e-6)
    state = CellState(EngineConfig(include_self=kept, activation=0, floor=2.0))
    for _, tags, words in MESSAGES:
        state.message(words, tags)
    own = {t: state.tags[t].bag.vector(state.cfg) for t in "xyz"}
    assert dot(own["x"], own["y"]) == pytest.approx(want["xy"], abs=1e-6)
    assert sum(w * w for w in own["x"].values()) == pytest.approx(1 if kept else 1, abs=1e-9)


def test_only_one_space_with_and_without_renormalising():
    alone = Bag(Counter(a=3), Counter())
    assert sum(w * w for w in alone.vector(EngineConfig()).values()) == pytest.approx(0.3)
    assert sum(w * w for w in alone.vector(EngineConfig(renormalize=True)).values()) == pytest.approx(1)


def fed(cfg, rounds):
    state = CellState(cfg)
    for words, tags, n in rounds:
        for _ in range(n):
            state.message(words, tags)
    return state


def test_activation_and_first_check():
    state = fed(EngineConfig(), [(["a"], ["x"], 30)])
    assert not state.tags["x"].active
    state.message(["a"], ["x"])
    assert state.tags["x"].active
    state = fed(EngineConfig(), [(["a"], ["x"], 59)])
    assert state.work["checks"] == 0
    state.message(["a"], ["x"])
    assert state.work["checks"] > 0


def test_similar_tags_join_and_dissimilar_do_not():
    cfg = EngineConfig(activation=2, check_every=5, include_self=False, renormalize=True)
    state = fed(cfg, [(["a", "b"], ["x"], 4), (["a", "b"], ["y"], 4), (["c"], ["z"], 4)])
    assert state.tags["x"].event == state.tags["y"].event != state.tags["z"].event


def test_printed_comparison_the_other_way_would_isolate_the_similar():
    state = CellState(EngineConfig(renormalize=True))
    assert state.place("x", 40, Bag(Counter(a=1))) == state.place("y", 40, Bag(Counter(a=1)))


def test_floor_zero_collapses():
    cfg = EngineConfig(renormalize=True, floor=0.0)
    state = CellState(cfg)
    for t, words in (("x", "ab"), ("y", "bc"), ("z", "cd")):
        state.place(t, 40, Bag(Counter(words)))
    assert len({s.event for s in state.tags.values()}) == 1


def test_drift_splits_and_merges():
    cfg = EngineConfig(activation=5, check_every=10, renormalize=True, include_self=False)
    state = fed(cfg, [(["a", "b"], ["x"], 8), (["a", "b"], ["y"], 8)])
    assert state.tags["x"].event == state.tags["y"].event
    for _ in range(60):
        state.message(["q", "r"], ["y"])
    assert state.tags["x"].event != state.tags["y"].event
    assert state.work["splits"] >= 1
    for _ in range(200):
        state.message(["q", "r"], ["x"])
    assert state.tags["x"].event == state.tags["y"].event
    assert state.work["merges"] >= 1


def test_strict_needs_more_than_the_threshold():
    bag = lambda: Bag(Counter(a=1))
    for strict, events in ((False, 1), (True, 2)):
        state = CellState(EngineConfig(renormalize=True, floor=1.0, strict=strict))
        state.place("x", 1, bag())
        state.place("y", 1, bag())
        assert len(state.events) == events


def content(**words):
    return {t: (40, Bag(Counter(w))) for t, w in words.items()}


def groups(state):
    return sorted(sorted(e.members) for e in state.events.values())


CFG = EngineConfig(renormalize=True)


def test_merge_cases():
    same = rollup.merge_events([{"e": {"h1", "h2"}}, {"e": {"h1", "h2"}}], content(h1="ab", h2="ab"), CFG)
    assert groups(same) == [["h1", "h2"]]
    apart = rollup.merge_events([{"e": {"h1"}}, {"e": {"h9"}}], content(h1="ab", h9="ab"), CFG)
    assert groups(apart) == [["h1"], ["h9"]]
    part = rollup.merge_events([{"e": {"h1", "h2"}}, {"e": {"h2", "h3"}}], content(h1="ab", h2="ab", h3="xyz"), CFG)
    assert groups(part) == [["h1", "h2"], ["h3"]]


def test_several_overlaps_are_one_component():
    children = [{"a": {"h1", "h2"}, "b": {"h3", "h4"}}, {"c": {"h2", "h3"}}]
    assert len(rollup.overlap_components(children)) == 1
    assert len(rollup._best_pairs(children)) == 2
    state = rollup.merge_events(children, content(h1="ab", h2="ab", h3="ab", h4="ab"), CFG)
    assert groups(state) == [["h1", "h2", "h3", "h4"]]


def test_children_folded_one_by_one():
    two = [{"e": {"h1", "h2"}}, {"e": {"h2", "h3"}}]
    alike = content(h1="ab", h2="ab", h3="xyz")
    assert groups(rollup.fold_events(two, alike, CFG)) == groups(rollup.merge_events(two, alike, CFG))
    assert groups(rollup.fold_events(two[:1], content(h1="ab", h2="ab"), CFG)) == [["h1", "h2"]]
    assert groups(rollup.fold_events([], {}, CFG)) == []
    # at once h1, h2 and h4 are the core, of cosine 3 / sqrt(33) = 0.52 with h3; folded, h1 is the core that rejects h2
    three = [{"e": {"h1", "h4"}}, {"e": {"h1", "h4"}}, {"e": {"h1", "h2"}}, {"e": {"h2", "h3"}}]
    apart = content(h1="ab", h4="ab", h2="xyz", h3="xyz")
    at_once, folded = (groups(f(three, apart, CFG)) for f in (rollup.merge_events, rollup.fold_events))
    assert at_once == [["h1", "h2", "h3", "h4"]] and folded == [["h1", "h4"], ["h2", "h3"]]
    # a gate that only the parent passes is looked at in the last step
    late = {t: (40, Bag(Counter("xy"))) for t in "abc"}
    assert groups(rollup.fold_events([{}, {}, {}], late, CFG)) == [["a", "b", "c"]]


def test_children_in_the_order_of_their_frames():
    assert sorted(["r|day|10", "r|day|9", "r|day|-1"], key=rollup._in_order) == ["r|day|-1", "r|day|9", "r|day|10"]


def test_tags_that_pass_the_gate_in_the_parent_only():
    contents = {"a": (40, Bag(Counter("xy"))), "b": (40, Bag(Counter("xy"))), "c": (3, Bag(Counter("xy")))}
    state = rollup.merge_events([{}, {}], contents, CFG)
    assert groups(state) == [["a", "b"], ["c"]]
    assert groups(rollup.merge_events([{}, {}], contents, replace(CFG, promote=False))) == [["a"], ["b"], ["c"]]


def test_quad_codes(spark):
    points = [(-90.0, 45.0, "11"), (90.0, 45.0, "12"), (-90.0, -45.0, "13"), (90.0, -45.0, "14"), (0.0, 0.0, "14"), (180.0, -90.0, "14"), (None, 1.0, None), (float("nan"), 1.0, None)]
    df = spark.createDataFrame(points, "lon double, lat double, want string")
    assert all(r.got == r.want for r in df.withColumn("got", geo.quad_code(F.col("lon"), F.col("lat"), 1)).collect())
    row = spark.range(1).select(geo.parent(F.lit("141")).alias("p"), geo.parent(F.lit("1")).alias("top"), geo.ancestors(F.lit("141")).alias("a"), geo.children(F.lit("1")).alias("c"), *(c.alias(n) for n, c in zip(("x", "y"), geo.cell_centre(F.lit("14")), strict=True))).first()
    assert (row.p, row.top, row.a, row.c, row.x, row.y) == ("14", None, ["1", "14", "141"], ["11", "12", "13", "14"], 90.0, -45.0)


def test_time_frames(spark):
    row = spark.sql("select timestamp_ntz'2024-01-01 13:00:00' ts").select(*(timegrid.frame_id(F.col("ts"), x).alias(f"l_{x}") for x in timegrid.LEVELS)).first()
    assert row.l_12h == row.l_6h // 2 and row.l_day == row.l_6h // 4 == 19723 and row.l_month == 2024 * 12 and row.l_year == 2024
    monday, sunday = (spark.sql(f"select timestamp_ntz'{d}' ts").select(timegrid.frame_id(F.col("ts"), "week")).first()[0] for d in ("2024-01-01", "2024-01-07"))
    assert monday == sunday
    closed = spark.createDataFrame([(0,), (1,), (2,)], "frame_id long")
    assert [r[0] for r in rollup.DyadicLedger.ready(closed, "12h").collect()] == [0]
    assert [r[0] for r in rollup.DyadicLedger.waiting(closed, "12h").collect()] == [2]


def series(spark, values, totals=None):
    rows = [("r", n, "t", 0, (totals or [100] * len(values))[n], float(v)) for n, v in enumerate(values)]
    return spark.createDataFrame(rows, "region string, frame_id long, tag string, freq long, total long, pop double")


@pytest.mark.parametrize(("values", "ddof", "want"), [([0.10, 0.12, 0.08, 0.10, 0.20], 0, 7.071068), ([0.10, 0.12, 0.08, 0.10, 0.20], 1, 6.123724), ([0.1] * 5, 0, 0.0), ([0.1, 0.1, 0.2], 0, None)])
def test_burstiness(spark, values, ddof, want):
    last = factors.burstiness(series(spark, values), 4, ddof=ddof).orderBy(F.desc("frame_id")).first().burst
    assert last == (pytest.approx(want, abs=1e-6) if want is not None else None)


def test_burst_of_what_never_was(spark):
    got = factors.burstiness(series(spark, [0, 0, 0, 0, 1 / 3], [339] * 5), 4).orderBy(F.desc("frame_id")).first()
    assert got.burst == pytest.approx(113)
    assert factors.burstiness(series(spark, [0, 0, 0, 0, 1 / 3]), 4, sd_floor=None).orderBy(F.desc("frame_id")).first().burst is None


def test_localness(spark):
    rows = [(r, 0, "t", 0, 10, p) for r, p in zip("abcd", (0.4, 0.0, 0.0, 0.0), strict=True)]
    df = spark.createDataFrame(rows, "region string, frame_id long, tag string, freq long, total long, pop double")
    got = [r.local for r in factors.localness(df).orderBy("region").collect()]
    assert got == pytest.approx([1.732051, -0.577350, -0.577350, -0.577350], abs=1e-6)
    assert factors.localness(df.limit(1)).first().local == 0
    assert factors.localness(df, exclude_self=True).orderBy("region").first().local == 0


def test_event_popularity_and_tag_weighted_popularity_differ(spark):
    tag = spark.createDataFrame([("r", 0, "a", 0.30, 0.0, 0.0), ("r", 0, "b", 0.10, 0.0, 0.0)], "region string, frame_id long, tag string, pop double, burst double, local double")
    members = spark.createDataFrame([("r", 0, "e", "a", 30), ("r", 0, "e", "b", 10)], "region string, frame_id long, event_id string, tag string, n_msgs long")
    assert factors.event_factors(tag, members).first().pop == pytest.approx(0.25)
    mentions = spark.createDataFrame([("r", 0, i, "a" if i < 30 else "b") for i in range(40)], "region string, frame_id long, msg_id long, tag string")
    total = spark.createDataFrame([("r", 0, 100)], "region string, frame_id long, total long")
    assert factors.popularity(factors.event_mentions(mentions, members), total, "event_id").first().pop == pytest.approx(0.40)


LISTS = [("a", 0.50, 1.0, 0.0), ("b", 0.40, 2.0, 1.0), ("c", 0.30, 0.5, 1.5), ("d", 0.20, 0.0, 0.5), ("e", 0.10, -0.5, -0.5), ("f", 0.05, -1.0, -1.0)]


@pytest.mark.parametrize(("k", "names", "depth"), [(1, "b", 2), (2, "bc", 3), (3, "bca", 3)])
def test_topk_depths(spark, k, names, depth):
    df = spark.createDataFrame(LISTS, "event_id string, pop double, burst double, local double")
    w = (1.0, 1.0, 1.0)
    got = rank.threshold_topk(rank.sorted_lists(df), df, w, k, block=1)
    assert ("".join(e for e, _ in got.rows), got.depth) == (names, depth)
    assert rank.topk_accesses(df, w, k).first().depth == depth
    assert [r.event_id for r in rank.full_topk(df, w, k).orderBy("rank").collect()] == list(names)


@pytest.mark.parametrize("weights", [(1.0, 0.5, -1.0), (0.0, 1.0, 0.0), (-1.0, 0.0, 2.0)])
@pytest.mark.parametrize("k", [1, 4, 9])
def test_topk_forms_agree(spark, weights, k):
    df = spark.createDataFrame(LISTS + [("g", 0.5, 1.0, 0.0)], "event_id string, pop double, burst double, local double")
    full = [(r.event_id, round(r.score, 9)) for r in rank.full_topk(df, weights, k).orderBy("rank").collect()]
    rounds = [(e, round(s, 9)) for e, s in rank.threshold_topk(rank.sorted_lists(df, weights=weights), df, weights, k, block=2).rows]
    plan = [(r.event_id, round(r.score, 9)) for r in rank.threshold_topk_sql(df, weights, k).orderBy("rank").collect()]
    assert full == rounds == plan


def test_topk_needs_a_positive_k(spark):
    df = spark.createDataFrame(LISTS, "event_id string, pop double, burst double, local double")
    with pytest.raises(ValueError):
        rank.threshold_topk(rank.sorted_lists(df), df, (1.0, 1.0, 1.0), 0)


def test_measures(spark):
    pred = spark.createDataFrame([(i, c) for i, c in enumerate("AAABBB")], "item long, cluster string")
    gold = spark.createDataFrame([(i, c) for i, c in enumerate("XXYYYY")], "item long, cluster string")
    assert quality.nmi(pred, gold).first().nmi == pytest.approx(0.479139, abs=1e-6)
    assert quality.nmi(pred, gold, "arith").first().nmi == pytest.approx(0.478704, abs=1e-6)
    assert quality.rand_index(pred, gold).first().rand_index == pytest.approx(2 / 3)
    one = spark.createDataFrame([(i, "Z") for i in range(6)], "item long, cluster string")
    assert quality.nmi(one, gold).first().nmi == 0 and quality.nmi(one, one).first().nmi == 1
    ranked = spark.createDataFrame([("q", n + 1, f"i{n}") for n in range(10)], "q string, rank int, item string")
    good = spark.createDataFrame([("q", "i0"), ("q", "i2"), ("q", "i3"), ("other", "i0")], "q string, item string")
    got = {r.q: r.ap for r in quality.average_precision(ranked, good, ["q"]).collect()}
    assert got == pytest.approx({"q": 0.241667, "other": 0.0}, abs=1e-6)


def test_votes_break_ties_by_rank_then_item(spark):
    votes = spark.createDataFrame([("q", v, i, r) for v in range(2) for i, r in (("a", 1), ("c", 3), ("b", 3))], "q string, voter long, item string, rank int")
    assert [r.item for r in quality.majority_vote(votes, ["q"], 3).orderBy("rank").collect()] == ["a", "b", "c"]


@pytest.mark.parametrize(("word", "stem"), [("caresses", "caress"), ("ponies", "poni"), ("cats", "cat"), ("agreed", "agre"), ("plastered", "plaster"), ("motoring", "motor"), ("sing", "sing"), ("conflated", "conflat"), ("hopping", "hop"), ("falling", "fall"), ("filing", "file"), ("happy", "happi"), ("sky", "sky"), ("relational", "relat"), ("vietnamization", "vietnam"), ("triplicate", "triplic"), ("hopefulness", "hope"), ("revival", "reviv"), ("adjustable", "adjust"), ("adoption", "adopt"), ("rate", "rate"), ("controll", "control"), ("été", "été")])
def test_stems(word, stem):
    assert text.Stemmer.stem(word) == stem


def test_tags_and_words_of_a_text(spark):
    row = spark.sql("select 'Go #Red and #red, #blu now' t, cast(null as string) n").select(text.extract_tags(F.col("t")).alias("tags"), text.tokens(F.col("t")).alias("words"), text.tokens(F.col("n")).alias("none")).first()
    assert (row.tags, row.words, row.none) == (["red", "blu"], ["go", "and", "now"], [])
