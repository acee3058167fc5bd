"""Queries against SQL, early stops against brute force, streams against batches, stored cells, and planted truth."""

import json
import random
import threading
import time
from collections import Counter
from dataclasses import replace
from pathlib import Path

import duckdb
import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from tagatlas.functions import text, timegrid
from tagatlas.operators import baselines, cluster, cost, nearest, rank, rollup, vectors
from tagatlas.operators.cluster import Bag, CellState, SummedCell, _named, dot
from tagatlas.plans import explore, queries, workloads
from tagatlas.plans.config import EngineConfig
from tagatlas.sources import tables
from tagatlas.streaming import stream

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    con.execute("SET TimeZone = 'UTC'")
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    return con


def plain(value):
    if value is None or value != value:
        return None
    return f"{value:.6f}" if isinstance(value, float) else str(value)


def rows_of(records, names):
    return Counter(tuple(plain(r[n]) for n in names) for r in records)


@pytest.mark.parametrize("name", sorted(queries.SQL))
def test_query_says_what_its_sql_says(spark, sf, duck, name):
    got = queries.QUERIES[name](spark, sf)
    want = duck.execute(queries.SQL[name])
    names = sorted(got.columns)
    assert names == sorted(d[0] for d in want.description)
    columns = [d[0] for d in want.description]
    assert rows_of((r.asDict() for r in got.collect()), names) == rows_of((dict(zip(columns, r, strict=True)) for r in want.fetchall()), names)


ROWS_ONLY = ["cluster_dynamic", "cluster_delta", "cluster_static", "cluster_six_hours", "cluster_work", "spatial_merge", "temporal_merge", "pairwise_merge", "fold_merge", "burst_groups", "nearest_work", "topk_rounds", "w4_embeddings", "w4_four_methods", "w5_ranking_quality", "w7_index_size", "w8_learned_weights", "w12_week_from_days", "w14_stemming", "b_messages", "b_seeded_tags", "sliding_merge", "w1_four_methods", "w2_events_regions", "w2_events_nations", "w3_events_weeks", "w15_search_ablation"]


@pytest.mark.parametrize("name", ROWS_ONLY)
def test_query_runs(spark, sf, name):
    assert queries.QUERIES[name](spark, sf).count() > 0 or name in ("burst_groups", "temporal_merge")


WEIGHT = st.floats(0.0, 1.0, allow_nan=False).map(lambda x: round(x, 2))
VECTOR = st.dictionaries(st.sampled_from([("w", c) for c in "abcdef"] + [("t", c) for c in "xyz"]), WEIGHT, min_size=1)


@settings(max_examples=200, deadline=None)
@given(VECTOR, st.dictionaries(st.sampled_from("ABCDEF"), VECTOR, max_size=6), st.sampled_from(nearest.ORDERS))
def test_early_stop_finds_the_nearest(query, events, order):
    lists: dict = {}
    for e, v in events.items():
        for t, w in v.items():
            lists.setdefault(t, {})[e] = w
    found = nearest.term_at_a_time(query, lists, {t: max(v.values()) for t, v in lists.items()}, order)
    sims = {e: dot(query, v) for e, v in events.items()}
    if found.event is None:
        assert all(s == 0 for s in sims.values())
    else:
        assert found.similarity == pytest.approx(max(sims.values()), abs=1e-9)
        assert found.postings_read <= sum(len(lists.get(t, ())) for t in query)


class Reader:
    """A second, naive reading of the dynamic rule: no index, no early stop, everything from raw counts."""

    def __init__(self, cfg):
        self.cfg, self.n, self.bag, self.home, self.events, self.updates, self.active = cfg, Counter(), {}, {}, {}, Counter(), set()

    def vector(self, tags):
        bag = Bag()
        for t in tags:
            bag.add(self.bag[t])
        return bag.vector(self.cfg)

    def live(self, but=()):
        return {e: v for e, v in self.events.items() if e not in but and v <= self.active}

    def settle(self, name, tags):
        pool = {e: self.vector(v) for e, v in self.live().items()}
        own = self.vector(tags)
        best = min(pool, key=lambda e: (-round(dot(own, pool[e]), 12), e), default=None)
        if best is not None:
            limit = max([self.cfg.floor, *(dot(pool[best], pool[e]) for e in pool if e != best)])
            sim = dot(own, pool[best])
            if sim > 0 and sim >= limit - 1e-12:
                self.events[best] = self.events[best] | tags
                self.updates[best] += self.updates.pop(name, 0)
                for t in tags:
                    self.home[t] = best
                return
        self.events[name] = set(tags)
        for t in tags:
            self.home[t] = name

    def message(self, words, tags):
        cfg = self.cfg
        own = sorted(set(tags))
        for t in own:
            if t not in self.bag:
                self.bag[t] = Bag()
                self.born = getattr(self, "born", 0) + 1
                name = f"{t}#{self.born}"
                self.events[name], self.home[t] = {t}, name
            before, at = self.n[t], self.home[t]
            was = self.updates[at]
            self.n[t] += 1
            self.updates[at] += 1
            self.bag[t].add(Bag(Counter(words), Counter(own)))
            if t not in self.active:
                if self.n[t] > cfg.activation:
                    del self.events[at]
                    self.active.add(t)
                    self.settle(at, {t})
                continue
            if self.n[t] // cfg.check_every > before // cfg.check_every and len(self.events[at]) > 1:
                rest = self.events[at] - {t}
                others = [self.vector(v) for e, v in self.live((at,)).items()]
                mine = self.vector(rest)
                limit = max([cfg.floor, *(dot(mine, o) for o in others)])
                if dot(self.vector({t}), mine) < limit - 1e-12:
                    self.events[at] = rest
                    self.updates[at] = max(0, self.updates[at] - self.n[t])
                    self.born += 1
                    fresh = f"{t}#{self.born}"
                    self.updates[fresh] = self.n[t]
                    self.settle(fresh, {t})
            if self.home[t] == at and (was + 1) // cfg.check_every > was // cfg.check_every:
                tags_of = self.events.pop(at)
                self.settle(at, tags_of)


@pytest.mark.parametrize("seed", range(6))
def test_dynamic_clustering_matches_a_naive_reading(seed):
    rng = random.Random(seed)
    cfg = EngineConfig(activation=3, check_every=5, floor=0.4)
    state, naive = CellState(cfg), Reader(cfg)
    for n in range(300):
        topic = rng.randrange(3) if n < 150 else rng.randrange(4)
        words = [f"{topic}{rng.randrange(4)}" for _ in range(4)] + ["common"]
        tags = rng.sample([f"t{(topic + k) % 7}" for k in range(3)], 2)
        state.message(words, tags)
        naive.message(words, tags)
    assert sorted(map(sorted, (e.members for e in state.events.values()))) == sorted(map(sorted, naive.events.values()))


def test_invariants_of_cells(spark, sf):
    m = workloads.event_cells(spark, sf)
    leaf, bag = rollup.leaf_tables(m, workloads.SMALL_CELLS)
    leaf = leaf.cache()
    assert leaf.groupBy(*vectors.CELL, "tag").count().where("count > 1").count() == 0
    up = rollup.spatial_merge(leaf, bag, workloads.SMALL_CELLS)[0].cache()
    assert leaf.agg(F.sum("n_msgs")).first()[0] == up.agg(F.sum("n_msgs")).first()[0]
    assert up.where("not active").groupBy(*vectors.CELL, "event_id").count().where("count > 1").count() == 0
    assert up.where("active and n_msgs <= 3").count() == 0
    again = rollup.spatial_merge(leaf.repartition(7, "tag"), bag.repartition(5, "term"), workloads.SMALL_CELLS)[0]
    assert up.exceptAll(again).count() == 0


def test_summed_runs_agree_at_check_points(spark):
    rows = [(f"f{n % 2}", 0, "1", n, 1000 + n, ["a", "b"] if n % 2 else ["c"], ["x", "y"] if n % 2 else ["z"]) for n in range(120)]
    m = spark.createDataFrame(rows, "frame_level string, frame_id long, region_code string, msg_id long, s long, words array<string>, tags array<string>").withColumn("ts", F.timestamp_seconds("s").cast("timestamp_ntz"))
    exact, summed = (cluster.cluster_dynamic(m, EngineConfig(mode=x)).select("frame_level", "event_id", "tag", "n_msgs", "active") for x in ("exact", "delta"))
    assert exact.exceptAll(summed).count() == summed.exceptAll(exact).count() == 0


def test_empty_inputs(spark, sf):
    none = workloads.event_cells(spark, sf).limit(0)
    assert cluster.cluster_dynamic(none, EngineConfig()).count() == 0
    assert cost.cooccurrence_profile(none).first().n_tags == 0
    assert queries.day_factors(none).count() == 0
    assert baselines.burst_keywords(none).count() == 0
    bare = spark.createDataFrame([(1, None, None, []), (2, None, None, None)], "msg_id long, text string, ts timestamp_ntz, tags array<string>")
    assert vectors.bags(vectors.with_words(bare)).count() == 0


@pytest.mark.parametrize(("name", "frame_id", "want"), [("w3_global_weeks", 2818 - 1, "planted_burst")])
def test_planted_burst_leads_its_week(spark, sf, name, frame_id, want):
    week = spark.sql("select timestamp_ntz'2024-01-08' ts").select(timegrid.frame_id(F.col("ts"), "week")).first()[0]
    top = queries.QUERIES[name](spark, sf).where((F.col("frame_id") == week) & (F.col("rank") == 1)).first()
    assert top.event_id == want


def test_topics_are_found(spark, sf):
    found = workloads._scored({"x": rollup.to_root(*rollup.leaf_tables(workloads.order_cells(spark, sf, 0)))[0].select(F.col("tag").alias("item"), F.col("event_id").alias("cluster"))}, workloads._gold(spark, sf)).first()
    assert found.nmi > 0.9 and found.rand_index > 0.9


def test_stored_cells(spark, sf, tmp_path):
    m = workloads.event_cells(spark, sf)
    members = rollup.leaf_tables(m, workloads.SMALL_CELLS)[0].cache()
    atlas = explore.Atlas(spark, f"file://{tmp_path}")
    atlas.store("members", members)
    r = members.orderBy("frame_id", "region_code").first()
    cell = atlas.cell("members", "day", r.frame_id, r.region_code)
    assert "PartitionFilters: [isnotnull(frame_level" in cell._jdf.queryExecution().toString().replace("\n", " ")
    assert cell.count() == members.where((F.col("frame_id") == r.frame_id) & (F.col("region_code") == r.region_code)).count()
    assert atlas.zoom_in("members", "day", r.frame_id, "1").count() == members.where(F.col("frame_id") == r.frame_id).count()
    assert atlas.zoom_out("members", "day", r.frame_id, "11").count() == 0
    before = members.count()
    atlas.store("members", members.where(F.col("frame_id") == r.frame_id))
    assert spark.read.parquet(f"{tmp_path}/members").count() == before
    f = queries.day_factors(queries.events(spark, sf)).select(F.lit("day").alias("frame_level"), "frame_id", F.col("region").alias("region_code"), F.col("tag").alias("event_id"), "pop", "burst", "local")
    atlas.store("factors", f)
    assert atlas.top_events("day", r.frame_id, "ASIA", k=3).count() == 3
    week = atlas.longer("members", "day", r.frame_id, "11", "week")
    assert week.count() == 0
    assert atlas.shorter("members", "week", (r.frame_id + 3) // 7, r.region_code).count() > 0


def test_sql_functions(spark, sf):
    explore.register_sql(spark, message=queries.events(spark, sf))
    row = spark.sql("select sum(cast(quad_code(lon, lat, 3) is not null as int)) a, count(*) n, min(event_score(0.5D, null, 1D, 1D, 1D, 2D)) s, min(tag_cosine(map('a', 1D), map('a', 2D, 'b', 0D))) c from message").first()
    assert row.a == row.n and row.s == 2.5 and row.c == pytest.approx(1)
    want = queries.quad_codes(spark, sf).select("msg_id", "code_3")
    got = spark.sql("select msg_id, quad_code(lon, lat, 3) code_3 from message")
    assert want.exceptAll(got).count() == 0
    steps = spark.sql("""select * from explain_search('{"1": 0.8, "2": 0.2}', '{"1": {"e1": 0.8, "e2": 0.1}, "2": {"e1": 0.1, "e2": 0.2}}')""").collect()
    assert [(r.step, r.leader) for r in steps] == [(1, "e1")] and steps[0].remainder == pytest.approx(0.04)
    frames = spark.sql("select msg_id, frame_id(ts) f_6h from message")
    assert queries.frame_ids(spark, sf).select("msg_id", "f_6h").exceptAll(frames).count() == 0


def write_messages(spark, sf, folder: Path, parts: int):
    rows = queries.events(spark, sf).select("msg_id", F.date_format("ts", "yyyy-MM-dd'T'HH:mm:ss").alias("ts"), "region", "tags").orderBy("ts", "msg_id").collect()
    size = -(-len(rows) // parts)
    folder.mkdir()
    for k in range(parts):
        (folder / f"{k:03d}.json").write_text("\n".join(json.dumps(r.asDict()) for r in rows[k * size : (k + 1) * size]))


def test_stream_equals_batch(spark, sf, tmp_path):
    cfg = EngineConfig(activation=3, check_every=3)
    batch = queries.events(spark, sf).withColumn("words", F.array().cast("array<string>")).withColumn("frame_level", F.lit("6h")).withColumn("frame_id", timegrid.frame_id(F.col("ts"))).withColumn("region_code", F.col("region"))
    want = cluster.cluster_dynamic(batch, cfg).select("frame_id", "region_code", "event_id", "tag", "n_msgs", "active")
    results = []
    for parts in (1, 3):
        folder = tmp_path / f"in{parts}"
        write_messages(spark, sf, folder, parts)
        source = stream.timed(stream.read_messages(spark, str(folder), files_per_trigger=1)).withColumn("words", F.array().cast("array<string>"))
        out = stream.cluster_stream(source, cfg)
        stream.flush_closed_frames(out, str(tmp_path / f"out{parts}"), str(tmp_path / f"cp{parts}")).awaitTermination()
        got = spark.read.parquet(str(tmp_path / f"out{parts}")).select("frame_id", "region_code", "event_id", "tag", "n_msgs", "active")
        results.append(got)
        assert got.count() > 0 and got.exceptAll(want).count() == 0
    closed = results[0].select("frame_id").distinct()
    assert want.join(closed, "frame_id", "left_semi").exceptAll(results[0]).count() == 0


def test_stream_windows(spark, sf, tmp_path):
    write_messages(spark, sf, tmp_path / "in", 2)
    source = stream.timed(stream.read_messages(spark, str(tmp_path / "in"), files_per_trigger=1))
    for n, out in enumerate((stream.tag_counts(source), stream.tag_counts(source, "1 day", "6 hours"), stream.tag_bursts(source))):
        out.writeStream.format("memory").queryName(f"w{n}").option("checkpointLocation", str(tmp_path / f"c{n}")).trigger(availableNow=True).start().awaitTermination()
        assert spark.table(f"w{n}").count() > 0


def test_tags_of_one_place_and_time(spark, tmp_path):
    rows = [(1, "2024-01-01T00:00:00", "ASIA", ["a"]), (2, "2024-01-01T05:00:00", "ASIA", ["b"]), (3, "2024-01-01T12:00:00", "ASIA", ["b"]), (4, "2024-01-01T01:00:00", "AFRICA", ["b"])]
    (tmp_path / "in").mkdir()
    (tmp_path / "in" / "m.json").write_text("\n".join(json.dumps(dict(zip(("msg_id", "ts", "region", "tags"), r, strict=True))) for r in rows))
    pairs = stream.tags_together(stream.timed(stream.read_messages(spark, str(tmp_path / "in"))))
    pairs.writeStream.format("memory").queryName("pairs").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start().awaitTermination()
    assert [(r.region, r.a, r.b) for r in spark.table("pairs").collect()] == [("ASIA", "a", "b")]


def test_seen_rows_have_the_factors_of_the_dense_grid(spark, sf):
    from tagatlas.operators import factors

    m, day = queries.events(spark, sf), timegrid.frame_id(F.col("ts"), "day")
    total = factors.totals(m, "region", day)
    pop = factors.popularity(factors.mentions(m, "region", day), total)
    for ddof in (0, 1):
        dense = factors.localness(factors.burstiness(factors.dense(pop, total), 3, 2, ddof), ddof).where("freq > 0")
        seen = factors.local_of_seen(factors.burst_of_seen(pop, total, 3, 2, ddof), total, ddof)
        rows = lambda df: {(r.region, r.frame_id, r.tag): (r.burst, r.local) for r in df.collect()}
        a, b = rows(dense), rows(seen)
        assert a.keys() == b.keys() and len(a) > 1000
        assert all((x is None) == (y is None) and (x is None or x == pytest.approx(y, abs=1e-9)) for k in a for x, y in zip(a[k], b[k], strict=True))


def test_similar_pairs_above_a_limit(spark, sf):
    v = queries.order_vectors(spark, sf).cache()
    for least in (0.3, 0.6, 0.9):
        want = {(r.a, r.b): r.sim for r in vectors.similarity(v, v).where((F.col("a") != F.col("b")) & (F.col("sim") >= least)).collect()}
        assert {(r.a, r.b): r.sim for r in vectors.similarity_above(v, least).collect()} == pytest.approx(want)


def test_packed_search_reads_what_the_walk_reads(spark):
    rng = random.Random(5)
    vs = {f"e{k:02d}": {f"t{rng.randrange(12)}": round(rng.random(), 3) for _ in range(5)} for k in range(20)}
    df = spark.createDataFrame([(o, "w", t, w) for o, v in vs.items() for t, w in v.items()], "owner string, space string, term string, w double")
    near = spark.createDataFrame([(a, b) for a in vs for b in vs if a != b and rng.random() < 0.5], "tag string, event_id string")
    friends: dict = {}
    for r in near.collect():
        friends.setdefault(r.tag, set()).add(r.event_id)
    lists: dict = {}
    for e, v in vs.items():
        for t, w in v.items():
            lists.setdefault(t, {})[e] = w
    for order in nearest.ORDERS:
        for together, allowed in ((None, None), (near, friends)):
            for r in nearest.early_stop(df, df, [], order, together=together, parts=3).collect():
                pool = set(vs) - {r.tag} if allowed is None else allowed.get(r.tag, set())
                sims = {e: sum(w * vs[e].get(t, 0) for t, w in vs[r.tag].items()) for e in pool}
                assert r.sim == pytest.approx(max(sims.values())) and r.postings_read <= sum(len(lists[t]) for t in vs[r.tag])


def test_walks_stop_where_a_plain_reading_stops(spark):
    rng = random.Random(9)
    rows = [(c, f"e{k:02d}", rng.randrange(6) / 4, rng.randrange(-3, 4) / 2, rng.randrange(5) / 2) for c in "pq" for k in range(15)]
    df = spark.createDataFrame(rows, "cell string, event_id string, pop double, burst double, local double")
    grid = [(1.0, 1.0, 1.0), (0.0, 1.0, 0.5), (1.0, 0.0, -1.0), (0.5, 0.0, 0.0)]
    got = {(r.cell, tuple(r.weights), r.k): (r.depth, r.sorted_accesses, r.random_accesses) for r in rank.topk_grid(df, grid, [1, 4, 40], ["cell"]).collect()}
    for (c, w, k), seen in got.items():
        own = [r[1:] for r in rows if r[0] == c]
        score = {e: w[0] * f[0] + w[1] * f[1] + w[2] * f[2] for e, *f in own}
        lists = [sorted(own, key=lambda r: (-w[i] * r[i + 1], r[0])) for i in range(3) if w[i]]
        which = [i for i in range(3) if w[i]]
        met: set = set()
        for d in range(1, len(own) + 1):
            met |= {x[d - 1][0] for x in lists}
            bound = sum(w[i] * x[d - 1][i + 1] for i, x in zip(which, lists, strict=True))
            if len(met) >= k and sorted((score[e] for e in met), reverse=True)[k - 1] > bound:
                break
        assert seen == (d, d * len(lists), len(met) * (len(lists) - 1))


def test_other_sources(spark, tmp_path):
    path = tmp_path / "m.csv"
    path.write_text('msg_id,ts,user_id,place,region,nation,lon,lat,text,tags\n1,2024-01-01T00:00:00,5,p,ASIA,2,1.5,2.5,"See #Red, now",\n2,2024-01-02T00:00:00,5,p,ASIA,2,1.5,2.5,plain,a b\n')
    m = tables.messages_from_csv(spark, str(path))
    assert sorted((r.msg_id, tuple(r.tags), r.lon) for r in m.collect()) == [(1, ("red",), 1.5), (2, ("a", "b"), 1.5)]
    made = stream.rate_messages(spark, 10)
    assert made.isStreaming and set(made.columns) == set(tables.MESSAGE.names)


def test_windows_of_two_frames(spark):
    rows = [("day", d, "1", d * 100 + n, 86400 * d + n, ["w"], ["x", "y"]) for d in (3, 4, 5, 9) for n in range(20)]
    m = spark.createDataFrame(rows, "frame_level string, frame_id long, region_code string, msg_id long, s long, words array<string>, tags array<string>").withColumn("ts", F.timestamp_seconds("s").cast("timestamp_ntz"))
    got = rollup.sliding_merge(*rollup.leaf_tables(m), "two_days")[0].collect()
    assert sorted((r.frame_level, r.frame_id, r.tag, r.n_msgs, r.active) for r in got) == [("two_days", d, t, 40, True) for d in (4, 5) for t in "xy"]


def test_late_messages_and_alerts(spark, sf):
    m = queries.events(spark, sf)
    frame = timegrid.frame_id(F.col("ts"))
    closed = m.select(frame.alias("frame_id")).distinct().orderBy("frame_id").limit(2)
    late = stream.late_messages(m, closed)
    assert late.select(frame).distinct().count() == 2
    old = spark.createDataFrame([(1, "a", 1.0), (2, "b", 1.0)], "frame_id long, event_id string, score double")
    new = spark.createDataFrame([(1, "c", 5.0)], "frame_id long, event_id string, score double")
    fixed = stream.corrected(old, new, ["frame_id"])
    assert sorted(r.event_id for r in fixed.collect()) == ["b", "c"]
    assert [r.event_id for r in stream.alerts(fixed, old, 1.0, ["event_id"]).collect()] == ["c"]


def test_sources(spark, sf, tmp_path):
    path = tmp_path / "m.json"
    path.write_text('{"msg_id": 1, "ts": "2024-01-01T00:00:00", "text": "See #Red"}\n{"msg_id": 1, "ts": "2024-01-02T00:00:00", "text": "again", "tags": ["x"]}\n')
    m = tables.messages_from_json(spark, str(path))
    assert sorted(map(tuple, (r.tags for r in m.collect()))) == [("red",), ("x",)]
    assert tables.distinct_messages(m).first().tags == ["red"]
    docs = tables.messages_from_documents(spark, sf, 5, 30)
    assert docs.where(F.size("tags") > 0).count() > 0
    assert queries.tables.messages_from_events(spark, sf, with_text=True).where(F.col("text").rlike("\\n")).count() == 0


def test_retired_events_and_gate(spark):
    members = spark.createDataFrame([("e", "a"), ("e", "b"), ("f", "c")], "event_id string, tag string")
    seen = spark.createDataFrame([("a", 9), ("c", 3)], "tag string, frame_id long")
    assert sorted(r.tag for r in cluster.retire(members, seen, 10, 5).collect()) == ["a", "b"]
    m = spark.createDataFrame([(i, ["x", "y"] if i < 3 else ["x"]) for i in range(5)], "msg_id long, tags array<string>").withColumn("cell", F.lit(1))
    assert sorted(tuple(r.tags) for r in vectors.gated(m, ["cell"], 3).collect()) == [("x",)] * 5


def test_ranks_are_refreshed_for_changed_cells_only(spark):
    f = spark.createDataFrame([("p", "a", 1.0, 0.0, 0.0), ("p", "b", 2.0, 0.0, 0.0), ("q", "a", 1.0, 0.0, 0.0)], "cell string, event_id string, pop double, burst double, local double")
    first = rank.full_topk(f, (1.0, 1.0, 1.0), 1, ["cell"])
    better = f.withColumn("pop", F.when(F.col("event_id") == "a", 9.0).otherwise(F.col("pop")))
    got = rank.refresh(first, spark.createDataFrame([("p",)], "cell string"), better, (1.0, 1.0, 1.0), 1, ["cell"])
    assert {r.cell: (r.event_id, r.score) for r in got.collect()} == {"p": ("a", 9.0), "q": ("a", 1.0)}


def test_plans_have_no_cartesian_products_and_push_filters(spark, sf):
    plan = queries.QUERIES["tag_similarity"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "BatchEvalPython" not in plan
    scan = queries.QUERIES["popularity"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<event_id:bigint,ts:timestamp_ntz" in scan


def test_vector_clusters_hold_over_blocks(spark):
    """Three directions that return in every block of ids, and a fourth that only later blocks have."""
    axes = np.eye(4)
    kinds = [k % 3 if k < 30 else k % 4 for k in range(90)]
    rows = [(k, [float(x) for x in axes[c] * 3 + np.random.default_rng(k).normal(size=4) * 0.2]) for k, c in enumerate(kinds)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    for block_rows in (1000, 30, 7):
        found = {r.item: r.cluster for r in workloads.single_pass_vectors(df, 0.5, block_rows).collect()}
        assert len(found) == 90 and len(set(found.values())) == 4 == len({(found[k], c) for k, c in enumerate(kinds)})
    far = spark.createDataFrame([(k, [float(x) for x in axes[c]]) for k, c in ((1, 0), (1001, 0), (2001, 1), (5000, 0))], "vec_id long, embedding array<float>")
    found = {r.item: r.cluster for r in workloads.single_pass_vectors(far, 0.5).collect()}
    assert found[1] == found[1001] == found[5000] != found[2001]


def test_whole_lists_hold_every_event_of_a_cell(spark, sf):
    n = queries.QUERIES["localness"](spark, sf).count()
    whole = queries.QUERIES["sorted_lists_whole"](spark, sf)
    assert whole.count() == 3 * n == queries.QUERIES["sorted_lists"](spark, sf).count()
    assert whole.where("rank > 3").count() > 0


def test_burst_groups_are_the_components_of_their_pairs(spark):
    """On the registered table, against a plain search through the pairs."""
    sf = "/root/testdata/sf0.01"
    links: dict = {}
    for r in queries.QUERIES["keyword_pairs"](spark, sf).where("jaccard >= 0.1").collect():
        links.setdefault((r.frame_id, r.a), set()).add(r.b)
        links.setdefault((r.frame_id, r.b), set()).add(r.a)
    z = {(r.frame_id, r.keyword): r.z for r in queries.QUERIES["burst_keywords"](spark, sf).collect()}
    want = {}
    for frame, keyword in z:
        met, todo = {keyword}, [keyword]
        while todo:
            new = links.get((frame, todo.pop()), set()) - met
            met |= new
            todo += new
        want[frame, keyword] = (min(met), pytest.approx(sum(z[frame, k] for k in met) / len(met), abs=1e-5))
    got = {(r.frame_id, r.keyword): (r.group, r.score) for r in queries.QUERIES["burst_groups"](spark, sf).collect()}
    assert got and got == want


def test_learned_weights_have_no_slope_left(spark):
    """Logistic regression in numpy terms: at the fitted weights the likelihood's gradient vanishes."""
    rng = np.random.default_rng(3)
    x = rng.normal(size=(400, 3))
    y = (rng.random(400) < 1 / (1 + np.exp(-(x @ [1.5, -0.5, 0.25] - 0.3)))).astype(float)
    df = spark.createDataFrame([(*map(float, r), float(v)) for r, v in zip(x, y, strict=True)], "pop double, burst double, local double, label double")
    weights, intercept = rank.learn_weights(df)
    p = 1 / (1 + np.exp(-(x @ np.array(weights) + intercept)))
    assert np.abs(np.r_[x.T @ (p - y), (p - y).sum()]).max() < 1e-2


def test_work_of_searches_is_what_plain_walks_read(spark, sf):
    """Counters of the registered table against a walk in Python over the same vectors."""
    vs: dict = {}
    for r in queries.order_vectors(spark, sf).collect():
        vs.setdefault(r.owner, {})[r.space, r.term] = r.w
    got = {r.term_order: (r.terms_read, r.postings_read) for r in queries.QUERIES["nearest_work"](spark, sf).collect()}
    lists: dict = {}
    for name, v in vs.items():
        for t, w in v.items():
            lists.setdefault(t, {})[name] = w
    most = {t: max(v.values()) for t, v in lists.items()}
    assert got["exhaustive"] == (sum(map(len, vs.values())), sum(len(lists[t]) - 1 for v in vs.values() for t in v))
    for order in nearest.ORDERS:
        weight = {"product": lambda t, w: most[t] * w, "max_partial": lambda t, w: most[t], "query_weight": lambda t, w: w}[order]
        terms = reads = 0
        for name, v in vs.items():
            walk, sums = sorted(v, key=lambda t: (-weight(t, v[t]), t)), Counter()
            for i, t in enumerate(walk):
                terms, reads = terms + 1, reads + len(lists[t]) - 1
                for other, w in lists[t].items():
                    if other != name:
                        sums[other] += w * v[t]
                best = sorted(sums.values(), reverse=True) + [0.0, 0.0]
                if sums and best[0] > best[1] + sum(most[u] * v[u] for u in walk[i + 1 :]):
                    break
        # rounding of sums may move a stop by a term
        assert got[order] == (pytest.approx(terms, rel=0.01), pytest.approx(reads, rel=0.01))


def test_products_of_counts_cluster_as_vectors_do():
    r = random.Random(3)
    msgs = [([f"w{r.randrange(40)}" for _ in range(r.randrange(6))], [f"t{r.randrange(18)}" for _ in range(r.randrange(4))]) for _ in range(250)]
    usual = EngineConfig(activation=3, check_every=3)
    for cfg in (usual, replace(usual, candidates="all"), replace(usual, prune="cooccur"), replace(usual, strict=True, floor=0.2), replace(usual, renormalize=True, include_self=False)):
        rows = []
        for kind in (CellState, SummedCell):
            state = kind(cfg)
            for words, tags in msgs:
                state.message(words, tags)
            rows.append([(*x, None if limit is None else round(limit, 9)) for *x, limit in _named(state)])
        assert rows[0] == rows[1]


def test_stems_keep_null_arrays_and_words_apart(spark):
    df = spark.createDataFrame([(0, ["running", None, "cats"]), (1, None), (2, []), (3, ["ponies"])], "id int, w array<string>").coalesce(1)
    got = {r.id: r.s for r in df.select("id", text.stems(F.col("w")).alias("s")).collect()}
    assert got == {0: ["run", None, "cat"], 1: None, 2: [], 3: ["poni"]}


def test_message_clusters_read_a_region_in_batches(spark):
    r = random.Random(5)
    rows = [(f"R{k % 3}" if k % 11 else None, k, k // 20, [f"w{r.randrange(12)}" for _ in range(4)], [f"t{r.randrange(4)}"]) for k in range(300)]
    msgs = spark.createDataFrame(rows, "region string, msg_id long, frame_id long, words array<string>, tags array<string>").withColumn("ts", F.timestamp_seconds("frame_id").cast("timestamp_ntz"))
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 7)
    try:
        found = baselines.message_clusters(msgs, init_n=20, stale=2)
        got = {(x.region, x.msg_id): x.cluster for x in found.collect()}
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    want = {}
    for name in ("R0", "R1", "R2", None):
        own = [(k, baselines._unit(Counter([*w, *(f"#{t}" for t in g)])), f) for region, k, f, w, g in rows if region == name]
        state = baselines.MessageClusters(stale=2)
        first = state.start([v for _, v, _ in own[:20]], [f for _, _, f in own[:20]], 3)
        want |= {(name, k): c for (k, _, _), c in zip(own, [*first, *(state.assign(v, f) for _, v, f in own[20:])], strict=True)}
    assert got == want
    plan = found._jdf.queryExecution().toString()
    assert "MapInPandas" in plan and "FlatMapGroupsInPandas" not in plan


def _wide_contents(cfg):
    """Sixty tags over the gate, a few under it, with a thousand words each; children share some of them."""
    r = random.Random(11)
    contents = {}
    for k in range(66):
        words = Counter({f"w{r.randrange(400) + 300 * (k % 7)}": r.randrange(1, 9) for _ in range(1000)})
        contents[f"t{k:02}"] = (40 if k < 60 else 3, Bag(words, Counter({f"t{k:02}": 40, f"t{(k + 7) % 60:02}": 30, f"t{k % 5:02}": 9})))
    names = sorted(contents)
    children = [{f"e{e}": set(r.sample(names, 3)) for e in range(12)} for _ in range(4)]
    return children, contents


@pytest.mark.parametrize("change", [{}, {"merge_order": "pairwise_best"}, {"merge_arity": "fold"}, {"candidates": "all"}, {"prune": "cooccur"}, {"strict": True, "floor": 0.2}, {"renormalize": True}])
def test_merges_go_by_products_and_build_no_vectors(change, monkeypatch):
    cfg = replace(EngineConfig(floor=0.6), **change)
    children, contents = _wide_contents(cfg)
    merge = rollup.fold_events if cfg.merge_arity == "fold" else rollup.merge_events
    with monkeypatch.context() as m:
        m.setattr(Bag, "vector", lambda *_: pytest.fail("a merge built a vector"))
        state = merge(children, contents, cfg)
        got = {e: limit for e, _, _, _, _, limit in _named(state)}
    vectors_of = {}
    for e in state.events.values():
        if e.active or cfg.candidates == "all":
            bag = Bag()
            for t in e.members:
                bag.add(contents[t][1])
            vectors_of[min(e.members)] = (e.active, bag.vector(cfg))
    assert sum(len(e.members) for e in state.events.values()) == 66 and any(len(e.members) > 1 for e in state.events.values())
    for name, (active, v) in vectors_of.items():
        if active:
            assert got[name] == pytest.approx(max(cfg.floor, *(dot(v, w) for other, (_, w) in vectors_of.items() if other != name)), abs=1e-9)


def test_packed_tables_give_the_products_of_bags():
    import pyarrow as pa

    cfg = EngineConfig()
    _, contents = _wide_contents(cfg)
    rows = [(t, s, list(c), list(c.values())) for t, (_, b) in contents.items() for s, c in (("w", b.words), ("t", b.tags))]
    packed = pa.table({"tag": [r[0] for r in rows], "space": [r[1] for r in rows], "terms": pa.array([r[2] for r in rows], pa.list_(pa.string())), "counts": pa.array([r[3] for r in rows], pa.list_(pa.int64()))})
    split = pa.concat_tables([packed.slice(0, 50), packed.slice(50)])
    a, b = rollup.Contents.of_bags(contents, cfg), rollup.Contents.of_table({t: n for t, (n, _) in contents.items()}, split, cfg)
    assert a.row == b.row and len(a.row) == 60
    for k, space in enumerate(("words", "tags")):
        want = [[sum(c * getattr(contents[u][1], space)[x] for x, c in getattr(contents[t][1], space).items()) for u in a.row] for t in a.row]
        assert (a.pairs[k] == want).all() and (b.pairs[k] == want).all()


def test_ablations_are_stored_before_they_are_scored(spark, sf, monkeypatch):
    monkeypatch.setattr(workloads, "ABLATIONS", {k: workloads.ABLATIONS[k] for k in ("without_self", "floor_30")})
    found = workloads.w16_ablations(spark, sf)
    plan = found._jdf.queryExecution().toString()
    assert "MapGroups" not in plan and "CoGroups" not in plan and "Generate" not in plan
    assert {r.method: (r.nmi, r.rand_index) for r in found.collect()} == {"without_self": (0.883899, 0.953333), "floor_30": (0.649892, 0.73)}


def test_several_clusterings_are_scored_as_one_by_one(spark):
    from tagatlas.operators import quality

    r = random.Random(2)
    gold = spark.createDataFrame([(f"i{k}", str(k % 3)) for k in range(30)], "item string, cluster string")
    preds = {m: [(f"i{k}", str(r.randrange(m))) for k in range(30)] for m in (1, 2, 5)}
    both = spark.createDataFrame([(m, *x) for m, rows in preds.items() for x in rows], "m int, item string, cluster string")
    nmi, rand = ({x.m: x[k] for x in f(both, gold, by=("m",)).collect()} for f, k in ((quality.nmi, "nmi"), (quality.rand_index, "rand_index")))
    for m, rows in preds.items():
        one = spark.createDataFrame(rows, "item string, cluster string")
        assert nmi[m] == pytest.approx(quality.nmi(one, gold).first()[0]) and rand[m] == pytest.approx(quality.rand_index(one, gold).first()["rand_index"])


def test_messages_are_made_once_for_all_shares(spark, sf):
    slices = workloads._slices(spark, sf)
    plans = [m._jdf.queryExecution().optimizedPlan().toString() for _, m in slices]
    assert [share for share, _ in slices] == [25, 50, 75, 100] and not any("Join" in p for p in plans)
    assert [m.count() for _, m in slices] == sorted(m.count() for _, m in slices) and slices[-1][1].count() == workloads.order_cells(spark, sf).count()


def test_pyramid_ends_at_the_area_that_is_asked_for(spark, sf, monkeypatch):
    stored, keep = [], workloads.kept
    monkeypatch.setattr(workloads, "kept", lambda df: stored.append(df.columns) or keep(df))
    m = keep(workloads.event_messages(spark, sf))
    cells = workloads.admin_pyramid(m, levels=("month",), top="nation")
    assert list(cells) == [("month", "nation")] and len(stored) == 3  # the days' members and bags, and the nations' members
    whole = workloads.admin_pyramid(m, levels=("month",))
    assert list(whole) == [("month", "nation"), ("month", "region"), ("month", "world")]
    assert sorted(map(repr, whole["month", "nation"].collect())) == sorted(map(repr, cells["month", "nation"].collect()))


@pytest.mark.parametrize("change", [{}, {"candidates": "all"}, {"strict": True, "floor": 0.3}, {"renormalize": True, "word_weight": 1.0, "tag_weight": 0.0}, {"check_origin": "activation", "enable": ("merge",)}, {"activation": 0, "check_every": 1}])
def test_foreseen_cells_take_the_same_course(change, monkeypatch):
    cfg = replace(EngineConfig(activation=4, check_every=3), **change)
    monkeypatch.setattr(cluster.ForeseenCell, "BLOCK", 7)
    r = random.Random(3)
    for size in (0, 1, 6, 7, 150):
        msgs = [([f"w{min(r.randrange(40), r.randrange(40))}" for _ in range(r.randrange(7))], sorted({f"t{r.randrange(3) + k // 60:02}" for _ in range(r.randrange(4))})) for k in range(size)]
        number: dict = {}
        at = np.array([k for k, (words, _) in enumerate(msgs) for _ in words], np.int64)
        coded = np.array([number.setdefault(w, len(number)) for words, _ in msgs for w in words], np.int64)
        state, got = SummedCell(cfg), cluster.ForeseenCell(cfg, [tags for _, tags in msgs], at, coded).run()
        for words, tags in msgs:
            state.message(words, tags)
        assert _named(got) == _named(state)


def test_foreseen_cells_work_at_checks_only(monkeypatch):
    """Three hundred messages of three tags: products are brought up to date at check points, not at each mention."""
    calls, flush = [], cluster.ForeseenCell._flush
    monkeypatch.setattr(cluster.ForeseenCell, "_count", lambda *_: pytest.fail("a mention was counted by itself"))
    monkeypatch.setattr(cluster.ForeseenCell, "_flush", lambda self: calls.append(self.seen - self.done) or flush(self))
    at = np.repeat(np.arange(300), 4)
    cluster.ForeseenCell(EngineConfig(), [["a", "b", "c"]] * 300, at, at % 17).run()
    assert sum(calls) == 900 and sum(n > 0 for n in calls) < 100


def _long(packed):
    return packed.select(*vectors.CELL, "tag", "space", F.explode(F.arrays_zip("terms", "counts")).alias("x")).select(*vectors.CELL, "tag", "space", F.col("x.terms").alias("term"), F.col("x.counts").alias("cnt"))


def test_packed_bags_hold_and_merge_as_long_ones(spark, sf):
    m = workloads.kept(workloads.event_cells(spark, sf))
    members, bag = (x.cache() for x in rollup.leaf_tables(m, workloads.SMALL_CELLS))
    packed = rollup.leaf_tables(m, workloads.SMALL_CELLS, packed=True)[1].cache()
    assert packed.groupBy(*vectors.CELL, "tag", "space").count().where("count > 1").count() == 0
    assert Counter(map(tuple, _long(packed).collect())) == Counter(map(tuple, bag.collect()))
    without = vectors.packed_bags(m, vectors.CELL, False)
    assert Counter(map(tuple, _long(without).collect())) == Counter(map(tuple, vectors.bags(m, vectors.CELL, False).collect()))
    for merge in (rollup.spatial_merge, lambda *x: rollup.sliding_merge(*x[:2], "two_days", x[2])):
        (a, up), (b, whole) = merge(members, bag, workloads.SMALL_CELLS), merge(members, packed, workloads.SMALL_CELLS)
        assert Counter(map(tuple, a.collect())) == Counter(map(tuple, b.collect()))
        assert Counter(map(tuple, up.select(*vectors.CELL, "tag", "space", "term", "cnt").collect())) == Counter(map(tuple, _long(whole).collect()))
        assert ["collect_list" in x._jdf.queryExecution().optimizedPlan().toString() for x in (a, b)] == [True, False]


def test_words_are_made_once_for_each_piece(spark, sf):
    m = tables.messages_from_events(spark, sf, with_text=True, words=lambda piece: text.stems(text.tokens(piece)))
    want = tables.messages_from_events(spark, sf, with_text=True).select("msg_id", text.stems(text.tokens(F.col("text"))).alias("words"))
    assert Counter((r.msg_id, tuple(r.words)) for r in m.collect()) == Counter((r.msg_id, tuple(r.words)) for r in want.collect())
    plan = workloads.event_messages(spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "ArrowEvalPython" in plan and plan.index("Join") < plan.index("ArrowEvalPython")  # stemmed below the join with messages


def test_the_months_methods_build_no_weeks(spark, sf, monkeypatch):
    class Asked(Exception):
        pass

    def pyramid(msgs, cfg=None, levels=("week", "month"), top="world"):
        raise Asked(levels, top)

    monkeypatch.setattr(workloads, "admin_pyramid", pyramid)
    with pytest.raises(Asked) as asked:
        workloads.w1_four_methods(spark, sf)
    assert asked.value.args == (("month",), "world")
    with pytest.raises(Asked) as asked:
        workloads.w5_ranking_quality(spark, sf)
    assert asked.value.args == (("week", "month"), "world")
    m = workloads.event_messages(spark, sf)
    whole, month = (workloads.query_cells(m, *x) for x in ((), (("month",),)))
    assert sorted(map(tuple, whole.where("part = 'month'").collect())) == sorted(map(tuple, month.collect()))


class _PlainClusters:
    """Message clusters by sums cluster by cluster, to compare with."""

    def __init__(self, cut=0.3, stale=None):
        self.cut, self.stale, self.born, self.swept = cut, stale, 0, None
        self.sums, self.norm2, self.last, self.lists = {}, {}, {}, {}

    def _add(self, c, v, frame):
        own, n2 = self.sums.setdefault(c, Counter()), self.norm2.get(c, 0.0)
        for t, w in v.items():
            n2 += 2 * own[t] * w + w * w
            own[t] += w
            self.lists.setdefault(t, set()).add(c)
        self.norm2[c], self.last[c] = n2, frame

    def start(self, vectors, frames, k):
        own = baselines.kmeans(vectors, k)
        for c, v, f in zip(own, vectors, frames, strict=True):
            self._add(c, v, f)
        self.born = max(own, default=-1) + 1
        return own

    def assign(self, v, frame):
        if self.stale is not None and frame != self.swept:
            self.swept = frame
            for c in [c for c, f in self.last.items() if f < frame - self.stale]:
                for t in self.sums.pop(c):
                    self.lists[t].discard(c)
                del self.norm2[c], self.last[c]
        sims = Counter()
        for t, w in v.items():
            for c in self.lists.get(t, ()):
                sims[c] += w * self.sums[c][t]
        best = min(sims, key=lambda c: (-sims[c] / self.norm2[c] ** 0.5, c), default=None)
        if best is None or sims[best] / self.norm2[best] ** 0.5 < self.cut:
            best, self.born = self.born, self.born + 1
        self._add(best, v, frame)
        return best


@pytest.mark.parametrize("stale", [None, 0, 2])
@pytest.mark.parametrize("cut", [-1.0, 0.0, 0.3, 0.7])
@pytest.mark.parametrize("words", [12, 200, 5000])
def test_message_clusters_by_whole_lists_are_those_of_plain_sums(stale, cut, words):
    r = random.Random(words)
    terms = [[f"w{min(r.randrange(words), r.randrange(words))}" for _ in range(r.randrange(6))] for _ in range(1200)]
    vectors, frames = [baselines._unit(Counter(x)) for x in terms], [k // 80 for k in range(len(terms))]
    found = []
    for kind in (baselines.MessageClusters, _PlainClusters):
        state = kind(cut, stale)
        first = state.start(vectors[:30], frames[:30], 4)
        found.append([*first, *(state.assign(v, f) for v, f in zip(vectors[30:], frames[30:], strict=True))])
    assert found[0] == found[1]
    if stale == 0 and cut > 0.5 and words > 100:  # dropped clusters don't pile up
        alive = baselines.MessageClusters(cut, stale)
        for v, f in zip(vectors, frames, strict=True):
            alive.assign(v, f)
        assert len(alive.numbers) < alive.born / 2


def test_message_clusters_take_a_terms_whole_list_at_a_time():
    """Words that most clusters hold made each message read all clusters one by one, which took most of w5's time."""
    vectors = [baselines._unit(Counter([f"own{k}"] * 4 + ["a", "b", "c"])) for k in range(1500)]
    spent = []
    for kind in (baselines.MessageClusters, _PlainClusters):
        state, began = kind(0.9), time.perf_counter()
        assert [state.assign(v, 0) for v in vectors] == list(range(1500))
        spent.append(time.perf_counter() - began)
    assert 3 * spent[0] < spent[1]


@pytest.mark.parametrize("area", ["nation", "region", "world"])
@pytest.mark.parametrize("level", ["week", "month"])
def test_factors_from_counts_by_day_are_those_of_messages(spark, level, area):
    """Ids that come again count once in a cell, in whichever of its days and places they come; null ids never."""
    r = random.Random(3)
    rows = [(r.choice([k, k % 40, None]) if k % 5 == 0 else k, f"2024-0{1 + k % 2}-{1 + r.randrange(28):02} 0{k % 10}:00:00" if k % 50 else None, f"R{k % 2}", f"P{k % 4}", [f"t{r.randrange(5)}" for _ in range(r.randrange(4))]) for k in range(400)]
    m = spark.createDataFrame(rows, "msg_id long, ts string, region string, place string, tags array<string>").withColumn("ts", F.col("ts").cast("timestamp_ntz"))
    rounded = lambda df: Counter(tuple(round(x, 9) if isinstance(x, float) else x for x in row) for row in df.collect())
    counts = workloads.day_counts(m)
    assert rounded(workloads.counted_factors(counts, level, workloads.area(area))) == rounded(workloads.coarse_factors(m, level, workloads.area(area)))
    weeks = tuple(map(workloads._four_weeks_days, counts))
    assert rounded(workloads.counted_factors(weeks, level, workloads.area(area))) == rounded(workloads.coarse_factors(workloads._four_weeks(m).where("ts is not null"), level, workloads.area(area)))


def test_the_methods_rank_the_pyramid_by_counts(spark, sf, monkeypatch):
    class Asked(Exception):
        pass

    def ranked(*args, counts=None, **more):
        raise Asked(counts)

    monkeypatch.setattr(workloads, "admin_pyramid", lambda *_: dict.fromkeys(workloads.PARTS.values()))
    monkeypatch.setattr(workloads, "ranked_events", ranked)
    with pytest.raises(Asked) as asked:
        workloads.method_rankings(workloads.event_messages(spark, sf))
    mentioned, messages = asked.value.args[0]
    assert {"tag", "again", "n"} <= set(mentioned.columns) and messages.agg(F.sum("n")).first()[0] == tables.messages_from_events(spark, sf).count()


def test_lanes_run_at_once_and_their_steps_in_turn(spark):
    met, order = threading.Barrier(2, timeout=60), []

    def step(name, wait):
        def run():
            if wait:
                met.wait()  # breaks unless the other lane runs meanwhile
            order.append(name)
            return spark.range(3).withColumn("name", F.lit(name))

        return run

    found = workloads.together(spark, {"a": step("a", True), "b": step("b", False)}, {"c": step("c", True)})
    assert {n: df.agg(F.count("*"), F.min("name")).first()[:] for n, df in found.items()} == {n: (3, n) for n in "abc"}
    assert order.index("a") < order.index("b")

    def fails():
        raise ValueError("lost")

    with pytest.raises(ValueError, match="lost"):
        workloads.together(spark, {"a": fails}, {"b": step("b", False)})


def test_seeded_tags_are_those_with_words(spark):
    rows = [(["a", "b", "b"], ["x", "y"]), (["c"], []), (["d"], None), ([], ["z"]), (None, ["z"]), (["a", "e"], ["y", None])]
    early = spark.createDataFrame(rows, "tags array<string>, words array<string>")
    tags, _ = baselines.seeded_tags(early, 2, 16)
    assert sorted(x.tag for x in tags.collect()) == ["a", "b", "e"]
