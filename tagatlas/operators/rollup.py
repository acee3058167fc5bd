"""Coarser cells from finer ones: merging events up space and up time instead of clustering again.

A parent's bags and counts are sums over its children, taken in Spark. Only the decision which tags go
together is order dependent; it sees one parent cell at a time.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterable
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import geo, timegrid
from ..plans.config import EngineConfig
from .cluster import MEMBER, Bag, Event, SummedCell, Tag, _named, cluster_dynamic, member_table, pair_products, rows_of
from .vectors import CELL, bags, coded_lists, frequent_tags, packed_bags, summed_bags

Child = dict[str, set[str]]


def overlap_components(children: list[Child]) -> list[list[tuple[int, str]]]:
    """Events, as (child, name), put together where events of different children share a tag, through any chain."""
    nodes = [(k, name) for k, child in enumerate(children) for name in sorted(child)]
    root = {n: n for n in nodes}

    def find(n: tuple[int, str]) -> tuple[int, str]:
        while root[n] != n:
            root[n] = root[root[n]]
            n = root[n]
        return n

    first: dict[str, tuple[int, str]] = {}
    for n in nodes:
        for t in sorted(children[n[0]][n[1]]):
            if t in first and first[t][0] != n[0]:
                a, b = sorted((find(first[t]), find(n)))
                root[b] = a
            first.setdefault(t, n)
    out: dict[tuple[int, str], list[tuple[int, str]]] = {}
    for n in nodes:
        out.setdefault(find(n), []).append(n)
    return [out[k] for k in sorted(out, key=lambda k: min(min(children[c][e]) for c, e in out[k]))]


def _best_pairs(children: list[Child]) -> list[list[tuple[int, str]]]:
    """Pairs of overlapping events, the highest Jaccard first; an event takes part once."""
    nodes = [(k, name) for k, child in enumerate(children) for name in sorted(child)]
    rated = []
    for i, a in enumerate(nodes):
        for b in nodes[i + 1 :]:
            x, y = children[a[0]][a[1]], children[b[0]][b[1]]
            if a[0] != b[0] and x & y:
                rated.append((-len(x & y) / len(x | y), min(x | y), a, b))
    used: set = set()
    groups = []
    for _, _, a, b in sorted(rated):
        if a not in used and b not in used:
            groups.append([a, b])
            used |= {a, b}
    return groups + [[n] for n in nodes if n not in used]


@dataclass
class Contents:
    """What merging asks of a parent's tags: each tag's messages, and the products of all pairs of bags, by space.

    Tags that can be in an indexed event have a row. ``cotags`` is kept only where searches are pruned by it.
    """

    n: dict[str, int]
    row: dict[str, int]
    pairs: tuple[np.ndarray, np.ndarray]
    cotags: dict[str, Counter]

    @classmethod
    def of_bags(cls, bags: dict[str, tuple[int, Bag]], cfg: EngineConfig) -> Contents:
        n = {t: k for t, (k, _) in bags.items()}
        row, pairs = rows_of(n, cfg), []
        for space in ("words", "tags"):
            numbers: dict[str, int] = {}
            held = [(i, numbers.setdefault(k, len(numbers)), c) for t, i in row.items() for k, c in getattr(bags[t][1], space).items()]
            pairs.append(pair_products(len(row), *np.array(held, np.int64).reshape(-1, 3).T))
        return cls(n, row, tuple(pairs), {t: b.tags for t, (_, b) in bags.items()})

    @classmethod
    def of_table(cls, n: dict[str, int], packed: pa.Table, cfg: EngineConfig) -> Contents:
        """From ``tag, space, terms, counts``; terms stay Arrow arrays, which need no object for each. Rows of the same tag add up."""
        row, pairs = rows_of(n, cfg), []
        packed = packed.filter(pc.is_in(packed["tag"], pa.array(list(row), pa.string())))
        for space in ("w", "t"):
            part = packed.filter(pc.equal(packed["space"], space))
            at, terms, _ = coded_lists(part["terms"])
            owners = np.array([row[t] for t in part["tag"].to_pylist()], np.int64)[at]
            pairs.append(pair_products(len(row), owners, terms, pc.list_flatten(part["counts"]).to_numpy()))
        cotags = {}
        if cfg.prune == "cooccur":
            part = packed.filter(pc.equal(packed["space"], "t"))
            for t, terms in zip(part["tag"].to_pylist(), part["terms"].to_pylist(), strict=True):
                cotags.setdefault(t, Counter()).update(dict.fromkeys(terms, 1))
        return cls(n, row, tuple(pairs), cotags)

    def of_tags(self, tags: Iterable[str]) -> Contents:
        return replace(self, n={t: self.n[t] for t in tags if t in self.n})

    def state(self, cfg: EngineConfig) -> SummedCell:
        tags = {t: Tag(n, n > cfg.activation, "", Bag(Counter(), self.cotags.get(t, Counter()))) for t, n in self.n.items()}
        return SummedCell.holding(cfg, tags, self.row, self.pairs)


def merge_events(children: list[Child], contents: dict[str, tuple[int, Bag]] | Contents, cfg: EngineConfig | None = None) -> SummedCell:
    """The events of a parent from those of its children, as a cell's state.

    ``contents`` has each tag's messages and bag in the parent. Events that meet no other pass as they are;
    events of one and the same set become one. Otherwise the tags that two children or more have form the
    core, and each other tag is kept with it if the core takes it; what it rejects is clustered anew after
    all, as are tags that pass the gate only in the parent. Tags below the gate stay alone and inactive.
    """
    cfg = cfg or EngineConfig()
    state = (contents if isinstance(contents, Contents) else Contents.of_bags(contents, cfg)).state(cfg)
    alive = [{name: {t for t in tags if t in state.tags and state.tags[t].active} for name, tags in child.items()} for child in children]
    alive = [{name: tags for name, tags in child.items() if tags} for child in alive]
    rest: list[str] = []
    waiting: list[tuple[str, list[str]]] = []
    placed: set[str] = set()

    def insert(tags: set[str]) -> str:
        name = state._fresh_name(min(tags))
        state._insert(name, Event(set(tags), Bag(), True, sum(state.tags[t].n for t in tags)))
        placed.update(tags)
        return name

    groups = _best_pairs(alive) if cfg.merge_order == "pairwise_best" else overlap_components(alive)
    for group in groups:
        sets = [alive[k][e] - placed for k, e in group]
        sets = [s for s in sets if s]
        if not sets:
            continue
        union = set().union(*sets)
        if len(sets) == 1 or all(s == sets[0] for s in sets):
            insert(union)
            continue
        core = {t for t, k in Counter(t for s in sets for t in s).items() if k > 1}
        if not core:
            for s in sets:
                insert(s)
            continue
        waiting.append((insert(core), sorted(union - core)))
    for name, others in waiting:
        asked, limit = [t for t in others if t not in placed], state.threshold(name)
        kept = [t for t, sim in zip(asked, state.likeness(asked, name), strict=True) if sim > 0 and sim >= limit - 1e-12]
        if kept:
            state.take_in(name, kept)
            placed.update(kept)
        rest += [t for t in others if t not in placed]
    late = {t for t, s in state.tags.items() if s.active and t not in placed and t not in rest} if cfg.promote else set()
    for t in sorted({*rest, *late}):
        state.absorb_or_open(state._fresh_name(t), Event({t}, Bag(), True, state.tags[t].n))
    for t, s in sorted(state.tags.items()):
        if not s.event:
            state._insert(state._fresh_name(t), Event({t}, Bag(), s.active and cfg.promote, s.n))
    return state


def fold_events(children: list[Child], contents: dict[str, tuple[int, Bag]] | Contents, cfg: EngineConfig | None = None) -> SummedCell:
    """Like ``merge_events``, two at a time: what the first children gave meets the next child, in their order.

    Counts and bags are the parent's at every step, so only the order of the children tells the outcome from
    that of one merge. Tags that pass the gate only in the parent are placed at the last step.
    """
    cfg = cfg or EngineConfig()
    if not isinstance(contents, Contents):
        contents = Contents.of_bags(contents, cfg)
    early, held = replace(cfg, promote=False), children[0] if children else {}
    for child in children[1:-1]:
        state = merge_events([held, child], contents.of_tags({t for events in (held, child) for tags in events.values() for t in tags}), early)
        held = {name: set(e.members) for name, e in state.events.items() if e.active}
    return merge_events([held, *children[1:][-1:]], contents, cfg)


def _in_order(label: str) -> tuple:
    """Labels of cells by their numbers where these are numbers, so that frame 9 comes before frame 10."""
    return tuple((0, int(x), x) if re.fullmatch("-?[0-9]+", x) else (1, 0, x) for x in label.split("|"))


def leaf_tables(msgs: DataFrame, cfg: EngineConfig | None = None, packed: bool = False) -> tuple[DataFrame, DataFrame]:
    """Members and bags of leaf cells; ``msgs`` has the columns of ``CELL`` and ``words``.

    Tags that can't pass the gate in any cell have members but no bag: nothing ever asks for it. With
    ``packed`` bags have two lists for each tag and space instead of a row for each term; merges take either.
    """
    cfg = cfg or EngineConfig()
    owners = frequent_tags(msgs, cfg.activation) if cfg.candidates == "active" else None
    return cluster_dynamic(msgs, cfg), (packed_bags if packed else bags)(msgs, CELL, cfg.include_self, owners)


def _merged(members: DataFrame, bag: DataFrame, parent: dict, cfg: EngineConfig, child: Column | None = None) -> tuple[DataFrame, DataFrame]:
    """Members and bags one level up; ``parent`` gives the parent cell's columns, ``child`` what tells its children apart."""
    up = [F.coalesce(parent[c], F.col(c)).alias(c) if c in parent else F.col(c) for c in CELL]
    child = (F.concat_ws("|", *(F.col(c).cast("string") for c in CELL)) if child is None else child).alias("child")
    whole = "terms" in bag.columns  # packed: summed in Python, for the merge where the products are made
    summed = bag.select(*up, "tag", "space", "terms", "counts") if whole else bag.select(*up, "tag", "space", "term", "cnt").groupBy(*CELL, "tag", "space", "term").agg(F.sum("cnt").alias("cnt"))
    sides = members.select(*up, child, "event_id", "tag", "n_msgs", "active")
    kinds = dict(sides.dtypes)
    schema = ", ".join([*(f"{c} {kinds[c]}" for c in CELL), MEMBER])
    asked = summed
    if cfg.candidates == "active":  # the content of tags below the gate is never looked at, so it doesn't travel
        often = sides.groupBy(*CELL, "tag").agg(F.sum("n_msgs").alias("n")).where(F.col("n") > cfg.activation).select(*CELL, "tag")
        asked = summed.join(often, [*CELL, "tag"], "left_semi")
    # two flat arrays a row, which stay Arrow arrays in Python
    packed = asked if whole else asked.groupBy(*CELL, "tag", "space").agg(F.collect_list(F.struct("term", "cnt")).alias("bag")).select(*CELL, "tag", "space", F.col("bag.term").alias("terms"), F.col("bag.cnt").alias("counts"))
    packed = packed.select(*CELL, "tag", "space", "terms", "counts")

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        children: dict[str, Child] = {}
        counts: Counter = Counter()
        for child, event, tag, n, active in zip(*(left[c].to_pylist() for c in ("child", "event_id", "tag", "n_msgs", "active")), strict=True):
            counts[tag] += n
            own = children.setdefault(child, {})
            if active:
                own.setdefault(event, set()).add(tag)
        contents = Contents.of_table(dict(counts), right, cfg)
        if cfg.merge_arity == "fold":
            state = fold_events([children[k] for k in sorted(children, key=_in_order)], contents, cfg)
        else:
            state = merge_events([children[k] for k in sorted(children)], contents, cfg)
        return member_table(_named(state), MEMBER, (left if len(left) else right).select(CELL))

    return sides.groupBy(*CELL).cogroup(packed.groupBy(*CELL)).applyInArrow(run, schema), summed_bags(summed, CELL) if whole else summed


def spatial_merge(members: DataFrame, bag: DataFrame, cfg: EngineConfig | None = None) -> tuple[DataFrame, DataFrame]:
    """One step up space: four children to their parent. Codes without digits (names) go straight to the root."""
    return _merged(members, bag, {"region_code": F.coalesce(geo.parent(F.col("region_code")), F.lit(geo.ROOT))}, cfg or EngineConfig())


def admin_merge(members: DataFrame, bag: DataFrame, cfg: EngineConfig | None = None) -> tuple[DataFrame, DataFrame]:
    """One step up an administrative path such as ``ASIA/NATION_2``; the first name goes to the globe."""
    up = F.when(F.col("region_code").contains("/"), F.regexp_replace("region_code", "/[^/]*$", "")).otherwise(geo.ROOT)
    return _merged(members, bag, {"region_code": up}, cfg or EngineConfig())


def to_root(members: DataFrame, bag: DataFrame, cfg: EngineConfig | None = None) -> tuple[DataFrame, DataFrame]:
    """All regions of a frame to the globe in one n-ary merge, for codes that are names."""
    return _merged(members, bag, {"region_code": F.lit(geo.ROOT)}, cfg or EngineConfig())


def sliding_merge(members: DataFrame, bag: DataFrame, level: str, cfg: EngineConfig | None = None) -> tuple[DataFrame, DataFrame]:
    """Windows of two frames that follow each other, at every frame: frame t stands for t - 1 and t.

    ``level`` names the windows' level in the result; windows without their first or second frame aren't made.
    """
    both = lambda df: df.withColumn("frame_id", F.explode(F.array("frame_id", F.col("frame_id") + 1)))
    frames = members.select("frame_id").distinct()
    full = both(frames).groupBy("frame_id").agg(F.count("*").alias("n")).where("n = 2").select("frame_id")
    # the child's own frame must stay told apart, so it goes into the event's name
    own = members.withColumn("event_id", F.concat_ws("@", "event_id", F.col("frame_id").cast("string")))
    pick = lambda df: both(df).join(F.broadcast(full), "frame_id", "left_semi")
    child = F.regexp_extract("event_id", "@(-?[0-9]+)$", 1)
    return _merged(pick(own), pick(bag), {"frame_level": F.lit(level)}, cfg or EngineConfig(), child)


def temporal_merge(members: DataFrame, bag: DataFrame, level: str, cfg: EngineConfig | None = None, closed: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """One step up time to the frames of ``level``, for all regions.

    With ``closed`` (``frame_id`` of the finished frames below) only parents all of whose frames are
    finished are made.
    """
    below = timegrid.below(level)
    up = timegrid.above(F.col("frame_id"), below, level)
    if closed is not None:
        ready = DyadicLedger.ready(closed, level)
        members, bag = (df.withColumn("_up", up).join(F.broadcast(ready.withColumnRenamed("frame_id", "_up")), "_up", "left_semi").drop("_up") for df in (members, bag))
    return _merged(members, bag, {"frame_level": F.lit(level), "frame_id": up}, cfg or EngineConfig())


class DyadicLedger:
    """Which coarser frames can be made: a frame waits until all frames of the level below are closed."""

    @staticmethod
    def ready(closed: DataFrame, level: str, written: DataFrame | None = None) -> DataFrame:
        """``frame_id`` of frames of ``level`` whose frames below are all in ``closed`` and that aren't in ``written``."""
        below = timegrid.below(level)
        parents = closed.select("frame_id").distinct().groupBy(timegrid.above(F.col("frame_id"), below, level).alias("parent")).agg(F.count("*").alias("n"))
        need = timegrid.frames_in(level)
        days = F.dayofmonth(F.last_day(timegrid.frame_start(F.col("parent"), level).cast("date")))
        full = parents.where(F.col("n") == (F.lit(need) if need else days)).select(F.col("parent").alias("frame_id"))
        return full if written is None else full.join(written.select("frame_id").distinct(), "frame_id", "left_anti")

    @staticmethod
    def waiting(closed: DataFrame, level: str) -> DataFrame:
        """``frame_id`` of closed frames below whose parent can't be made yet."""
        below = timegrid.below(level)
        ready = DyadicLedger.ready(closed, level).withColumnRenamed("frame_id", "parent")
        return closed.select("frame_id").distinct().withColumn("parent", timegrid.above(F.col("frame_id"), below, level)).join(ready, "parent", "left_anti").select("frame_id")


def build_pyramid(msgs: DataFrame, space_levels: int, levels: tuple[str, ...], keep, cfg: EngineConfig | None = None) -> dict[tuple[str, int], tuple[DataFrame, DataFrame]]:
    """Members and bags by time level and space level, from leaves upwards.

    ``keep`` stores a table durably and returns it, which ends its lineage; it is called once a level, and
    the driver loops over levels only. The first of ``levels`` is that of the leaves. Bags are packed; those
    of the last level, which no merge reads, aren't stored.
    """
    cfg = cfg or EngineConfig()
    members, bag = (keep(x) for x in leaf_tables(msgs, cfg, packed=True))
    out = {(levels[0], space_levels): (members, bag)}
    for s in range(space_levels - 1, -1, -1):
        members, bag = (keep(x) for x in spatial_merge(members, bag, cfg))
        out[levels[0], s] = (members, bag)
    for lower, level in zip(levels, levels[1:], strict=False):
        for s in range(space_levels, -1, -1):
            members, bag = temporal_merge(*out[lower, s], level, cfg)
            out[level, s] = keep(members), bag if level == levels[-1] else keep(bag)
    return out


def recompute(msgs: DataFrame, cfg: EngineConfig | None = None) -> tuple[DataFrame, DataFrame]:
    """What merging saves: clustering a coarse cell again from its raw messages, which have its columns of ``CELL``."""
    return leaf_tables(msgs, cfg)
