"""Single-pass clustering of tags: static, and dynamic while their content drifts.

The order-dependent part is a plain state machine for one cell; cells are independent and run as grouped
tasks. Its content is raw counts, so that a tag can be taken out of an event exactly.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterable
from dataclasses import dataclass, field
from math import sqrt
from operator import itemgetter

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.config import EngineConfig
from .nearest import Term, term_at_a_time
from .vectors import CELL, coded_lists, joint, similarity_above, spread

MEMBER = "event_id string, tag string, n_msgs long, active boolean, n_updates long, threshold double"
#: Counts of an array that a foreseen cell may hold.
MOST_COUNTS = 1 << 24
WORK = ("searches", "terms_read", "postings_read", "candidates", "similarities", "checks", "splits", "merges")


@dataclass
class Bag:
    """Counts of words and of tags; bags add and subtract."""

    words: Counter = field(default_factory=Counter)
    tags: Counter = field(default_factory=Counter)

    def add(self, other: Bag, sign: int = 1) -> None:
        for own, more in ((self.words, other.words), (self.tags, other.tags)):
            for k, v in more.items():
                own[k] += sign * v
                if not own[k]:
                    del own[k]

    def copy(self) -> Bag:
        return Bag(Counter(self.words), Counter(self.tags))

    def vector(self, cfg: EngineConfig) -> dict[Term, float]:
        """The joint unit vector; an empty space adds nothing, or leaves all weight to the other with ``renormalize``."""
        spaces = [("w", self.words, cfg.word_weight), ("t", self.tags, cfg.tag_weight)]
        spaces = [x for x in spaces if x[1]]
        out: dict[Term, float] = {}
        for name, counts, weight in spaces:
            norm = sqrt(sum(v * v for v in counts.values()))
            root = sqrt(1.0 if cfg.renormalize and len(spaces) == 1 else weight)
            out |= {(name, k): root * v / norm for k, v in counts.items() if weight}
        return out


def dot(a: dict[Term, float], b: dict[Term, float]) -> float:
    if len(b) < len(a):
        a, b = b, a
    return sum(w * b[t] for t, w in a.items() if t in b)


@dataclass
class Tag:
    n: int = 0
    active: bool = False
    event: str = ""
    bag: Bag = field(default_factory=Bag)


@dataclass
class Event:
    members: set[str]
    bag: Bag
    active: bool
    n_updates: int = 0


class CellState:
    """Tags and events of one cell.

    A tag starts alone and inactive. Once more than ``activation`` messages hold it, it is searched a
    home among the active events. At every ``check_every``-th message of an active tag its event may let
    it go; at every ``check_every``-th update of an event it may join another one.
    """

    def __init__(self, cfg: EngineConfig | None = None) -> None:
        self.cfg = cfg or EngineConfig()
        self.tags: dict[str, Tag] = {}
        self.events: dict[str, Event] = {}
        self.postings: dict[Term, dict[str, float]] = {}
        self.most: dict[Term, float] = {}
        self.holder: dict[Term, str] = {}
        self.vectors: dict[str, dict[Term, float]] = {}
        self.dirty: set[str] = set()
        self.stale: set[Term] = set()
        self.work = Counter()
        self.born = 0

    # the index of events

    def _indexed(self, event: Event) -> bool:
        return event.active or self.cfg.candidates == "all"

    def _unindex(self, name: str) -> None:
        for t in self.vectors.pop(name, ()):
            del self.postings[t][name]
            if self.holder.get(t) == name:
                self.stale.add(t)

    def _refresh(self) -> None:
        """Bring the index up to date; a term's greatest weight is sought anew only where its holder lost some of it."""
        for name in self.dirty:
            self._unindex(name)
            event = self.events.get(name)
            if event and self._indexed(event):
                v = self.vectors[name] = event.bag.vector(self.cfg)
                for t, w in v.items():
                    self.postings.setdefault(t, {})[name] = w
                    if w >= self.most.get(t, 0.0):
                        self.most[t], self.holder[t] = w, name
                        self.stale.discard(t)
        self.dirty.clear()
        for t in self.stale:
            if self.postings.get(t):
                self.holder[t], self.most[t] = max(self.postings[t].items(), key=itemgetter(1))
            else:
                for table in (self.postings, self.most, self.holder):
                    table.pop(t, None)
        self.stale.clear()

    def _remove(self, name: str) -> Event:
        self._unindex(name)
        self.dirty.discard(name)
        return self.events.pop(name)

    def _insert(self, name: str, event: Event) -> None:
        self.events[name] = event
        self.dirty.add(name)
        for t in event.members:
            self.tags[t].event = name

    # searches

    def nearest(self, bag: Bag, members: Iterable[str]) -> tuple[str | None, float]:
        self._refresh()
        allowed = None
        if self.cfg.prune == "cooccur":
            near = {t for m in members for t in self.tags[m].bag.tags}
            allowed = {self.tags[t].event for t in near if t in self.tags} - {""}
        found = term_at_a_time(bag.vector(self.cfg), self.postings, self.most, self.cfg.term_order, allowed)
        self.work.update(searches=1, terms_read=found.terms_read, postings_read=found.postings_read, candidates=len(self.vectors) if allowed is None else len(allowed))
        return found.event, found.similarity

    def threshold(self, name: str) -> float:
        """The floor, or the greatest similarity to any other event if that is more."""
        self._refresh()
        sums: dict[str, float] = {}
        for t, w in self.vectors.get(name, {}).items():
            for other, v in self.postings[t].items():
                if other != name:
                    sums[other] = sums.get(other, 0.0) + w * v
        self.work.update(similarities=len(sums))
        return max(self.cfg.floor, *sums.values()) if sums else self.cfg.floor

    def passes(self, sim: float, name: str) -> bool:
        if sim <= 0:
            return False
        limit = self.threshold(name)
        return sim > limit + 1e-12 if self.cfg.strict else sim >= limit - 1e-12

    def absorb_or_open(self, name: str, event: Event) -> str:
        """Give an event that is outside the set to its nearest one if that takes it, else insert it; returns where it is."""
        home, sim = self.nearest(event.bag, event.members)
        if home is not None and self.passes(sim, home):
            into = self.events[home]
            into.members |= event.members
            into.bag.add(event.bag)
            into.n_updates += event.n_updates
            into.active |= event.active
            for t in event.members:
                self.tags[t].event = home
            self.dirty.add(home)
            return home
        self._insert(name, event)
        return name

    # the course of a tag

    def _fresh_name(self, tag: str) -> str:
        self.born += 1
        return f"{tag}#{self.born}"

    def mention(self, tag: str, delta: Bag, n: int = 1) -> None:
        """Take in ``n`` messages that hold a tag, with the words and tags they bring."""
        state = self.tags.get(tag)
        if state is None:
            state = self.tags[tag] = Tag()
            self._insert(self._fresh_name(tag), Event({tag}, Bag(), False))
        event = self.events[state.event]
        before, event_before = state.n, event.n_updates
        state.n += n
        event.n_updates += n
        self._take(tag, delta)
        if not state.active:
            if state.n > self.cfg.activation:
                state.active = True
                name = state.event
                alone = self._remove(name)
                alone.active = True
                self.absorb_or_open(name, alone)
            return
        origin = self.cfg.activation + 1 if self.cfg.check_origin == "activation" else 0
        due = lambda a, b, o: (b - o) // self.cfg.check_every > (a - o) // self.cfg.check_every
        if "split" in self.cfg.enable and due(before, state.n, origin):
            self.check_split(tag)
        name = state.event
        if "merge" in self.cfg.enable and due(event_before, event_before + n, 0) and self.events.get(name) is event:
            self.check_merge(name)

    def _take(self, tag: str, delta: Bag) -> None:
        state = self.tags[tag]
        state.bag.add(delta)
        self.events[state.event].bag.add(delta)
        self.dirty.add(state.event)

    def check_split(self, tag: str) -> bool:
        """Take a tag out of its event, and search it a home anew, if the rest no longer takes it."""
        name = self.tags[tag].event
        event = self.events[name]
        if len(event.members) < 2:
            return False
        self.work.update(checks=1)
        own = self.tags[tag].bag
        event.members.discard(tag)
        event.bag.add(own, -1)
        self.dirty.add(name)
        self._refresh()
        sim = dot(own.vector(self.cfg), self.vectors.get(name, {}))
        limit = self.threshold(name)
        if sim < limit - 1e-12:
            self.work.update(splits=1)
            event.n_updates = max(0, event.n_updates - self.tags[tag].n)
            self.absorb_or_open(self._fresh_name(tag), Event({tag}, own.copy(), True, self.tags[tag].n))
            return True
        event.members.add(tag)
        event.bag.add(own)
        self.dirty.add(name)
        return False

    def check_merge(self, name: str) -> bool:
        """Let an event join its nearest other one if that takes it."""
        self.work.update(checks=1)
        event = self._remove(name)
        home = self.absorb_or_open(name, event)
        self.work.update(merges=int(home != name))
        return home != name

    def message(self, words: Iterable[str], tags: Iterable[str]) -> None:
        """Take in one message; its distinct tags come in order."""
        own = sorted({t for t in tags if t is not None})
        bag = Counter(words)
        for t in own:
            self.mention(t, Bag(bag, Counter(x for x in own if self.cfg.include_self or x != t)))

    def place(self, tag: str, n: int, bag: Bag) -> str:
        """Cluster a tag whose content is complete."""
        self.tags[tag] = Tag(n, True, "", bag)
        return self.absorb_or_open(self._fresh_name(tag), Event({tag}, bag.copy(), True, n))

    def retire(self, names: Iterable[str]) -> None:
        """Forget events and their tags."""
        for name in names:
            for t in self._remove(name).members:
                del self.tags[t]

    def rows(self) -> list[tuple]:
        """A row per tag, as in ``MEMBER``."""
        limits = {name: self.threshold(name) if e.active else None for name, e in self.events.items()}
        return [(s.event, t, s.n, self.events[s.event].active, self.events[s.event].n_updates, limits[s.event]) for t, s in sorted(self.tags.items())]


class Products:
    """Counts of terms by row, and the products of all pairs of rows, kept up to date as counts come in.

    Terms of few rows are kept as a dict, others as a line of an array, so that rare words cost little.
    """

    def __init__(self, rows: int) -> None:
        self.lines = np.zeros((64, rows))
        self.line_of: dict[str, int] = {}
        self.few: dict[str, dict[int, float]] = {}
        self.pairs = np.zeros((rows, rows))

    def widen(self, rows: int) -> None:
        old = len(self.pairs)
        self.lines = np.pad(self.lines, ((0, 0), (0, rows - old)))
        self.pairs = np.pad(self.pairs, ((0, rows - old), (0, rows - old)))

    def split(self, counts: Counter) -> tuple[list[int], np.ndarray, list[tuple[str, float]]]:
        """Lines and their counts, and the terms that have none."""
        at, known, rest = [], [], []
        for t, c in counts.items():
            k = self.line_of.get(t)
            if k is None:
                rest.append((t, c))
            else:
                at.append(k)
                known.append(c)
        return at, np.array(known, float), rest

    def with_all(self, parts: tuple) -> np.ndarray:
        """The product of some counts with every row."""
        at, known, rest = parts
        out = known @ self.lines[at] if at else np.zeros(self.lines.shape[1])
        for t, c in rest:
            for row, held in self.few.get(t, {}).items():
                out[row] += c * held
        return out

    def add(self, rows: list[int], parts: tuple, most: int) -> None:
        """Add the same counts to some rows; terms of more than ``most`` rows go over to lines."""
        at, known, rest = parts
        if at:
            self.lines[np.array(at)[:, None], rows] += known[:, None]
        for t, c in rest:
            if t in self.line_of:  # went over since the counts were split
                self.lines[self.line_of[t], rows] += c
                continue
            held = self.few.setdefault(t, {})
            for row in rows:
                held[row] = held.get(row, 0.0) + c
            if len(held) > most:
                k = self.line_of[t] = len(self.line_of)
                if k == len(self.lines):
                    self.lines = np.pad(self.lines, ((0, k), (0, 0)))
                self.lines[k, list(held)] = list(held.values())
                del self.few[t]


def pair_products(rows: int, owners: np.ndarray, terms: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Products of all pairs of rows, from the counts of numbered terms; counts of the same owner and term add up.

    Terms are taken block by block, so that what is held doesn't grow with the vocabulary. Counts are whole
    numbers, so their order doesn't matter.
    """
    order = np.argsort(terms, kind="stable")
    owners, terms, counts = owners[order], terms[order], counts[order]
    out, width = np.zeros((rows, rows)), max(64, (1 << 21) // max(1, rows))
    starts = np.arange(0, int(terms[-1]) + 1 if len(terms) else 0, width)
    for start, lo, hi in zip(starts, np.searchsorted(terms, starts), np.searchsorted(terms, starts + width), strict=True):
        x = np.zeros((rows, width))
        np.add.at(x, (owners[lo:hi], terms[lo:hi] - start), counts[lo:hi])
        out += x @ x.T
    return out


class SummedCell(CellState):
    """The same state machine on products of counts, which say all that its searches and limits ask for.

    An event's content is the sum of its tags', so products of events are sums of products of tags. These
    are whole numbers, brought up to date message by message; no vector is built and no list is walked when
    an event changes. Only tags that can be in an indexed event have a row. The work of a search isn't counted.
    """

    def __init__(self, cfg: EngineConfig | None = None) -> None:
        super().__init__(cfg)
        self.row: dict[str, int] = {}
        self.n_rows = 0
        self.spaces = (Products(16), Products(16))
        self.label = np.zeros(16, np.int64)  # of each row, the number of its event; 0 while it has none
        self.number: dict[str, int] = {}
        self.called: list[str] = [""]
        self.free: list[int] = []
        self.norm2 = np.zeros((2, 16))
        self.met: list = [None, None]
        self.late: list[tuple[int, int, tuple]] = []
        self.root = np.sqrt(np.array([[self.cfg.word_weight], [self.cfg.tag_weight]]))

    @classmethod
    def holding(cls, cfg: EngineConfig, tags: dict[str, Tag], row: dict[str, int], pairs: tuple[np.ndarray, np.ndarray]) -> SummedCell:
        """A cell of tags whose content is complete, given as the products of their rows, which it only reads."""
        state = cls(cfg)
        state.tags, state.row, state.n_rows = tags, row, len(pairs[0])
        state.label = np.zeros(len(pairs[0]), np.int64)
        for s, known in zip(state.spaces, pairs, strict=True):
            s.pairs = known
        return state

    # rows and numbers

    def _track(self, tag: str) -> None:
        if tag in self.row:
            return
        i = self.row[tag] = self.n_rows
        self.n_rows += 1
        if i == len(self.label):
            self.label = np.pad(self.label, (0, i))
            for s in self.spaces:
                s.widen(2 * i)
        bag = self.tags[tag].bag
        self._settle()
        for k, counts in enumerate((bag.words, bag.tags)):
            self._count(i, k, counts)
        self._settle()
        self.tags[tag].bag = Bag(Counter(), bag.tags if self.cfg.prune == "cooccur" else Counter())
        self.met = [None, None]

    def _count(self, i: int, k: int, counts: Counter) -> None:
        """Add counts to a row of a space; what the same counts gave for the message's last tag serves again."""
        s = self.spaces[k]
        met = self.met[k]
        if met is None or met[0] is not counts:
            self._settle()
            parts = s.split(counts)
            self.met[k] = (counts, parts, s.with_all(parts), float(sum(c * c for c in counts.values())))
            met = self.met[k]
        _, parts, p, square = met
        s.pairs[i] += p
        s.pairs[:, i] += p
        s.pairs[i, i] += square
        a = self.label[i]
        if a:
            self.norm2[k, a] += 2 * p[self.label == a].sum() + square
        p[i] += square
        self.late.append((k, i, parts))

    def _settle(self) -> None:
        """Write the counts of the message's tags to their rows; products with them are there already."""
        by: dict[int, tuple] = {}
        for k, i, parts in self.late:
            by.setdefault(id(parts), (k, parts, []))[2].append(i)
        for k, parts, rows in by.values():
            self.spaces[k].add(rows, parts, max(4, self.n_rows // 8))
        self.late.clear()

    def _take(self, tag: str, delta: Bag) -> None:
        i = self.row.get(tag)
        if i is None:
            self.tags[tag].bag.add(delta)
            return
        for k, counts in enumerate((delta.words, delta.tags)):
            if counts:
                self._count(i, k, counts)
        if self.cfg.prune == "cooccur":
            self.tags[tag].bag.tags.update(delta.tags)

    def _rows(self, members: Iterable[str]) -> list[int]:
        return [self.row[t] for t in members]

    def _insert(self, name: str, event: Event) -> None:
        self.events[name] = event
        for t in event.members:
            self.tags[t].event = name
        if not self._indexed(event):
            return
        for t in event.members:
            self._track(t)
        if self.free:
            a = self.free.pop()
            self.called[a] = name
        else:
            a = len(self.called)
            self.called.append(name)
            if a == self.norm2.shape[1]:
                self.norm2 = np.pad(self.norm2, ((0, 0), (0, a)))
        self.number[name] = a
        rows = self._rows(event.members)
        self.label[rows] = a
        for k, s in enumerate(self.spaces):
            self.norm2[k, a] = s.pairs[np.ix_(rows, rows)].sum()

    def _remove(self, name: str) -> Event:
        a = self.number.pop(name, None)
        if a is not None:
            self.label[self._rows(self.events[name].members)] = 0
            self.norm2[:, a] = 0
            self.free.append(a)
        return self.events.pop(name)

    # searches

    def _products(self, members: Iterable[str]) -> tuple[np.ndarray, list[float]]:
        """Products of some tags' sum with every event, by space and number, and its square."""
        rows = self._rows(members)
        sums = [s.pairs[rows[0]] if len(rows) == 1 else s.pairs[rows].sum(axis=0) for s in self.spaces]
        return np.array([np.bincount(self.label, x, len(self.called)) for x in sums]), [float(x[rows].sum()) for x in sums]

    def _scales(self, norm2: np.ndarray) -> np.ndarray:
        """What products in each space are multiplied with, a column per vector; products with an empty space are 0 anyway."""
        root = self.root
        if self.cfg.renormalize:
            root = np.where(((norm2 > 0).sum(axis=0) == 1) & (root > 0), 1.0, root)
        return root / np.sqrt(np.maximum(norm2, 1.0))

    def _similarities(self, products: np.ndarray, square: Iterable[float]) -> np.ndarray:
        own = self._scales(np.array(square, float).reshape(2, 1))
        return (products * own * self._scales(self.norm2[:, : products.shape[1]])).sum(axis=0)

    def nearest(self, bag: Bag, members: Iterable[str]) -> tuple[str | None, float]:
        return self._nearest(members, *self._products(members))

    def likeness(self, tags: list[str], name: str) -> np.ndarray:
        """Similarities of single tags outside an event to that event."""
        rows, a = self._rows(tags), self.number[name]
        held = np.flatnonzero(self.label == a)
        products = np.array([s.pairs[np.ix_(rows, held)].sum(axis=1) for s in self.spaces])
        own = self._scales(np.array([s.pairs[rows, rows] for s in self.spaces]))
        return (products * own * self._scales(self.norm2[:, [a]])).sum(axis=0)

    def take_in(self, name: str, tags: list[str]) -> None:
        """Add tags that are in no event to one."""
        self._absorb(name, Event(set(tags), Bag(), True, sum(self.tags[t].n for t in tags)), *self._products(tags))

    def _nearest(self, members: Iterable[str], products: np.ndarray, square: Iterable[float], without: int = 0) -> tuple[str | None, float]:
        sims = self._similarities(products, square)
        sims[[0, without]] = 0.0
        if self.cfg.prune == "cooccur":
            near = {t for m in members for t in self.tags[m].bag.tags}
            open_to = {self.number.get(self.tags[t].event, 0) for t in near if t in self.tags}
            sims[[a for a in range(len(sims)) if a not in open_to]] = 0.0
        best = sims.max()
        if best <= 0:
            return None, 0.0
        return min(self.called[a] for a in np.flatnonzero(sims == best)), float(best)

    def threshold(self, name: str, without: int = 0) -> float:
        a = self.number.get(name)
        if a is None:
            return self.cfg.floor
        products, _ = self._products(t for t in self.events[name].members if self.label[self.row[t]] == a)
        sims = self._similarities(products, self.norm2[:, a])
        sims[[0, a, without]] = 0.0
        return max(self.cfg.floor, float(sims.max()))

    def passes(self, sim: float, name: str, without: int = 0) -> bool:
        if sim <= 0 or sim < self.cfg.floor - 1e-12:  # no limit lies under the floor
            return False
        limit = self.threshold(name, without)
        return sim > limit + 1e-12 if self.cfg.strict else sim >= limit - 1e-12

    def check_merge(self, name: str) -> bool:
        event, a = self.events[name], self.number[name]
        products, square = self._products(event.members)
        home, sim = self._nearest(event.members, products, square, a)
        if home is None or not self.passes(sim, home, a):
            return False
        self._absorb(home, self._remove(name), products, square)
        return True

    def absorb_or_open(self, name: str, event: Event) -> str:
        for t in event.members:
            self._track(t)
        products, square = self._products(event.members)
        home, sim = self._nearest(event.members, products, square)
        if home is not None and self.passes(sim, home):
            self._absorb(home, event, products, square)
            return home
        self._insert(name, event)
        return name

    def _absorb(self, home: str, event: Event, products: np.ndarray, square: Iterable[float]) -> None:
        into, a = self.events[home], self.number[home]
        self.norm2[:, a] += np.array(square) + 2 * products[:, a]
        self.label[self._rows(event.members)] = a
        into.members |= event.members
        into.n_updates += event.n_updates
        into.active |= event.active
        for t in event.members:
            self.tags[t].event = home

    def check_split(self, tag: str) -> bool:
        name = self.tags[tag].event
        event = self.events[name]
        if len(event.members) < 2:
            return False
        i, a = self.row[tag], self.number[name]
        whole = self.norm2[:, a].copy()
        self.label[i] = 0
        products, square = self._products([tag])
        self.norm2[:, a] -= np.array(square) + 2 * products[:, a]
        sim = float(self._similarities(products, square)[a])
        if sim < self.cfg.floor - 1e-12 or sim < self.threshold(name) - 1e-12:
            event.members.discard(tag)
            event.n_updates = max(0, event.n_updates - self.tags[tag].n)
            self.absorb_or_open(self._fresh_name(tag), Event({tag}, Bag(), True, self.tags[tag].n))
            return True
        self.label[i] = a
        self.norm2[:, a] = whole
        return False

    def message(self, words: Iterable[str], tags: Iterable[str]) -> None:
        own = sorted({t for t in tags if t is not None})
        bag = Bag(Counter(words), Counter(own))
        for t in own:
            self.mention(t, bag if self.cfg.include_self else Bag(bag.words, Counter(x for x in own if x != t)))

    def retire(self, names: Iterable[str]) -> None:
        names = list(names)
        gone = [t for name in names for t in self.events[name].members]
        super().retire(names)
        for t in gone:
            self.row.pop(t, None)


class Foreseen:
    """One space of a cell whose messages are all known: for each of them, its products with the rows before it.

    These depend on no decision of the clustering, so they are made for a block of messages at once.
    """

    def __init__(self, messages: int, at: np.ndarray, terms: np.ndarray, rows: int) -> None:
        """``at`` and ``terms``: the message and the number of each term that occurs."""
        width = int(terms.max()) + 1 if len(terms) else 1
        pairs, counts = np.unique(at.astype(np.int64) * width + terms, return_counts=True)
        at, terms = pairs // width, pairs % width
        self.square = np.bincount(at, counts * counts, messages)
        held = np.bincount(terms, minlength=width) > 1  # a term of one message meets no other
        often = held[terms]
        self.at, self.terms, self.counts = at[often], (np.cumsum(held) - 1)[terms[often]], counts[often].astype(float)
        self.rows, self.n_terms = rows, int(held.sum())
        self.sums: np.ndarray | None = None

    def block(self, start: int, owners: np.ndarray) -> np.ndarray:
        """Products of the messages from ``start`` on with all rows; ``owners`` tells by message which rows it goes to."""
        if self.sums is None:
            self.sums = np.zeros((self.n_terms, self.rows))
        lo, hi = np.searchsorted(self.at, (start, start + len(owners)))
        here, column = np.unique(self.terms[lo:hi], return_inverse=True)
        x = np.zeros((len(owners), len(here)))
        x[self.at[lo:hi] - start, column] = self.counts[lo:hi]
        before = self.sums[here]
        out = x @ before + np.tril(x @ x.T, -1) @ owners
        self.sums[here] = before + x.T @ owners
        return out


class ForeseenCell(SummedCell):
    """The same on a cell whose messages are all known. Products are brought up to date only where they are asked for.

    ``tags`` are each message's distinct tags in order, ``at`` and ``words`` the message and number of each word.
    """

    BLOCK = 64

    def __init__(self, cfg: EngineConfig, tags: list[list[str]], at: np.ndarray, words: np.ndarray) -> None:
        super().__init__(cfg)
        self.row = rows_of(Counter(t for own in tags for t in own), cfg)
        n = self.n_rows = len(self.row)
        self.label, self.messages = np.zeros(n, np.int64), tags
        for s in self.spaces:
            s.pairs = np.zeros((n, n))
        number: dict[str, int] = {}
        coded = np.array([number.setdefault(t, len(number)) for own in tags for t in own], np.int64)
        owners = np.repeat(np.arange(len(tags)), [len(own) for own in tags])
        self.known = (Foreseen(len(tags), at, words, n), Foreseen(len(tags), owners, coded, n))
        mentions = [(k, self.row[t]) for k, own in enumerate(tags) for t in own if t in self.row]
        self.m_at, self.m_row = np.array(mentions, np.int64).reshape(-1, 2).T
        self.seen = self.done = self.first = self.last = self.next = 0
        self.made: list[np.ndarray] = []

    def run(self) -> ForeseenCell:
        nothing = Bag()
        for own in self.messages:
            for t in own:
                self.mention(t, nothing)
        self._flush()
        return self

    def _make(self) -> None:
        """The next block's products, a line for each mention of a tag that has a row."""
        start, end = self.next, min(self.next + self.BLOCK, len(self.messages))
        self.first, self.next = self.last, end
        self.last = int(np.searchsorted(self.m_at, end))
        at, rows = self.m_at[self.first : self.last] - start, self.m_row[self.first : self.last]
        owners = np.zeros((end - start, self.n_rows))
        owners[at, rows] = 1
        ones = np.zeros((len(rows), self.n_rows))
        ones[np.arange(len(rows)), rows] = 1
        earlier = np.cumsum(ones, axis=0) - ones  # of the same message, its tags before this one
        heads = np.searchsorted(at, at)
        earlier -= earlier[heads]
        self.made = [s.block(start, owners)[at] + s.square[start:end][at][:, None] * earlier for s in self.known]

    def _flush(self) -> None:
        while self.done < self.seen:
            if self.done == self.last:
                self._make()
                continue
            lo, hi = self.done, min(self.seen, self.last)
            rows, squares = self.m_row[lo:hi], [s.square[self.m_at[lo:hi]] for s in self.known]
            there, which = np.unique(rows, return_inverse=True)
            events = self.label[rows]
            inside = self.label[None, :] == events[:, None]
            for k, s in enumerate(self.spaces):
                p = self.made[k][lo - self.first : hi - self.first]
                self.norm2[k] += np.bincount(events, 2 * (p * inside).sum(axis=1) + squares[k], self.norm2.shape[1])
                more = p
                if len(there) < len(rows):
                    more = np.zeros((len(there), self.n_rows))
                    np.add.at(more, which, p)
                else:
                    more = p[np.argsort(rows)]
                s.pairs[there] += more
                s.pairs[:, there] += more.T
                s.pairs[there, there] += np.bincount(which, squares[k])
            self.norm2[:, 0] = 0
            self.done = hi

    def _take(self, tag: str, delta: Bag) -> None:
        self.seen += tag in self.row

    def _products(self, members: Iterable[str]) -> tuple[np.ndarray, list[float]]:
        self._flush()
        return super()._products(members)

    def _insert(self, name: str, event: Event) -> None:
        if self._indexed(event):
            self._flush()
        super()._insert(name, event)

    def _remove(self, name: str) -> Event:
        if name in self.number:
            self._flush()
        return super()._remove(name)

    def check_split(self, tag: str) -> bool:
        if len(self.events[self.tags[tag].event].members) < 2:
            return False
        self._flush()
        return super().check_split(tag)


def rows_of(n: dict[str, int], cfg: EngineConfig) -> dict[str, int]:
    """Rows for the tags that can be in an indexed event, from the messages of each."""
    return {t: i for i, t in enumerate(t for t, k in n.items() if k > cfg.activation or cfg.candidates == "all")}


def _named(state: CellState) -> list[tuple]:
    """Rows under final ids: an event is called after its least tag, which no other event of the cell has."""
    rows = state.rows()
    least: dict[str, str] = {}
    for event, tag, *_ in rows:
        least[event] = min(tag, least.get(event, tag))
    return [(least[e], *rest) for e, *rest in rows]


def member_table(rows: list[tuple], columns: str, cells: pa.Table) -> pa.Table:
    """Rows of ``columns`` (names and types) after the one cell that all of ``cells`` are."""
    types = {"string": pa.string(), "long": pa.int64(), "boolean": pa.bool_(), "double": pa.float64()}
    out = {c: pa.array(cells[c].slice(0, 1).to_pylist() * len(rows), cells.schema.field(c).type) for c in cells.column_names}
    for i, column in enumerate(columns.split(", ")):
        name, kind = column.split(" ")
        out[name] = pa.array([r[i] for r in rows], types[kind])
    return pa.table(out)


def _cell_values(group: pd.DataFrame, cell: list[str]) -> list:
    return [group[c].iloc[0] for c in cell]


def _schema(df: DataFrame, cell: list[str], extra: str) -> str:
    kinds = dict(df.dtypes)
    return ", ".join([*(f"{c} {kinds[c]}" for c in cell), extra])


def cluster_dynamic(msgs: DataFrame, cfg: EngineConfig | None = None, cell: list[str] = CELL, work: bool = False) -> DataFrame:
    """``cell`` and ``MEMBER`` columns: the clusters of each cell after all its messages, in order of time, id and tag.

    ``msgs`` has the cell's columns, ``msg_id, ts, words, tags``. Each cell is one task's group, so leaves
    should be chosen to fit a worker. In mode ``delta`` runs of ``check_every`` messages of a tag are
    summed before they reach Python, which is the same at check points and coarser between them. With
    ``work`` the result is a row of counters per cell instead.
    """
    cfg = cfg or EngineConfig()
    extra = ", ".join(f"{k} long" for k in WORK) if work else MEMBER

    def exact(group: pa.Table) -> pa.Table:
        group = group.take(pc.sort_indices(group.select(["ts", "msg_id"]), [("ts", "ascending"), ("msg_id", "ascending")]))
        tags = [sorted({t for t in own if t is not None}) for own in group["tags"].to_pylist()]
        at, words, vocabulary = coded_lists(group["words"])
        n = Counter(t for own in tags for t in own)
        state = CellState(cfg) if work else SummedCell(cfg)
        if not work and cfg.include_self and cfg.prune == "none" and len(rows_of(n, cfg)) * max(len(n), len(vocabulary)) <= MOST_COUNTS:
            state = ForeseenCell(cfg, tags, at, words).run()
        else:
            for own, said in zip(tags, group["words"].to_pylist(), strict=True):
                state.message(said or (), own)
        return member_table([tuple(state.work[k] for k in WORK)] if work else _named(state), extra, group.select(cell))

    def finish(state: CellState, group: pd.DataFrame) -> pd.DataFrame:
        rows = [tuple(state.work[k] for k in WORK)] if work else _named(state)
        names = list(WORK) if work else [c.split(" ")[0] for c in MEMBER.split(", ")]
        out = pd.DataFrame(rows, columns=names)
        for i, (c, v) in enumerate(zip(cell, _cell_values(group, cell), strict=True)):
            out.insert(i, c, v)
        return out

    def summed(group: pd.DataFrame) -> pd.DataFrame:
        state = CellState(cfg) if work else SummedCell(cfg)
        for r in group.sort_values(["last_ts", "last_id", "tag"], kind="stable").itertuples():
            state.mention(r.tag, Bag(Counter(dict(r.words)), Counter(dict(r.cotags))), int(r.n))
        return finish(state, group)

    if cfg.mode == "exact":
        source = spread(msgs.where(F.size("tags") > 0).select(*cell, "msg_id", "ts", "words", "tags"), cell)
        return source.groupBy(*cell).applyInArrow(exact, _schema(source, cell, extra))
    source = spread(deltas(msgs, cfg, cell), cell)
    return source.groupBy(*cell).applyInPandas(summed, _schema(source, cell, extra))


def deltas(msgs: DataFrame, cfg: EngineConfig, cell: list[str] = CELL) -> DataFrame:
    """``cell, tag, step, n, last_ts, last_id, words, cotags``: runs of ``check_every`` messages of a tag, summed."""
    each = msgs.select(*cell, "msg_id", "ts", "words", F.array_distinct("tags").alias("tags")).withColumn("tag", F.explode("tags"))
    at = F.row_number().over(Window.partitionBy(*cell, "tag").orderBy("ts", "msg_id"))
    steps = each.withColumn("step", F.floor((at - 1) / cfg.check_every))
    key = [*cell, "tag", "step"]
    heads = steps.groupBy(*key).agg(F.count("*").alias("n"), F.max(F.struct("ts", "msg_id")).alias("last"))

    def summed(col: str, name: str) -> DataFrame:
        terms = steps.select(*key, F.explode(col).alias("term"))
        if col == "tags" and not cfg.include_self:
            terms = terms.where("term <> tag")
        return terms.groupBy(*key, "term").agg(F.count("*").alias("c")).groupBy(*key).agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("term", "c")))).alias(name))

    met = heads.join(summed("words", "words"), key, "left").join(summed("tags", "cotags"), key, "left")
    empty = F.map_from_arrays(F.array().cast("array<string>"), F.array().cast("array<long>"))
    return met.select(*key, "n", F.col("last.ts").alias("last_ts"), F.col("last.msg_id").alias("last_id"), F.coalesce("words", empty).alias("words"), F.coalesce("cotags", empty).alias("cotags"))


def cluster_static(bag: DataFrame, counts: DataFrame, cfg: EngineConfig | None = None, cell: list[str] = CELL, order: str = "tag") -> DataFrame:
    """``cell`` and ``MEMBER`` columns: tags with complete content, taken once in order of their name, or the most frequent first (``order="n"``)."""
    cfg = cfg or EngineConfig()
    maps = bag.groupBy(*cell, "tag", "space").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("term", "cnt")))).alias("m")).groupBy(*cell, "tag").pivot("space", ["w", "t"]).agg(F.first("m"))
    source = counts.join(maps, [*cell, "tag"], "left").select(*cell, "tag", "n", "w", "t")

    def run(group: pd.DataFrame) -> pd.DataFrame:
        state = CellState(cfg)
        keys, up = (["n", "tag"], [False, True]) if order == "n" else (["tag"], [True])
        for r in group.sort_values(keys, ascending=up, kind="stable").itertuples():
            state.place(r.tag, int(r.n), Bag(Counter(dict(r.w or ())), Counter(dict(r.t or ()))))
        out = pd.DataFrame(_named(state), columns=[c.split(" ")[0] for c in MEMBER.split(", ")])
        for i, (c, v) in enumerate(zip(cell, _cell_values(group, cell), strict=True)):
            out.insert(i, c, v)
        return out

    if cell:
        return source.groupBy(*cell).applyInPandas(run, _schema(source, cell, MEMBER))
    return source.withColumn("_all", F.lit(0)).groupBy("_all").applyInPandas(run, MEMBER)


def thresholds(events: DataFrame, cell: list[str] = (), floor: float = 0.5) -> DataFrame:
    """``cell, event_id, threshold`` of all events of a joint vector table, set at a time."""
    best = similarity_above(events, floor, cell).groupBy(*cell, F.col("a").alias("event_id")).agg(F.max("sim").alias("s"))
    names = events.select(*cell, F.col("owner").alias("event_id")).distinct()
    return names.join(best, [*cell, "event_id"], "left").select(*cell, "event_id", F.greatest(F.lit(floor), F.coalesce("s", F.lit(0.0))).alias("threshold"))


def retire(members: DataFrame, seen: DataFrame, frame: int, idle: int, cell: list[str] = ()) -> DataFrame:
    """``members`` without events none of whose tags was seen in the last ``idle`` frames before ``frame``; ``seen`` has ``cell, tag, frame_id``."""
    recent = seen.where(F.col("frame_id") > frame - idle).select(*cell, "tag").distinct()
    alive = members.join(recent, [*cell, "tag"], "left_semi").select(*cell, "event_id").distinct()
    return members.join(alive, [*cell, "event_id"], "left_semi")


def event_vectors(members: DataFrame, bag: DataFrame, cfg: EngineConfig, cell: list[str] = CELL) -> DataFrame:
    from .vectors import event_bag

    return joint(event_bag(members, bag, cell), cfg.word_weight, cfg.tag_weight, cfg.weighting, cell, "event_id", cfg.renormalize)
