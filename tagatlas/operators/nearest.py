"""The nearest event of a tag: exhaustively, pruned, and term by term with an early stop."""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .vectors import similarity

Term = tuple[str, str]
ORDERS = ("product", "max_partial", "query_weight")


def exhaustive(queries: DataFrame, events: DataFrame, cell: list[str] = (), exclude_self: bool = True) -> DataFrame:
    """``cell, tag, event_id, sim``: the most similar event of each query; ties go to the least event.

    Queries that share no term with any event are absent. With ``exclude_self`` an event of the query's
    own name doesn't count.
    """
    met = similarity(queries, events, cell)
    if exclude_self:
        met = met.where("a <> b")
    best = met.groupBy(*cell, "a").agg(F.max(F.col("sim")).alias("sim"))
    return met.join(best, [*cell, "a", "sim"]).groupBy(*cell, F.col("a").alias("tag")).agg(F.min("b").alias("event_id"), F.first("sim").alias("sim"))


def pruned_by_cooccurrence(queries: DataFrame, events: DataFrame, together: DataFrame, cell: list[str] = ()) -> DataFrame:
    """As :func:`exhaustive`, among the events that share a message with the query only.

    ``together`` has ``cell, tag, event_id``. The rule can miss the nearest event, since similar words
    need no common message.
    """
    wq = queries.select(*cell, F.col("owner").alias("a"), "space", "term", F.col("w").alias("wa"))
    we = events.select(*cell, F.col("owner").alias("b"), "space", "term", F.col("w").alias("wb"))
    pairs = together.select(*cell, F.col("tag").alias("a"), F.col("event_id").alias("b")).where("a <> b").distinct()
    # candidates first: only their postings are met, not all that share a term
    met = pairs.join(wq, [*cell, "a"]).join(we, [*cell, "b", "space", "term"]).groupBy(*cell, "a", "b").agg(F.sum(F.col("wa") * F.col("wb")).alias("sim"))
    top = met.groupBy(*cell, "a").agg(F.max("sim").alias("sim"))
    return met.join(top, [*cell, "a", "sim"]).groupBy(*cell, F.col("a").alias("tag")).agg(F.min("b").alias("event_id"), F.first("sim").alias("sim"))


def build_index(events: DataFrame, cell: list[str] = ()) -> tuple[DataFrame, DataFrame]:
    """The inverted lists, near each other by term, and the greatest weight of each term."""
    lists = events.select(*cell, "space", "term", F.col("owner").alias("event_id"), "w")
    return lists, lists.groupBy(*cell, "space", "term").agg(F.max("w").alias("max_w"))


class Found(NamedTuple):
    event: str | None
    similarity: float
    terms_read: int
    postings_read: int
    random_reads: int


class Step(NamedTuple):
    """The state of a search after one term."""

    term: Term
    leader: str | None
    leader_sim: float
    runner_sim: float
    remainder: float


def _walk(query: dict[Term, float], postings: dict[Term, dict[str, float]], most: dict[Term, float], order: str) -> list[tuple[Term, float]]:
    if order not in ORDERS:
        raise ValueError(f"order must be one of {', '.join(ORDERS)}")
    if any(w < 0 for w in query.values()):
        raise ValueError("the early stop needs nonnegative weights")
    known = [(t, w) for t, w in query.items() if postings.get(t)]
    keys = {"product": lambda t, w: most[t] * w, "max_partial": lambda t, w: most[t], "query_weight": lambda t, w: w}
    return sorted(known, key=lambda x: (-keys[order](*x), x[0]))


def search_steps(query: dict[Term, float], postings: dict[Term, dict[str, float]], most: dict[Term, float], order: str = "product", allowed: set[str] | None = None, skip: str | None = None) -> Iterator[Step]:
    """A step for each term read, in order, until the leader can't be caught.

    The leader's partial similarity never falls, and no event gains more than what the terms to come
    offer at best; an event not seen yet starts from nothing. Sums only grow, so leader and runner-up are
    kept as they change. The event ``skip`` doesn't count.
    """
    walk = _walk(query, postings, most, order)
    left = [0.0] * (len(walk) + 1)
    for i in range(len(walk) - 1, -1, -1):
        left[i] = left[i + 1] + most[walk[i][0]] * walk[i][1]
    sums: dict[str, float] = {}
    lead, lead_sim, second, runner = None, 0.0, 0.0, None
    for i, (term, w) in enumerate(walk):
        for event, v in postings[term].items():
            if event == skip or (allowed is not None and event not in allowed):
                continue
            now = sums[event] = sums.get(event, 0.0) + w * v
            if event == lead:
                lead_sim = now
            elif lead is None or now > lead_sim or (now == lead_sim and event < lead):
                lead, lead_sim, runner, second = event, now, lead, lead_sim
            elif event == runner or now > second:
                runner, second = event, now
        yield Step(term, lead, lead_sim, second, left[i + 1])
        if lead is not None and lead_sim > second + left[i + 1]:
            return


def term_at_a_time(query: dict[Term, float], postings: dict[Term, dict[str, float]], most: dict[Term, float], order: str = "product", allowed: set[str] | None = None) -> Found:
    """The nearest event with its whole similarity, and what it took to find it."""
    lead, terms, reads = None, 0, 0
    for step in search_steps(query, postings, most, order, allowed):
        lead, terms, reads = step.leader, terms + 1, reads + len(postings[step.term])
    if lead is None:
        return Found(None, 0.0, terms, reads, 0)
    whole = sum(w * postings[t][lead] for t, w in query.items() if lead in postings.get(t, ()))
    return Found(lead, whole, terms, reads, len(query))


def _lists(vectors: DataFrame, cell: list[str]) -> DataFrame:
    return vectors.groupBy(*cell, "owner").agg(F.array_sort(F.collect_list(F.struct("space", "term", "w"))).alias("v"))


def early_stop(queries: DataFrame, events: DataFrame, cell: list[str] = (), order: str = "product", exclude_self: bool = True, together: DataFrame | None = None, parts: int = 8) -> DataFrame:
    """``cell, tag, event_id, sim, terms_read, postings_read``: the early-stopping search for many queries.

    A cell's queries are dealt to ``parts`` tasks, each of which holds the cell's index, as clustering does;
    rows of both sides come packed, one a vector. With ``together`` (``cell, tag, event_id``) only events that share a
    message with the query are candidates. Queries that meet no event are absent.
    """
    part = F.pmod(F.xxhash64("owner"), F.lit(parts)).cast("int").alias("part")
    q = _lists(queries, cell).select(*cell, part, "owner", "v")
    if together is None:
        q = q.withColumn("near", F.lit(None).cast("array<string>"))
    else:
        near = together.groupBy(*cell, F.col("tag").alias("owner")).agg(F.collect_set("event_id").alias("near"))
        q = q.join(near, [*cell, "owner"], "left").withColumn("near", F.coalesce("near", F.array().cast("array<string>"))).select(*cell, "part", "owner", "v", "near")
    e = _lists(events, cell).select(*(F.col(c).alias(c) for c in cell), F.col("owner").alias("event"), F.col("v").alias("vector"), F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("part"))

    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        postings: dict[Term, dict[str, float]] = {}
        for name, v in zip(right["event"], right["vector"], strict=True):
            for x in v:
                postings.setdefault((x["space"], x["term"]), {})[name] = x["w"]
        most = {t: max(v.values()) for t, v in postings.items()}
        rows = []
        for name, v, near in zip(left["owner"], left["v"], left["near"], strict=True):
            query, own = {(x["space"], x["term"]): x["w"] for x in v}, name if exclude_self else None
            lead, terms, reads = None, 0, 0
            for step in search_steps(query, postings, most, order, None if near is None else set(near), own):
                held = postings[step.term]
                lead, terms, reads = step.leader, terms + 1, reads + len(held) - (own in held)
            if lead is not None:
                rows.append((name, lead, sum(w * postings[t][lead] for t, w in query.items() if lead in postings.get(t, ())), terms, reads))
        out = pd.DataFrame(rows, columns=["tag", "event_id", "sim", "terms_read", "postings_read"])
        for i, c in enumerate(cell):
            out.insert(i, c, left[c].iloc[0] if len(left) else None)
        return out

    kinds = dict(queries.dtypes)
    schema = ", ".join([*(f"{c} {kinds[c]}" for c in cell), "tag string, event_id string, sim double, terms_read long, postings_read long"])
    return q.groupBy(*cell, "part").cogroup(e.groupBy(*cell, "part")).applyInPandas(run, schema)
