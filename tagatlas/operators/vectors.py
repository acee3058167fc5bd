"""Bags of words and of accompanying tags, their weights, unit vectors and similarities.

Everything is in long form: a row per cell, owner, space and term. ``cell`` lists the columns that tell
cells apart, and may be empty. Spaces are ``w`` (words) and ``t`` (tags).
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import tokens

CELL = ["frame_level", "frame_id", "region_code"]


def with_words(msgs: DataFrame, max_chars: int | None = None) -> DataFrame:
    return msgs.withColumn("words", tokens(F.col("text"), max_chars))


def spread(rows: DataFrame, cell: list[str]) -> DataFrame:
    """``rows`` dealt by cell over many partitions, so that the few heavy cells seldom share a task."""
    return rows.repartition(16 * rows.sparkSession.sparkContext.defaultParallelism, *cell) if cell else rows


def _tagged(msgs: DataFrame, cols: list[str], owners: DataFrame | None) -> DataFrame:
    """A row per message and distinct tag, of the tags in ``owners`` only if that is given."""
    tags = F.array_distinct(F.coalesce("tags", F.array().cast("array<string>")))
    each = msgs.select(*cols, tags.alias("_tags")).withColumn("tag", F.explode("_tags"))
    return each if owners is None else each.join(owners.select("tag"), "tag", "left_semi")


def word_bag(msgs: DataFrame, cell: list[str] = (), owners: DataFrame | None = None) -> DataFrame:
    """``cell, tag, space, term, cnt``: how often a word occurs in the messages that hold a tag."""
    each = _tagged(msgs, [*cell, "words"], owners).select(*cell, "tag", F.explode("words").alias("term"))
    return each.groupBy(*cell, "tag", "term").agg(F.count("*").alias("cnt")).select(*cell, "tag", F.lit("w").alias("space"), "term", "cnt")


def tag_bag(msgs: DataFrame, cell: list[str] = (), include_self: bool = True, owners: DataFrame | None = None) -> DataFrame:
    """``cell, tag, space, term, cnt``: in how many messages of a tag another tag occurs, and the tag itself if wanted."""
    pairs = _tagged(msgs, list(cell), owners).select(*cell, "tag", F.explode("_tags").alias("term"))
    if not include_self:
        pairs = pairs.where("tag <> term")
    return pairs.groupBy(*cell, "tag", "term").agg(F.count("*").alias("cnt")).select(*cell, "tag", F.lit("t").alias("space"), "term", "cnt")


def bags(msgs: DataFrame, cell: list[str] = (), include_self: bool = True, owners: DataFrame | None = None) -> DataFrame:
    return word_bag(msgs, cell, owners).union(tag_bag(msgs, cell, include_self, owners))


def coded_lists(lists: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray, pa.Array]:
    """Of a column of lists: the row and the number of each element, and the elements by number."""
    lengths = pc.fill_null(pc.list_value_length(lists), 0).to_numpy().astype(np.int64)
    flat = pc.list_flatten(lists)
    whole = pa.concat_arrays([pa.array([], flat.type), *flat.chunks]).dictionary_encode("encode")
    return np.repeat(np.arange(len(lengths)), lengths), whole.indices.to_numpy(zero_copy_only=False).astype(np.int64), whole.dictionary


def _packed(owners: np.ndarray, terms: np.ndarray, counts: np.ndarray | None, names: tuple[pa.Array, pa.Array]) -> tuple[pa.Array, pa.Array, pa.Array]:
    """Owners with lists of their terms and counts; the same owner and term add up."""
    width = max(1, len(names[1]))
    keys, which = np.unique(owners * width + terms, return_inverse=True)
    n = np.bincount(which, counts, len(keys)).astype(np.int64)
    there, starts = np.unique(keys // width, return_index=True)
    ends = pa.array(np.append(starts, len(keys)).astype(np.int32))
    return names[0].take(pa.array(there)), pa.ListArray.from_arrays(ends, names[1].take(pa.array(keys % width))), pa.ListArray.from_arrays(ends, pa.array(n))


PACKED = "tag string, space string, terms array<string>, counts array<long>"


def _packed_table(spaces: dict[str, tuple], cells: pa.Table) -> pa.Table:
    parts = []
    for space, (tags, terms, counts) in spaces.items():
        cell = {c: pa.array(cells[c].slice(0, 1).to_pylist() * len(tags), cells.schema.field(c).type) for c in cells.column_names}
        parts.append(pa.table(cell | {"tag": tags, "space": pa.array([space] * len(tags), pa.string()), "terms": terms, "counts": counts}))
    return pa.concat_tables(parts)


def _packed_schema(df: DataFrame, cell: list[str]) -> str:
    kinds = dict(df.dtypes)
    return ", ".join([*(f"{c} {kinds[c]}" for c in cell), PACKED])


def packed_bags(msgs: DataFrame, cell: list[str], include_self: bool = True, owners: DataFrame | None = None) -> DataFrame:
    """``cell, tag, space, terms, counts``: the rows of ``bags`` as two lists for each tag and space, counted cell by cell."""

    def run(group: pa.Table) -> pa.Table:
        group = group.select([*cell, "words", "tags"])
        at, tags, names = coded_lists(group["tags"])
        pairs = np.unique(at * max(1, len(names)) + tags)  # distinct tags of a message
        at, tags = pairs // max(1, len(names)), pairs % max(1, len(names))
        spaces = {}
        for space, (rows, terms, vocabulary) in {"w": coded_lists(group["words"]), "t": (at, tags, names)}.items():
            lo, hi = np.searchsorted(rows, at), np.searchsorted(rows, at, side="right")
            own = np.repeat(np.arange(len(at)), hi - lo)
            met = terms[np.arange(len(own)) + (lo - np.cumsum(hi - lo) + (hi - lo))[own]]
            held = tags[own]
            if space == "t" and not include_self:
                held, met = held[held != met], met[held != met]
            spaces[space] = _packed(held, met, None, (names, vocabulary))
        return _packed_table(spaces, group.select(cell))

    source = spread(msgs.where(F.size("tags") > 0).select(*cell, "words", "tags"), cell)
    out = source.groupBy(*cell).applyInArrow(run, _packed_schema(source, cell))
    return out if owners is None else out.join(owners.select("tag"), "tag", "left_semi").select(*out.columns)


def summed_bags(packed: DataFrame, cell: list[str]) -> DataFrame:
    """Packed bags with one row for each tag and space of a cell."""

    def run(group: pa.Table) -> pa.Table:
        spaces = {}
        for space in ("w", "t"):
            part = group.filter(pc.equal(group["space"], space))
            at, terms, vocabulary = coded_lists(part["terms"])
            tags = pa.concat_arrays([pa.array([], pa.string()), *part["tag"].chunks]).dictionary_encode()
            owners = tags.indices.to_numpy(zero_copy_only=False).astype(np.int64)[at]
            spaces[space] = _packed(owners, terms, pc.list_flatten(part["counts"]).to_numpy(), (tags.dictionary, vocabulary))
        return _packed_table(spaces, group.select(cell))

    return packed.groupBy(*cell).applyInArrow(run, _packed_schema(packed, cell))


def frequent_tags(msgs: DataFrame, activation: int) -> DataFrame:
    """``tag`` of the tags that more than ``activation`` messages hold in all; no others can pass the gate in any cell."""
    counts = msgs.select(F.explode(F.array_distinct("tags")).alias("tag")).groupBy("tag").agg(F.count("*").alias("n"))
    return counts.where(F.col("n") > activation).select("tag")


def gated(msgs: DataFrame, cell: list[str], activation: int) -> DataFrame:
    """``msgs`` whose tags are cut to those that more than ``activation`` messages of the cell hold.

    With most tags rare, this is what keeps bags small. ``cell`` should be the coarsest cell to be built,
    since a tag may pass there and nowhere below.
    """
    often = msgs.select(*cell, F.explode(F.array_distinct("tags")).alias("tag")).groupBy(*cell, "tag").agg(F.count("*").alias("n")).where(F.col("n") > activation).drop("n")
    kept = msgs.select("msg_id", *cell, F.explode(F.array_distinct("tags")).alias("tag")).join(often, [*cell, "tag"], "left_semi").groupBy("msg_id", *cell).agg(F.array_sort(F.collect_set("tag")).alias("_kept"))
    return msgs.join(kept, ["msg_id", *cell], "left").withColumn("tags", F.coalesce("_kept", F.array().cast("array<string>"))).drop("_kept")


def weigh(bag: DataFrame, scheme: str = "tf", cell: list[str] = (), owner: str = "tag") -> DataFrame:
    """``bag`` with ``w``: the count, its logarithm, or the count times the log of how few owners have the term."""
    if scheme == "tf":
        return bag.withColumn("w", F.col("cnt").cast("double"))
    if scheme == "log_tf":
        return bag.withColumn("w", F.log1p(F.col("cnt").cast("double")))
    if scheme != "tf_idf":
        raise ValueError("scheme must be tf, log_tf or tf_idf")
    df = bag.groupBy(*cell, "space", "term").agg(F.count("*").alias("df"))
    owners = bag.groupBy(*cell, "space").agg(F.count_distinct(owner).alias("owners"))
    return bag.join(df, [*cell, "space", "term"]).join(owners, [*cell, "space"]).withColumn("w", F.col("cnt") * F.log1p(F.col("owners") / F.col("df"))).drop("df", "owners")


def l2_normalise(bag: DataFrame, cell: list[str] = (), owner: str = "tag") -> DataFrame:
    """``bag`` with unit length in each space of each owner; a zero vector stays zero."""
    norm = F.sqrt(F.sum(F.col("w") * F.col("w")).over(Window.partitionBy(*cell, owner, "space")))
    return bag.withColumn("w", F.coalesce(F.try_divide(F.col("w"), norm), F.lit(0.0)))


def joint(bag: DataFrame, word_weight: float = 0.3, tag_weight: float = 0.7, scheme: str = "tf", cell: list[str] = (), owner: str = "tag", renormalize: bool = False) -> DataFrame:
    """``cell, owner, space, term, w``: both spaces at unit length, times the roots of their weights.

    With ``renormalize`` an owner that has one space only takes all the weight there.
    """
    unit = l2_normalise(weigh(bag, scheme, cell, owner), cell, owner)
    root = F.sqrt(F.when(F.col("space") == "w", F.lit(word_weight)).otherwise(F.lit(tag_weight)))
    if renormalize:
        both = F.size(F.collect_set("space").over(Window.partitionBy(*cell, owner))) == 2
        root = F.when(both, root).otherwise(F.lit(1.0))
    return unit.select(*cell, F.col(owner).alias("owner"), "space", "term", (F.col("w") * root).alias("w"))


def similarity(a: DataFrame, b: DataFrame, cell: list[str] = ()) -> DataFrame:
    """``cell, a, b, sim`` for owners that share a term: an equi join on the term and a sum of products."""
    left = a.select(*cell, F.col("owner").alias("a"), "space", "term", F.col("w").alias("wa"))
    right = b.select(*cell, F.col("owner").alias("b"), "space", "term", F.col("w").alias("wb"))
    return left.join(right, [*cell, "space", "term"]).groupBy(*cell, "a", "b").agg(F.sum(F.col("wa") * F.col("wb")).alias("sim"))


def similarity_above(vectors: DataFrame, least: float, cell: list[str] = ()) -> DataFrame:
    """``cell, a, b, sim`` of the pairs of different owners whose similarity is ``least`` or more.

    Terms are taken rare first. The last terms of a vector that together can't give ``least``, even where the
    others have the greatest weights there are, bring no candidates: a pair must share one of the terms
    before. So the commonest terms, which would pair everything, are only read for candidates.
    """
    key = [*cell, "space", "term"]
    lists = vectors.groupBy(*key).agg(F.max("w").alias("most"), F.count("*").alias("df"))
    order = Window.partitionBy(*cell, "owner").orderBy("df", "space", "term")
    rest = F.sum(F.col("w") * F.col("most")).over(order.rowsBetween(0, Window.unboundedFollowing))
    lead = vectors.join(lists.where("df > 1"), key).withColumn("rest", rest).where(F.col("rest") >= least - 1e-9)
    one = lead.select(*key, F.col("owner").alias("a"))
    pairs = one.join(vectors.select(*key, F.col("owner").alias("b")), key).where("a <> b").select(*cell, "a", "b").distinct()
    left = vectors.select(*key, F.col("owner").alias("a"), F.col("w").alias("wa"))
    right = vectors.select(*key, F.col("owner").alias("b"), F.col("w").alias("wb"))
    met = pairs.join(left, [*cell, "a"]).join(right, [*key, "b"]).groupBy(*cell, "a", "b").agg(F.sum(F.col("wa") * F.col("wb")).alias("sim"))
    return met.where(F.col("sim") >= least - 1e-9)


def cosine(a: Column, b: Column) -> Column:
    """Cosine of two maps from terms to weights, 0 where one is empty; for use at the edges."""
    a, b = (F.coalesce(x, F.map_from_arrays(F.array().cast("array<string>"), F.array().cast("array<double>"))) for x in (a, b))
    total = lambda xs: F.aggregate(xs, F.lit(0.0), lambda s, x: s + x)
    dot = total(F.transform(F.map_keys(a), lambda k: a[k] * F.coalesce(F.try_element_at(b, k), F.lit(0.0))))
    norm = lambda m: F.sqrt(total(F.transform(F.map_values(m), lambda x: x * x)))
    return F.coalesce(F.try_divide(dot, norm(a) * norm(b)), F.lit(0.0))


def event_bag(members: DataFrame, bag: DataFrame, cell: list[str] = ()) -> DataFrame:
    """``cell, event_id, space, term, cnt``: the summed bags of an event's tags."""
    return bag.join(members.select(*cell, "event_id", "tag"), [*cell, "tag"]).groupBy(*cell, "event_id", "space", "term").agg(F.sum("cnt").alias("cnt"))


def top_terms(bag: DataFrame, n: int, space: str = "w", cell: list[str] = ()) -> DataFrame:
    """``cell, tag, rank, term, cnt``: the most frequent words of each tag, ties by the word."""
    rank = F.row_number().over(Window.partitionBy(*cell, "tag").orderBy(F.desc("cnt"), "term"))
    return bag.where(F.col("space") == space).withColumn("rank", rank).where(F.col("rank") <= n).select(*cell, "tag", "rank", "term", "cnt")


def top_cotags(bag: DataFrame, n: int, cell: list[str] = ()) -> DataFrame:
    """The most frequent accompanying tags of each tag, never the tag itself."""
    return top_terms(bag.where("tag <> term"), n, "t", cell)
