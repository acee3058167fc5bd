"""Near-duplicate vectors by spherical caps: structured random product codes, list decoding, a join on filters."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace
from functools import cache
from math import acos, ceil, cos, sqrt

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .graph import components
from .shared import dropped, written

#: Filters that a pair at the limit shares on average, and vectors that a filter is meant to hold.
SHARED_FILTERS, FILTER_ROWS = 16.0, 8.0
SKETCH_WORDS = 2
#: Share of drawn pairs at the limit that must meet under a code, and the radians by which caps grow until they do.
MET, WIDER = 0.995, 0.03
#: Filters that every vector has at the least.
LEAST_FILTERS = 8
#: Vectors of a group where all pairs are compared, and inner products that decoding holds at once.
GROUP_ROWS, HELD = 1000, 1 << 22


@dataclass(frozen=True)
class Code:
    """Directions as a product of ``blocks`` codes of ``size`` unit vectors each, under ``turns`` rotations, and the cap's height.

    A vector whose weight falls to one block meets few directions of a product; with several rotations
    that hardly happens under all. Without blocks there are no directions: all pairs meet, under a filter
    for each pair of ``size`` groups.
    """

    dim: int
    blocks: int
    size: int
    height: float
    turns: int = 6
    seed: int = 7


@cache
def _polar(dim: int) -> tuple[np.ndarray, np.ndarray]:
    """Angles from 0 to pi, and the share of the sphere in ``dim`` dimensions within each of a point."""
    angles = np.linspace(0, np.pi, 20001)
    with np.errstate(divide="ignore"):
        density = np.exp((dim - 2) * np.log(np.sin(angles))) if dim > 2 else np.ones(len(angles))
    within = np.append(0, np.cumsum((density[1:] + density[:-1]) / 2))
    return angles, within / within[-1]


def _cap(dim: int, height: np.ndarray | float) -> np.ndarray:
    """The share of the sphere whose inner product with a point is ``height`` or more."""
    height = np.asarray(height, float)
    if dim == 1:
        return np.where(height <= -1, 1.0, np.where(height <= 1, 0.5, 0.0))
    return np.interp(np.arccos(np.clip(height, -1, 1)), *_polar(dim))


def _above_both(dim: int, height: float, cosine: float) -> float:
    """The share of the sphere within the caps of both of two points at ``cosine``."""
    edges = np.linspace(0, acos(height), 4001)
    weight, mid = np.diff(np.interp(edges, *_polar(dim))), (edges[1:] + edges[:-1]) / 2
    across = np.maximum(np.sin(mid) * sqrt(max(0.0, 1 - cosine * cosine)), 1e-12)
    return float(weight @ _cap(dim - 1, (height - np.cos(mid) * cosine) / across))


def _shared(code: Code, cosine: float, pairs: int = 100) -> np.ndarray:
    """Filters that each of some random pairs at ``cosine`` shares."""
    rng = np.random.default_rng(code.seed)
    u, v = rng.standard_normal((2, pairs, code.dim))
    u /= np.linalg.norm(u, axis=1, keepdims=True)
    v -= (u * v).sum(axis=1, keepdims=True) * u
    v = cosine * u + sqrt(1 - cosine * cosine) * v / np.linalg.norm(v, axis=1, keepdims=True)
    return np.array([len(np.intersect1d(a, b)) for a, b in zip(decoded(u, code), decoded(v, code), strict=True)])


@cache
def planned(rows: int, dim: int, cosine: float) -> Code:
    """The code for so many distinct vectors: caps that hold a few vectors each, and directions enough for pairs at ``cosine``.

    The first guess takes directions as even on the sphere, and no cap higher than ``cosine``: narrow caps
    of a pair at the limit hardly overlap. Drawn pairs then tell how many filters they share. While too
    few of them meet, the caps are made wider; where filters would bring together as many pairs as there
    are, all pairs are compared.
    """
    every = Code(dim, 0, max(1, ceil(rows / GROUP_ROWS)), -1.0)
    if dim < 2:
        return every
    angles, within = _polar(dim)
    angle = max(float(np.interp(min(0.05, FILTER_ROWS / max(rows, 1)), within, angles)), acos(cosine))
    while angle < np.pi / 2:
        height = cos(angle)
        filters = SHARED_FILTERS / _above_both(dim, height, cosine)
        if filters * float(_cap(dim, height)) ** 2 >= 1:
            return every
        blocks = 1 if dim < 8 else 2 if filters < 1e7 else 3
        code = Code(dim, blocks, max(2, ceil((filters / Code.turns) ** (1 / blocks))), height)
        for _ in range(3):
            more = SHARED_FILTERS / max(_shared(code, cosine).mean(), SHARED_FILTERS / 16)
            code = replace(code, size=max(2, ceil(code.size * more ** (1 / blocks))))
        shared = _shared(code, cosine, 400)
        if shared.mean() >= SHARED_FILTERS / 2 and (shared > 0).mean() >= MET:
            return code
        angle += WIDER
    return every


def _directions(code: Code) -> tuple[list[np.ndarray], list[np.ndarray], np.ndarray]:
    """The random rotations, each block's unit vectors, and the normals of the sign sketch."""
    return _drawn(code.dim, code.blocks, code.size, code.turns, code.seed)


@cache
def _drawn(dim: int, blocks: int, size: int, n_turns: int, seed: int) -> tuple[list[np.ndarray], list[np.ndarray], np.ndarray]:
    rng = np.random.default_rng(seed + dim)
    turns = [np.linalg.qr(rng.standard_normal((dim, dim)))[0] for _ in range(n_turns if blocks else 0)]
    parts = []
    for width in (len(x) for x in np.array_split(np.arange(dim), blocks)) if blocks else ():
        part = rng.standard_normal((size, width))
        parts.append(part / np.linalg.norm(part, axis=1, keepdims=True))
    return turns, parts, rng.standard_normal((dim, 64 * SKETCH_WORDS))


def decoded(vectors: np.ndarray, code: Code) -> list[np.ndarray]:
    """For each unit vector, the numbers of all directions whose cosine with it exceeds the height.

    Inner products with the blocks' vectors are found once; choices are then made block by block, and a
    choice is given up when even the best of the blocks to come would not lift it over the height.
    """
    most = max(1, HELD // code.size)
    if len(vectors) > most:
        return [x for k in range(0, len(vectors), most) for x in decoded(vectors[k : k + most], code)]
    turns, parts, _ = _directions(code)
    out: list[list[np.ndarray]] = [[] for _ in vectors]
    for t, turn in enumerate(turns):
        cut = np.array_split(vectors @ turn, code.blocks, axis=1)
        tables = [c @ p.T / sqrt(code.blocks) for c, p in zip(cut, parts, strict=True)]
        best = [x.max(axis=1) for x in tables]
        for i, found in enumerate(out):
            sums, ids = np.zeros(1), np.full(1, t, np.int64)
            for b, table in enumerate(tables):
                rest = sum(best[k][i] for k in range(b + 1, code.blocks))
                row = table[i]
                usable = np.flatnonzero(row >= code.height - rest - sums.max())
                grid = sums[:, None] + row[usable][None, :]
                at, chosen = np.nonzero(grid >= code.height - rest)
                sums, ids = grid[at, chosen], ids[at] * code.size + usable[chosen]
                if not len(ids):
                    break
            else:
                found.append(ids)
    return [np.concatenate(x) if x else np.empty(0, np.int64) for x in out]


def decoded_widely(vectors: np.ndarray, code: Code) -> list[np.ndarray]:
    """As :func:`decoded`, but vectors under fewer than ``LEAST_FILTERS`` filters are decoded with wider caps until they have as many, or all there are."""
    out = decoded(vectors, code)
    few, height = [i for i, x in enumerate(out) if len(x) < LEAST_FILTERS], code.height
    while few and height > -1:
        height -= WIDER
        for i, x in zip(few, decoded(vectors[few], replace(code, height=height)), strict=True):
            out[i] = x
        few = [i for i in few if len(out[i]) < LEAST_FILTERS]
    return out


def grouped(reps: np.ndarray, code: Code) -> list[np.ndarray]:
    """For each vector, the numbers of its group's pairs with all groups, so that any two meet under one filter or more."""
    own, others = (pd.util.hash_array(reps.astype(np.int64)) % np.uint64(code.size)).astype(np.int64), np.arange(code.size)
    return [np.minimum(g, others) * code.size + np.maximum(g, others) for g in own]


def sketches(vectors: np.ndarray, code: Code) -> np.ndarray:
    """Signs along random directions, 64 in a word."""
    bits = (vectors @ _directions(code)[2] > 0).reshape(len(vectors), SKETCH_WORDS, 64)
    return np.packbits(bits, axis=2, bitorder="little").view(np.int64).reshape(len(vectors), SKETCH_WORDS)


def usable(vector: Column) -> Column:
    """Whether a vector is there, finite in all components and not zero."""
    fine = F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf")))
    return F.coalesce(fine & F.exists(vector, lambda x: x != 0), F.lit(False))


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda acc, x: acc + x)


def near_vectors(table: DataFrame, cosine: float = 0.9, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """``vec, n_links, component`` for every row of ``table`` with an id.

    Equal vectors form a class whose least id stands for it. Every class is decoded to its filters and
    meets the classes under the same filter; a sketch of signs, wide by over five deviations, spares
    most of the others the exact cosine, which decides in double precision. Pairs are joined, never
    gathered, so a crowded filter is split like any skewed join. Only vectors of one length are compared.
    Where filters save nothing (few vectors or dimensions) all links are found; else the share found is a
    matter of chance: over 0.99 at the limit, as :func:`planned` checks on drawn pairs. A class that is
    under few filters takes wider caps, so that it meets the others as well as they meet each other.

    Vectors that are null, zero, or hold null or non-finite components link with nothing. Rows with a null
    id are left out; rows that repeat an id and its vector count as copies (an id is taken to name one
    vector). An empty table gives an empty table.
    """
    rows = table.where(F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias("vec"), F.col(vector_col).alias("v"))
    marked = rows.select("vec", usable(F.col("v")).alias("fine"), F.xxhash64("v").alias("h1"), F.xxhash64(F.lit(1), "v").alias("h2"), "v")
    classes = marked.where("fine").groupBy("h1", "h2").agg(F.min("vec").alias("rep"), F.count("*").alias("copies"), F.any_value("v").alias("v"))
    classes = written(classes.withColumn("dim", F.size("v")).withColumn("norm", F.sqrt(dot(F.col("v"), F.col("v")))), "vectors")
    codes = {r.dim: planned(r.n, r.dim, cosine) for r in classes.groupBy("dim").agg(F.count("*").alias("n")).collect()}

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for dim, part in batch.groupby("dim"):
                code = codes[dim]
                v = np.array(part["v"].tolist(), dtype=np.float64).reshape(len(part), dim)
                v /= np.abs(v).max(axis=1, keepdims=True)
                v /= np.linalg.norm(v, axis=1, keepdims=True)
                marks, ids = sketches(v, code), decoded_widely(v, code) if code.blocks else grouped(part["rep"].to_numpy(), code)
                sizes = [len(x) for x in ids]
                yield pd.DataFrame({"rep": np.repeat(part["rep"].to_numpy(), sizes), "dim": np.int32(dim), "filter": np.concatenate(ids) if ids else [], "s0": np.repeat(marks[:, 0], sizes), "s1": np.repeat(marks[:, 1], sizes)})

    caps = classes.select("rep", "dim", "v").mapInPandas(run, "rep long, dim int, filter long, s0 long, s1 long")
    caps = written(caps, "caps")
    chance = float(np.arccos(cosine) / np.pi)
    far = int(64 * SKETCH_WORDS * chance + 5.5 * sqrt(64 * SKETCH_WORDS * chance * (1 - chance))) + 1
    a, b = caps.alias("a"), caps.alias("b")
    apart = F.bit_count(F.col("a.s0").bitwiseXOR(F.col("b.s0"))) + F.bit_count(F.col("a.s1").bitwiseXOR(F.col("b.s1")))
    met = a.join(b, (F.col("a.filter") == F.col("b.filter")) & (F.col("a.dim") == F.col("b.dim")) & (F.col("a.rep") < F.col("b.rep")) & (apart <= far))
    pairs = met.select(F.col("a.rep").alias("a"), F.col("b.rep").alias("b")).distinct()
    side = lambda n: classes.select(F.col("rep").alias(n), F.col("v").alias(f"v{n}"), F.col("norm").alias(f"n{n}"), F.col("copies").alias(f"c{n}"))
    links = pairs.join(side("a"), "a").join(side("b"), "b").where(dot(F.col("va"), F.col("vb")) >= cosine * F.col("na") * F.col("nb"))
    links = written(links.select("a", "b", "ca", "cb"), "vector-links")
    counts = links.select(F.col("a").alias("rep"), F.col("cb").alias("n")).union(links.select(F.col("b").alias("rep"), F.col("ca").alias("n"))).groupBy("rep").agg(F.sum("n").alias("n"))
    found = components(links, label="vector-components")
    summed = classes.select("h1", "h2", "rep", "copies").join(counts, "rep", "left").join(found.withColumnRenamed("node", "rep"), "rep", "left")
    summed = summed.select("h1", "h2", (F.col("copies") - 1 + F.coalesce("n", F.lit(0))).alias("n_links"), F.coalesce("component", "rep").alias("component"), F.lit(True).alias("fine"))
    dropped(caps)
    return marked.select("vec", "fine", "h1", "h2").join(summed, ["h1", "h2", "fine"], "left").select("vec", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component", "vec").alias("component"))
