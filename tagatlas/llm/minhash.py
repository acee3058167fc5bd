"""MinHash near-duplicates: one-permutation hashing, optimal densification, banded buckets, star-shaped candidates."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .graph import components
from .shared import dropped, portions, small, unused, written

BINS, ROWS = 128, 4
BANDS = BINS // ROWS
#: Odd multipliers of the rolling combination and of the final mixing.
_STEP = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3, 0x589965CC75374CC3], dtype=np.uint64)
_SHIFT = np.uint64(64 - (BINS.bit_length() - 1))


def _mix(x: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(31))) * np.uint64(0x7FB5D329728EA185)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x81DADEF4BC2DD44D)
        return x ^ (x >> np.uint64(33))


class WordHashes(dict):
    """64-bit hash by word, kept for the words met so far; emptied when it grows past ``most``."""

    most = 1 << 17

    def __missing__(self, word: bytes) -> int:
        if len(self) >= self.most:
            self.clear()
        got = self[word] = xxhash.xxh3_64_intdigest(word)
        return got


def shingle_set(text: str | None, words: int, hashes: WordHashes) -> np.ndarray:
    """The sorted distinct 64-bit hashes of the ``words``-word shingles of a text.

    A-Z are lower-cased and words are runs without space, tab, line feed, vertical tab, form feed or
    carriage return. With fewer words than ``words`` the whole sequence is the one shingle; a null or
    wordless text has none.
    """
    if not text:
        return np.empty(0, np.uint64)
    found = text.encode("utf-8", "surrogatepass").lower().split()
    if not found:
        return np.empty(0, np.uint64)
    ids = np.fromiter((hashes[w] for w in found), np.uint64, len(found))
    width = min(words, len(ids))
    with np.errstate(over="ignore"):
        acc = np.full(len(ids) - width + 1, width, np.uint64)
        for k in range(width):
            acc = _mix(acc * _STEP[k % len(_STEP)] + ids[k : len(ids) - width + 1 + k])
    return np.unique(acc)


def _probes(tries: int = 512) -> np.ndarray:
    """For each bin, the bins that it asks in turn when it is empty."""
    at = np.arange(BINS, dtype=np.uint64)[:, None] * np.uint64(1 << 20) + np.arange(1, tries + 1, dtype=np.uint64)[None, :]
    return (_mix(at * _STEP[0]) >> _SHIFT).astype(np.int64)


_PROBES = _probes()


def bin_minima(shingles: np.ndarray) -> np.ndarray:
    """One minimum a bin from a single hash per shingle; an empty bin copies the first full one among its own probes."""
    bins = (shingles >> _SHIFT).astype(np.int64)
    first = np.searchsorted(bins, np.arange(BINS))
    full = first < len(bins)
    full[full] = bins[first[full]] == np.flatnonzero(full)
    out = np.zeros(BINS, np.uint64)
    out[full] = shingles[first[full]]
    empty = np.flatnonzero(~full)
    for turn in range(_PROBES.shape[1]):
        if not len(empty):
            break
        asked = _PROBES[empty, turn]
        hit = full[asked]
        out[empty[hit]] = out[asked[hit]]
        empty = empty[~hit]
    if len(empty):
        there = np.flatnonzero(full)
        out[empty] = out[there[np.searchsorted(there, empty) % len(there)]]
    return out


def band_keys(minima: np.ndarray) -> np.ndarray:
    """One key a band, which also carries the band's number."""
    with np.errstate(over="ignore"):
        acc = np.arange(BANDS, dtype=np.uint64) * _STEP[7]
        for k in range(ROWS):
            acc = _mix(acc * _STEP[k] + minima[k::ROWS])
    return acc.view(np.int64)


def signatures(docs: DataFrame, words: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc, n_shingles, digest, bands`` per row of ``docs``; ``bands`` is null for an empty set."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        hashes = WordHashes()
        for batch in portions(batches):
            rows = []
            for doc, text in zip(batch["doc"], batch["text"], strict=True):
                found = shingle_set(text, words, hashes)
                if len(found):
                    rows.append((doc, len(found), hashlib.blake2b(found.tobytes(), digest_size=16).digest(), band_keys(bin_minima(found))))
                else:
                    rows.append((doc, 0, None, None))
            yield pd.DataFrame(rows, columns=["doc", "n_shingles", "digest", "bands"]).astype({"n_shingles": "int64"})

    return docs.where(F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias("doc"), F.col(text_col).alias("text")).mapInPandas(run, "doc long, n_shingles long, digest binary, bands array<long>")


def _sets(texts: DataFrame, words: int) -> DataFrame:
    """``rep, shingles`` of ``rep, text``."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        hashes = WordHashes()
        for batch in portions(batches):
            yield pd.DataFrame({"rep": batch["rep"], "shingles": [shingle_set(t, words, hashes).view(np.int64) for t in batch["text"]]})

    return texts.mapInPandas(run, "rep long, shingles array<long>")


def _verified(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs whose full sets reach the similarity."""
    left = sets.select(F.col("rep").alias("a"), F.col("shingles").alias("sa"))
    right = sets.select(F.col("rep").alias("b"), F.col("shingles").alias("sb"))
    both = pairs.join(right, "b").join(left, "a")
    return both.select("a", "b", F.size(F.array_intersect("sa", "sb")).cast("long").alias("i"), (F.size("sa") + F.size("sb")).cast("long").alias("t")).where(F.col("i") * 100 >= (F.col("t") - F.col("i")) * percent).select("a", "b")


def _strays(labelled: DataFrame, keys: list[str]) -> DataFrame:
    """The rows of each key that lie outside the key's largest component, where a key has several."""
    sizes = labelled.groupBy(*keys, "component").agg(F.count("*").alias("k"))
    largest = sizes.groupBy(*keys).agg(F.max(F.struct("k", F.col("component").alias("big"))).alias("x"), F.count("*").alias("parts")).where("parts > 1").select(*keys, F.col("x.big").alias("big"))
    return labelled.join(largest, keys).where("component <> big").drop("big")


def _rare_first(sets: DataFrame, percent: int) -> DataFrame:
    """``rep, n, component, s, at``: the places of each set's prefix in order of rarity, without shingles that no other set has.

    Sets that reach the similarity share a shingle among the first n - ceil(n * percent / 100) + 1 of each.
    """
    every = sets.select("rep", "component", F.size("shingles").alias("n"), F.explode("shingles").alias("s"))
    known = every.groupBy("s").agg(F.count("*").alias("df"))
    place = F.row_number().over(Window.partitionBy("rep").orderBy("df", "s"))
    return every.join(known, "s").withColumn("at", place).where(F.col("at") <= F.col("n") - F.ceil(F.col("n") * percent / 100) + 1).where("df > 1").drop("df")


def near_duplicates(docs: DataFrame, words: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc, n_shingles, component`` for every row of ``docs`` with an id.

    Documents are linked when the Jaccard similarity of their full shingle sets is ``percent`` / 100 or
    more; ``component`` is the least id reachable over links. Documents of equal sets form a class, and
    only its least id goes on. Each bucket of a band yields star-shaped candidates around its least id.
    Buckets whose members then lie in several components are finished exactly: their members' shingles
    are put in order of rarity, and members outside the largest component under a shingle of their
    prefix meet those of other components there, if sizes and places allow the similarity at all. So
    pairs grow with the members of a bucket, not with its square. Every candidate is verified on the full
    sets.

    Null, empty or wordless texts have no shingles and link with nothing. Rows with a null id are left
    out. Rows that repeat an id and its text count once each; an id is taken to name one text. An empty
    table gives an empty table. Other columns are ignored.
    """
    marks = written(signatures(docs, words, id_col, text_col), "minhash")
    classes = marks.where("n_shingles > 0").groupBy("digest").agg(F.min("doc").alias("rep"), F.any_value("bands").alias("bands"))
    keyed = classes.select("rep", F.explode("bands").alias("key"))
    shared = keyed.groupBy("key").agg(F.count("*").alias("members"), F.min("rep").alias("least")).where("members > 1")
    buckets = written(keyed.join(shared, "key").select("key", "rep", "least"), "buckets")
    ids = buckets.select("rep").distinct()
    texts = docs.where(F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias("rep"), F.col(text_col).alias("text"))
    texts = texts.join(small(ids), "rep", "left_semi")
    if marks.groupBy("doc").agg(F.count("*").alias("n")).where("n > 1").limit(1).count():
        texts = texts.dropDuplicates(["rep"])
    sets = written(_sets(texts, words), "sets")
    one = lambda pairs: pairs.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct()

    stars = written(_verified(one(buckets.select(F.col("rep").alias("a"), F.col("least").alias("b"))), sets, percent), "stars")
    found = components(stars, label="star-links")
    labelled = buckets.join(found.select(F.col("node").alias("rep"), "component"), "rep", "left").select("key", "rep", F.coalesce("component", "rep").alias("component"))
    mixed = labelled.groupBy("key").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo < hi").select("key")
    unsettled = written(labelled.join(mixed, "key", "left_semi").select("rep", "component").distinct(), "unsettled")
    dropped(buckets)
    prefixes = written(_rare_first(sets.join(unsettled, "rep"), percent), "prefixes")
    a = _strays(prefixes, ["s"]).select("s", F.col("rep").alias("a"), F.col("n").alias("na"), F.col("at").alias("pa"), F.col("component").alias("ca"))
    b = prefixes.select("s", F.col("rep").alias("b"), F.col("n").alias("nb"), F.col("at").alias("pb"), F.col("component").alias("cb"))
    needed = F.ceil((F.col("na") + F.col("nb")) * percent / (100 + percent))
    met = a.join(b, "s").where("ca <> cb").where((F.col("pa") <= F.col("na") - needed + 1) & (F.col("pb") <= F.col("nb") - needed + 1))
    rest = written(_verified(one(met.select("a", "b")), sets, percent), "rest")
    found = written(components(stars.union(rest), label="star-links"), "components")
    out = marks.join(classes.select("digest", "rep"), "digest", "left").select("doc", "n_shingles", F.coalesce("rep", "doc").alias("rep"))
    out = out.join(found.select(F.col("node").alias("rep"), "component"), "rep", "left")
    dropped(sets, unsettled, prefixes)
    return out.select("doc", "n_shingles", F.coalesce("component", "rep").alias("component"))


def deduplicated(docs: DataFrame, words: int = 5, percent: int = 80) -> DataFrame:
    """The rows of ``docs`` that stay, one document of each group of near copies; all columns as they are, whatever their names.

    Rows without an id stay, and so do null, empty and wordless texts. Rows that repeat an id and its text
    are one document: they stay or go together. An empty table gives an empty table.
    """
    (gone,) = unused(docs.columns, "_gone")
    found = near_duplicates(docs, words, percent).where("doc <> component").select(F.col("doc").alias(gone)).distinct()
    return docs.join(small(found), docs["doc_id"].cast("long") == F.col(gone), "left_anti")
