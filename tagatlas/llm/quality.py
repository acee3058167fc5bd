"""A quality classifier: n-gram indicators scaled by naive Bayes ratios, then a linear hinge-loss model."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import portions

#: Hashed features, the bound on labelled rows that are fitted, and the score from which a text passes.
FEATURES, FIT_ROWS, PASS = 1 << 19, 6000, 0.7
_A, _B, _C = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F), np.uint64(0x165667B19E3779F9)
_TOP = np.uint64(64 - (FEATURES.bit_length() - 1))


def shape(word: str) -> str:
    """Letters as x or X, digits as 9, other signs as they are; runs of a kind count once, of a sign up to three."""
    core, last = (word, "") if word.isalpha() else (word[:-1], word[-1:])
    if core.isalpha() and not last.isalnum():  # most words: letters, alone or before one sign
        if core.islower():
            return "x" + last
        if core[1:].islower() and core[0].isupper():
            return "Xx" + last
    out: list[str] = []
    for c in word:
        k = ("X" if c.isupper() else "x") if c.isalpha() else "9" if c.isdigit() else c
        if not (out and out[-1] == k and (k in "Xx9" or out[-3:] == [k] * 3)):
            out.append(k)
    return "".join(out)


class WordFacts(dict):
    """Hash of a word and hash of its shape by word, for the words met so far."""

    most = 1 << 17

    def __missing__(self, word: str) -> tuple[int, int]:
        if len(self) >= self.most:
            self.clear()
        got = self[word] = (xxhash.xxh3_64_intdigest(word.encode("utf-8", "surrogatepass")), xxhash.xxh3_64_intdigest(shape(word).encode("utf-8", "surrogatepass")))
        return got


def _spots(codes: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        return ((codes * _C) >> _TOP).astype(np.int32)


def indicators(text: str | None, facts: WordFacts) -> np.ndarray:
    """The sorted distinct features that a text has.

    Word n-grams of one and two words; n-grams of one to three word shapes, with a mark for a word that
    repeats the one before; and for each n-gram of shapes, whether it makes up at least a half, a quarter
    and so on of the text. A null or blank text has the one feature of being empty.
    """
    words = (text or "").split()
    if not words:
        return np.array([1], np.int32)
    both = np.array([facts[w] for w in words], dtype=np.uint64)
    w, s = both[:, 0], both[:, 1].copy()
    with np.errstate(over="ignore"):
        s[1:] += (w[1:] == w[:-1]).astype(np.uint64) * _A
        parts = [w, w[:-1] * _A + w[1:] * _B]
        grams = [s * _B, s[:-1] * _A + s[1:], (s[:-2] * _A + s[1:-1]) * _B + s[2:]]
        for g in grams:
            if len(g):
                kinds, counts = np.unique(g, return_counts=True)
                level = np.minimum(6, np.floor(np.log2(len(g) / counts))).astype(np.int64)
                parts.append(kinds)
                parts += [(kinds[level <= k] + np.uint64(k + 1) * _C) * _A for k in range(7)]
        size = np.uint64(min(16, len(words).bit_length()))
        parts.append(np.array([size * _B + _C], np.uint64))
    return np.unique(_spots(np.concatenate(parts)))


@dataclass
class Model:
    """Weights by feature, a bias, and the slope and offset that turn a margin into a probability."""

    weights: np.ndarray
    bias: float
    slope: float
    offset: float

    def margin(self, features: np.ndarray) -> float:
        return float(self.weights[features].sum(dtype=np.float64) / np.sqrt(len(features)) + self.bias)

    def score(self, features: np.ndarray) -> float:
        return float(1 / (1 + np.exp(-np.clip(self.slope * self.margin(features) + self.offset, -60, 60))))


def log_count_ratios(rows: list[np.ndarray], labels: np.ndarray, smooth: float = 1.0) -> np.ndarray:
    """For each feature, the log of its share among positive rows over its share among the others."""
    sums = np.full((2, FEATURES), smooth, np.float32)
    for features, label in zip(rows, labels, strict=True):
        sums[int(label), features] += 1
    sums /= np.abs(sums).sum(axis=1, keepdims=True)
    return np.log(sums[1] / sums[0])


def dual_coordinate_descent(rows: list[np.ndarray], scale: np.ndarray, labels: np.ndarray, cost: float = 1.0, passes: int = 12, tolerance: float = 1e-3, seed: int = 1) -> tuple[np.ndarray, float]:
    """Weights and bias of the L1-loss support vector machine on rows whose values are ``scale`` at their features.

    One dual variable a row is moved to its best value in turn, in a new random order each pass; classes
    are weighted so that both count alike. Stops when no projected gradient is over the tolerance.
    """
    sign = np.where(labels == 1, 1.0, -1.0)
    share = max(1, int((sign > 0).sum())), max(1, int((sign < 0).sum()))
    bound = np.where(sign > 0, cost * len(rows) / (2 * share[0]), cost * len(rows) / (2 * share[1]))
    values = [scale[f] / np.sqrt(len(f)) for f in rows]
    curve = np.array([v @ v + 1 for v in values])
    w, b, dual = np.zeros(len(scale)), 0.0, np.zeros(len(rows))
    rng = np.random.default_rng(seed)
    for _ in range(passes):
        worst = 0.0
        for i in rng.permutation(len(rows)):
            slope = sign[i] * (w[rows[i]] @ values[i] + b) - 1
            held = min(slope, 0) if dual[i] <= 0 else max(slope, 0) if dual[i] >= bound[i] else slope
            if held:
                worst = max(worst, abs(held))
                was, dual[i] = dual[i], min(max(dual[i] - slope / curve[i], 0.0), bound[i])
                move = (dual[i] - was) * sign[i]
                w[rows[i]] += move * values[i]
                b += move
        if worst < tolerance:
            break
    return w, b


def _calibrated(margins: np.ndarray, labels: np.ndarray) -> tuple[float, float]:
    """Slope and offset of a logistic curve over margins, by Newton steps on smoothed targets."""
    up, down = (labels == 1).sum(), (labels != 1).sum()
    target = np.where(labels == 1, (up + 1) / (up + 2), 1 / (down + 2))
    x, theta = np.column_stack([margins, np.ones(len(margins))]), np.array([1.0, 0.0])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ theta, -30, 30)))
        step = np.linalg.solve(x.T @ (x * (p * (1 - p))[:, None]) + 1e-6 * np.eye(2), x.T @ (p - target) + 1e-6 * theta)
        theta = theta - step
        if np.abs(step).max() < 1e-8:
            break
    return float(max(theta[0], 1e-3)), float(theta[1])


def fit(rows: list[np.ndarray], labels: np.ndarray, blend: float = 0.5, cost: float = 1.0) -> Model:
    """The model of rows of features and 0/1 labels; every fifth row calibrates and isn't fitted.

    ``blend`` mixes the weights with their mean size, so that with little data the model leans towards
    naive Bayes. Without rows of both labels the score is the smoothed share of label 1 everywhere.
    """
    labels = np.asarray(labels)
    if not len(rows) or labels.min() == labels.max():
        share = (float((labels == 1).sum()) + 1) / (len(rows) + 2)
        return Model(np.zeros(FEATURES, np.float32), 0.0, 1.0, float(np.log(share / (1 - share))))
    held = np.arange(len(rows)) % 5 == 4
    if labels[~held].min() == labels[~held].max() or not held.any() or labels[held].min() == labels[held].max():
        held[:] = False
    kept = [r for r, h in zip(rows, held, strict=True) if not h]
    ratios = log_count_ratios(kept, labels[~held])
    w, b = dual_coordinate_descent(kept, ratios, labels[~held], cost)
    mean = np.abs(w[w != 0]).mean() if w.any() else 0.0
    model = Model(((blend * w + (1 - blend) * mean * (w != 0)) * ratios).astype(np.float32), b, 1.0, 0.0)
    part = held if held.any() else np.ones(len(rows), bool)
    model.slope, model.offset = _calibrated(np.array([model.margin(r) for r, h in zip(rows, part, strict=True) if h]), labels[part])
    return model


def held_out(doc: Column) -> Column:
    return F.crc32(doc.cast("string")) % 4 == 2


def train(docs: DataFrame, labels: DataFrame, label_col: str = "quality", most: int = FIT_ROWS, text_col: str = "text") -> Model:
    """Fit on at most ``most`` labelled rows outside the held-out part: those of the least hashes of their ids.

    A row for each label that is taken, of the least of the texts that have its id, goes to one task as packed
    feature numbers. That task fits the model, so that the driver gets no rows, just the weights. Labels that are null, and ids that are null or carry
    no document, are left out; labels that repeat an id count once for each value.
    """
    usable = labels.where(F.col(label_col).isNotNull() & F.col("doc_id").isNotNull()).where(~held_out(F.col("doc_id")))
    chosen = usable.select(F.col("doc_id").alias("_id"), F.col(label_col).cast("int").alias("_label")).distinct().orderBy(F.xxhash64("_id"), "_id", "_label").limit(most)
    texts = docs.select("doc_id", F.col(text_col).alias("_text")).join(F.broadcast(chosen), F.col("doc_id") == F.col("_id"))
    texts = texts.groupBy("_id", "_label").agg(F.min("_text").alias("_text"))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        facts = WordFacts()
        for batch in batches:
            yield pd.DataFrame({"id": batch["_id"], "label": batch["_label"], "features": [indicators(t, facts).tobytes() for t in batch["_text"]]})

    def fitted(rows: pd.DataFrame) -> pd.DataFrame:
        order = sorted(range(len(rows)), key=lambda i: (xxhash.xxh3_64_intdigest(str(rows["id"][i])), rows["id"][i], rows["label"][i]))
        model = fit([np.frombuffer(rows["features"][i], np.int32) for i in order], np.array([rows["label"][i] for i in order], dtype=int))
        return pd.DataFrame({"weights": [model.weights.tobytes()], "bias": [model.bias], "slope": [model.slope], "offset": [model.offset]})

    found = texts.mapInPandas(run, "id long, label int, features binary").groupBy().applyInPandas(fitted, "weights binary, bias double, slope double, offset double").first()
    if found is None:
        return fit([], np.array([], int))
    return Model(np.frombuffer(found.weights, np.float32), found.bias, found.slope, found.offset)


def scored(docs: DataFrame, model: Model, text_col: str = "text") -> DataFrame:
    """``docs`` with ``score`` last: the probability of label 1 from the whole text alone.

    Null and blank texts have a score too. Other columns pass through, but for one named ``score``.
    """
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast((model.weights, model.bias, model.slope, model.offset))
    kept = [c for c in docs.columns if c != "score"]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        facts, own = WordFacts(), Model(*shared.value)
        for batch in portions(batches):
            batch["score"] = [own.score(indicators(t, facts)) for t in batch[text_col]]
            yield batch

    schema = docs.select(*kept, F.lit(0.0).alias("score")).schema
    return docs.select(*kept).mapInPandas(run, schema)
