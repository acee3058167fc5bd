"""Mixing documents to target weights of domains, with soft membership."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .quality import shape
from .shared import portions, unused, written

#: Hashed features of the domain classifier, and the bound on labelled rows that are fitted.
FEATURES, FIT_ROWS = 1 << 14, 8000
#: Log odds are divided by this power of a text's features, since words of a text aren't independent.
TEMPER = 0.25
#: Shares of a whitened step that are tried at once.
TRIED = (1.0, 0.5, 0.25)
#: Most steps of the descent, and the relative miss of any target at which it ends.
STEPS, CLOSE = 40, 1e-4
#: The descent also ends when so many rounds in a row leave more than this share of the squared miss.
GAIN, PATIENCE = 0.98, 4


@dataclass
class DomainModel:
    domains: list[str]
    prior: np.ndarray
    weights: np.ndarray

    def posterior(self, evidence: np.ndarray, n: int) -> np.ndarray:
        """Class probabilities from the summed weights of ``n`` features; evidence is tempered by the text's length, so that membership stays soft."""
        logits = self.prior + evidence / max(n, 1) ** TEMPER
        p = np.exp(logits - logits.max())
        return p / p.sum()


def spot(feature: str) -> int:
    return xxhash.xxh3_64_intdigest(feature.encode("utf-8", "surrogatepass")) % FEATURES


class _Shapes(dict):
    """Feature number by word shape."""

    def __missing__(self, kind: str) -> int:
        if len(self) >= 1 << 16:
            self.clear()
        got = self[kind] = spot("s" + kind)
        return got


class _Rows(dict):
    """Row of a table of summed weights by word; the table grows with the words met."""

    def __init__(self, model: DomainModel, most: int) -> None:
        super().__init__()
        self.by_feature, self.shapes = np.ascontiguousarray(model.weights.T), _Shapes()
        self.table = np.empty((most, len(model.domains)))

    def __missing__(self, word: str) -> int:
        at = self[word] = len(self)
        np.add(self.by_feature[spot("w" + word.lower())], self.by_feature[self.shapes[shape(word)]], out=self.table[at])
        return at


class _Evidence:
    """Posteriors of texts; the rows of words are dropped when they would grow past ``most``."""

    most = 1 << 18

    def __init__(self, model: DomainModel) -> None:
        self.model, self.rows = model, _Rows(model, self.most)

    def of(self, text: str | None) -> tuple[np.ndarray, int]:
        words = (text or "").split()
        total = np.zeros(len(self.model.domains))
        for k in range(0, len(words), self.most // 2):
            part = words[k : k + self.most // 2]
            if len(self.rows) + len(part) > self.most:
                self.rows.clear()
            total += self.rows.table[np.fromiter(map(self.rows.__getitem__, part), np.int64, len(part))].sum(axis=0)
        return self.model.posterior(total, 2 * len(words)), len(words)


def features(text: str | None, shapes: _Shapes) -> tuple[np.ndarray, int]:
    """Feature numbers of all words and word shapes, and the number of words."""
    words = (text or "").split()
    return np.array([x for w in words for x in (spot("w" + w.lower()), shapes[shape(w)])], np.int64), len(words)


def fit_domains(docs: DataFrame, labelled: DataFrame, domain_col: str = "domain", most: int = FIT_ROWS, text_col: str = "text") -> DomainModel:
    """Naive Bayes over the documents that ``labelled`` (``doc_id``, a domain) names, ``most`` of them at the most.

    Those of the least hashes of their ids are taken; only sums by domain and feature reach the driver.
    Null ids and null domains are left out. Without any labelled document there is one domain, ``all``.
    """
    chosen = labelled.where(F.col("doc_id").isNotNull() & F.col(domain_col).isNotNull()).select(F.col("doc_id").alias("_id"), F.col(domain_col).cast("string").alias("_domain")).orderBy(F.xxhash64("_id"), "_id", "_domain").limit(most)
    texts = docs.select("doc_id", F.col(text_col).alias("_text")).join(F.broadcast(chosen), F.col("doc_id") == F.col("_id")).select("_domain", "_text")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        shapes, sums, docs_in = _Shapes(), {}, {}
        for batch in batches:
            for domain, text in zip(batch["_domain"], batch["_text"], strict=True):
                found, _ = features(text, shapes)
                sums.setdefault(domain, np.zeros(FEATURES, np.int64))
                np.add.at(sums[domain], found, 1)
                docs_in[domain] = docs_in.get(domain, 0) + 1
        for domain, row in sums.items():
            at = np.flatnonzero(row)
            yield pd.DataFrame({"domain": domain, "feature": np.append(at, -1), "n": np.append(row[at], docs_in[domain])})

    table = texts.mapInPandas(run, "domain string, feature long, n long").groupBy("domain", "feature").agg(F.sum("n").alias("n")).toPandas()
    domains = sorted(table["domain"].unique()) or ["all"]
    counts, size = np.ones((len(domains), FEATURES)), np.ones(len(domains))
    for k, domain in enumerate(domains):
        own = table[table["domain"] == domain]
        size[k] += own.loc[own["feature"] == -1, "n"].sum()
        own = own[own["feature"] >= 0]
        counts[k, own["feature"]] += own["n"]
    return DomainModel(domains, np.log(size / size.sum()), np.log(counts / counts.sum(axis=1, keepdims=True)))


def memberships(docs: DataFrame, model: DomainModel, text_col: str = "text") -> DataFrame:
    """``doc_id, text_key, tokens, share`` per row: words of the whole text and the posterior of each domain."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        known = _Evidence(model)
        for batch in portions(batches):
            found = [known.of(t) for t in batch["_text"]]
            yield pd.DataFrame({"doc_id": batch["doc_id"], "text_key": batch["text_key"], "tokens": [n for _, n in found], "share": [p for p, _ in found]})

    source = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(text_col).alias("text_key"), F.col(text_col).alias("_text"))
    return source.mapInPandas(run, "doc_id long, text_key long, tokens long, share array<double>")


def rate_after(share: Column, steps: list[np.ndarray]) -> Column:
    """A document's rate after projected steps from 1, a function of its posterior alone."""
    rate = F.lit(1.0)
    if not steps:
        return rate
    moves = F.array(*(F.array(*(F.lit(float(x)) for x in g)) for g in steps))
    along = lambda g: F.aggregate(F.zip_with(share, g, lambda p, x: p * x), F.lit(0.0), lambda a, x: a + x)
    return F.aggregate(moves, rate, lambda r, g: F.greatest(F.lit(0.0), r + along(g)))


def fitted_rates(parts: DataFrame, targets: np.ndarray) -> tuple[list[np.ndarray], np.ndarray]:
    """The steps of projected-gradient least squares, and the domains' expected tokens after them.

    Nonnegative rates r, from 1, are to bring the sums of r * tokens * share to ``targets``. The misses
    are whitened by the inverse of the second moments: those of all documents, which make 1 a safe step,
    or those of the documents that still have a rate, which go further once others rest at 0; a
    document's move depends on its posterior alone. Each round is one aggregation over ``parts`` that
    replays the few steps before and tries a few next ones, of which the best counts. No rates are stored
    between rounds, and the driver sees a few numbers a domain.
    """
    k = len(targets)
    pairs = [(i, j) for i in range(k) for j in range(k)]

    def outcomes(tried: list[list[np.ndarray]]) -> list[tuple[np.ndarray, np.ndarray]]:
        rated = parts.select("tokens", "share", *(rate_after(F.col("share"), steps).alias(f"r{n}") for n, steps in enumerate(tried)))
        own = lambda i: F.col("tokens") * F.get("share", i)
        sums = [F.sum(F.col(f"r{n}") * own(i)) for n in range(len(tried)) for i in range(k)]
        sums += [F.sum(F.when(F.col(f"r{n}") > 0, own(i) * F.get("share", j))) for n in range(len(tried)) for i, j in pairs]
        got = np.array(rated.agg(*(F.coalesce(c, F.lit(0.0)).alias(f"c{n}") for n, c in enumerate(sums))).first(), dtype=float)
        cut = k * len(tried)
        return [(got[k * n : k * (n + 1)], got[cut + k * k * n : cut + k * k * (n + 1)].reshape(k, k)) for n in range(len(tried))]

    off = lambda sums: float(np.abs(targets - sums).max())
    square = lambda sums: float(((targets - sums) ** 2).sum())
    steps: list[np.ndarray] = []
    sums, whole = outcomes([steps])[0]
    live, idle = whole, 0
    while off(sums) > CLOSE * max(1.0, targets.max()) and len(steps) < STEPS and idle < PATIENCE:
        moves = [share * (np.linalg.pinv(live) @ (targets - sums)) for share in TRIED]
        if live is not whole:
            moves.append(np.linalg.pinv(whole) @ (targets - sums))
        tried = [[*steps, move] for move in moves]
        found = outcomes(tried)
        best = min(range(len(found)), key=lambda n: square(found[n][0]))
        if square(found[best][0]) >= square(sums):
            break
        idle = idle + 1 if square(found[best][0]) > GAIN * square(sums) else 0
        steps, (sums, live) = tried[best], found[best]
    return steps, sums


def mixed(docs: DataFrame, labelled: DataFrame, weights: dict[str, float], domain_col: str = "domain", total: float | None = None) -> tuple[DataFrame, dict[str, dict[str, float]]]:
    """``docs``' ids with ``tokens``, ``share`` (by domain, in order of their names), ``rate`` and ``copies``; and a report.

    ``total`` tokens (as many as there are, by default) are to fall to the domains by ``weights``, which
    needn't sum to 1; a domain without a weight gets none. ``rate`` is the expected number of times that a
    document is taken; ``copies`` realises it with a draw from the hash of id and text, so that equal
    rows are drawn alike. Texts that are null or blank have no tokens and the prior's posterior. An
    empty table gives an empty one.
    """
    model = fit_domains(docs, labelled, domain_col)
    parts = written(memberships(docs, model), "memberships")
    tokens = parts.agg(F.coalesce(F.sum("tokens"), F.lit(0)).alias("t"), *(F.coalesce(F.sum(F.col("tokens") * F.get("share", i)), F.lit(0.0)).alias(f"d{i}") for i in range(len(model.domains)))).first()
    raw = np.array([max(0.0, weights.get(d, 0.0)) for d in model.domains])
    raw = raw / raw.sum() if raw.sum() else np.full(len(raw), 1 / len(raw))
    targets = raw * float(tokens.t if total is None else total)
    steps, sums = fitted_rates(parts, targets)
    draw = F.pmod(F.xxhash64("doc_id", "text_key", F.lit(17)), F.lit(1 << 32)) / float(1 << 32)
    out = parts.withColumn("rate", rate_after(F.col("share"), steps)).withColumn("copies", F.floor(F.col("rate") + draw).cast("long"))
    report = {d: {"had": float(tokens[1 + i]), "target": float(targets[i]), "expected": float(sums[i])} for i, d in enumerate(model.domains)}
    return out, report


def resampled(docs: DataFrame, labelled: DataFrame, weights: dict[str, float], domain_col: str = "domain", total: float | None = None) -> DataFrame:
    """The rows of ``docs``, each as often as :func:`mixed` takes it; all columns as they are, whatever their names.

    Rows that repeat an id and its text are drawn alike. Rows with a null id are drawn by their text. An
    empty table gives an empty table.
    """
    taken, _ = mixed(docs, labelled, weights, domain_col, total)
    doc, key, copies, turn = unused([*docs.columns, *taken.columns], "_id", "_key", "_copies", "_turn")
    taken = taken.where("copies > 0").groupBy(F.col("doc_id").alias(doc), F.col("text_key").alias(key)).agg(F.max("copies").alias(copies))
    met = docs.join(taken, F.col("doc_id").cast("long").eqNullSafe(F.col(doc)) & (F.xxhash64("text") == F.col(key)))
    return met.select(*docs.columns, F.explode(F.sequence(F.lit(1), F.col(copies).cast("int"))).alias(turn)).drop(turn)
