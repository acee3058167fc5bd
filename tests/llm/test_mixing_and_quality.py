import os
import random
import zlib

import numpy as np
import pytest
import xxhash

from tagatlas.llm import mixing, quality, shared


@pytest.fixture(scope="module")
def two_domains(spark):
    rng = random.Random(2)
    vocab = {"a": [f"alpha{k}" for k in range(50)], "b": [f"beta{k}" for k in range(50)]}
    rows = [(k, " ".join(rng.choice(vocab["a" if k % 4 else "b"]) for _ in range(rng.randint(5, 60)))) for k in range(400)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labelled = spark.createDataFrame([(k, "a" if k % 4 else "b") for k in range(0, 400, 3)], "doc_id long, domain string")
    return docs, labelled


@pytest.mark.parametrize("weights", [{"a": 0.5, "b": 0.5}, {"a": 0.9, "b": 0.1}, {"a": 0.2, "b": 0.8}])
def test_expected_tokens_meet_the_targets(two_domains, weights):
    out, report = mixing.mixed(*two_domains, weights)
    rows = out.collect()
    tokens, share, rate = np.array([r.tokens for r in rows]), np.array([r.share for r in rows]), np.array([r.rate for r in rows])
    assert rate.min() >= 0 and np.allclose(share.sum(axis=1), 1)
    got = (rate * tokens) @ share
    assert got == pytest.approx([weights["a"] * tokens.sum(), weights["b"] * tokens.sum()], rel=1e-3)
    assert [report[d]["expected"] for d in "ab"] == pytest.approx(got, rel=1e-6)
    drawn = np.array([r.copies for r in rows])
    assert abs((drawn * tokens).sum() - (rate * tokens).sum()) < 0.2 * tokens.sum()


def test_rates_against_a_plain_projected_gradient(spark):
    rng = np.random.default_rng(3)
    tokens, share = rng.integers(1, 50, 60), rng.dirichlet([0.3, 0.3, 0.3], 60)
    targets = np.array([0.7, 0.25, 0.05]) * tokens.sum()
    parts = spark.createDataFrame([(int(t), [float(x) for x in p]) for t, p in zip(tokens, share, strict=True)], "tokens long, share array<double>")
    steps, sums = mixing.fitted_rates(parts, targets)
    rate = np.ones(60)
    for g in steps:
        rate = np.maximum(0, rate + share @ g)
    assert (rate * tokens) @ share == pytest.approx(sums)
    plain = np.ones(60)
    white = np.linalg.inv((share * tokens[:, None]).T @ share)
    for _ in range(5000):
        plain = np.maximum(0, plain + share @ (white @ (targets - (plain * tokens) @ share)))
    miss = lambda r: np.abs(targets - (r * tokens) @ share).max()
    assert miss(rate) <= miss(plain) + 1e-3 * targets.max()


def test_mixing_edges(edge, empty, spark):
    labels = spark.createDataFrame([(4, "a"), (6, "b"), (None, "a"), (7, None)], "doc_id long, domain string")
    out, _ = mixing.mixed(edge, labels, {"a": 1.0, "b": 1.0})
    rows = out.collect()
    assert len(rows) == 10 and {r.tokens for r in rows if r.doc_id in (1, 2, 3)} == {0}
    assert mixing.mixed(empty, labels, {"a": 1.0})[0].count() == 0
    none, report = mixing.mixed(edge, labels.limit(0), {})
    assert list(report) == ["all"] and none.count() == 10
    kept = mixing.resampled(edge, labels, {"a": 1.0, "b": 1.0})
    assert kept.columns == edge.columns


def test_taken_rows_come_as_often_as_their_copies(two_domains):
    docs, labelled = two_domains
    out, _ = mixing.mixed(docs, labelled, {"a": 0.2, "b": 0.8})
    want = {r.doc_id: r.copies for r in out.collect() if r.copies}
    got = {r.doc_id: r["count"] for r in mixing.resampled(docs, labelled, {"a": 0.2, "b": 0.8}).groupBy("doc_id").count().collect()}
    assert got == want


def test_dual_descent_reaches_the_hinge_optimum():
    rng = np.random.default_rng(5)
    rows = [np.sort(rng.choice(40, 8, replace=False)).astype(np.int32) for _ in range(80)]
    labels = np.array([int(r[:4].sum() > r[4:].sum() / 3) for r in rows])
    scale = rng.normal(1, 0.2, 40)
    w, b = quality.dual_coordinate_descent(rows, scale, labels, cost=0.5, passes=500, tolerance=1e-6)
    x = np.zeros((80, 41))
    for i, r in enumerate(rows):
        x[i, r] = scale[r] / np.sqrt(len(r))
    x[:, 40] = 1
    sign = np.where(labels == 1, 1.0, -1.0)
    cost = np.where(labels == 1, 0.5 * 80 / (2 * labels.sum()), 0.5 * 80 / (2 * (80 - labels.sum())))
    loss = lambda v: 0.5 * v @ v + (cost * np.maximum(0, 1 - sign * (x @ v))).sum()
    best = np.append(w, b)
    assert all(loss(best) <= loss(best + rng.normal(0, s, 41)) + 1e-9 for s in (1e-3, 1e-2, 0.1) for _ in range(100))


def test_ratios():
    rows = [np.array([1, 2]), np.array([2, 3])]
    r = quality.log_count_ratios(rows, np.array([1, 0]))
    assert r[1] > 0 > r[3] and r[2] == pytest.approx(0, abs=1e-6)


def test_held_out_accuracy(spark, sf):
    docs, labels = (spark.read.parquet(f"{sf[:-len('sf0.001')]}sf0.01/{t}.parquet") for t in ("documents", "labels"))
    got = quality.scored(docs, quality.train(docs, labels)).join(labels, "doc_id").where(quality.held_out(labels["doc_id"])).select("score", "quality").toPandas()
    good, bad = got[got.quality == 1].score.to_numpy(), got[got.quality == 0].score.to_numpy()
    assert (good[:, None] > bad[None, :]).mean() > 0.97
    assert (good >= quality.PASS).mean() > 0.95 and (bad < quality.PASS).mean() > 0.9


def test_labels_of_the_held_out_part_are_never_seen(spark, sf):
    docs, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    from pyspark.sql import functions as F

    turned = labels.withColumn("quality", F.when(quality.held_out(F.col("doc_id")), 1 - F.col("quality")).otherwise(F.col("quality")))
    a, b = quality.train(docs, labels), quality.train(docs, turned)
    assert (a.weights == b.weights).all() and (a.slope, a.offset) == (b.slope, b.offset)


def test_quality_edges(edge, empty, spark):
    labels = spark.createDataFrame([(4, 1), (6, 0), (None, 1), (7, None)], "doc_id long, quality int")
    model = quality.train(edge, labels)
    got = quality.scored(edge, model).collect()
    assert len(got) == 10 and all(0 <= r.score <= 1 for r in got)
    assert quality.scored(empty, model).count() == 0
    flat = quality.train(edge, labels.limit(0))
    assert {r.score for r in quality.scored(edge, flat).collect()} == {0.5}


@pytest.mark.parametrize(("word", "kind"), [("hello", "x"), ("Hello,", "Xx,"), ("HELLO!!", "X!!"), ("a1b2", "x9x9"), ("####", "###"), ("you***", "x***"), ("don't", "x'x"), ("Ärger.", "Xx."), ("a1" * 40, "x9" * 40), ("x" * 70 + "1", "x9")])
def test_shapes(word, kind):
    assert quality.shape(word) == kind


def test_memberships_against_a_plain_reading(spark, sf):
    """Posteriors of all documents from counts that are taken anew, text by text."""
    import math
    from collections import Counter

    from tagatlas.llm import queries

    docs, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    texts = {r.doc_id: (r.text or "").split() for r in docs.select("doc_id", "text").collect()}
    kinds = lambda words: [mixing.spot(x) for w in words for x in ("w" + w.lower(), "s" + quality.shape(w))]
    counts, size = {}, Counter()
    for r in queries.domains(labels).collect():
        if r.domain and r.doc_id in texts:
            counts.setdefault(r.domain, Counter()).update(kinds(texts[r.doc_id]))
            size[r.domain] += 1
    names = sorted(counts)
    total = {d: sum(counts[d].values()) + mixing.FEATURES for d in names}
    prior = {d: math.log((size[d] + 1) / (sum(size.values()) + len(names))) for d in names}
    for r in queries.op5_mixing(spark, sf).collect():
        found = kinds(texts[r.doc_id])
        logits = [prior[d] + sum(math.log((counts[d][f] + 1) / total[d]) for f in found) / max(1, len(found)) ** mixing.TEMPER for d in names]
        top = max(logits)
        share = [math.exp(x - top) for x in logits]
        assert r.share == pytest.approx([x / sum(share) for x in share], abs=1e-9) and r.tokens == len(texts[r.doc_id])


def plain_features(text):
    """The features of a text with plain integers and sets."""
    import math
    from collections import Counter

    import xxhash

    words = (text or "").split()
    if not words:
        return {1}
    big = (1 << 64) - 1
    a, b, c = (int(x) for x in (quality._A, quality._B, quality._C))
    h = lambda s: xxhash.xxh3_64_intdigest(s.encode("utf-8", "surrogatepass"))
    w, s = [h(x) for x in words], [h(quality.shape(x)) for x in words]
    s = [(x + a * (k > 0 and w[k] == w[k - 1])) & big for k, x in enumerate(s)]
    out = set(w) | {(x * a + y * b) & big for x, y in zip(w, w[1:], strict=False)}
    for grams in ([x * b & big for x in s], [(x * a + y) & big for x, y in zip(s, s[1:], strict=False)], [((x * a + y) * b + z) & big for x, y, z in zip(s, s[1:], s[2:], strict=False)]):
        for g, n in Counter(grams).items():
            level = min(6, math.floor(math.log2(len(grams) / n)))
            out |= {g} | {(g + (k + 1) * c) * a & big for k in range(7) if level <= k}
    out.add((min(16, len(words).bit_length()) * b + c) & big)
    return {(x * c & big) >> int(quality._TOP) for x in out}


def test_scores_against_a_plain_reading(spark, sf):
    from tagatlas.llm import queries

    docs, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    model = quality.train(docs, labels)
    texts = {r.doc_id: r.text for r in docs.select("doc_id", "text").collect()}
    for r in queries.op8_quality(spark, sf).collect():
        found = sorted(plain_features(texts[r.doc_id]))
        margin = sum(float(model.weights[f]) for f in found) / len(found) ** 0.5 + model.bias
        assert r.score == pytest.approx(1 / (1 + np.exp(-(model.slope * margin + model.offset))), abs=1e-6)
        assert r.predicted == int(r.score >= 0.7)


def test_documents_that_repeat_a_labelled_id_count_once(spark):
    rows = [(k, f"good words here {k}" if k % 2 else f"bad stuff there {k}") for k in range(40)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(k, k % 2) for k in range(40)], "doc_id long, quality int")
    a, b = quality.train(docs, labels), quality.train(docs.union(docs).union(docs), labels.union(labels))
    assert (a.weights == b.weights).all() and a.bias == b.bias


def test_the_classifier_is_fitted_in_a_task(spark, monkeypatch):
    docs = spark.createDataFrame([(k, ("good clean prose " if k % 2 else "BUY!!! now 1234 ") * (k % 5 + 1)) for k in range(60)], "doc_id long, text string")
    labels = spark.createDataFrame([(k, k % 2) for k in range(60)], "doc_id long, quality int")
    rows = sorted((r for r in docs.collect() if zlib.crc32(str(r.doc_id).encode()) % 4 != 2), key=lambda r: (xxhash.xxh3_64_intdigest(str(r.doc_id)), r.doc_id))
    facts = quality.WordFacts()
    want = quality.fit([quality.indicators(r.text, facts) for r in rows], np.array([r.doc_id % 2 for r in rows]))
    home, real = os.getpid(), quality.fit
    monkeypatch.setattr(quality, "fit", lambda *a, **k: pytest.fail("fitted by the driver") if os.getpid() == home else real(*a, **k))
    got = quality.train(docs, labels)
    assert (got.weights == want.weights).all() and (got.bias, got.slope, got.offset) == (want.bias, want.slope, want.offset)


def test_stored_tables_have_no_marker_file(spark):
    table = shared.written(spark.range(3), "marker")
    names = [p.getPath().getName() for p in spark._jvm.org.apache.hadoop.fs.Path(table._tagatlas_path).getFileSystem(spark._jsc.hadoopConfiguration()).listStatus(spark._jvm.org.apache.hadoop.fs.Path(table._tagatlas_path))]
    assert any(n.startswith("part-") for n in names) and "_SUCCESS" not in names and table.count() == 3
