import random
from itertools import combinations

import numpy as np
import pytest

from tagatlas.llm import caps, graph, minhash


def roots(ids, links):
    root = {i: i for i in ids}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for a, b in links:
        a, b = sorted((find(a), find(b)))
        root[b] = a
    return {i: find(i) for i in ids}


@pytest.mark.parametrize("edges", [[], [(1, 1)], [(2, 1), (3, 2), (4, 3), (9, 8)], [(k, k + 1) for k in range(60)], [(0, k) for k in range(1, 50)], [(random.Random(4).randrange(1, 200) * 0 + a, b) for a, b in combinations(range(12), 2)]])
def test_components(spark, edges):
    df = spark.createDataFrame([*edges, (None, 3)], "a long, b long")
    got = {r.node: r.component for r in graph.components(df).collect()}
    nodes = {x for a, b in edges if a != b for x in (a, b)}
    assert got == roots(nodes, [(a, b) for a, b in edges if a != b])


def test_random_graphs(spark):
    rng = random.Random(7)
    edges = [(rng.randrange(400), rng.randrange(400)) for _ in range(330)]
    got = {r.node: r.component for r in graph.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == roots({x for a, b in edges if a != b for x in (a, b)}, edges)


def words_of(text):
    return (text or "").translate({c: c + 32 for c in range(65, 91)}).encode().split()


def shingles(text, n):
    w = words_of(text)
    return {tuple(w[i : i + n]) for i in range(max(1, len(w) - n + 1))} if w else set()


def expected(texts, n, percent):
    sets = {k: shingles(t, n) for k, t in texts.items()}
    links = [(a, b) for a, b in combinations(sorted(texts), 2) if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b])]
    return {k: len(s) for k, s in sets.items()}, roots(texts, links)


def corpus(seed, edits):
    """Groups of texts that drift apart step by step, so that links near the limit abound."""
    rng = random.Random(seed)
    texts = {}
    for g in range(12):
        base = [f"w{rng.randrange(300)}" for _ in range(rng.choice([3, 5, 9, 40, 150]))]
        for k in range(rng.choice([1, 2, 8, 15])):
            words = list(base)
            for _ in range(rng.randrange(edits)):
                words[rng.randrange(len(words))] = f"v{rng.randrange(10**6)}"
            if rng.random() < 0.3:
                base = words
            texts[len(texts) * 3 + g] = " ".join(words)
    return texts


@pytest.mark.parametrize("seed", range(4))
@pytest.mark.parametrize("n", [4, 5])
def test_all_links_are_found(docs_of, seed, n):
    texts = corpus(seed, 4)
    sizes, want = expected(texts, n, 80)
    got = {r.doc: (r.n_shingles, r.component) for r in minhash.near_duplicates(docs_of(list(texts.items())), n, 80).collect()}
    assert got == {k: (sizes[k], want[k]) for k in texts}


def test_crowd_of_strays_is_settled_exactly(docs_of):
    """Many texts that share most of their words without reaching the limit, and a few links across."""
    rng = random.Random(11)
    common = [f"c{k}" for k in range(60)]
    texts = {}
    for k in range(120):
        words = list(common)
        for i in rng.sample(range(60), rng.choice([1, 2, 3, 4, 5])):
            words[i] = f"u{k}x{i}"
        texts[k] = " ".join(words)
    sizes, want = expected(texts, 4, 80)
    got = {r.doc: r.component for r in minhash.near_duplicates(docs_of(list(texts.items())), 4, 80).collect()}
    assert got == want and len(set(want.values())) > 5


def test_densified_bins_follow_the_similarity():
    rng = np.random.default_rng(1)
    for size in (1, 3, 20, 200, 5000):
        shared = rng.integers(0, 2**63, size).astype(np.uint64)
        same = minhash.bin_minima(np.unique(shared))
        assert (same == minhash.bin_minima(np.unique(shared))).all() and (same != 0).all()
    a = rng.integers(0, 2**63, 1000).astype(np.uint64) * np.uint64(2)
    hits = [np.mean(minhash.bin_minima(np.unique(a)) == minhash.bin_minima(np.unique(np.append(a[k:], rng.integers(0, 2**63, k).astype(np.uint64) * np.uint64(2))))) for k in (0, 111, 333)]
    assert hits[0] == 1 and hits[1] == pytest.approx(0.8, abs=0.13) and hits[2] == pytest.approx(0.5, abs=0.15)


def test_near_duplicate_edges(edge, empty):
    got = [(r.doc, r.n_shingles, r.component) for r in minhash.near_duplicates(edge).collect()]
    assert len(got) == 9
    assert {(d, n) for d, n, _ in got if d in (1, 2, 3)} == {(1, 0), (2, 0), (3, 0)}
    assert {c for d, _, c in got if d in (4, 8)} == {4}
    assert minhash.near_duplicates(empty).count() == 0
    kept = minhash.deduplicated(edge)
    assert kept.columns == edge.columns and sorted(str(r.doc_id) for r in kept.collect()) == ["1", "2", "3", "4", "4", "5", "6", "7", "None"]


def vectors(seed, n=300, dim=64):
    rng = np.random.default_rng(seed)
    centres = rng.normal(size=(n // 6, dim))
    out = []
    for k in range(n):
        c = centres[k % len(centres)]
        out.append((c + rng.normal(size=dim) * rng.choice([0.0, 0.2, 0.35, 0.5]) * np.linalg.norm(c) / np.sqrt(dim)).astype(np.float32))
    return out


def test_vector_links(spark):
    vs = vectors(1)
    df = spark.createDataFrame([(k, [float(x) for x in v]) for k, v in enumerate(vs)], "vec_id long, embedding array<float>")
    x = np.array(vs, float)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    near = x @ x.T >= 0.9
    np.fill_diagonal(near, False)
    got = {r.vec: (r.n_links, r.component) for r in caps.near_vectors(df).collect()}
    found, there = sum(n for n, _ in got.values()), int(near.sum())
    assert there > 200 and found >= 0.98 * there
    assert all(got[k][0] <= near[k].sum() for k in got)


def test_decoding_lists_all_directions_over_the_height():
    code = caps.planned(2000, 16, 0.9)
    v = np.random.default_rng(2).normal(size=(20, 16))
    v /= np.linalg.norm(v, axis=1, keepdims=True)
    turns, parts, _ = caps._directions(code)
    for i, got in enumerate(caps.decoded(v, code)):
        want = []
        for t, turn in enumerate(turns):
            a, b = np.array_split(v[i] @ turn, 2)
            sums = (parts[0] @ a)[:, None] / np.sqrt(2) + (parts[1] @ b)[None, :] / np.sqrt(2)
            p, q = np.nonzero(sums >= code.height)
            want += [(t * code.size + x) * code.size + y for x, y in zip(p, q, strict=True)]
        assert sorted(got.tolist()) == sorted(want)


def test_vector_edges(spark):
    one, nan, inf = [1.0, 0.0, 0.0, 0.0], float("nan"), float("inf")
    rows = [(1, one), (2, one), (3, [2.0, 0.0, 0.0, 0.0]), (4, None), (5, [0.0] * 4), (6, [nan, 1.0, 0.0, 0.0]), (7, [inf, 0.0, 0.0, 0.0]), (8, [None, 1.0, 0.0, 0.0]), (9, []), (10, [1.0, 0.0]), (None, one), (11, [0.0, 1.0, 0.0, 0.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = {r.vec: (r.n_links, r.component) for r in caps.near_vectors(df).collect()}
    assert got == {1: (2, 1), 2: (2, 1), 3: (2, 1), **{k: (0, k) for k in range(4, 12)}}
    assert caps.near_vectors(df.limit(0)).count() == 0


def links_by_hand(vs):
    x = np.array(vs, float)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    near = x @ x.T >= 0.9
    np.fill_diagonal(near, False)
    return near.sum(axis=1)


def links_found(spark, vs):
    df = spark.createDataFrame([(k, [float(x) for x in v]) for k, v in enumerate(vs)], "vec_id long, embedding array<float>")
    return np.array([r.n_links for r in sorted(caps.near_vectors(df).collect(), key=lambda r: r.vec)])


@pytest.mark.parametrize(("n", "dim"), [(40, 1), (300, 2), (300, 3), (1000, 4), (4500, 8)])
def test_vectors_of_few_dimensions_keep_their_links(spark, n, dim):
    vs = np.random.default_rng(dim).normal(size=(n, dim)).astype(np.float32)
    want, got = links_by_hand(vs), links_found(spark, vs)
    assert want.sum() > 0 and (got <= want).all() and got.sum() >= 0.99 * want.sum()


def test_vectors_under_few_filters_take_wider_caps():
    code = caps.Code(16, 2, 40, 0.9)
    v = np.random.default_rng(3).normal(size=(50, 16))
    v /= np.linalg.norm(v, axis=1, keepdims=True)
    narrow, wide = caps.decoded(v, code), caps.decoded_widely(v, code)
    assert min(map(len, narrow)) == 0 and min(map(len, wide)) >= caps.LEAST_FILTERS
    assert all(set(a) <= set(b) for a, b in zip(narrow, wide, strict=True))


@pytest.mark.parametrize(("rows", "dim"), [(300, 1), (300, 2), (10**4, 3), (10**4, 8), (10**6, 8), (10**6, 16), (10**7, 24), (5 * 10**6, 64), (10**9, 64), (10**9, 768)])
def test_pairs_at_the_limit_meet_at_every_size(rows, dim):
    code = caps.planned(rows, dim, 0.9)
    if not code.blocks:
        return  # all pairs are compared
    rng = np.random.default_rng(rows + dim)
    u, v = rng.standard_normal((2, 500, dim))
    u /= np.linalg.norm(u, axis=1, keepdims=True)
    v -= (u * v).sum(axis=1, keepdims=True) * u
    v = 0.9 * u + np.sqrt(1 - 0.81) * v / np.linalg.norm(v, axis=1, keepdims=True)
    met = [len(np.intersect1d(a, b)) > 0 for a, b in zip(caps.decoded_widely(u, code), caps.decoded_widely(v, code), strict=True)]
    assert np.mean(met) >= 0.985


@pytest.mark.parametrize("size", [1, 2, 7])
def test_groups_bring_all_pairs_together(size):
    ids = caps.grouped(np.arange(50) * 14, caps.Code(3, 0, size, -1.0))
    assert all(len(np.intersect1d(a, b)) for a, b in combinations(ids, 2))
