import hashlib
import re

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from tagatlas.llm import fingerprints as fp


def by_id(df):
    return {r.doc_id: r for r in df.collect()}


def parts(spark, text):
    df = spark.createDataFrame([(1, text)], "k long, text string")
    lanes = fp.sketched(df, ["k"], "text").first().lanes
    return df.select(fp.equality_lanes(F.col("text")).alias("e")).first().e, lanes


def test_edited_text_follows_the_next_lower_id(docs_of):
    texts = {k: f"text number {k} " * (k % 7 + 1) for k in range(0, 9000, 3)}
    got = by_id(fp.edited_fingerprints(docs_of(list(texts.items()))))
    ids = sorted(texts, reverse=True)
    for n, k in enumerate(ids):
        t, after = texts[k], texts[ids[(n + 1) % len(ids)]]
        half = len(t) // 2
        assert got[k].n_chars == len(t)
        assert got[k].edited_sha256 == hashlib.sha256((t[: len(t) - half] + after[:half]).encode()).hexdigest()


def test_order_of_paragraphs_does_not_count_and_their_number_does(docs_of):
    got = by_id(fp.edited_fingerprints(docs_of([(1, "a b c\nd e f"), (2, "d e f\na b c"), (3, "a b c\nd e f\nd e f"), (4, "a b c\nd e F")])))
    assert got[1].fingerprint == got[2].fingerprint
    assert len({got[k].fingerprint for k in (1, 3, 4)}) == 3


def test_paragraphs_can_be_added_and_taken_away(spark):
    (ea, la), (eb, lb), (ec, lc) = (parts(spark, t) for t in ("one two three", "four five\nsix", "one two three\nfour five\nsix"))
    df = spark.createDataFrame([(ea, eb, ec, la, lb, lc)], "ea array<long>, eb array<long>, ec array<long>, la array<long>, lb array<long>, lc array<long>")
    r = df.select(fp.combined_equality(F.col("ea"), F.col("eb")).alias("e"), fp.combined(F.col("la"), F.col("lb")).alias("l"), fp.combined_equality(F.col("ec"), F.col("eb"), -1).alias("x"), fp.combined(F.col("lc"), F.col("lb"), -1).alias("y")).first()
    assert (r.e, r.l, r.x, r.y) == (ec, lc, ea, la)


def test_stored_fingerprints_follow_edits_without_the_text(spark):
    paragraphs = [f"some words of paragraph {k} and more " * (k + 1) for k in range(9)]
    old, new = paragraphs[:6], paragraphs[2:5] + paragraphs[6:]
    df = spark.createDataFrame([(1, "\n".join(old), "\n".join(new), "\n".join([old[0], old[1], old[5]]), "\n".join(paragraphs[6:])), (2, "x\ny", "y", "x", None), (3, "", "\nz", None, "z")], "doc_id long, text string, after string, removed string, added string")
    stored = df.join(fp.fingerprints(df, ["doc_id"]), "doc_id")
    got = {r.doc_id: r.fingerprint for r in fp.revised(stored).collect()}
    assert got == {r.doc_id: r.fingerprint for r in fp.fingerprints(df, ["doc_id"], "after").collect()}


def hashed(value, seed=42):
    raw = value.encode() if isinstance(value, str) else int(value).to_bytes(8, "little", signed=True)
    return xxhash.xxh64_intdigest(raw, seed)


def by_hand(text):
    """A plain reading of both parts: 32 lanes, and the surplus of ones over zeros of each counter."""
    equal, plus, n = [0] * 32, [0] * (64 * fp.RUN_HASHES), 0
    for p in text.split("\n"):
        digest = hashed(hashlib.sha256(p.encode()).hexdigest())
        equal = [(x + (xxhash.xxh64_intdigest(i.to_bytes(4, "little"), digest) >> 32)) % (1 << 32) for i, x in enumerate(equal)]
        words = re.split(" +", p.strip(" "))
        for i in range(len(words)):
            n += 1
            run = 42
            for w in words[i : i + fp.RUN_WORDS]:
                run = hashed(w, run)
            mine = [run] + [xxhash.xxh64_intdigest(k.to_bytes(4, "little"), hashed(run - (run >> 63 << 64))) for k in range(1, fp.RUN_HASHES)]
            for k, h in enumerate(mine):
                for b in range(63):
                    plus[64 * k + b] += h >> b & 1
    return equal, np.array([2 * c - n for k, c in enumerate(plus) if k % 64 < 63], float)


def test_query_against_a_plain_reading(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").where("length(text) < 3000").limit(60).select("doc_id", "text", "source").cache()
    texts = {r.doc_id: r.text or "" for r in docs.collect()}
    got = by_id(fp.edited_fingerprints(docs))
    ids = sorted(texts, reverse=True)
    for k, after in zip(ids, ids[1:] + ids[:1], strict=True):
        t = texts[k]
        edited = t[: len(t) - len(t) // 2] + texts[after][: len(t) // 2]
        (e, a), (_, b), (_, c) = map(by_hand, (t, edited, texts[after]))
        near = lambda x, y: max(0.0, float(x @ y / np.sqrt((x @ x) * (y @ y))))
        assert got[k].fingerprint[:256] == "".join(f"{x:08x}" for x in e)
        assert got[k].near_edited == pytest.approx(near(a, b), abs=1e-9) and got[k].near_next == pytest.approx(near(a, c), abs=1e-9)


def test_ids_at_both_ends_and_outliers(docs_of):
    ids = [-(1 << 63), (1 << 63) - 1, *range(1000, 1400)]
    got = by_id(fp.edited_fingerprints(docs_of([(k, f"text of {k} with words") for k in ids])))
    order = sorted(ids, reverse=True)
    for k, after in zip(order, order[1:] + order[:1], strict=True):
        t, x = f"text of {k} with words", f"text of {after} with words"
        assert got[k].edited_sha256 == hashlib.sha256((t[: len(t) - len(t) // 2] + x[: len(t) // 2]).encode()).hexdigest()


def test_ranges_hold_alike_many_rows(spark):
    ids = spark.range(20000).select((F.col("id") + F.when(F.col("id") == 7, 1 << 60).otherwise(0)).alias("id"))
    sizes = [r["count"] for r in ids.groupBy(fp.ranged(ids, "id", 20000).alias("r")).count().collect()]
    assert len(sizes) > 300 and max(sizes) < 200
    order = ids.select("id", fp.ranged(ids, "id", 20000).alias("r")).orderBy("id").collect()
    assert all(a.r <= b.r for a, b in zip(order, order[1:], strict=False))


def test_likeness_tells_near_from_far(docs_of):
    words = [f"w{k}" for k in range(400)]
    rows = [(3, " ".join(words)), (2, " ".join(words[:380] + [f"n{k}" for k in range(20)])), (1, " ".join(f"v{k}" for k in range(400)))]
    got = by_id(fp.edited_fingerprints(docs_of(rows)))
    assert got[3].near_next > 0.85 and got[2].near_next < 0.35
    assert all(0 <= r.near_edited <= 1 for r in got.values())


def test_edges(edge, empty, docs_of):
    rows = fp.edited_fingerprints(edge).collect()
    assert len(rows) == 10
    same = [r for r in rows if r.doc_id in (4, 8)]
    assert len({r.fingerprint for r in same}) == 1
    blank = {r.doc_id: r for r in rows if r.doc_id in (1, 2)}
    assert blank[1].fingerprint == blank[2].fingerprint and blank[1].n_chars == 0
    assert [r.near_next for r in rows if r.doc_id is None] == [None]
    assert fp.edited_fingerprints(empty).count() == 0
    alone = fp.edited_fingerprints(docs_of([(9, "abc def")])).first()
    assert alone.near_next == 1.0 and alone.edited_sha256 == hashlib.sha256(b"abc abc").hexdigest()


def test_only_built_in_functions(edge):
    plan = fp.edited_fingerprints(edge)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Pandas" not in plan
