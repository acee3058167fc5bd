"""The registered queries of the corpus operators, against SQL where there is some, and the pipeline's stages."""

from collections import Counter

import duckdb
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from tagatlas.llm import queries


def plain(value):
    return None if value is None or value != value else str(value)


@pytest.mark.parametrize("name", sorted(queries.SQL))
def test_query_says_what_its_sql_says(spark, sf, name):
    con = duckdb.connect()
    for t in ("documents", "embeddings", "pages"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    got, want = queries.QUERIES[name](spark, sf), con.execute(queries.SQL[name])
    names, columns = sorted(got.columns), [d[0] for d in want.description]
    assert names == sorted(columns)
    left = Counter(tuple(plain(r[n]) for n in names) for r in got.collect())
    assert left == Counter(tuple(plain(r[columns.index(n)]) for n in names) for r in want.fetchall())


@pytest.mark.parametrize("name", sorted(set(queries.QUERIES) - set(queries.SQL)))
def test_query_has_a_row_per_document(spark, sf, name):
    n = spark.read.parquet(f"{sf}/documents.parquet").count()
    assert queries.QUERIES[name](spark, sf).count() == n


def test_stages_keep_the_columns_and_cut_down(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, sizes = docs.columns, [docs.count()]
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, docs, sf).write.parquet(str(tmp_path / str(k)))
        docs = spark.read.parquet(str(tmp_path / str(k)))
        sizes.append(docs.count())
        if k < len(corpus_pipeline.STAGES) - 1:
            assert docs.columns == columns
    assert sizes[0] > sizes[1] == sizes[2] > sizes[3] and sizes[4] == sizes[5] > 0
    assert corpus_pipeline.run(spark, sf).count() == sizes[-1]


CLASHES = "_doc _salt _gone _left _slot _shard _id _key _copies _copy _turn _rep _stay rep component text_key tokens a b s n at filter dim doc n_lines n_removed slot shard score ids range text_hash digest bands".split()


@pytest.fixture(scope="module")
def odd(spark):
    """Null, empty, long and repeated texts and ids, in a table with all columns of documents and many more."""
    rows = [(k, t, "en", f"s{k}", None if t is None else len(t)) for k, t in [(1, None), (2, ""), (3, " \n\n "), (4, "same text of some words"), (4, "same text of some words"), (5, "x" * 50_000), (6, "word " * 9000), (8, "same text of some words"), (9, "Plain words make a fine text. " * 9)]]
    docs = spark.createDataFrame([(None, "a null id", None, None, None), *rows], "doc_id long, text string, lang string, source string, n_chars long")
    return docs.select("*", *(F.lit(k).alias(c) for k, c in enumerate(CLASHES)))


@pytest.mark.parametrize("which", range(len(corpus_pipeline.STAGES)))
def test_stages_take_odd_rows_and_clashing_columns(spark, sf, odd, which, monkeypatch):
    name, stage = corpus_pipeline.STAGES[which]
    # labels of other tables name other texts here; all that counts is that rows pass
    out = stage(spark, odd, sf)
    rows = out.collect()
    assert stage(spark, odd.limit(0), sf).count() == 0
    if name != "bpe":
        assert out.columns == odd.columns and all(r["rep"] == CLASHES.index("rep") for r in rows)
    kept = Counter(r.doc_id for r in rows)
    if name in ("line_dedup", "bpe"):
        assert sum(kept.values()) == 10
    if name == "minhash":
        assert kept == Counter({None: 1, 1: 1, 2: 1, 3: 1, 4: 2, 5: 1, 6: 1, 9: 1})
    if name in ("quality", "mixing"):
        assert kept[4] in (0, 2) or name == "mixing" and kept[4] % 2 == 0


def test_operators_take_clashing_columns(spark, odd):
    from tagatlas.llm import caps, fingerprints, minhash, secrets, sharding, warc

    assert sharding.placed(odd, "doc_id", ["x", "y"], 101).count() == 10
    assert minhash.near_duplicates(odd).count() == 9 and fingerprints.edited_fingerprints(odd).count() == 10
    assert secrets.scanned(odd).count() == 10
    vectors = odd.where("doc_id is not null").select(F.col("doc_id").alias("vec_id"), F.array(F.lit(1.0), F.col("doc_id").cast("double")).alias("embedding"), *CLASHES)
    assert caps.near_vectors(vectors).count() == 9
    assert warc.resolved_pages(odd.select(F.col("doc_id").alias("page_id"), F.lit("u").alias("url"), F.col("text").alias("html"), *CLASHES)).count() == 10


def test_pipeline_scores_documents_once(spark, sf):
    """What run() returns reads the stage before the last from the shared folder: no other stage is in its plan."""
    out = corpus_pipeline.run(spark, sf)
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert plan.count("MapInPandas") == 1 and "pipeline-mixing" in plan
    steps = spark.read.parquet(f"{sf}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES:
        steps = stage(spark, steps, sf)
    assert Counter(map(str, out.collect())) == Counter(map(str, steps.collect()))
