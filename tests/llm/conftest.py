"""Tables and brute-force readings for the corpus operators' tests."""

import pytest


@pytest.fixture(scope="session")
def docs_of(spark):
    """A document table from (doc_id, text) or longer rows, with columns whose names clash with the operators' own."""

    def make(rows):
        full = [(r[0], r[1], r[2] if len(r) > 2 else "s0") for r in rows]
        df = spark.createDataFrame(full, "doc_id long, text string, source string")
        from pyspark.sql import functions as F

        return df.select("*", F.lit("x").alias("slot"), F.lit("y").alias("score"), F.lit("z").alias("n_tokens"), F.lit(None).cast("string").alias("spans"))

    return make


EDGE = [(None, "a null id"), (1, None), (2, ""), (3, " \n\n "), (4, "same text"), (4, "same text"), (5, "x" * 200_000), (6, "word " * 30_000), (7, "ünï ço∂é 😀 \x00 end"), (8, "same text")]


@pytest.fixture(scope="session")
def edge(docs_of):
    return docs_of(EDGE)


@pytest.fixture(scope="session")
def empty(docs_of):
    return docs_of([(1, "x")]).limit(0)
