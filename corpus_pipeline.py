"""From raw documents to token ids: quality, line dedup, near-dedup, mixing, BPE."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tagatlas.llm import bpe, lines, minhash, mixing, quality
from tagatlas.llm.queries import DOMAIN_WEIGHTS, domains, table, tokenizer_path
from tagatlas.llm.shared import dropped, written

#: A document stays in the corpus from this score on: the classifier's own cut.
KEPT_SCORE = quality.PASS
#: Near copies: words in a shingle, and the similarity in percent.
NEAR_WORDS, NEAR_PERCENT = 5, 80
#: Tokens wanted of each domain, in parts of all tokens: toxic ones as in the mixing query, one in a hundred of
#: documents like poor ones that passed the classifier, the rest good ones.
WEIGHTS = {"good": 1 - 0.01 - DOMAIN_WEIGHTS["toxic"], "poor": 0.01, "toxic": DOMAIN_WEIGHTS["toxic"]}


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier doesn't reject.

    Null and blank texts are judged as empty ones, rows that repeat an id alike if their texts are alike;
    rows with a null id are judged, too. An empty table gives an empty table, extra columns pass through.
    """
    model = quality.train(docs, table(spark, sf_dir, "labels"))
    return quality.scored(docs, model).where(F.col("score") >= KEPT_SCORE).select(*docs.columns)


def drop_boilerplate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without lines that many sites share in as many different texts; ``n_chars`` follows the text.

    Whole copies of a document keep their lines here, since the next stage takes all but one of them. All
    rows stay: those with a null id or text as they are, repeated ones alike. An empty table gives an empty
    table, extra columns pass through.
    """
    clean = lines.without_boilerplate(docs, texts=lines.SITES).withColumn("n_chars", F.char_length("text").cast("long"))
    return clean.select(*docs.columns)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies.

    Rows with a null id, and null, empty or wordless texts, stay; rows that repeat an id and its text stay or
    go together. An empty table gives an empty table, extra columns pass through.
    """
    return minhash.deduplicated(docs, NEAR_WORDS, NEAR_PERCENT)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the fitted rates take them.

    Null and blank texts have no tokens and are taken by the prior's rate; rows that repeat an id and its text
    are taken alike. An empty table gives an empty table, extra columns pass through.
    """
    return mixing.resampled(docs, domains(table(spark, sf_dir, "labels")), WEIGHTS)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of each text, and the text that they decode to; a row for each row, null texts as empty ones."""
    return bpe.encoded(docs, tokenizer_path())


STAGES = [("quality", keep_quality), ("line_dedup", drop_boilerplate), ("minhash", drop_near_copies), ("mixing", mix), ("bpe", encode)]

#: SQL can't express the classifier, the mixing and the encoder.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the whole of ``documents``.

    What a stage gives is written to the shared folder once, read by the next one, and dropped when that one
    has been written; the last stage's rows come as a plan over what it reads.
    """
    docs, kept = table(spark, sf_dir, "documents"), None
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), f"pipeline-{name}")
        if kept is not None:
            dropped(kept)
        kept = docs
    return STAGES[-1][1](spark, docs, sf_dir)
