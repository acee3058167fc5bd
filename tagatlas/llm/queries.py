"""The registered queries of the corpus operators, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, caps, fingerprints, lines, minhash, mixing, quality, secrets, sharding, warc

#: Production parameters of the queries.
SHARDS = [f"shard-{k:03d}" for k in range(256)]
NEAR_WORDS, NEAR_PERCENT = 4, 80
NEAR_COSINE = 0.9
#: Tokens wanted of each domain, in parts of all tokens.
DOMAIN_WEIGHTS = {"good": 0.9, "poor": 0.07, "toxic": 0.03}
TOKENIZER_FILE = "word_bpe_49k.json"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.edited_fingerprints(table(spark, sf_dir, "documents"))


def op2_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.resolved_pages(table(spark, sf_dir, "pages").select("page_id", "url", "html"))


def tokenizer_path() -> str:
    from tagatlas import _tokenizer_assets

    return _tokenizer_assets.path(TOKENIZER_FILE)


def op3_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encoded(table(spark, sf_dir, "documents").select("doc_id", "text"), tokenizer_path(), digests=True)


def op4_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.placed(table(spark, sf_dir, "documents").select("doc_id", "source", F.char_length("text").cast("long").alias("n_text")), "doc_id", SHARDS)


def domains(labels: DataFrame) -> DataFrame:
    """``doc_id, domain`` from the label table: toxic, or else good or poor by quality."""
    return labels.select("doc_id", F.when(F.col("toxic") == 1, "toxic").when(F.col("quality") == 1, "good").when(F.col("quality") == 0, "poor").alias("domain"))


def op5_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    out, _ = mixing.mixed(table(spark, sf_dir, "documents").select("doc_id", "text"), domains(table(spark, sf_dir, "labels")), DOMAIN_WEIGHTS)
    return out.select("doc_id", "tokens", "share", "rate", "copies")


def op6_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = secrets.scanned(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select("doc_id", "n_assign", "n_access", "n_hex", F.sha2("base_spans", 256).alias("base_sha256"), "spans")


def op7_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    clean = lines.without_boilerplate(table(spark, sf_dir, "documents").select("doc_id", "source", "text"))
    return clean.select("doc_id", "n_lines", "n_removed", F.sha2(F.coalesce("text", F.lit("")), 256).alias("clean_sha256"))


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    found = quality.scored(docs, quality.train(docs, table(spark, sf_dir, "labels")))
    return found.select("doc_id", quality.held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= quality.PASS).cast("int").alias("predicted"))


def op9_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = minhash.near_duplicates(table(spark, sf_dir, "documents").select("doc_id", "text"), NEAR_WORDS, NEAR_PERCENT)
    return found.select(F.col("doc").alias("doc_id"), "n_shingles", F.col("component").alias("component_id"), (F.col("doc") == F.col("component")).alias("kept"))


def op10_caps(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = caps.near_vectors(table(spark, sf_dir, "embeddings").select("vec_id", "embedding"), NEAR_COSINE)
    return found.select(F.col("vec").alias("vec_id"), "n_links", F.col("component").alias("component_id"), (F.col("vec") == F.col("component")).alias("kept"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_fingerprints": op1_fingerprints,
    "op2_warc": op2_warc,
    "op3_bpe": op3_bpe,
    "op4_sharding": op4_sharding,
    "op5_mixing": op5_mixing,
    "op6_secrets": op6_secrets,
    "op7_line_dedup": op7_line_dedup,
    "op8_quality": op8_quality,
    "op9_minhash": op9_minhash,
    "op10_caps": op10_caps,
}

_COMPONENTS = """
walk(node, least) AS (
  SELECT id, id FROM nodes
  UNION
  SELECT links.b, walk.least FROM walk JOIN links ON links.a = walk.node WHERE walk.least < links.b
),
component AS (SELECT node, min(least) AS component_id FROM walk GROUP BY node)
"""

SQL: dict[str, str] = {
    "op7_line_dedup": f"""
WITH pieces AS (
  SELECT doc_id, source, text, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS pos
  FROM documents WHERE text IS NOT NULL
),
bare AS (SELECT *, trim(line, ' ') AS t FROM pieces),
common AS (SELECT t, min(doc_id) AS first_doc FROM bare WHERE t <> '' GROUP BY t HAVING count(DISTINCT source) >= {lines.SITES}),
marked AS (SELECT bare.*, coalesce(doc_id <> first_doc, false) AS gone FROM bare LEFT JOIN common USING (t))
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (WHERE gone) AS n_removed,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '')) AS clean_sha256
FROM marked GROUP BY doc_id
""",
    "op9_minhash": f"""
WITH RECURSIVE words AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents
),
sets AS (
  SELECT DISTINCT doc_id, s FROM (
    SELECT doc_id, unnest(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < {NEAR_WORDS} THEN [array_to_string(w, ' ')]
      ELSE list_transform(range(1, len(w) - {NEAR_WORDS - 2}), lambda i: array_to_string(w[i:i + {NEAR_WORDS - 1}], ' ')) END) AS s FROM words)
),
sizes AS (SELECT doc_id, count(*) AS n FROM sets GROUP BY doc_id),
common AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS i FROM sets x JOIN sets y ON x.s = y.s AND x.doc_id <> y.doc_id GROUP BY 1, 2),
links AS (
  SELECT a, b FROM common JOIN sizes p ON p.doc_id = a JOIN sizes q ON q.doc_id = b WHERE 100 * i >= {NEAR_PERCENT} * (p.n + q.n - i)
),
nodes AS (SELECT doc_id AS id FROM documents),
{_COMPONENTS}
SELECT d.doc_id, coalesce(n, 0) AS n_shingles, component_id, d.doc_id = component_id AS kept
FROM documents d JOIN component ON node = d.doc_id LEFT JOIN sizes ON sizes.doc_id = d.doc_id
""",
    "op2_warc": """
WITH hashed AS (SELECT page_id, strlen(coalesce(html, '')) AS payload_bytes, sha1(coalesce(html, '')) AS h FROM pages),
digits AS (
  SELECT page_id, payload_bytes, array_to_string(list_transform(range(0, 32), lambda k:
    substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + (((('0x' || substr(h, 1 + 10 * (k // 8), 10))::BIGINT >> (35 - 5 * (k % 8))) & 31)::INTEGER), 1)), '') AS payload_digest
  FROM hashed
),
best AS (SELECT *, max(page_id) OVER (PARTITION BY payload_digest, payload_bytes) AS origin FROM digits)
SELECT page_id, payload_bytes, payload_digest, CASE WHEN page_id = origin THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN page_id <> origin THEN origin END AS refers_to
FROM best
""",
    "op10_caps": f"""
WITH RECURSIVE fine AS (SELECT vec_id, embedding::DOUBLE[] AS v FROM embeddings WHERE embedding IS NOT NULL AND list_dot_product(embedding::DOUBLE[], embedding::DOUBLE[]) > 0),
links AS (SELECT x.vec_id AS a, y.vec_id AS b FROM fine x JOIN fine y ON x.vec_id <> y.vec_id AND list_cosine_similarity(x.v, y.v) >= {NEAR_COSINE}),
nodes AS (SELECT vec_id AS id FROM embeddings),
{_COMPONENTS}
SELECT vec_id, (SELECT count(*) FROM links WHERE links.a = vec_id) AS n_links, component_id, vec_id = component_id AS kept
FROM embeddings JOIN component ON node = vec_id
""",
}
