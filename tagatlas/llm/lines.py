"""Line dedup by the spread of a line over distinct sites, with DataFrame functions only."""

from __future__ import annotations

from functools import reduce
from operator import and_

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import dropped, small, unused, written

#: Distinct sites from which a line is boilerplate, and the sketch's size (its relative error is under 2 %).
SITES, LG_K = 8, 12
#: Estimates within this share of the threshold, and one site at least, are settled by an exact count.
DOUBT = 0.1


def line_key(line: Column) -> list[Column]:
    """128 bits of a line without its outer blanks."""
    bare = F.trim(line)
    return [F.xxhash64(bare).alias("h1"), F.xxhash64(bare, F.lit(1)).alias("h2")]


def exploded_lines(docs: DataFrame, id_col: str, site_col: str, text_col: str) -> DataFrame:
    """``doc, site, copy, h1, h2`` for each line that isn't blank; the site and the whole text as hashes."""
    lines = docs.select(F.col(id_col).cast("long").alias("doc"), F.xxhash64(F.coalesce(F.col(site_col).cast("string"), F.lit(""))).alias("site"), F.xxhash64(text_col).alias("copy"), F.explode(F.split(text_col, "\n")).alias("line"))
    return lines.where(F.trim("line") != "").select("doc", "site", "copy", *line_key(F.col("line")))


def boilerplate(lines: DataFrame, sites: int = SITES, texts: int = 1) -> DataFrame:
    """``h1, h2, first_doc`` of the lines that ``sites`` distinct sites or more share, in ``texts`` different texts at the least.

    One HyperLogLog sketch a line hash, merged by aggregation, estimates its sites (and a second one its
    texts, where more than one is asked for). Lines far above the threshold are taken, those far below are
    not, and those near it get exact distinct counts.
    """
    limits = {"site": sites} | ({"copy": texts} if texts > 1 else {})
    doubt = {c: max(1.0, n * DOUBT) for c, n in limits.items()}
    about = [F.hll_sketch_estimate(F.hll_sketch_agg(c, LG_K)).alias(f"about_{c}") for c in limits]
    every = lambda over: reduce(and_, (F.col(f"about_{c}") > n + doubt[c] if over else F.col(f"about_{c}") >= n - doubt[c] for c, n in limits.items()))
    spread = written(lines.groupBy("h1", "h2").agg(*about, F.min("doc").alias("first_doc")).where(every(False)), "line-spread")
    sure = spread.where(every(True)).select("h1", "h2", "first_doc")
    near = spread.where(~every(True)).select("h1", "h2", "first_doc")
    theirs = lines.join(small(near.select("h1", "h2")), ["h1", "h2"], "left_semi")
    for c, n in limits.items():
        enough = theirs.select("h1", "h2", c).distinct().groupBy("h1", "h2").agg(F.count("*").alias("n")).where(F.col("n") >= n).select("h1", "h2")
        near = near.join(enough, ["h1", "h2"], "left_semi")
    found = written(sure.union(near), "boilerplate")
    dropped(spread)
    return found


def without_boilerplate(docs: DataFrame, sites: int = SITES, id_col: str = "doc_id", site_col: str = "source", text_col: str = "text", texts: int = 1) -> DataFrame:
    """``docs`` with cleaned texts and, last, ``n_lines`` and ``n_removed``.

    A line that ``sites`` distinct sites or more share stays in the document of the least id that has it
    and goes from all others; outer blanks don't count, blank lines always stay. With ``texts`` over 1 it
    must also stand in so many different texts, so that whole copies of one document, which near-dedup
    removes, keep their lines.

    A null site is one site. A null text stays null (0 lines), an empty one empty (1 line). Rows with a null
    id keep their text, though their lines count. Rows that repeat an id are cleaned alike. Other columns
    pass through, whatever their names, except that ``n_lines`` and ``n_removed`` are replaced. An empty
    table gives an empty table.
    """
    lines = exploded_lines(docs, id_col, site_col, text_col)
    common = small(boilerplate(lines, sites, texts))
    doc, salt, gone, left = unused([*docs.columns, "n_lines", "n_removed"], "_doc", "_salt", "_gone", "_left")
    hit = lines.join(common, ["h1", "h2"]).where(F.col("doc") != F.col("first_doc")).groupBy(F.col("doc").alias(doc)).agg(F.collect_set("h1").alias(gone)).withColumn(salt, F.lit(0).cast("long"))
    kept = [c for c in docs.columns if c.lower() not in ("n_lines", "n_removed")]
    spread = F.when(F.col(id_col).isNull(), F.pmod(F.xxhash64(text_col), F.lit(4096))).otherwise(0).cast("long")
    met = docs.select(*kept, F.col(id_col).cast("long").alias(doc), spread.alias(salt)).join(hit, [doc, salt], "left")
    every = F.split(text_col, "\n")
    stays = F.filter(every, lambda x: (F.trim(x) == "") | ~F.array_contains(F.col(gone), F.xxhash64(F.trim(x))))
    clean = F.when(F.col(gone).isNull(), F.col(text_col)).otherwise(F.array_join(stays, "\n"))
    n_lines = F.when(F.col(text_col).isNull(), 0).otherwise(F.size(every)).cast("long")
    met = met.withColumn(left, F.when(F.col(gone).isNull(), n_lines).otherwise(F.size(stays)).cast("long")).withColumn("n_lines", n_lines)
    return met.select(*(clean.alias(c) if c == text_col else F.col(c) for c in kept), "n_lines", (F.col("n_lines") - F.col(left)).alias("n_removed"))
