"""Removal of lines that many sites share.

Every line, trimmed, is known by a 128-bit hash. One aggregation gives each line a HyperLogLog sketch of
its sites; sketches merge map-side first, so a line on very many rows is no task's burden. Lines whose
estimate is within the sketch's error of the threshold get an exact distinct count. All lines on at
least ``min_sites`` sites are boilerplate and go from every document but the one with the smallest
doc_id among those that hold them, so that no text leaves the corpus altogether.

Edge cases: null texts count as empty; lines without a word always stay; a null site counts as one more
site; rows without doc_id are never the first holder of a line, and where only such rows hold it, all
lose it; repeated rows lose the same lines; a text that loses all its lines is empty; an empty table
gives an empty result; other columns are kept as they are.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import shielded, store, table

MIN_SITES = 10
#: Registers of a sketch, as a power of two, and how many standard errors count as near the threshold.
SKETCH_BITS, NEAR_ERRORS = 12, 4
_BLANKS = " \t\n\x0b\x0c\r"
LINE, ROW = ["__l1", "__l2"], ["__r1", "__r2"]


def _keyed(docs: DataFrame, site: str) -> DataFrame:
    return docs.select(
        "doc_id",
        F.coalesce(F.col(site).cast("string"), F.lit("")).alias("__site"),
        F.coalesce("text", F.lit("")).alias("__text"),
        *_row_key(),
    )


def _row_key() -> list:
    """A 128-bit key of a row's doc_id and text: equal rows are alike in all that follows."""
    text = F.coalesce("text", F.lit(""))
    return [F.xxhash64("doc_id", text).alias(ROW[0]), F.xxhash64(F.lit(1), "doc_id", text).alias(ROW[1])]


def exploded_lines(docs: DataFrame, site: str = "source") -> DataFrame:
    """One row per line that holds a word: its place, its hash, and its document's key, id and site."""
    rows = _keyed(docs, site).select("doc_id", "__site", *ROW, F.posexplode(F.split("__text", "\n")).alias("__at", "__line"))
    rows = rows.withColumn("__line", F.btrim("__line", F.lit(_BLANKS))).where("__line <> ''")
    return rows.select("doc_id", "__site", *ROW, "__at", F.xxhash64("__line").alias(LINE[0]), F.xxhash64(F.lit(1), "__line").alias(LINE[1]))


def boilerplate(docs: DataFrame, min_sites: int = MIN_SITES, site: str = "source") -> DataFrame:
    """Lines on at least ``min_sites`` sites: their hash and the smallest doc_id that holds them."""
    rows = exploded_lines(docs, site)
    sketched = rows.groupBy(*LINE).agg(
        F.count("*").alias("__n"),
        F.min("doc_id").alias("__first"),
        F.hll_sketch_agg("__site", F.lit(SKETCH_BITS)).alias("__sketch"),
    )
    estimate = F.when(F.col("__n") >= min_sites, F.hll_sketch_estimate("__sketch")).otherwise(0)
    found = sketched.select(*LINE, "__first", estimate.alias("__sites"))
    margin = max(1, math.ceil(min_sites * NEAR_ERRORS * 1.04 / math.sqrt(1 << SKETCH_BITS)))
    found = found.where(F.col("__sites") >= min_sites - margin)
    path = store(found, "line-sketches")
    found = docs.sparkSession.read.parquet(path)
    near = found.where(F.col("__sites") < min_sites + margin)
    exact = rows.select(*LINE, "__site").join(near.select(*LINE), LINE, "left_semi").groupBy(*LINE).agg(F.count_distinct("__site").alias("__exact"))
    sure = found.where(F.col("__sites") >= min_sites + margin).select(*LINE, "__first")
    return sure.unionByName(near.join(exact.where(F.col("__exact") >= min_sites), LINE).select(*LINE, "__first"))


def mark_lines(docs: DataFrame, min_sites: int = MIN_SITES, site: str = "source") -> DataFrame:
    """Add __drop, the places of the lines to remove, to the rows."""
    path = store(boilerplate(docs, min_sites, site), "boilerplate")
    known = docs.sparkSession.read.parquet(path)
    hits = exploded_lines(docs, site).join(known, LINE).where("doc_id IS NULL OR __first IS NULL OR doc_id <> __first")
    gone = hits.groupBy(*ROW).agg(F.collect_set("__at").alias("__drop"))
    # The rows' texts are hashed to their places but not sorted: the small side is the built one.
    return docs.select("*", *_row_key()).join(gone.hint("shuffle_hash"), ROW, "left").drop(*ROW)


def remove_lines(docs: DataFrame, min_sites: int = MIN_SITES, site: str = "source") -> DataFrame:
    """The documents without boilerplate lines; n_chars, if there, follows the text."""
    return shielded(docs, lambda frame: _without_lines(frame, min_sites, site))


def _without_lines(docs: DataFrame, min_sites: int, site: str) -> DataFrame:
    marked = mark_lines(docs, min_sites, site).withColumn("__lines", F.split("text", "\n"))
    left = F.array_except(F.sequence(F.lit(0), F.size("__lines") - 1), "__drop")
    kept = F.array_join(F.transform(left, lambda i: F.get("__lines", i)), "\n")
    out = marked.withColumn("text", F.when(F.col("__drop").isNull(), F.col("text")).otherwise(kept))
    if "n_chars" in docs.columns:
        same = F.col("__drop").isNull()
        out = out.withColumn("n_chars", F.when(same, F.col("n_chars")).otherwise(F.char_length("text").cast(docs.schema["n_chars"].dataType)))
    return out.select(docs.columns)


def op9_site_spread(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines and removed lines of every document, and the hash of what is left."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "source")
    marked = mark_lines(docs.withColumn("text", F.coalesce("text", F.lit("")))).withColumn("__lines", F.split("text", "\n"))
    drop = F.coalesce("__drop", F.array().cast("array<int>"))
    left = F.array_except(F.sequence(F.lit(0), F.size("__lines") - 1), drop)
    kept = F.array_join(F.transform(left, lambda i: F.get("__lines", i)), "\n")
    return marked.select(
        "doc_id",
        F.size("__lines").cast("long").alias("n_lines"),
        F.size(drop).cast("long").alias("n_removed"),
        F.sha2(F.when(F.col("__drop").isNull(), F.col("text")).otherwise(kept), 256).alias("kept_sha256"),
    )


OP9_SQL = f"""
WITH rows AS (
  SELECT doc_id, coalesce(source, '') AS site, row_number() OVER () AS r, string_split(coalesce(text, ''), chr(10)) AS held FROM documents
), cut AS (
  SELECT doc_id, site, r, unnest(held) AS line, generate_subscripts(held, 1) AS place FROM rows
), trimmed AS (
  SELECT *, trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)) AS bare FROM cut
), shared AS (
  SELECT bare, min(doc_id) AS first FROM trimmed WHERE bare <> '' GROUP BY bare HAVING count(DISTINCT site) >= {MIN_SITES}
), judged AS (
  SELECT t.*, s.bare IS NOT NULL AND (t.doc_id IS NULL OR s.first IS NULL OR t.doc_id <> s.first) AS gone
  FROM trimmed t LEFT JOIN shared s ON t.bare = s.bare
)
SELECT any_value(doc_id) AS doc_id, CAST(count(*) AS BIGINT) AS n_lines, CAST(count(*) FILTER (gone) AS BIGINT) AS n_removed,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY place) FILTER (NOT gone), '')) AS kept_sha256
FROM judged GROUP BY r
"""
