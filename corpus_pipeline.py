"""The corpus pipeline: stages over documents, each written as Parquet and read again before the next.

Rejected documents go, shared lines go from the texts, one document of each near-duplicate group stays,
documents that hold benchmark passages go, and the rest is encoded into piece ids.

Each stage takes (spark, docs, sf_dir) and works on all rows of ``docs``; all but the last return the
columns of documents. Edge cases are those of the operators: null texts count as empty, repeated rows
are decided alike, and an empty table runs through to an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathviews.llm import decontaminate, line_dedup, piece_encoder, rule_ensemble, simhash
from pathviews.llm.common import remove, store, table


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier, learned from the labels outside its held-out fold, does not reject."""
    model = rule_ensemble.learn(docs, table(spark, sf_dir, "labels"))
    scored = rule_ensemble.score(docs, model, "__score")
    return scored.where(F.col("__score") >= 0.5).select(docs.columns)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without the lines that many sites share."""
    return line_dedup.remove_lines(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, that of the smallest doc_id, of each near-duplicate group."""
    return simhash.keep_one(docs)


def decontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without benchmark passages."""
    return decontaminate.clean(docs, table(spark, sf_dir, "benchmark"))


def pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Piece ids of every document, with their number and whether they decode to the text."""
    coded = piece_encoder.encode_and_decode(docs.select("doc_id", "text"))
    restored = F.col("decoded") == F.coalesce("text", F.lit(""))
    return coded.select("doc_id", F.size("piece_ids").cast("long").alias("n_pieces"), restored.alias("restored"), "piece_ids")


STAGES = [
    ("quality classifier", quality),
    ("line dedup", lines),
    ("SimHash near-dedup", near_duplicates),
    ("benchmark decontamination", decontaminated),
    ("SentencePiece encoding and decoding", pieces),
]

#: The learned classifier, the fingerprints and the piece search are not expressible in SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents; a stage's table is deleted once the next one is written."""
    docs, before = table(spark, sf_dir, "documents"), None
    for _, stage in STAGES[:-1]:
        path = store(stage(spark, docs, sf_dir), "pipeline-stage")
        if before:
            remove(spark, before)
        docs, before = spark.read.parquet(path), path
    return STAGES[-1][1](spark, docs, sf_dir)
