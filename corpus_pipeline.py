"""A training corpus in five stages: quality, near-duplicates, contamination, personal data, tokens.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; ``run`` writes each
stage's rows to the shared folder and reads them again as the next one's docs.
Every stage but the last returns the columns of documents.

Nulls: a null text is an empty text to every stage, and stays null until the last.
Rows that repeat a doc_id go or stay together where the stage decides by document.
Rows with a null doc_id are scored, matched and redacted like others; the
near-duplicate stage keeps them, as it has no smallest id to choose by.
An empty table passes through as an empty table.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearstring.llm import decontaminate, pii, quality, sentencepiece_tokens, simhash
from nearstring.llm._common import bounded_side, save, table

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
#: The stages hold a SentencePiece model and fitted classifiers: SQL cannot express them.
ORACLE_SQL = None


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose quality score is at least 0.5, by a model of this corpus's labels."""
    model = quality.fit(docs, table(spark, sf_dir, "labels"))
    rows = quality.scored(docs.select(*COLUMNS).withColumn("body", F.col("text")), model, ["doc_id", "body", "lang", "source", "n_chars"])
    return rows.where("score >= 0.5").select("doc_id", F.col("body").alias("text"), "lang", "source", "n_chars")


def one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near-duplicates the document of smallest doc_id; rows without doc_id stay."""
    found = simhash.near_duplicates(docs)
    losers = save(found.where("doc_id <> component_id").select("doc_id").distinct(), "losers")
    return docs.select(*COLUMNS).join(bounded_side(losers), "doc_id", "left_anti").select(*COLUMNS)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no window of a benchmark item."""
    found = decontaminate.hits(docs, table(spark, sf_dir, "benchmark")).select(F.col("doc_id").alias("hit_id")).distinct()
    found = bounded_side(save(found, "contaminated"))
    return docs.select(*COLUMNS).join(found, F.col("doc_id").eqNullSafe(F.col("hit_id")), "left_anti").select(*COLUMNS)


def redact_personal(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document with its personal data replaced by marks; n_chars follows."""
    return pii.redacted(docs.select(*COLUMNS), pii.fit(docs))


def to_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids and round_trip of each document."""
    return sentencepiece_tokens.tokenize(docs)


STAGES = [
    ("quality classifier", keep_quality),
    ("SimHash near-dedup", one_of_each),
    ("benchmark decontamination", drop_contaminated),
    ("PII", redact_personal),
    ("SentencePiece encoding and decoding", to_tokens),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rows of the last stage, from the table documents."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = save(stage(spark, docs, sf_dir), name.split()[0].lower())
    return docs
