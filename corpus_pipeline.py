"""Stages that prepare the documents table for training, each over all that the one before it kept.

1. toxicity: documents that the class models find toxic go (labels of the table train them).
2. near copies: of every group of documents linked by SimHash candidates that word shingles verify
   (five words, similarity 0.8 or more) the document with the least id stays.
3. personal data: spans are replaced by their kind, everything else stays as it is.
4. mixing: rows are put in the order of the Pfair schedule of their sources.
5. segmentation: sampled SentencePiece segmentations of every document.

A stage takes any table with the columns of documents: null columns, empty and very long texts, ties,
repeated rows and ids, an empty table, and further columns (which it leaves out).  ``run`` writes what a
stage keeps to the shared folder before the next one reads it, so every stage runs once and a lost
executor costs no earlier stage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from skcover.llm import mixing, pii, segment, shingles, toxicity
from skcover.llm.common import cut, table

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")
#: A document goes if it is at least this likely to be toxic.
TOXIC = 0.5


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows scored under ``TOXIC``, repeated ones too; null and empty texts score as the share of toxic rows says."""
    model = toxicity.fit(docs, table(spark, sf_dir, "labels"))
    return toxicity.score(docs.select(*COLUMNS), model, list(COLUMNS)).where(F.col("score") < TOXIC).select(*COLUMNS)


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group: that with the least doc_id.  Where this id repeats, one of its rows stays, chosen
    by a hash of the row.  Rows without an id, which no group can name, stay.  Null and empty texts are a group."""
    kept = shingles.near_copies(docs).where("id = component").select(F.col("id").alias("doc_id")).distinct()
    named = docs.select(*COLUMNS).where("doc_id is not null").join(kept, "doc_id", "left_semi")
    first = W.partitionBy("doc_id").orderBy(F.xxhash64(*COLUMNS), *COLUMNS[1:])
    once = named.withColumn("copy", F.row_number().over(first)).where("copy = 1").select(*COLUMNS)
    return once.union(docs.select(*COLUMNS).where("doc_id is null"))


def hide_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The same rows with redacted texts; n_chars follows the text, and stays where the text is null."""
    return pii.redact(docs.select(*COLUMNS)).withColumn("n_chars", F.coalesce(F.char_length("text").cast("long"), "n_chars"))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The same rows, repeated ones too, in mixed order; a null source is a source of its own."""
    return mixing.mixed(docs.select(*COLUMNS))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sampled segmentations of every row: doc_id, sample, ids, n_ids, log_prob, perturbed, log_inclusion.  A null
    or empty text has one empty segmentation; a repeated row repeats its samples."""
    return segment.encode(docs).withColumnRenamed("id", "doc_id")


STAGES = [("toxicity", drop_toxic), ("near_copies", drop_copies), ("personal_data", hide_personal_data), ("mixing", mix), ("segmentation", encode)]

#: Neither fitted models nor sampling are SQL; tests compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = cut(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
