"""The registered queries of the training-data operators: thin, one digest row per input row."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import katz, mixing, oracle, pii, quality, segment, simhash, toxicity, urlfilter, vectors, wrappers
from .common import id_crc, table

QUERIES = {}
ORACLES = oracle.ORACLES


def query(f):
    QUERIES[f.__name__] = f
    return f


@query
def op1_katz_backoff(spark: SparkSession, sf_dir: str) -> DataFrame:
    # pairs: with order 3 the exchanges need over four times the input on disk (README)
    out = id_crc() % 10 == 0
    model = katz.fit(table(spark, sf_dir, "documents").select("doc_id", "text"), train=~out, order=2)
    found = model.scores().withColumnRenamed("id", "doc_id")
    return found.select("doc_id", out.alias("held_out"), "n_tokens", "n_known", F.lit(model.bottom.tokens).cast("long").alias("train_tokens"), "base_score", "score")


@query
def op2_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = quality.apply_rules(table(spark, sf_dir, "documents").select("doc_id", "text"))
    counts = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
    return found.select("doc_id", *(f"quality.{c}" for c in counts), "base_failed", "kept")


@query
def op3_crf_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.spans_of(table(spark, sf_dir, "documents").select("doc_id", "text")).withColumnRenamed("id", "doc_id")


@query
def op4_gumbel_segmentation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return segment.encode(table(spark, sf_dir, "documents").select("doc_id", "text")).withColumnRenamed("id", "doc_id")


@query
def op5_wrapper_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages").select("page_id", "url", "html", urlfilter.split_url(F.col("url"))[0].alias("host"))
    return wrappers.extract(pages)


@query
def op6_url_ratio(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urlfilter.judge(table(spark, sf_dir, "pages").select("page_id", "url")).select("page_id", "host", "path", "rule", "verdict")


@query
def op7_pfair_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.interleave(table(spark, sf_dir, "documents").select("doc_id", "source")).select("doc_id", "source", "mix_block", "mix_slot", "mix_row")


@query
def op8_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(table(spark, sf_dir, "documents"))
    return found.select(F.col("id").alias("doc_id"), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), F.col("component").alias("component_id"))


@query
def op9_kneser_ney_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "labels").select("doc_id", "toxic")
    out = id_crc() % 4 == 2
    found = toxicity.score(docs, toxicity.fit(docs, labels, usable=~out), ["doc_id"])
    return found.select("doc_id", out.alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))


@query
def op10_sorted_projections(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = vectors.near_duplicates(table(spark, sf_dir, "embeddings"))
    return found.select(F.col("id").alias("vec_id"), "n_links", F.col("component").alias("component_id"), F.coalesce(F.col("id") == F.col("component"), F.lit(False)).alias("kept"))
