"""Query sets: uniform places, words from a band of the frequency ranks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.portable import u
from ..plans.shared import settle
from .datasets import only_words

BAND = (0.0, 0.4)
#: Letters by which words of one frequency are split for ranking.
HEAD = 3


def postings(objects: DataFrame) -> DataFrame:
    """One row a keyword of an object."""
    return objects.select("object_id", "x", "y", F.explode("kw").alias("keyword"))


def dictionary(objects: DataFrame) -> DataFrame:
    """(keyword, keyword_id, df, pct): rank by falling frequency, then keyword; pct is rank / words."""
    return ranked(postings(objects).groupBy("keyword").agg(F.count("*").alias("df")))


def ranked(counts: DataFrame) -> DataFrame:
    """The dictionary of counted words (keyword, df).

    A word's rank is its place among the words of its frequency and first ``HEAD`` letters, after the words
    of all groups before; only the groups' sizes meet in one task."""
    words = counts.select("keyword", "df", F.substring("keyword", 1, HEAD).alias("head"))
    sizes = words.groupBy("df", "head").agg(F.count("*").alias("size"))
    ahead = F.coalesce(F.sum("size").over(W.orderBy(F.desc("df"), "head").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    groups = sizes.select(F.col("df").alias("group_df"), F.col("head").alias("group_head"), ahead.alias("ahead"), F.sum("size").over(W.partitionBy()).alias("n"))
    own = F.row_number().over(W.partitionBy("df", "head").orderBy("keyword")) - 1
    placed = words.withColumn("own", own).join(groups, (F.col("df") == F.col("group_df")) & F.col("head").eqNullSafe(F.col("group_head")))
    rank = F.col("ahead") + F.col("own")
    return placed.select("keyword", rank.cast("int").alias("keyword_id"), "df", (rank / F.col("n")).alias("pct"))


def box_of() -> list[Column]:
    """The extent of objects as aggregates x0, x1, y0, y1."""
    return [F.min("x").alias("x0"), F.max("x").alias("x1"), F.min("y").alias("y0"), F.max("y").alias("y1")]


def asked_words(*queries: DataFrame) -> list[str]:
    """The different words of query sets, in the driver: for some thousand words."""
    return sorted({w for q in queries for (w,) in q.select(F.explode("qkw")).distinct().collect()})


def asked_only(objects: DataFrame, *queries: DataFrame) -> DataFrame:
    """The objects with a word of the queries, and of their words only these: all that any method looks at."""
    return objects.select("object_id", "x", "y", only_words("kw", asked_words(*queries)).alias("kw")).where(F.size("kw") > 0)


def make_queries(objects: DataFrame, k: int, n: int = 50, band: tuple[float, float] = BAND, seed: int = 1, known: DataFrame | None = None, box=None) -> DataFrame:
    """n queries of k keywords (fewer where the band has fewer words), the same for every engine.

    ``known`` and ``box``: the objects' dictionary and extent, where they are at hand."""
    spark = objects.sparkSession
    box = box or objects.agg(*box_of()).first()
    words = (dictionary(objects) if known is None else known).where((F.col("pct") >= band[0]) & (F.col("pct") < band[1])).select("keyword")
    ids = spark.range(n).select(F.col("id").alias("query_id"))
    at = lambda low, high, axis: F.lit(low) + (F.lit(high) - F.lit(low)) * u(axis, seed, F.col("query_id"))
    # the band stays a table: every query ranks its words by hash, and k a query leave a task
    asked = words.select("keyword", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(max(n, 1) - 1).cast("long"))).alias("query_id"))
    mark = F.md5(F.concat_ws(":", F.lit("qk"), F.lit(str(seed)), F.col("query_id").cast("string"), "keyword").cast("binary"))
    first = asked.withColumn("place", F.row_number().over(W.partitionBy("query_id").orderBy(mark, "keyword"))).where(F.col("place") <= k)
    drawn = first.groupBy("query_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("place", "keyword"))), lambda s: s.keyword).alias("qkw"))
    none = F.array().cast("array<string>")
    if box["x0"] is None:
        return ids.limit(0).select("query_id", F.lit(0.0).alias("qx"), F.lit(0.0).alias("qy"), none.alias("qkw"))
    placed = ids.select("query_id", at(box["x0"], box["x1"], "qx").alias("qx"), at(box["y0"], box["y1"], "qy").alias("qy"))
    return settle(placed.join(drawn, "query_id", "left").withColumn("qkw", F.coalesce("qkw", none)))


def queries_of_texts(objects: DataFrame, texts: DataFrame, id_col: str, text_col: str, k: int = 3, seed: int = 1) -> DataFrame:
    """Free-text queries: the first k different dictionary words of each text, at a hashed place."""
    known = dictionary(objects).select("keyword")
    box = objects.agg(F.min("x").alias("x0"), F.max("x").alias("x1"), F.min("y").alias("y0"), F.max("y").alias("y1")).first()
    words = texts.select(F.col(id_col).cast("long").alias("query_id"), F.posexplode(F.split(F.lower(text_col), "[^a-z]+")).alias("pos", "keyword"))
    words = words.join(known, "keyword").groupBy("query_id", "keyword").agg(F.min("pos").alias("pos"))
    first = F.transform(F.slice(F.array_sort(F.collect_list(F.struct("pos", "keyword"))), 1, k), lambda s: s.keyword)
    at = lambda low, high, axis: F.lit(low) + (F.lit(high) - F.lit(low)) * u(axis, seed, F.col("query_id"))
    return words.groupBy("query_id").agg(first.alias("qkw")).select("query_id", at(box["x0"], box["x1"], "qx").alias("qx"), at(box["y0"], box["y1"], "qy").alias("qy"), "qkw")
