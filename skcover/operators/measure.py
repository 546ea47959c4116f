"""Accuracy and cost measures over result frames, and reports over experiments."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.cost import FACTORS, bound_curve
from ..functions.geometry import distance


def ratios(approx: DataFrame, exact: DataFrame) -> DataFrame:
    """(query_id, method, ratio) of feasible queries; two sets of cost 0 have ratio 1."""
    e = exact.where("feasible").select("query_id", F.col("cost").alias("least"))
    ratio = F.when(F.col("least") > 0, F.col("cost") / F.col("least")).otherwise(F.lit(1.0))
    return approx.where("feasible").join(e, "query_id").select("query_id", "method", ratio.alias("ratio"))


def ratio_summary(r: DataFrame) -> DataFrame:
    """Mean, largest and median ratio, and number of queries, for each method."""
    return r.groupBy("method").agg(F.round(F.avg("ratio"), 6).alias("mean_ratio"), F.round(F.max("ratio"), 6).alias("max_ratio"), F.round(F.expr("percentile(ratio, 0.5)"), 6).alias("median_ratio"), F.count("*").alias("n_queries"))


def share_exact(r: DataFrame) -> DataFrame:
    """How many queries of each method have ratio 1."""
    return r.groupBy("method").agg(F.count_if(F.col("ratio") <= 1 + 1e-9).alias("n_exact"), F.count("*").alias("n_queries"))


def bound_check(r: DataFrame, kind: str) -> DataFrame:
    """Does every ratio keep the method's proven factor?"""
    factor = F.coalesce(*(F.when(F.col("method") == m, F.lit(v)) for (m, k), v in FACTORS.items() if k == kind))
    return r.groupBy("method").agg(F.max("ratio").alias("top")).select("method", F.round(factor, 6).alias("factor"), (F.col("top") <= factor + 1e-9).alias("holds"))


def curve(sets: DataFrame, kind: str) -> DataFrame:
    """(query_id, owner, z, worst_ratio): the analytic worst ratio at every owner's set (query_id, object_id, qx, qy, items),
    where z is the set's reach from the owner over the owner's distance from the query (0 for an owner at the query)."""
    df = sets.withColumn("own", F.filter("items", lambda m: m.id == F.col("object_id"))[0])
    reach = F.array_max(F.transform("items", lambda m: distance(m.x, m.y, "own.x", "own.y")))
    dq = distance("own.x", "own.y", "qx", "qy")
    df = df.select("query_id", F.col("object_id").alias("owner"), F.when(dq > 0, reach / dq).otherwise(0.0).alias("z"))
    return df.select("query_id", "owner", F.round("z", 6).alias("z"), F.round(bound_curve(F.col("z"), kind), 6).alias("worst_ratio"))


def dataset_stats(objects: DataFrame) -> DataFrame:
    """Objects, different words, word occurrences and mean words an object, in one row."""
    per = objects.agg(F.count("*").alias("n_objects"), F.sum(F.coalesce(F.size("kw"), F.lit(0))).cast("long").alias("n_words"))
    words = objects.select(F.explode("kw").alias("w")).groupBy("w").count().agg(F.count("*").alias("n_distinct"))
    return per.join(words).select("n_objects", "n_distinct", "n_words", F.round(F.col("n_words") / F.col("n_objects"), 6).alias("mean_words"))  # one row each


def run_time(make, repeats: int = 1) -> float:
    """Mean seconds of evaluating the frame that ``make()`` returns, written nowhere."""
    began = time.perf_counter()
    for _ in range(repeats):
        make().write.format("noop").mode("overwrite").save()
    return (time.perf_counter() - began) / repeats
