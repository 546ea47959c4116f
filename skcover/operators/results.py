"""Choice of the best set a query, and the result rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.cost import set_cost
from ..model import RESULT

_REST = ["query_dist", "pair_dist", "query_owner", "pair_a", "pair_b"]


def pick_best(costed: DataFrame) -> DataFrame:
    """The cheapest set a query; equal costs: fewer members, then the smaller id list."""
    row = F.struct("cost", F.size("members").alias("n"), "members", *_REST)
    return costed.groupBy("query_id").agg(F.min(row).alias("r")).select("query_id", "r.*").drop("n")


def costed(sets: DataFrame, kind: str, alpha: float | None) -> DataFrame:
    """Sets (query_id, qx, qy, items) with cost, parts and owners."""
    return set_cost(sets, kind, alpha).drop("qx", "qy")


def finish(best: DataFrame, limits: DataFrame, method: str, kind: str, alpha: float | None) -> DataFrame:
    """Result rows for all queries: no keywords cost nothing, a keyword that nobody holds is infeasible."""
    df = limits.select("query_id", "k", "feasible").join(best, "query_id", "left")
    none = F.col("k") == 0
    status = F.when(~F.col("feasible"), "infeasible").otherwise(F.coalesce(F.col("status"), F.lit("ok")) if "status" in best.columns else F.lit("ok"))
    zero = lambda c: F.when(none, F.lit(0.0)).otherwise(F.col(c))
    members = F.when(none, F.array().cast("array<bigint>")).otherwise(F.col("members"))
    df = df.select(
        "query_id", F.lit(method).alias("method"), F.lit(kind).alias("cost_kind"), F.lit(alpha).cast("double").alias("alpha"), "feasible",
        zero("cost").alias("cost"), zero("query_dist").alias("query_dist"), zero("pair_dist").alias("pair_dist"), "query_owner", "pair_a", "pair_b",
        members.alias("members"), F.size(members).alias("n"), status.alias("status"),
    )
    df = df.withColumn("n_members", F.when(F.col("members").isNotNull(), F.col("n")).cast("int"))
    return df.select(*(F.col(c).cast(t) for c, t in RESULT.items()))
