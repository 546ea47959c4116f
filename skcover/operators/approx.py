"""Owner-neighbourhood approximation: every ring object with the nearest holders around it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.cost import pair_bound
from ..functions.geometry import distance, loose
from ..plans.shared import hold
from .kernel import promising
from .nearest import bits_of, full_mask, has_bit, one_a_place, prepare, ring, seed_rows
from .results import costed, finish, pick_best


def _holders(cands: DataFrame) -> DataFrame:
    return cands.select("query_id", F.col("object_id").alias("id"), F.col("x").alias("px"), F.col("y").alias("py"), F.col("dq").alias("pdq"), F.explode(bits_of()).alias("bit"))


def nearest_holders(owners: DataFrame, cands: DataFrame, kind: str, alpha: float | None, within_disk: bool = True, prune: bool = True) -> DataFrame:
    """For each owner and keyword it lacks: its nearest holder (query_id, object_id, bit, n struct<d,id,x,y>).

    ``within_disk``: holders are not farther from the query than the owner.  ``prune``: pairs farther
    apart than the best known cost allows are not formed; an owner that then lacks a keyword cannot win."""
    lacking = F.filter(F.sequence(F.lit(0), F.col("k") - 1), lambda b: ~has_bit(F.col("mask"), b))
    wanted = owners.select("query_id", "object_id", "x", "y", "dq", "best", F.explode(lacking).alias("bit"))
    pairs = wanted.join(_holders(cands), ["query_id", "bit"])
    d = distance("x", "y", "px", "py")
    if within_disk:
        pairs = pairs.where("pdq <= dq")
    bound = pair_bound(F.col("best"), F.col("dq"), kind, alpha)
    if prune:
        pairs = pairs.where(bound.isNull() | (d <= loose(bound)))
    return pairs.groupBy("query_id", "object_id", "bit").agg(F.min(F.struct(d.alias("d"), "id", F.col("px").alias("x"), F.col("py").alias("y"))).alias("n"))


def neighborhood_sets(owners: DataFrame, cands: DataFrame, kind: str, alpha: float | None = None, within_disk: bool = True, prune: bool = True) -> DataFrame:
    """Each owner's set: itself and the nearest holder of every keyword it lacks (query_id, object_id, qx, qy, items)."""
    near = nearest_holders(owners, cands, kind, alpha, within_disk, prune)
    around = near.groupBy("query_id", "object_id").agg(F.count("*").alias("found"), F.collect_set(F.struct("n.id", "n.x", "n.y")).alias("around"))
    lacking = F.col("k") - F.bit_count("mask")
    own = F.array(F.struct(F.col("object_id").alias("id"), "x", "y"))
    df = owners.join(around, ["query_id", "object_id"], "left").where(F.coalesce("found", F.lit(0)) == lacking)
    return df.select("query_id", "object_id", "qx", "qy", F.when(F.col("mask") == full_mask(), own).otherwise(F.array_union(own, "around")).alias("items"))


def able(cands: DataFrame, owner, kind: str, alpha: float | None, within_disk: bool = True) -> tuple[DataFrame, DataFrame]:
    """(owners, candidates): of the candidates that ``owner`` lets through, those whose set can be the cheapest."""
    cands = hold(cands)
    kept = hold(promising(cands.withColumn("owner", owner), kind, alpha, within_disk))
    return cands.join(kept, ["query_id", "object_id"], "left_semi"), cands


def owner_approx(objects: DataFrame, queries: DataFrame, kind: str = "maxsum", alpha: float | None = None, prepared: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
    """Result rows of the approximation: cost at most 1.375 times the least (diameter: the root of 3; weight alpha:
    2 - alpha).

    The order of owners only prunes a sequential run; here all owners of the ring that can win compete in one minimum."""
    limits, cands = prepared or prepare(objects, queries, kind, alpha)
    owners, cands = able(one_a_place(cands), loose(F.col("dq")) >= F.col("r_min"), kind, alpha)
    sets = neighborhood_sets(owners, cands, kind, alpha).drop("object_id").union(seed_rows(limits))
    return finish(pick_best(costed(sets, kind, alpha)), limits, "owner_approx", kind, alpha)
