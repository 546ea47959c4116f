"""Costs of object sets: sum of query and pair distance, its weighted form, and the diameter."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .geometry import distance

KINDS = ("maxsum", "diameter")


def weights(kind: str, alpha: float | None) -> tuple[float, float]:
    """Factors of the query distance and the pair distance in the sum (1, 1 without alpha)."""
    if kind not in KINDS:
        raise ValueError(f"cost kind must be one of {KINDS}")
    if alpha is None:
        return 1.0, 1.0
    if kind == "diameter":
        raise ValueError("the diameter has no alpha")
    if not 0 <= alpha <= 1:
        raise ValueError("alpha must lie in [0, 1]")
    return float(alpha), 1.0 - float(alpha)


def combine(query_dist: Column, pair_dist: Column, kind: str, alpha: float | None = None) -> Column:
    a, b = weights(kind, alpha)
    if kind == "diameter":
        return F.greatest(query_dist, pair_dist)
    return query_dist + pair_dist if alpha is None else a * query_dist + b * pair_dist


def radius_bound(best: Column, kind: str, alpha: float | None = None) -> Column:
    """No member of a set as cheap as ``best`` is farther from the query; null: no bound."""
    a, _ = weights(kind, alpha)
    return best / a if a > 0 else F.lit(None).cast("double")


def pair_bound(best: Column, query_dist: Column, kind: str, alpha: float | None = None) -> Column:
    """No two members of a set as cheap as ``best`` with this query distance are farther apart; null: no bound."""
    a, b = weights(kind, alpha)
    if kind == "diameter":
        return best
    return (best - a * query_dist) / b if b > 0 else F.lit(None).cast("double")


def query_parts(items: str, qx: str = "qx", qy: str = "qy") -> Column:
    """Struct (d, id): the member farthest from the query, the smaller id on ties."""
    far = F.array_max(F.transform(items, lambda m: F.struct(distance(m.x, m.y, qx, qy).alias("d"), (-m.id).alias("i"))))
    return F.struct(far.d.alias("d"), (-far.i).alias("id"))


def pair_parts(items: str) -> Column:
    """Struct (d, a, b): the two members farthest apart (one member: itself), smaller ids on ties."""
    pairs = F.flatten(F.transform(items, lambda p: F.transform(F.filter(items, lambda r: r.id >= p.id), lambda r: F.struct(distance(p.x, p.y, r.x, r.y).alias("d"), (-p.id).alias("a"), (-r.id).alias("b")))))
    far = F.array_max(pairs)
    return F.struct(far.d.alias("d"), (-far.a).alias("a"), (-far.b).alias("b"))


def set_cost(sets: DataFrame, kind: str, alpha: float | None = None, items: str = "items") -> DataFrame:
    """Rows with ``items`` array<struct<id,x,y>> and the query point get cost, distances, owners and members."""
    df = sets.withColumn("far", query_parts(items)).withColumn("span", pair_parts(items))
    cost = combine(F.col("far.d"), F.col("span.d"), kind, alpha)
    ids = F.array_sort(F.transform(items, lambda m: m.id))
    return df.select(
        *(c for c in sets.columns if c != items), cost.alias("cost"), F.col("far.d").alias("query_dist"), F.col("span.d").alias("pair_dist"),
        F.col("far.id").alias("query_owner"), F.col("span.a").alias("pair_a"), F.col("span.b").alias("pair_b"), ids.alias("members"),
    )


#: Proven factors; fixed values.
FACTORS = {("owner_approx", "maxsum"): 1.375, ("owner_approx", "diameter"): math.sqrt(3), ("nearest_union", "maxsum"): 3.0, ("nearest_union", "diameter"): 2.0, ("pivot_search", "maxsum"): 2.0, ("pivot_search", "diameter"): 2.0}


def bound_curve(z: Column, kind: str) -> Column:
    """Worst ratio of the owner approximation when its set's reach from the owner is z times the owner's distance."""
    if kind == "maxsum":
        chord = F.when(z <= math.sqrt(2), 2 * F.sqrt(z * z - F.pow(z, 4) / 4)).otherwise(F.lit(2.0))
        return (1 + chord) / (1 + z)
    chord = F.when(z <= math.sqrt(2), F.sqrt(4 * z * z - F.pow(z, 4))).otherwise(F.lit(2.0))
    return F.greatest(chord, F.lit(1.0)) / F.greatest(z, F.lit(1.0))
