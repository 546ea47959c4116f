"""Baselines: nearest union, pivot keyword search, exhaustive cover search, brute force."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.cost import combine, weights
from ..functions.geometry import distance, loose
from ..model import plain, validate_objects, validate_queries
from ..plans.shared import everywhere, hold
from .approx import able, neighborhood_sets
from .kernel import heap_search, per_group
from .nearest import bits_of, bounds, candidates, has_bit, one_a_place, prepare, seed_rows, terms
from .results import costed, finish, pick_best


def nearest_union(objects: DataFrame, queries: DataFrame, kind: str = "maxsum", alpha: float | None = None, prepared: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
    """The nearest holder of each keyword: at most 3 (diameter 2) times the least cost."""
    limits = prepared[0] if prepared else bounds(validate_objects(objects), validate_queries(queries), kind, alpha)
    return finish(pick_best(costed(seed_rows(limits), kind, alpha)), limits, "nearest_union", kind, alpha)


def pivot_search(
    objects: DataFrame, queries: DataFrame, kind: str = "maxsum", alpha: float | None = None, pivot: str = "one", prepared: tuple[DataFrame, DataFrame] | None = None
) -> DataFrame:
    """Around every holder of the pivot keyword, its nearest holders of all other keywords.

    The pivot is a keyword of the nearest set's farthest member that no closer object has ("one": the first
    of them, "all": each).  Neighbours may lie anywhere: a holder whose set can undercut the nearest set has all of
    them within the pair bound of itself, and whatever lies within that bound is read."""
    objects = validate_objects(objects)
    limits = prepared[0] if prepared else hold(bounds(objects, validate_queries(queries), kind, alpha))
    a, b = weights(kind, alpha)
    if kind == "maxsum" and a == b:
        # a holder's distance and its pair bound add up to the best cost
        reach, cands = None, prepared[1] if prepared else None
    elif kind == "diameter":
        reach, cands = 2 * F.col("best"), None
    else:
        reach, cands = (2 * F.col("best") / a + F.col("r_min") if a > 0 else None), None
    if cands is None:
        cands = hold(candidates(objects, limits, kind, alpha, reach))
    chosen = F.slice(F.array_sort("far_bits"), 1, 1) if pivot == "one" else F.col("far_bits")
    pivots = everywhere(limits.where("feasible and k > 0").select("query_id", chosen.alias("pivots")))
    marked = one_a_place(cands).join(pivots, "query_id")
    holder = F.exists("pivots", lambda b: has_bit(F.col("mask"), b)) & (a * F.col("dq") <= loose(F.col("best")))
    holders, near = able(marked.withColumn("holder", holder).drop("pivots"), F.col("holder"), kind, alpha, within_disk=False)
    sets = neighborhood_sets(holders, near, kind, alpha, within_disk=False).drop("object_id").union(seed_rows(limits))
    return finish(pick_best(costed(sets, kind, alpha)), limits, "pivot_search", kind, alpha)


def _steps(objects: DataFrame, queries: DataFrame) -> DataFrame:
    """Order of the keywords of each query, rarest first: (query_id, bit, step).  Only query keywords are counted."""
    t = terms(queries)
    df = objects.select(F.explode("kw").alias("keyword")).join(everywhere(t.select("keyword").distinct()), "keyword", "left_semi").groupBy("keyword").count()
    rank = F.row_number().over(W.partitionBy("query_id").orderBy("count", "bit"))
    return t.join(df, "keyword").select("query_id", "bit", (rank - 1).alias("step"))


def cover_enumeration(
    objects: DataFrame, queries: DataFrame, kind: str = "maxsum", alpha: float | None = None, mode: str = "frames", prune: bool = True, max_partial_covers: int | None = None, prepared=None, method: str = "cover_enumeration"
) -> DataFrame:
    """All covers, one object a keyword, grown by one join a keyword (rarest first) or best-first in a heap.

    Partial covers dearer than the best known set go.  Above ``max_partial_covers`` rows (in a heap: of one query)
    the search stops and the nearest set is returned with status "limit"."""
    objects, queries = validate_objects(objects), validate_queries(queries)
    limits, cands = prepared or prepare(objects, queries, kind, alpha)
    if mode == "heap":
        rows = per_group(one_a_place(cands), ["query_id"], lambda pdf: heap_search(pdf, kind, alpha, max_partial_covers))
        row = ["query_id", "cost", "members", "query_dist", "pair_dist", "query_owner", "pair_a", "pair_b"]
        if max_partial_covers is None:
            return finish(rows.select(*row, "status"), limits, method, kind, alpha)
        rows = hold(rows)
        best = pick_best(rows.where("members is not null").select(*row).unionByName(pick_best(costed(seed_rows(limits), kind, alpha)).select(*row)))
        return finish(best.join(rows.select("query_id", "status"), "query_id", "left"), limits, method, kind, alpha)
    keywords = queries.select(F.max(F.size("qkw"))).first()[0] or 0
    steps = everywhere(_steps(plain(objects), queries))
    state = limits.where("feasible and k > 0").select("query_id", "qx", "qy", "best", F.lit(0).cast("long").alias("mask"), F.array().cast("array<struct<id:bigint,x:double,y:double>>").alias("items"), F.lit(0.0).alias("dq"), F.lit(0.0).alias("dp"))
    state = everywhere(state)
    holders = cands.select("query_id", F.col("object_id").alias("id"), "x", "y", F.col("dq").alias("pdq"), F.col("mask").alias("pmask"), F.explode(bits_of()).alias("bit"))
    stopped = False
    for step in range(keywords):
        now = steps.where(F.col("step") == step).select("query_id", "bit")
        open_ = state.join(now, "query_id", "left")
        done = open_.where(F.col("bit").isNull() | has_bit("mask", F.coalesce("bit", F.lit(0)))).drop("bit")
        grown = open_.where(F.col("bit").isNotNull() & ~has_bit("mask", F.coalesce("bit", F.lit(0)))).join(holders, ["query_id", "bit"])
        far = F.aggregate("items", F.col("dp"), lambda m, i: F.greatest(m, distance(i.x, i.y, "x", "y")))
        grown = grown.select(
            "query_id", "qx", "qy", "best", F.col("mask").bitwiseOR(F.col("pmask")).alias("mask"), F.concat("items", F.array(F.struct("id", "x", "y"))).alias("items"),
            F.greatest("dq", "pdq").alias("dq"), far.alias("dp"),
        )
        if prune:
            grown = grown.where(combine(F.col("dq"), F.col("dp"), kind, alpha) <= loose(F.col("best")))
        state = done.select(*grown.columns).union(grown)
        if max_partial_covers is not None:
            state = hold(state)
            if state.limit(max_partial_covers + 1).count() > max_partial_covers:
                stopped = True
                break
    sets = seed_rows(limits) if stopped else state.select("query_id", "qx", "qy", "items").union(seed_rows(limits))
    best = pick_best(costed(sets, kind, alpha)).withColumn("status", F.lit("limit" if stopped else "ok"))
    return finish(best, limits, method, kind, alpha)


def brute_force(objects: DataFrame, queries: DataFrame, kind: str = "maxsum", alpha: float | None = None) -> DataFrame:
    """Every choice of one holder a keyword within the disk of the nearest set; for tests, up to four keywords."""
    if (queries.select(F.max(F.size("qkw"))).first()[0] or 0) > 4:
        raise ValueError("brute force takes up to four keywords")
    return cover_enumeration(objects, queries, kind, alpha, prune=False, method="brute_force")
