"""Relevant objects, nearest holders of keywords, the nearest set and its bounds, candidates in disks.

The methods never shuffle all relevant objects.  A first pass finds the nearest holder of every query
keyword (a partial minimum in every task, k rows a query leave it); the cost of those holders
bounds the disk that can matter, and a second pass reads only objects in the disks' cells.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.cost import combine, pair_parts, query_parts, radius_bound
from ..functions.geometry import cell, cells_of_disk, distance, loose, within
from ..model import Layout, plain, validate_objects, validate_queries
from ..plans.shared import everywhere, hold


def terms(queries: DataFrame) -> DataFrame:
    """One row a query keyword: (query_id, qx, qy, bit, keyword)."""
    return queries.select("query_id", "qx", "qy", F.posexplode("qkw").alias("bit", "keyword"))


def bit(i: Column | str) -> Column:
    """2 to the i as a long, for i up to 62."""
    return F.shiftleft(F.lit(1).cast("long"), i) if isinstance(i, int) else F.call_function("shiftleft", F.lit(1).cast("long"), (F.col(i) if isinstance(i, str) else i).cast("int"))


def mask_of(kw: str = "kw", qkw: str = "qkw") -> Column:
    """Bit i is set where the object has the query's i-th keyword."""
    bits = F.transform(qkw, lambda t, i: F.when(F.array_contains(kw, t), bit(i)).otherwise(F.lit(0).cast("long")))
    return F.aggregate(bits, F.lit(0).cast("long"), lambda a, b: a.bitwiseOR(b))


def full_mask(k: Column | str = "k") -> Column:
    return bit(k) - 1


def has_bit(mask: Column | str, i: Column | str) -> Column:
    return (F.col(mask) if isinstance(mask, str) else mask).bitwiseAND(bit(i)) != 0


def bits_of(mask: str = "mask", k: str = "k") -> Column:
    """The set bits as an array."""
    return F.filter(F.sequence(F.lit(0), F.col(k) - 1), lambda b: has_bit(F.col(mask), b))


def relevant(objects: DataFrame | Layout, queries: DataFrame) -> DataFrame:
    """All objects with a keyword of the query: (query_id, object_id, x, y, dq, mask).  Their number grows with the
    data; the methods use ``candidates``."""
    objects, queries = plain(validate_objects(objects)), validate_queries(queries)
    hits = objects.select("object_id", "x", "y", F.explode("kw").alias("keyword")).join(everywhere(terms(queries)), "keyword")
    found = hits.groupBy("query_id", "object_id", "x", "y").agg(F.bit_or(bit("bit")).alias("mask"), F.first("qx").alias("qx"), F.first("qy").alias("qy"))
    return found.select("query_id", "object_id", "x", "y", distance("x", "y", "qx", "qy").alias("dq"), "mask")


def keyword_nn(objects: DataFrame | Layout, queries: DataFrame) -> DataFrame:
    """Nearest holder of each query keyword: (query_id, bit, d, object_id, x, y); ties go to the smaller id."""
    if isinstance(objects, Layout):
        return objects.nearest(queries)
    hits = objects.select("object_id", "x", "y", F.explode("kw").alias("keyword")).join(everywhere(terms(queries)), "keyword")
    near = hits.groupBy("query_id", "bit").agg(F.min(F.struct(distance("x", "y", "qx", "qy").alias("d"), "object_id", "x", "y")).alias("n"))
    return near.select("query_id", "bit", "n.*")


def bounds(objects: DataFrame | Layout, queries: DataFrame, kind: str, alpha: float | None = None) -> DataFrame:
    """A row a query: qx, qy, qkw, k, feasible, items (the nearest set), best (its cost), r_min, far_bits.

    ``far_bits`` are the keywords for which the farthest member of the nearest set is the nearest holder."""
    nn = keyword_nn(objects, queries)
    one = nn.groupBy("query_id").agg(
        F.count("*").alias("found"), F.max("d").alias("r_min"), F.collect_set(F.struct(F.col("object_id").alias("id"), "x", "y")).alias("items"),
        F.collect_list(F.struct("d", "object_id", "bit")).alias("nearest"),
    )
    df = queries.withColumn("k", F.size("qkw")).join(one, "query_id", "left")
    df = df.withColumn("feasible", F.coalesce(F.col("found"), F.lit(0)) == F.col("k"))
    far = F.array_max(F.transform("nearest", lambda n: F.struct(n.d, n.object_id)))
    df = df.withColumn("far", far).withColumn("far_bits", F.transform(F.filter("nearest", lambda n: n.object_id == F.col("far.object_id")), lambda n: n.bit))
    best = combine(query_parts("items").d, pair_parts("items").d, kind, alpha)
    return df.select("query_id", "qx", "qy", "qkw", "k", "feasible", "items", F.when(F.col("feasible") & (F.col("k") > 0), best).alias("best"), "r_min", "far_bits")


def in_disks(objects: DataFrame, disks: DataFrame, strategy: str = "cells") -> DataFrame:
    """Objects × disks (columns qx, qy, radius) that contain them.

    "cells": disks are classed by size, a class a factor of four wide, and each class has a grid as wide as its
    widest disk; objects meet the disks of their cell in every class, then the exact distance decides.  So a few
    wide disks do not make all cells wide.  "nl": nested loop, for tiny inputs and as a check."""
    fits = within("x", "y", "qx", "qy", F.col("radius"))
    if strategy == "nl":
        return objects.join(everywhere(disks), fits)
    grade = F.ceil(F.log2(F.greatest("radius", F.lit(1e-9))) / 2).cast("int")
    classed = disks.withColumn("grade", grade)
    # one row a class: a factor of four apart, there are at most some hundred doubles can tell
    grades = sorted(r[0] for r in classed.select("grade").distinct().collect() if r[0] is not None)
    if not grades:
        return objects.join(disks.limit(0), fits)
    width = F.pow(F.lit(4.0), F.col("grade"))
    marked = classed.withColumn("cell", F.explode(cells_of_disk("qx", "qy", F.col("radius"), width)))
    places = F.array(*(F.struct(F.lit(i).alias("grade"), cell("x", "y", 4.0**i).alias("cell")) for i in grades))
    spread = objects.withColumn("place", F.explode(places)).select("*", "place.*").drop("place")
    return spread.join(everywhere(marked), ["grade", "cell"]).where(fits).drop("grade", "cell")


def candidates(objects: DataFrame | Layout, limits: DataFrame, kind: str, alpha: float | None = None, reach: Column | None = None) -> DataFrame:
    """Relevant objects within the radius that ``best`` allows (or ``reach``): (query_id, object_id, x, y, dq, mask, k,
    best, r_min, qx, qy).  Without a bound (alpha 0) all relevant ones."""
    wanted = limits.where("feasible and k > 0")
    radius = reach if reach is not None else radius_bound(F.col("best"), kind, alpha)
    kept = ["query_id", "object_id", "x", "y", distance("x", "y", "qx", "qy").alias("dq"), mask_of().alias("mask"), "k", "best", "r_min", "qx", "qy"]
    if alpha == 0 and kind == "maxsum":
        rel = relevant(objects, wanted.select("query_id", "qx", "qy", "qkw"))
        return rel.join(everywhere(wanted.select("query_id", "k", "best", "r_min", "qx", "qy")), "query_id").select("query_id", "object_id", "x", "y", "dq", "mask", "k", "best", "r_min", "qx", "qy")
    disks = wanted.select("query_id", "qx", "qy", "qkw", "k", "best", "r_min", loose(radius).alias("radius"))
    if isinstance(objects, Layout):
        objects = objects.around(disks)
    return in_disks(objects, disks).where(F.arrays_overlap("kw", "qkw")).select(*kept)


def prepare(objects: DataFrame | Layout, queries: DataFrame, kind: str, alpha: float | None = None) -> tuple[DataFrame, DataFrame]:
    """(bounds, candidates), both held: what every method starts from."""
    objects, queries = validate_objects(objects), validate_queries(queries)
    limits = hold(bounds(objects, queries, kind, alpha))
    return limits, hold(candidates(objects, limits, kind, alpha))


def one_a_place(cands: DataFrame) -> DataFrame:
    """Of a query's candidates with one place and one mask the one with the smallest id: no method needs another, for
    sets with it cost the same and have the smaller id list."""
    rest = [c for c in cands.columns if c not in ("query_id", "x", "y", "mask", "object_id")]
    return cands.groupBy("query_id", "x", "y", "mask").agg(F.min("object_id").alias("object_id"), *(F.first(c).alias(c) for c in rest)).select(*cands.columns)


def ring(cands: DataFrame) -> DataFrame:
    """Candidates that can be the farthest member of the best set: not nearer than the nearest set's reach."""
    return cands.where(loose(F.col("dq")) >= F.col("r_min"))


def is_cover(members: DataFrame) -> DataFrame:
    """(query_id, covered): do the member rows (query_id, mask, k) hold all keywords?"""
    return members.groupBy("query_id").agg((F.bit_or("mask") == full_mask(F.first("k"))).alias("covered"))


def seed_rows(limits: DataFrame) -> DataFrame:
    """The nearest sets as method rows (query_id, qx, qy, items)."""
    return limits.where("feasible and k > 0").select("query_id", "qx", "qy", "items")
