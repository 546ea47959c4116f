"""Schemas, and the checks that a table has them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

OBJECTS = {"object_id": "bigint", "x": "double", "y": "double", "kw": "array<string>"}
QUERIES = {"query_id": "bigint", "qx": "double", "qy": "double", "qkw": "array<string>"}
RESULT = {
    "query_id": "bigint", "method": "string", "cost_kind": "string", "alpha": "double", "feasible": "boolean", "cost": "double",
    "query_dist": "double", "pair_dist": "double", "query_owner": "bigint", "pair_a": "bigint", "pair_b": "bigint",
    "members": "array<bigint>", "n_members": "int", "status": "string",
}

#: Keywords of one query: they are bits of a long.
MOST_KEYWORDS = 63
#: Relative slack of every pruning inequality; results are rounded, bounds never are.
SLACK = 1e-9


class Layout:
    """Objects that are stored for search: what a method asks of them in place of a scan of all."""

    def nearest(self, queries: DataFrame) -> DataFrame:
        """The nearest holder of each query keyword, as ``nearest.keyword_nn`` says it."""
        raise NotImplementedError

    def around(self, disks: DataFrame) -> DataFrame:
        """At least the objects that lie in a disk (qx, qy, radius)."""
        raise NotImplementedError

    def every(self) -> DataFrame:
        """All objects."""
        raise NotImplementedError


def plain(objects: DataFrame | Layout) -> DataFrame:
    """The objects as a table."""
    return objects.every() if isinstance(objects, Layout) else objects


def _checked(df: DataFrame, wanted: dict[str, str], what: str) -> DataFrame:
    have = dict(df.dtypes)
    wrong = [f"{c} {t}" + (f" (is {have[c]})" if c in have else "") for c, t in wanted.items() if have.get(c) != t]
    if wrong:
        raise TypeError(f"{what} need columns " + ", ".join(wrong))
    return df.select(*wanted)


def validate_objects(df: DataFrame | Layout) -> DataFrame | Layout:
    """The four columns of an object table; a missing or differently typed one raises TypeError.  A layout is checked
    when it is written.

    Objects without a location are dropped (``count_unlocated`` counts them); null keywords are no keywords."""
    if isinstance(df, Layout):
        return df
    df = _checked(df, OBJECTS, "objects")
    return df.where("object_id is not null and x is not null and y is not null and not isnan(x) and not isnan(y)")


def count_unlocated(df: DataFrame) -> int:
    return df.where("x is null or y is null or isnan(x) or isnan(y)").count()


def validate_queries(df: DataFrame) -> DataFrame:
    """The four columns of a query table with each keyword once; over 63 keywords raise when the rows are read."""
    df = _checked(df, QUERIES, "queries")
    words = F.array_distinct(F.filter(F.coalesce("qkw", F.array().cast("array<string>")), lambda t: t.isNotNull()))
    many = F.raise_error(F.lit(f"a query has over {MOST_KEYWORDS} keywords")).cast("array<string>")
    return df.withColumn("qkw", F.when(F.size(words) <= MOST_KEYWORDS, words).otherwise(many))
