"""Choice of the exact search's physical strategy from the sizes of its groups."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Candidates of one query up to which one task searches it: its memory grows with them, its time up to the square.
MOST_GROUP_ROWS = 100_000


def choose_strategy(cands: DataFrame, most: int = MOST_GROUP_ROWS) -> str:
    """"per_query" while every query's candidates suit one task, else "per_owner"."""
    largest = cands.groupBy("query_id").count().agg(F.max("count")).first()[0] or 0
    return "per_query" if largest <= most else "per_owner"
