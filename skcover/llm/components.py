"""Connected components of a link table, by alternating star contraction.

Each round turns the links into stars twice.  The large-star step moves every larger neighbour of
a node to the node's smallest neighbour, the small-star step does so for the smaller ones; links
never connect different components and the tables shrink to one star a component.  All state is
in tables of the shared folder; the driver sees one row of counts a round.  Up to ``ONE_TASK`` links,
counted first, are solved in a task of their own, which spares small tables the rounds.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, drop

#: Links (16 bytes each) that one task may hold.
ONE_TASK = 400_000


def _solve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(u, v) of one task to (id, root): least labels spread along the links and are shortened by jumps."""
    none = np.empty(0, np.int64)
    held = [(none, none), *((b.column("u").to_numpy(), b.column("v").to_numpy()) for b in batches)]
    u, v = (np.concatenate(side) for side in zip(*held, strict=True))
    ids, place = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = place[: len(u)], place[len(u) :]
    root = np.arange(len(ids))
    while True:
        x, y = root[a], root[b]
        if (x == y).all():
            break
        least = np.minimum(x, y)
        np.minimum.at(root, x, least)
        np.minimum.at(root, y, least)
        while (root[root] != root).any():
            root = root[root]
    moved = root != np.arange(len(ids))
    yield pa.record_batch([pa.array(ids[moved]), pa.array(ids[root[moved]])], names=["id", "root"])


def _stars(links: DataFrame, pairs: DataFrame, label: str) -> DataFrame:
    """``pairs`` (u, v) re-aimed: v goes to the smallest of u and its neighbours."""
    least = cut(pairs.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m")), f"{label}-least")
    moved = pairs.join(least, "u")
    return least, moved


def components(links: DataFrame, rounds: int = 60, one_task: int = ONE_TASK) -> DataFrame:
    """``links`` (a, b long) to one row (id, root) for each linked id: root is its component's least id.

    Null ends, loops and repeated links are ignored; an empty table gives an empty one.  Ids without
    a link are not returned: they are their own root.
    """
    spark = links.sparkSession
    now = cut(
        links.where("a is not null and b is not null and a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(),
        "links",
    )
    if now.count() <= one_task:
        return cut(now.repartition(1).mapInArrow(_solve, "id long, root long"), "small")
    seen = None
    for _ in range(rounds):
        state = tuple(now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        if state == seen or not state[0]:
            break
        seen = state
        both = now.union(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least, moved = _stars(now, both, "large")
        large = cut(moved.where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct(), "large")
        drop(spark, least)
        drop(spark, now)
        least, moved = _stars(large, large, "small")
        small = moved.select(F.col("v").alias("u"), F.col("m").alias("v")).union(least.select("u", F.col("m").alias("v"))).where("u <> v").distinct()
        now = cut(small, "small")
        drop(spark, least)
        drop(spark, large)
    else:
        raise RuntimeError("star contraction did not settle")
    return now.select(F.col("u").alias("id"), F.col("v").alias("root"))
