"""Owner-driven exact search, under both costs, by several physical strategies with one result."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.cost import pair_bound
from ..functions.geometry import distance, loose
from ..plans.planner import choose_strategy
from ..plans.shared import everywhere, hold, settle
from .approx import owner_approx
from .baselines import cover_enumeration
from .kernel import DEFAULT, Group, answer, every_owner_group, per_group, search
from .nearest import one_a_place, prepare, ring, seed_rows
from .results import costed, finish, pick_best

_SET = ["query_id", "cost", "members", "query_dist", "pair_dist", "query_owner", "pair_a", "pair_b"]


def _kernel_rows(cands: DataFrame, kind: str, alpha: float | None, prune: frozenset, pair_search: str, time_limit: float | None) -> DataFrame:
    """One sequential search a query."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        g = Group.of(pdf, kind, alpha, time_limit)
        return answer(g, pdf, *search(g, float(pdf["best"].iloc[0]), float(pdf["r_min"].iloc[0]), prune, pair_search))

    return per_group(cands, ["query_id"], run)


def _around_owners(cands: DataFrame, kind: str, alpha: float | None) -> DataFrame:
    """Groups (query, owner): the objects that can stand in a better set with this owner.

    All members lie within the pair bound of the owner and not farther from the query than it."""
    own = ring(cands).select("query_id", F.col("object_id").alias("owner"), F.col("x").alias("ox"), F.col("y").alias("oy"), F.col("dq").alias("odq"))
    bound = pair_bound(F.col("best"), F.col("odq"), kind, alpha)
    near = distance("x", "y", "ox", "oy")
    pairs = cands.join(own, "query_id").where((F.col("dq") <= loose(F.col("odq"))) & (bound.isNull() | (near <= loose(bound))))
    return pairs.select(*cands.columns, "owner")


def _owner_rows(groups: DataFrame, kind: str, alpha: float | None, prune: frozenset, pair_search: str, time_limit: float | None) -> DataFrame:
    """One search a (query, owner): nothing is shared between owners, nothing is sequential."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        g = Group.of(pdf, kind, alpha, time_limit)
        owner = (g.ids == int(pdf["owner"].iloc[0])).nonzero()[0]
        return answer(g, pdf, *search(g, float(pdf["best"].iloc[0]), float(pdf["r_min"].iloc[0]), prune, pair_search, owner))

    return per_group(groups, ["query_id", "owner"], run)


def _in_rounds(cands: DataFrame, kind: str, alpha: float | None, prune: frozenset, pair_search: str, time_limit: float | None, first: int = 8) -> DataFrame:
    """Owners in doubling batches by distance; the best known cost is refreshed between batches."""
    place = "row_number() over (partition by query_id order by dq, object_id)"
    owners = settle(ring(cands).selectExpr("query_id", "object_id", "dq", f"{place} as place"))
    known, rows = cands, None
    low, size = 0, first
    while True:
        batch = owners.where((F.col("place") > low) & (F.col("place") <= low + size)).select("query_id", F.col("object_id").alias("owner"))
        groups = _around_owners(known, kind, alpha).join(everywhere(batch), ["query_id", "owner"], "left_semi")
        got = settle(_owner_rows(groups, kind, alpha, prune, pair_search, time_limit))
        rows = got if rows is None else rows.union(got)
        better = got.where("members is not null").groupBy("query_id").agg(F.min("cost").alias("better"))
        # a query's owners and candidates end where the best known cost lies nearer
        known = settle(known.join(everywhere(better), "query_id", "left").withColumn("best", F.least("best", F.coalesce("better", "best"))).drop("better"))
        low, size = low + size, size * 2
        left = owners.where(F.col("place") > low).join(everywhere(known.select("query_id", "best").distinct()), "query_id")
        factor = 1.0 if alpha is None or kind == "diameter" else alpha
        if not left.where(factor * F.col("dq") < F.col("best")).limit(1).count():
            return rows


def pair_windows(cands: DataFrame, kind: str, alpha: float | None = None) -> DataFrame:
    """The pairs that can be an owner's farthest two members, and how many of them the window of the triangle inequality
    and the best known cost leaves: (query_id, owner, n_pairs, n_window, least, most).

    Both lie in the owner's disk, and no nearer to each other than to the owner.  Under the sum a pair is not shorter
    than the owner's distance less that of its nearer end, nor longer than what the best cost leaves; under the
    diameter not shorter than the owner's distance, which a cheaper pair could not undercut, nor longer than the best cost."""
    own = ring(cands).select("query_id", F.col("object_id").alias("owner"), F.col("x").alias("ox"), F.col("y").alias("oy"), F.col("dq").alias("odq"), "best")
    side = lambda c: cands.select("query_id", *(F.col(x).alias(f"{c}{x}") for x in ("object_id", "x", "y", "dq")))
    slack = 1e-9
    pairs = own.join(side("a"), "query_id").where(F.col("adq") <= F.col("odq") + slack).join(side("b"), "query_id").where((F.col("bdq") <= F.col("odq") + slack) & (F.col("aobject_id") < F.col("bobject_id")))
    d = distance("ax", "ay", "bx", "by")
    pairs = pairs.withColumn("d", d).where(F.col("d") + slack >= F.greatest(distance("ax", "ay", "ox", "oy"), distance("bx", "by", "ox", "oy")))
    low = F.col("odq") if kind == "diameter" else F.col("odq") - F.least("adq", "bdq")
    high = pair_bound(F.col("best"), F.col("odq"), kind, alpha)
    inside = (F.col("d") >= low - slack) & F.coalesce(F.col("d") <= high + slack, F.lit(True))
    return pairs.groupBy("query_id", "owner").agg(F.count("*").alias("n_pairs"), F.count_if(inside).alias("n_window"), F.min(F.when(inside, F.col("d"))).alias("least"), F.max(F.when(inside, F.col("d"))).alias("most"))


def owner_exact(
    objects: DataFrame, queries: DataFrame, kind: str = "maxsum", alpha: float | None = None, strategy: str = "auto", seed: str = "nn",
    pair_search: str = "pairs", prune: frozenset = DEFAULT, time_limit_s: float | None = None, counters: bool = False, prepared: tuple[DataFrame, DataFrame] | None = None,
) -> DataFrame:
    """Result rows of the exact search (with ``counters``, a map of work counts beside them).

    ``strategy``: "per_query", "per_owner", "rounds", "frames" (joins only, no Python) or "auto" by group sizes.
    ``seed``: start from the nearest set ("nn") or from the approximation ("approx").
    ``time_limit_s`` bounds the search of one group; what it leaves has status "limit"."""
    limits, cands = prepared or prepare(objects, queries, kind, alpha)
    if not counters:
        cands = hold(one_a_place(cands))
    start = seed_rows(limits)
    first = pick_best(costed(start, kind, alpha))
    if seed == "approx":
        first = hold(owner_approx(objects, queries, kind, alpha, (limits, cands)).where("feasible and cardinality(members) > 0").select(*_SET))
        better = everywhere(first.select("query_id", F.col("cost").alias("better")))
        cands = hold(cands.join(better, "query_id").withColumn("best", F.least("best", "better")).drop("better"))
    if strategy == "auto":
        strategy = choose_strategy(cands)
    if strategy == "frames":
        return cover_enumeration(objects, queries, kind, alpha, prepared=(limits, cands), method="owner_exact")
    if strategy == "per_query":
        rows = _kernel_rows(cands, kind, alpha, prune, pair_search, time_limit_s)
    elif strategy == "per_owner":
        rows = _owner_rows(_around_owners(cands, kind, alpha), kind, alpha, prune, pair_search, time_limit_s)
    elif strategy == "rounds":
        rows = _in_rounds(cands, kind, alpha, prune, pair_search, time_limit_s)
    else:
        raise ValueError(f"unknown strategy {strategy}")
    sets = rows.where("members is not null").select(*_SET).unionByName(first.select(*_SET))
    best = pick_best(sets).join(rows.groupBy("query_id").agg(F.max((F.col("status") == "limit").cast("int")).alias("cut")), "query_id", "left")
    best = best.withColumn("status", F.when(F.col("cut") == 1, "limit").otherwise("ok")).drop("cut")
    out = finish(best, limits, "owner_exact", kind, alpha)
    if not counters:
        return out
    names = ("relevant", "owners", "pairs", "checks", "covers")
    sums = rows.groupBy("query_id").agg(*((F.max(c) if c == "relevant" else F.sum(c)).alias(c) for c in names))
    work = F.map_from_entries(F.array(*(F.struct(F.lit(c), F.coalesce(c, F.lit(0)).cast("long")) for c in names)))
    return out.join(sums.select("query_id", work.alias("work")), "query_id", "left")


def all_owner_groups(objects: DataFrame, queries: DataFrame, kind: str = "maxsum", alpha: float | None = None) -> DataFrame:
    """Every owner group of the candidates, no pruning but the disk of the nearest set: cubic, for tiny inputs."""
    limits, cands = prepare(objects, queries, kind, alpha)

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        g = Group.of(pdf, kind, alpha)
        return answer(g, pdf, *every_owner_group(g), "ok")

    return finish(per_group(cands, ["query_id"], run).select(*_SET, "status"), limits, "all_owner_groups", kind, alpha)
