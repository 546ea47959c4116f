"""One call for all methods, and the surfaces for SQL users: table function, scalar and aggregate functions, data source."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..operators.approx import owner_approx
from ..operators.baselines import brute_force, cover_enumeration, nearest_union, pivot_search
from ..operators.exact import owner_exact
from ..operators.kernel import DEFAULT, Group, answer, search
from ..operators.nearest import prepare
from ..sources.workload import dictionary

METHODS = {"owner_exact": owner_exact, "owner_approx": owner_approx, "nearest_union": nearest_union, "pivot_search": pivot_search, "cover_enumeration": cover_enumeration, "brute_force": brute_force}


def collective_search(objects: DataFrame, queries: DataFrame, method: str = "owner_approx", kind: str = "maxsum", alpha: float | None = None, **settings) -> DataFrame:
    """Result rows of one method for all queries; see ``model.RESULT`` for their columns."""
    if method not in METHODS:
        raise ValueError(f"method must be one of {sorted(METHODS)}")
    return METHODS[method](objects, queries, kind, alpha, **settings)


def udf_costs(sets: DataFrame) -> DataFrame:
    """Sum costs of sets (query_id, qx, qy, items) by a vectorised function over arrays of points."""

    @F.pandas_udf("double")
    def set_cost_udf(qx: pd.Series, qy: pd.Series, xs: pd.Series, ys: pd.Series) -> pd.Series:
        out = []
        for a, b, x, y in zip(qx, qy, xs, ys, strict=True):
            x, y = np.asarray(x), np.asarray(y)
            out.append(np.hypot(x - a, y - b).max() + np.hypot(x[:, None] - x, y[:, None] - y).max())
        return pd.Series(out)

    at = lambda c: F.transform("items", lambda m: m[c])
    return sets.select("query_id", F.round(set_cost_udf("qx", "qy", at("x"), at("y")), 6).alias("cost"))


def udaf_diameters(sets: DataFrame) -> DataFrame:
    """Largest distance between members, as a grouped aggregate function over member rows."""

    @F.pandas_udf("double")
    def diameter(x: pd.Series, y: pd.Series) -> float:
        a, b = x.to_numpy(), y.to_numpy()
        return float(np.hypot(a[:, None] - a, b[:, None] - b).max())

    members = sets.select("query_id", F.explode("items").alias("m")).select("query_id", "m.x", "m.y")
    return members.groupBy("query_id").agg(F.round(diameter("x", "y"), 6).alias("diameter"))


class _Search:
    """Table function: candidate rows of a query in, its exact set out."""

    def __init__(self) -> None:
        self.rows: list[dict] = []

    def eval(self, row) -> None:
        self.rows.append(row.asDict())

    def terminate(self) -> Iterator[tuple]:
        if self.rows:
            pdf = pd.DataFrame(self.rows)
            g = Group.of(pdf, "maxsum", None)
            # a little over the nearest set's cost, so that the set itself is found again if it is best
            best = float(pdf["best"].iloc[0]) * (1 + 1e-6) + 1e-6
            r = answer(g, pdf, *search(g, best, float(pdf["r_min"].iloc[0]), DEFAULT)).iloc[0]
            yield int(r["query_id"]), float(r["cost"]), list(r["members"])


def search_by_sql(spark: SparkSession, objects: DataFrame, queries: DataFrame) -> DataFrame:
    """The exact search called from SQL: ``collective_search(TABLE(cands) PARTITION BY query_id)``."""
    spark.udtf.register("collective_search", F.udtf(_Search, returnType="query_id bigint, cost double, members array<bigint>"))
    prepare(objects, queries, "maxsum")[1].createOrReplaceTempView("skcover_cands")
    return spark.sql("SELECT * FROM collective_search(TABLE(skcover_cands) PARTITION BY query_id)")


class QuerySource(DataSource):
    """``spark.read.format("skcover_queries")``: a generated workload.

    Options: n, k, seed, x0, x1, y0, y1 and keywords (comma-separated, by rank)."""

    @classmethod
    def name(cls) -> str:
        return "skcover_queries"

    def schema(self) -> str:
        return "query_id bigint, qx double, qy double, qkw array<string>"

    def reader(self, schema) -> DataSourceReader:
        return _QueryReader(self.options)


class _QueryReader(DataSourceReader):
    def __init__(self, options):
        self.options = dict(options)

    def partitions(self) -> list[InputPartition]:
        n, size = int(self.options.get("n", 50)), 1000
        return [InputPartition((a, min(a + size, n))) for a in range(0, n, size)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        import hashlib

        o = self.options
        u = lambda *p: int(hashlib.md5(":".join(map(str, p)).encode()).hexdigest()[:8], 16) / 4294967296.0
        x0, x1, y0, y1 = (float(o[c]) for c in ("x0", "x1", "y0", "y1"))
        words, k, seed = o["keywords"].split(","), int(o.get("k", 3)), o.get("seed", "1")
        for i in range(*partition.value):
            drawn = sorted(words, key=lambda w: (hashlib.md5(f"qk:{seed}:{i}:{w}".encode()).hexdigest(), w))[:k]
            yield i, x0 + (x1 - x0) * u("qx", seed, i), y0 + (y1 - y0) * u("qy", seed, i), drawn


def queries_from_source(spark: SparkSession, objects: DataFrame, k: int, n: int = 50, band: tuple[float, float] = (0.0, 0.4)) -> DataFrame:
    """The workload of ``make_queries`` through the data source."""
    spark.dataSource.register(QuerySource)
    box = objects.agg(F.min("x").alias("x0"), F.max("x").alias("x1"), F.min("y").alias("y0"), F.max("y").alias("y1")).first()
    words = [r[0] for r in dictionary(objects).where((F.col("pct") >= band[0]) & (F.col("pct") < band[1])).select("keyword").collect()]
    return spark.read.format("skcover_queries").options(n=n, k=k, keywords=",".join(words), **box.asDict()).load()


#: Members up to which the shortest way is computed: the table of the dynamic programme doubles with each.
MOST_STOPS = 14


def route_cost(objects: DataFrame, queries: DataFrame, kind: str = "maxsum", most: int = MOST_STOPS) -> DataFrame:
    """Extension: length of the shortest way from the query point through all members of the approximate set, by
    dynamic programming over subsets; (query_id, route, status), status "limit" and no route above ``most`` members."""
    limits, cands = prepare(objects, queries, kind)
    found = owner_approx(objects, queries, kind, prepared=(limits, cands)).where("feasible")
    rows = found.select("query_id", F.explode("members").alias("object_id")).join(cands.select("query_id", "object_id", "x", "y", "qx", "qy"), ["query_id", "object_id"])

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        x, y = pdf["x"].to_numpy(), pdf["y"].to_numpy()
        n, route = len(pdf), None
        if n <= most:
            between = np.hypot(x[:, None] - x, y[:, None] - y)
            best = np.full((1 << n, n), np.inf)
            best[1 << np.arange(n), np.arange(n)] = np.hypot(x - pdf["qx"].iloc[0], y - pdf["qy"].iloc[0])
            for seen in range(1, 1 << n):
                now = (best[seen][:, None] + between).min(axis=0)
                for j in range(n):
                    if not seen >> j & 1:
                        more = seen | 1 << j
                        best[more, j] = min(best[more, j], now[j])
            route = round(float(best[-1].min()), 6)
        return pd.DataFrame({"query_id": [int(pdf["query_id"].iloc[0])], "route": [route], "status": ["ok" if n <= most else "limit"]})

    return rows.groupBy("query_id").applyInPandas(run, "query_id long, route double, status string")
