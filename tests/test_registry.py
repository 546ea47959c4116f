"""Registered queries against their SQL twins on the smallest tables, and what the driver relies on."""

import math

import duckdb
import pandas as pd
import pytest

from skcover import registry
from skcover.plans import shared

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: One of each family; the driver compares all of them.
SOME = [
    "objects_catalog", "objects_orders", "objects_docs", "objects_supplier", "objects_events", "dataset_stats_docs_good", "keyword_dictionary", "densified_i4", "grown_x2", "queries_k6", "queries_of_texts",
    "relevant_objects", "ring_candidates_maxsum", "neighborhood_sets", "lens_candidates", "pyramid", "owners_of_sets", "owner_approx_maxsum_k6", "owner_approx_diameter_k3", "owner_exact_maxsum_k6",
    "owner_exact_diameter_per_owner", "pivot_search_all_maxsum", "cover_enumeration_heap_diameter", "owner_exact_alpha_030", "ratio_summary_maxsum", "bound_check_diameter", "cube_report", "grouping_sets_report",
    "pair_windows_maxsum", "pair_windows_diameter", "owner_exact_members_maxsum_k6", "cover_enumeration_diameter_k6", "pivot_search_maxsum_k6", "cost_per_object", "route_cost", "approx_distinct_keywords", "objects_from_json", "objects_from_csv", "exp_k_diameter",
    "exp_keywords_per_object_maxsum", "window_running_best", "topk_sets", "setops_disks", "udtf_collective_search", "data_source_queries", "udaf_diameter", "stream_tumbling_nn", "stream_session_objects", "stream_stateful_nn", "asof_moving_query", "stream_window_approx_maxsum", "moving_search_diameter", "layout_nn", "layout_exact_maxsum_k3", "layout_approx_diameter_k9", "layout_pivot_search_maxsum",
]


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


def plain(df):
    def value(v):
        if v is None or v is pd.NA or (isinstance(v, float) and math.isnan(v)):
            return None
        return round(float(v), 6) if isinstance(v, float) else v.item() if hasattr(v, "item") else v

    return sorted((tuple(value(v) for v in r) for r in df[sorted(df.columns)].itertuples(index=False)), key=str)


@pytest.mark.parametrize("name", SOME)
def test_query_equals_its_twin(spark, sf, duck, name):
    got, want = registry.QUERIES[name](spark, sf).toPandas(), duck.execute(registry.ORACLES[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    a, b = plain(got), plain(want)
    assert len(a) == len(b)
    for r, s in zip(a, b, strict=True):
        assert all(x == y or (isinstance(x, float) and isinstance(y, (int, float)) and abs(x - y) < 2e-6) for x, y in zip(r, s, strict=True)), (r, s)


def test_objects_without_words_are_shown_as_the_twin_shows_them(spark, duck):
    got = registry._shown(spark.sql("SELECT 1L AS object_id, 2D AS x, 3D AS y, array('b', 'a') AS kw UNION ALL SELECT 2L, 2D, 3D, CAST(array() AS array<string>)")).toPandas()
    want = duck.execute("WITH objects AS (SELECT 1 AS object_id, 2.0::DOUBLE AS x, 3.0::DOUBLE AS y, ['b', 'a'] AS kw UNION ALL SELECT 2, 2.0, 3.0, []) " + registry.SHOW).df()
    assert plain(got) == plain(want)
    assert [r[0] for r in plain(got)] == ["a,b", None]


def test_densify_gathers_no_side_in_the_driver(spark, sf):
    """Both sides are small files, and one of them is nine rows an object."""
    plan = registry.QUERIES["densified_i10"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" not in plan and plan.count("SortMergeJoin") >= 2


@pytest.mark.parametrize("kind", ["maxsum", "diameter"])
def test_bound_curve_reads_the_parts(spark, sf, duck, kind):
    df = registry.QUERIES[f"bound_curve_{kind}"](spark, sf)
    rows = df.toPandas()
    want = duck.execute(registry.ORACLES[f"bound_curve_{kind}"]).df()
    assert plain(rows) == plain(want) and len(rows)
    assert rows["z"].between(0, 2).all() and (rows["worst_ratio"] >= 1 - 1e-6).all()


@pytest.mark.parametrize("kind", ["maxsum", "diameter"])
def test_scale_experiment_equals_its_twin_with_a_small_plan(spark, sf, duck, kind):
    """Methods and sets are written tables: their plans, nested in one, filled the driver before."""
    df = registry.QUERIES[f"exp_scale_{kind}"](spark, sf)
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "InMemoryTableScan" not in plan and "FlatMapGroupsInPandas" not in plan and plan.count("Exchange") < 20
    assert not shared._held
    want = duck.execute(registry.ORACLES[f"exp_scale_{kind}"]).df()
    assert plain(df.toPandas()) == plain(want) and len(want) == 25


def test_entry_and_names(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 50
    assert set(e.oracle_sql()) <= set(e.queries())
    assert set(registry.QUERIES) <= set(e.queries())


def test_experiment_shape(spark, sf):
    rows = {(r["setting"], r["method"]): r for r in registry.QUERIES["exp_k_maxsum"](spark, sf).collect()}
    for k in (3, 6, 9):
        own = rows[f"k={k}", "owner_approx"]
        assert 1 <= own["mean_ratio"] <= own["max_ratio"] <= 1.375
        assert own["mean_ratio"] <= rows[f"k={k}", "nearest_union"]["mean_ratio"]
        assert rows[f"k={k}", "owner_exact"]["n_exact"] == rows[f"k={k}", "owner_exact"]["n_queries"]


def test_streams_drop_late_rows(spark, tmp_path):
    """A row behind the watermark is dropped, and a restart from the checkpoint counts nothing twice."""
    from pyspark.sql import functions as F

    source, out, state = (str(tmp_path / p) for p in ("in", "out", "state"))

    def run(rows):
        spark.createDataFrame(rows, "id long, ts timestamp").coalesce(1).write.mode("append").parquet(source)
        df = spark.readStream.schema("id long, ts timestamp").parquet(source).withWatermark("ts", "10 minutes")
        counts = df.groupBy(F.window("ts", "10 minutes").alias("w")).count().select("w.start", "count")
        q = counts.writeStream.format("parquet").option("checkpointLocation", state).option("path", out).trigger(availableNow=True).start()
        q.awaitTermination()

    from datetime import datetime

    at = lambda h, m: datetime(2024, 1, 1, h, m)
    run([(1, at(0, 1)), (2, at(0, 5)), (3, at(2, 0))])
    run([(4, at(0, 6)), (5, at(4, 0))])
    got = {r["start"]: r["count"] for r in spark.read.parquet(out).collect()}
    assert got == {at(0, 0): 2, at(2, 0): 1}
