"""All methods against each other and against brute force on random instances, and the plans they make."""

import itertools
import math
import random

import numpy as np
import pandas as pd
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from skcover.functions.cost import FACTORS
from skcover.model import validate_objects, validate_queries
from skcover.operators import index, kernel
from skcover.operators.approx import owner_approx
from skcover.operators.baselines import cover_enumeration, nearest_union, pivot_search
from skcover.operators.exact import owner_exact
from skcover.operators.kernel import DEFAULT, PRUNINGS, Group, every_owner_group, heap_search, search
from skcover.operators.nearest import bounds, candidates, in_disks, keyword_nn, prepare, relevant
from skcover.plans.planner import choose_strategy
from skcover.sources import datasets, workload


def instance(seed, n, k):
    r = random.Random(seed)
    grid = seed % 3 == 0
    at = lambda: float(r.randint(-4, 4)) if grid else r.uniform(-5, 5)
    return [(i, at(), at(), [str(b) for b in range(k) if r.random() < 0.35]) for i in range(n)]


def group(rows, k, kind, alpha=None):
    keep = [(0, i, x, y, math.hypot(x, y), sum(1 << int(b) for b in kw), k) for i, x, y, kw in rows if kw]
    return pd.DataFrame(keep, columns=["query_id", "object_id", "x", "y", "dq", "mask", "k"])


def least(pdf, k, kind, alpha):
    """Minimum over one holder a keyword."""
    a, b = (1, 1) if alpha is None else (alpha, 1 - alpha)
    rows = list(pdf.itertuples())
    holders = [[r for r in rows if r.mask >> i & 1] for i in range(k)]
    best = math.inf
    for pick in itertools.product(*holders):
        dq = max(r.dq for r in pick)
        dp = max(math.dist((p.x, p.y), (r.x, r.y)) for p in pick for r in pick)
        best = min(best, max(dq, dp) if kind == "diameter" else a * dq + b * dp)
    return best


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10**6), st.integers(4, 14), st.integers(1, 4), st.sampled_from(["maxsum", "diameter"]), st.sampled_from([None, 0.0, 0.2, 0.7, 1.0]))
def test_kernel_is_optimal(seed, n, k, kind, alpha):
    alpha = alpha if kind == "maxsum" else None
    pdf = group(instance(seed, n, k), k, kind, alpha)
    want = least(pdf, k, kind, alpha) if len(pdf) else math.inf
    if not len(pdf) or math.isinf(want):
        return
    start = want * 1.5 + 1
    variants = [(DEFAULT, "pairs"), (DEFAULT, "bisect"), (frozenset(PRUNINGS), "pairs"), *((DEFAULT - {p}, "pairs") for p in sorted(DEFAULT))]
    for prune, how in variants:
        got, members, _ = search(Group.of(pdf, kind, alpha), start, 0.0, prune, how)
        assert got == pytest.approx(want, abs=1e-7), (prune, how)
        assert members is not None
    if n <= 9:
        assert every_owner_group(Group.of(pdf, kind, alpha))[0] == pytest.approx(want, abs=1e-7)
    assert heap_search(pdf.assign(best=start), kind, alpha)["cost"].iloc[0] == pytest.approx(want, abs=1e-7)


@pytest.fixture(scope="module")
def many(spark):
    """Instances side by side: each query has keywords of its own."""
    objects, queries = [], []
    for q in range(12):
        k = q % 4 + 1
        rows = instance(q, 14, k)
        objects += [(q * 100 + i, x, y, [f"{q}:{t}" for t in kw]) for i, x, y, kw in rows]
        queries.append((q, 0.0, 0.0, [f"{q}:{b}" for b in range(k)]))
    return spark.createDataFrame(objects, "object_id bigint, x double, y double, kw array<string>"), spark.createDataFrame(queries, "query_id bigint, qx double, qy double, qkw array<string>")


def costs(df):
    return {r["query_id"]: r["cost"] for r in df.collect()}


@pytest.mark.parametrize("kind,alpha", [("maxsum", None), ("diameter", None), ("maxsum", 0.0), ("maxsum", 0.3)])
def test_methods_agree_and_keep_their_factors(many, kind, alpha):
    exact = owner_exact(*many, kind, alpha).collect()
    least_ = {r["query_id"]: r["cost"] for r in exact}
    for other in (owner_exact(*many, kind, alpha, strategy="per_owner"), cover_enumeration(*many, kind, alpha), owner_exact(*many, kind, alpha, seed="approx"), owner_exact(*many, kind, alpha, strategy="rounds")):
        got = costs(other)
        assert all((least_[q] is None) == (got[q] is None) and (least_[q] is None or got[q] == pytest.approx(least_[q], abs=1e-7)) for q in least_)
    approx, union, pivot = (f(*many, kind, alpha).collect() for f in (owner_approx, nearest_union, pivot_search))
    byq = {r["query_id"]: r for r in many[0].sparkSession.createDataFrame(many[1].collect()).collect()}
    place = {r["object_id"]: r for r in many[0].collect()}
    bound = {"owner_approx": 2 - alpha} if alpha is not None else {m: f for (m, c), f in FACTORS.items() if c == kind}
    for rows in (exact, approx, union, pivot):
        for r in rows:
            q = byq[r["query_id"]]
            if not r["feasible"]:
                continue
            got = [place[i] for i in r["members"]]
            assert {t for o in got for t in o["kw"]} >= set(q["qkw"])
            dq = max((math.hypot(o["x"], o["y"]) for o in got), default=0.0)
            dp = max((math.dist((a["x"], a["y"]), (b["x"], b["y"])) for a in got for b in got), default=0.0)
            a, b = (1, 1) if alpha is None else (alpha, 1 - alpha)
            assert r["cost"] == pytest.approx(max(dq, dp) if kind == "diameter" else a * dq + b * dp, abs=1e-9)
            if r["method"] in bound:
                assert r["cost"] <= bound[r["method"]] * least_[r["query_id"]] + 1e-9
            assert r["cost"] >= least_[r["query_id"]] - 1e-9
    by = {r["query_id"]: r["cost"] for r in union}
    assert all(r["cost"] is None or r["cost"] <= by[r["query_id"]] + 1e-12 for r in pivot)


def test_unbounded_neighbours_of_the_pivot(many):
    """The pivot search's disk filter must not change which neighbours it finds: compare with all objects."""
    objects, queries = many
    rows = {r["object_id"]: r for r in objects.collect()}
    got = costs(pivot_search(objects, queries, "maxsum"))
    for q in queries.collect():
        words = q["qkw"]
        own = [o for o in rows.values() if set(o["kw"]) & set(words)]
        d = lambda a, b: math.dist((a["x"], a["y"]), b if type(b) is tuple else (b["x"], b["y"]))
        near = [min((o for o in own if t in o["kw"]), key=lambda o: (d(o, (0.0, 0.0)), o["object_id"]), default=None) for t in words]
        if any(o is None for o in near):
            assert got[q["query_id"]] is None
            continue
        cost = lambda s: max(d(o, (0.0, 0.0)) for o in s) + max(d(a, b) for a in s for b in s)
        far = max(near, key=lambda o: (d(o, (0.0, 0.0)), o["object_id"]))
        pivot = next(t for t, o in zip(words, near, strict=True) if o is far)
        best = cost(near)
        for o in (x for x in own if pivot in x["kw"]):
            best = min(best, cost([o, *(min((x for x in own if t in x["kw"]), key=lambda x: (d(x, o), x["object_id"])) for t in words if t not in o["kw"])]))
        assert got[q["query_id"]] == pytest.approx(best, abs=1e-9)


def test_moving_and_scaling(spark, many):
    objects, queries = many
    before = costs(owner_exact(objects, queries))
    moved = costs(owner_exact(objects.selectExpr("object_id", "x * 3 + 100 as x", "y * 3 - 7 as y", "kw"), queries.selectExpr("query_id", "100D as qx", "-7D as qy", "qkw")))
    assert all(before[q] is None or moved[q] == pytest.approx(3 * before[q]) for q in before)


def test_validation(spark):
    objects = spark.createDataFrame([(1, 1.0, None, ["a"]), (2, float("nan"), 1.0, ["a"]), (3, 1.0, 1.0, None), (4, 2.0, 2.0, ["a", "a"])], "object_id bigint, x double, y double, kw array<string>")
    assert validate_objects(objects).count() == 2
    queries = spark.createDataFrame([(1, 0.0, 0.0, ["a", "a"]), (2, 0.0, 0.0, None)], "query_id bigint, qx double, qy double, qkw array<string>")
    assert [r["qkw"] for r in validate_queries(queries).orderBy("query_id").collect()] == [["a"], []]
    rows = {r["query_id"]: r for r in owner_approx(objects, queries).collect()}
    assert rows[1]["members"] == [4] and rows[2]["cost"] == 0
    with pytest.raises(TypeError):
        validate_objects(objects.drop("kw"))
    many = spark.createDataFrame([(1, 0.0, 0.0, [str(i) for i in range(64)])], "query_id bigint, qx double, qy double, qkw array<string>")
    with pytest.raises(Exception, match="63"):
        validate_queries(many).collect()


def test_status_limit(spark, many):
    rows = cover_enumeration(*many, max_partial_covers=1).collect()
    assert {r["status"] for r in rows if r["feasible"]} == {"limit"}
    union = costs(nearest_union(*many))
    assert all(r["cost"] == pytest.approx(union[r["query_id"]]) for r in rows if r["feasible"])


def test_index_and_disks(spark, sf, tmp_path):
    objects = datasets.catalog_like(spark, sf)
    queries = workload.make_queries(objects, 3, 20)
    scan = {(r["query_id"], r["bit"]): (r["object_id"], r["d"]) for r in keyword_nn(objects, queries).collect()}
    tree = {(r["query_id"], r["bit"]): (r["object_id"], r["d"]) for r in index.pyramid_nn(objects, index.build_pyramid(objects), queries).collect()}
    assert scan == tree
    limits = bounds(objects, queries, "maxsum").selectExpr("query_id", "qx", "qy", "best as radius").where("radius is not null")
    cells, loops = (sorted((r["query_id"], r["object_id"]) for r in in_disks(objects, limits, s).collect()) for s in ("cells", "nl"))
    assert cells == loops and cells
    index.write_clustered(objects, str(tmp_path / "c"), 4)
    box = index.read_clustered(spark, str(tmp_path / "c"), 0.0, 100.0, 0.0, 500.0)
    plan = box._jdf.queryExecution().toString()
    assert "PushedFilters" in plan and "GreaterThanOrEqual(x" in plan
    assert box.count() == objects.where("x between 0 and 100 and y between 0 and 500").count()


def test_methods_on_a_stored_layout(spark, sf, tmp_path):
    objects = datasets.catalog_like(spark, sf).selectExpr("object_id", "x - 700 as x", "3 * y + 40000 as y", "kw")  # no fixed plane
    path = str(tmp_path / "layout")
    index.write_layout(objects, path)
    layout = index.open_layout(spark, path)
    queries = workload.make_queries(objects, 3, 20)
    for kind, methods in (("maxsum", (nearest_union, owner_exact)), ("diameter", (owner_approx,))):
        for method in methods:
            assert sorted(map(str, method(layout, queries, kind).collect())) == sorted(map(str, method(objects, queries, kind).collect()))
    assert costs(owner_exact(layout, queries, "maxsum", 0.0)) == costs(owner_exact(objects, queries, "maxsum", 0.0))
    # one narrow disk: the scan lists its areas and reads their files only
    row = objects.first()
    disk = spark.createDataFrame([(row["x"], row["y"], 1.0)], "qx double, qy double, radius double")
    near = layout.around(disk)
    plan = near._jdf.queryExecution().executedPlan().toString()
    assert "(area#" in plan.split("PartitionFilters: [")[1].split("]")[0]
    assert row["object_id"] in {r["object_id"] for r in near.collect()}
    assert near.count() < objects.count() / 4
    words = layout.pyramid(spark.createDataFrame([(row["kw"][0],)], "keyword string")).where("level = 0")._jdf.queryExecution().executedPlan().toString()
    assert "(level#" in words.split("PartitionFilters: [")[1].split("]")[0] and "keyword" in words.split("PushedFilters: [")[1].split("]")[0]


def test_a_layout_of_nothing_or_one_place(spark, tmp_path):
    queries = spark.createDataFrame([(1, 0.0, 0.0, ["a", "b"])], "query_id long, qx double, qy double, qkw array<string>")
    kinds = "object_id long, x double, y double, kw array<string>"
    for n, rows in enumerate(([], [(i, 5.0, 5.0, ["a"] if i % 2 else ["b"]) for i in range(6)], [(1, None, 2.0, ["a"]), (2, 1.0, 1.0, None), (3, 3.0, 4.0, ["a", "b"])])):
        objects = spark.createDataFrame(rows, kinds)
        index.write_layout(objects, str(tmp_path / f"l{n}"))
        layout = index.open_layout(spark, str(tmp_path / f"l{n}"))
        assert [str(r) for r in owner_approx(layout, queries).collect()] == [str(r) for r in owner_approx(objects, queries).collect()]


def test_plans(spark, sf):
    objects = datasets.catalog_like(spark, sf)
    queries = workload.make_queries(objects, 3, 20)
    nn = keyword_nn(objects, queries)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in nn and "BroadcastNestedLoopJoin" not in nn and "BroadcastHashJoin" in nn
    assert nn.count("Exchange hashpartitioning") == 1  # partial minima only
    limits = bounds(objects, queries, "maxsum")
    disk = candidates(objects, limits, "maxsum")._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in disk and "cell" in disk
    assert choose_strategy(prepare(objects, queries, "maxsum")[1]) == "per_query"
    assert choose_strategy(prepare(objects, queries, "maxsum")[1], most=1) == "per_owner"
    assert relevant(objects, queries).count() >= 20


def test_densify_and_grow(spark, sf):
    objects = datasets.catalog_like(spark, sf)
    n = objects.count()
    mean = lambda df: np.mean([len(r["kw"]) for r in df.collect()])
    means = [mean(datasets.densify(objects, i)) for i in (1, 2, 4)]
    assert means[0] < means[1] < means[2] <= 16
    grown = datasets.grow(objects, datasets.read(spark, sf, "documents"), 3)
    assert grown.count() == 3 * n and grown.select("object_id").distinct().count() == 3 * n


def _far_apart(n, seed=0):
    """One query's candidates, n of them, few holding each of three words."""
    r = np.random.default_rng(seed)
    x, y = r.uniform(0, 100, (2, n))
    dq = np.hypot(x - 50, y - 50)
    order = np.argsort(dq)
    mask = np.where(r.random(n) < 30 / n, 1 << r.integers(0, 3, n), 1)
    return kernel.Group(np.arange(n), x[order], y[order], dq[order], mask.astype(np.int64), 7, diameter=False)


def test_rows_of_distances_give_what_the_matrix_gives(monkeypatch):
    for diameter in (False, True):
        for seed in range(8):
            found = []
            for dense, cells in ((1024, 2_000_000), (0, 50)):
                monkeypatch.setattr(kernel, "DENSE", dense)
                monkeypatch.setattr(kernel, "CELLS", cells)
                g = _far_apart(60, seed)
                g.diameter = diameter
                found.append(kernel.search(g, 90.0, 0.0)[:2])
            assert found[0] == found[1]


def test_a_large_group_takes_bounded_memory():
    import tracemalloc

    g = _far_apart(20_000)
    g.time_limit = 20.0
    tracemalloc.start()
    kernel.search(g, 60.0, 0.0, owners=np.array([15_000]))
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 1e9, peak


def test_time_and_cover_limits_end_a_hard_owner():
    g = _far_apart(3000)
    g.time_limit = 1e-6
    assert kernel.search(g, 200.0, 0.0)[2] == "limit"
    pdf = pd.DataFrame({"query_id": 1, "object_id": range(60), "x": np.linspace(0, 9, 60), "y": 0.0, "dq": np.linspace(0, 9, 60) + 1, "mask": [1 << i % 3 for i in range(60)], "k": 3, "best": 50.0})
    assert kernel.heap_search(pdf, "maxsum", None, 5).iloc[0]["status"] == "limit"
    assert kernel.heap_search(pdf, "maxsum", None).iloc[0]["status"] == "ok"


def test_a_wide_disk_leaves_the_others_their_cells(spark):
    o = spark.range(400).selectExpr("id as object_id", "(id % 20) * 50.0 as x", "floor(id / 20) * 50.0 as y")
    disks = spark.createDataFrame([(1, 100.0, 100.0, 60.0), (2, 500.0, 500.0, 5000.0), (3, 0.0, 0.0, 0.0), (4, 950.0, 0.0, 1e-3)], "query_id long, qx double, qy double, radius double")
    cells, loops = (sorted((r["query_id"], r["object_id"]) for r in in_disks(o, disks, s).collect()) for s in ("cells", "nl"))
    assert cells == loops and len(cells) > 400


@pytest.mark.parametrize("kind", ["maxsum", "diameter"])
def test_reach_and_pairs_find_one_cost(kind):
    """Owners by reach with grown covers, against the search by pairs, with copies at one place among them."""
    import numpy as np
    import pandas as pd

    from skcover.operators import kernel

    rng = np.random.default_rng(7)
    for k in (2, 4, 6):
        n = 60
        x, y, mask = rng.uniform(-9, 9, n), rng.uniform(-9, 9, n), rng.integers(1, 1 << k, n) & rng.integers(1, 1 << k, n)
        mask[mask == 0] = 1
        x[n // 2 :], y[n // 2 :], mask[n // 2 :] = x[: n // 2], y[: n // 2], mask[: n // 2]
        mask[:k] = 1 << np.arange(k)
        pdf = pd.DataFrame({"query_id": 1, "object_id": np.arange(n), "x": x, "y": y, "dq": np.hypot(x, y), "mask": mask, "k": k, "best": 60.0, "r_min": 0.0})
        costs = []
        for prune in (kernel.DEFAULT, kernel.BY_PAIRS):
            cost, places, status = kernel.search(kernel.Group.of(pdf, kind, None), 60.0, 0.0, prune)
            assert status == "ok" and places
            costs.append(cost)
        assert costs[0] == pytest.approx(costs[1], abs=1e-9)


def test_counts_of_a_grown_set_without_making_it(spark, sf):
    from pyspark.sql import functions as F

    from skcover.sources import datasets

    base, docs = datasets.catalog_like(spark, sf), datasets.read(spark, sf, "documents")
    n, every = base.count(), datasets.grow(base, docs, 3)
    part = F.floor(F.col("object_id") / n).cast("int").alias("copy")
    want = {(r[0], r[1]): r[2] for r in every.select(part, F.explode("kw").alias("w")).groupBy("copy", "w").count().collect()}
    box = {tuple(r) for r in every.groupBy(part).agg(F.min("x"), F.max("x"), F.min("y"), F.max("y")).collect()}
    counts, boxes = datasets.grown_counts(base, docs, 3)
    assert {(r["copy"], r["keyword"]): r["df"] for r in counts.collect()} == want
    assert {tuple(r) for r in boxes.collect()} == box
