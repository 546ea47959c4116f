"""Worked examples with known costs."""

import math

import pytest

from skcover.operators.approx import owner_approx
from skcover.operators.baselines import brute_force, cover_enumeration, nearest_union, pivot_search
from skcover.operators.exact import all_owner_groups, owner_exact

# (x, y, keywords); the query is at the origin
GOLDEN = {
    "A": ([(0, 2, "2"), (1, 0.5, "1"), (-1.5, 0.3, "3"), (2.2, 1, "2"), (-1.6, -0.9, "3")], "123", (4.5080, 4.5080, 4.5080), (2.5080, 2.5080, 2.5080)),
    "B": ([(1, 0, "1"), (-1, 0, "2"), (0.9, 0.6, "2")], "12", (1.6899, 1.6899, 3.0), (1.0817, 1.0817, 2.0)),
    "C": ([(0, 2, "1"), (-1, 1, "2"), (1.1, 0.9, "2"), (1, 1, "3")], "123", (3.5556, 4.0, 4.0), (2.0, 2.0, 2.0)),
    "D": ([(0, 1, "1"), (-0.84, 0.46, "2"), (0.86, 0.43, "2"), (0.866, 0.5, "3")], "123", (2.0317, 2.7065, 2.7065), (1.0317, 1.7065, 1.7065)),
    "F1": ([(3, 4, "123")], "123", (5, 5, 5), (5, 5, 5)),
    "F2": ([(1, 1, "1"), (2, 1, "2")], "123", None, None),
    "F3": ([(0, 1, "1"), (0, 1, "2")], "12", (1, 1, 1), (1, 1, 1)),
    "F4": ([(1, 0, "1"), (2, 0, "2")], "12", (3, 3, 3), (2, 2, 2)),
    "F5": ([(1, 0, "1")], "", (0, 0, 0), (0, 0, 0)),
}


NAMES = list(GOLDEN)


@pytest.fixture(scope="module")
def frames(spark):
    """All examples side by side, each with keywords and ids of its own."""
    objects, queries = [], []
    for n, name in enumerate(NAMES):
        points, words, *_ = GOLDEN[name]
        objects += [(100 * n + i + 1, float(x), float(y), [f"{name}{w}" for w in k]) for i, (x, y, k) in enumerate(points)]
        queries.append((n, 0.0, 0.0, [f"{name}{w}" for w in words]))
    return spark.createDataFrame(objects, "object_id bigint, x double, y double, kw array<string>"), spark.createDataFrame(queries, "query_id bigint, qx double, qy double, qkw array<string>")


RUNS = {
    "per_query": (lambda *a: owner_exact(*a, strategy="per_query"), 0), "per_owner": (lambda *a: owner_exact(*a, strategy="per_owner"), 0), "enumeration": (cover_enumeration, 0), "brute_force": (brute_force, 0),
    "all_groups": (all_owner_groups, 0), "approx": (owner_approx, 1), "union": (nearest_union, 2), "pivot": (pivot_search, None),
}


@pytest.mark.parametrize("kind", ["maxsum", "diameter"])
@pytest.mark.parametrize("run", RUNS)
def test_costs(frames, run, kind):
    method, place = RUNS[run]
    rows = {r["query_id"]: r for r in method(*frames, kind).collect()}
    assert len(rows) == len(NAMES)
    for n, name in enumerate(NAMES):
        want, r = GOLDEN[name][2 if kind == "maxsum" else 3], rows[n]
        if want is None:
            assert (r["feasible"], r["cost"], r["status"]) == (False, None, "infeasible")
        elif place is None:
            assert want[0] - 5e-5 <= r["cost"] <= want[2] + 5e-5
        else:
            assert r["feasible"] and r["cost"] == pytest.approx(want[place], abs=5e-5), name


def test_owners_and_members(frames):
    rows = {NAMES[r["query_id"]]: r for r in owner_exact(*frames, "maxsum").collect()}
    r = rows["A"]
    assert r["members"] == [1, 2, 3] and r["query_owner"] == 1 and (r["pair_a"], r["pair_b"]) == (2, 3)
    assert r["query_dist"] == pytest.approx(2) and r["pair_dist"] == pytest.approx(math.dist((1, 0.5), (-1.5, 0.3)))
    assert rows["F5"]["members"] == [] and rows["F5"]["n_members"] == 0 and rows["F5"]["status"] == "ok"
    assert {NAMES[r["query_id"]]: r["members"] for r in owner_exact(*frames, "diameter").collect()}["B"] == [101, 103]
