"""Registered queries of the search engine, each with its SQL twin where SQL can say it."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import oracle as sql
from .functions.cost import FACTORS, combine, pair_bound, set_cost
from .functions.geometry import distance, loose, within
from .operators import index, measure
from .operators.approx import neighborhood_sets, owner_approx
from .operators.baselines import brute_force, cover_enumeration, nearest_union, pivot_search
from .operators.exact import all_owner_groups, owner_exact, pair_windows
from .operators.kernel import BY_PAIRS, PRUNINGS
from .operators.nearest import bounds, candidates, keyword_nn, mask_of, prepare, relevant, ring
from .plans import api
from .plans.shared import everywhere, hold, let_go, settle, shared_folder
from .sources import datasets, workload
from .streaming import windows as stream

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
KINDS = ("maxsum", "diameter")
KS = (3, 6, 9, 12, 15)
DOCS_BAND = (0.0, 0.01)


def add(name: str, make: Callable[[SparkSession, str], DataFrame], oracle: str | None = None) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        let_go()
        return make(spark, sf_dir)

    run.__name__ = name
    QUERIES[name] = run
    if oracle:
        ORACLES[name] = oracle


def catalog(spark: SparkSession, sf_dir: str, k: int = 3, n: int = 50) -> tuple[DataFrame, DataFrame]:
    objects = datasets.catalog_like(spark, sf_dir)
    return objects, workload.make_queries(objects, k, n)


def words(c: str = "kw"):
    """The words as one text; null without words, as the twins have it."""
    return F.when(F.size(c) > 0, F.array_join(F.array_sort(c), ",")).alias(c)


def r6(c: str):
    return F.round(c, 6).alias(c)


def costs(df: DataFrame) -> DataFrame:
    return df.select("query_id", "feasible", r6("cost"))


def whole(df: DataFrame) -> DataFrame:
    """Result rows as the twins say them, of methods whose choice among equal costs is defined."""
    return df.select("query_id", "feasible", *(r6(c) for c in ("cost", "query_dist", "pair_dist")), "query_owner", "pair_a", "pair_b", "n_members", F.array_join("members", ",").alias("members"), "status")


def exact_rows(df: DataFrame, kind: str) -> DataFrame:
    """Cost and, under the sum, both distances: other sets may have the same."""
    return df.select("query_id", "feasible", *(r6(c) for c in (("cost", "query_dist", "pair_dist") if kind == "maxsum" else ("cost",))), "status")


def with_(*ctes: str, then: str) -> str:
    return "WITH RECURSIVE " + ",\n".join(ctes) + "\n" + then


# ---- object sets and workloads

SHOW = "SELECT object_id, round(x, 6) AS x, round(y, 6) AS y, list_aggregate(list_sort(kw), 'string_agg', ',') AS kw FROM objects"


def _shown(objects: DataFrame) -> DataFrame:
    return objects.select("object_id", r6("x"), r6("y"), words())


SETS = {
    "catalog": (datasets.catalog_like, sql.CATALOG),
    "catalog_grid": (lambda s, d: datasets.catalog_like(s, d, jitter=False), sql.CATALOG_GRID),
    "orders": (datasets.orders_like, sql.ORDERS),
    "docs": (datasets.docs_like, sql.DOCS),
    "docs_good": (datasets.docs_good, sql.GOOD),
    "supplier": (datasets.supplier_like, sql.SUPPLIERS),
    "events": (lambda s, d: datasets.events_like(datasets.read(s, d, "events")).drop("ts"), sql.EVENTS),
}
for _n, (_make, _cte) in SETS.items():
    add(f"objects_{_n}", lambda s, d, m=_make: _shown(m(s, d)), with_(_cte, then=SHOW))
    add(
        f"dataset_stats_{_n}", lambda s, d, m=_make: measure.dataset_stats(m(s, d)),
        with_(_cte, sql.POSTINGS, then="SELECT (SELECT count(*) FROM objects) AS n_objects, count(DISTINCT keyword) AS n_distinct, count(*) AS n_words, round(count(*) / (SELECT count(*) FROM objects)::DOUBLE, 6) AS mean_words FROM postings"),
    )



def _imported(s: SparkSession, d: str, kind: str) -> DataFrame:
    """The suppliers written as a text format and read again."""
    o = datasets.supplier_like(s, d)
    path = f"{shared_folder(s)}/skcover/objects-{uuid.uuid4().hex}"
    (o if kind == "json" else o.withColumn("kw", F.array_join("kw", "|"))).write.format(kind).option("header", True).save(path)
    return _shown(datasets.read_objects(s, path, kind, r"\|"))


for _kind in ("json", "csv"):
    add(f"objects_from_{_kind}", lambda s, d, c=_kind: _imported(s, d, c), with_(sql.SUPPLIERS, then=SHOW))
add("postings", lambda s, d: workload.postings(datasets.catalog_like(s, d)).select("object_id", r6("x"), r6("y"), "keyword"), with_(sql.CATALOG, sql.POSTINGS, then="SELECT object_id, round(x, 6) AS x, round(y, 6) AS y, keyword FROM postings"))
add("keyword_dictionary", lambda s, d: workload.dictionary(datasets.catalog_like(s, d)).select("keyword", "keyword_id", "df", r6("pct")), with_(sql.CATALOG, sql.POSTINGS, sql.DICTIONARY, then="SELECT keyword, keyword_id, df, round(pct, 6) AS pct FROM dictionary"))


def _densified(i: int) -> str:
    partner = sql.h("'den'", "r::VARCHAR", "o.object_id::VARCHAR")
    return f"""base AS ({sql.CATALOG.split("(", 1)[1].rsplit(")", 1)[0]}),
added AS (SELECT o.object_id, list_distinct(flatten(list(p.kw))) AS added FROM base o, range(1, {i}) t(r), base p WHERE p.object_id = {partner} % (SELECT count(*) FROM base) GROUP BY o.object_id),
objects AS (SELECT b.object_id, x, y, list_distinct(list_concat(kw, coalesce(added, []))) AS kw FROM base b LEFT JOIN added a ON a.object_id = b.object_id)"""


for _i in (2, 4, 6, 8, 10):
    add(f"densified_i{_i}", lambda s, d, i=_i: _shown(datasets.densify(datasets.catalog_like(s, d), i)), with_(_densified(_i), then=SHOW))


def _grown(times: int, base: str = sql.CATALOG) -> str:
    pick = lambda a: sql.h(f"'{a}:0'", "n.object_id::VARCHAR")
    shift = lambda a: sql.u(f"'{a}:0'", "n.object_id::VARCHAR")
    before, own = base.rsplit("objects AS (", 1)
    return f"""{before}base AS ({own.rsplit(")", 1)[0]}),
fresh AS (SELECT object_id + c * (SELECT count(*) FROM base) AS object_id FROM base, range(1, {times}) t(c)),
objects AS (
  SELECT * FROM base UNION ALL
  SELECT n.object_id, b.x + 1.0 * ({shift("gx")} - 0.5), b.y + 1.0 * ({shift("gy")} - 0.5), {sql.tokens("d.text")}
  FROM fresh n JOIN base b ON b.object_id = {pick("gs")} % (SELECT count(*) FROM base) JOIN documents d ON d.doc_id = {pick("gd")} % (SELECT count(*) FROM documents))"""


def grown(s: SparkSession, d: str, times: int) -> DataFrame:
    return datasets.grow(datasets.catalog_like(s, d), datasets.read(s, d, "documents"), times)


add("grown_x2", lambda s, d: _shown(grown(s, d, 2)), with_(_grown(2), then=SHOW))

SHOW_QUERIES = "SELECT query_id, round(qx, 6) AS qx, round(qy, 6) AS qy, list_aggregate(qkw, 'string_agg', ',') AS qkw FROM queries"
for _k in KS:
    add(
        f"queries_k{_k}", lambda s, d, k=_k: catalog(s, d, k)[1].select("query_id", r6("qx"), r6("qy"), F.array_join("qkw", ",").alias("qkw")),
        with_(sql.CATALOG, sql.POSTINGS, sql.DICTIONARY, sql.queries(_k), then=SHOW_QUERIES),
    )

TEXT_QUERIES = f"""benchmark_words AS (SELECT item_id AS query_id, unnest(string_split_regex(lower(text), '[^a-z]+')) AS keyword, generate_subscripts(string_split_regex(lower(text), '[^a-z]+'), 1) AS pos FROM benchmark),
firsts AS (SELECT query_id, keyword, min(pos) AS pos FROM benchmark_words WHERE keyword IN (SELECT keyword FROM dictionary) GROUP BY query_id, keyword),
placed AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY pos, keyword) AS place FROM firsts)"""
add(
    "queries_of_texts", lambda s, d: workload.queries_of_texts(datasets.docs_like(s, d), datasets.read(s, d, "benchmark"), "item_id", "text").select("query_id", F.array_join("qkw", ",").alias("qkw")),
    with_(sql.DOCS, sql.POSTINGS, sql.DICTIONARY, TEXT_QUERIES, then="SELECT query_id, string_agg(keyword, ',' ORDER BY place) AS qkw FROM placed WHERE place <= 3 GROUP BY query_id"),
)

# ---- building blocks

CHAIN = sql.chain(sql.CATALOG, 3)


def block(name: str, make, then: str, k: int = 3, kind: str = "maxsum", more: str = "") -> None:
    add(name, lambda s, d: make(*catalog(s, d, k)), ",\n".join([sql.chain(sql.CATALOG, k, kind), *([more] if more else [])]) + "\n" + then)


block("relevant_objects", lambda o, q: relevant(o, q).select("query_id", "object_id", r6("dq"), "mask"), "SELECT query_id, object_id, round(dq, 6) AS dq, mask FROM relevant")
block("keyword_nn", lambda o, q: keyword_nn(o, q).select("query_id", "bit", "object_id", F.round("d", 6).alias("d")), "SELECT query_id, bit::INTEGER AS bit, object_id, round(dq, 6) AS d FROM nn")
block("nn_set", lambda o, q: bounds(o, q, "maxsum").select("query_id", F.explode("items").alias("i")).select("query_id", "i.id"), "SELECT query_id, object_id AS id FROM nn_members")
for _kind in KINDS:
    block(f"ring_bounds_{_kind}", lambda o, q, k=_kind: bounds(o, q, k).select("query_id", "feasible", r6("r_min"), F.round("best", 6).alias("r_max")), "SELECT query_id, feasible, round(r_min, 6) AS r_min, round(best, 6) AS r_max FROM limits", kind=_kind)
    block(f"ring_candidates_{_kind}", lambda o, q, k=_kind: ring(prepare(o, q, k)[1]).select("query_id", "object_id", r6("dq")), f"SELECT query_id, object_id, round(dq, 6) AS dq FROM ({sql.RING})", kind=_kind)
    block(
        f"pair_windows_{_kind}", lambda o, q, k=_kind: pair_windows(prepare(o, q, k)[1], k).select("query_id", "owner", "n_pairs", "n_window", r6("least"), r6("most")),
        f"""SELECT query_id, owner, count(*) AS n_pairs, count(*) FILTER (inside) AS n_window, round(min(d) FILTER (inside), 6) AS least, round(max(d) FILTER (inside), 6) AS most
FROM (SELECT query_id, owner, d, d >= {'odq' if _kind == 'diameter' else 'odq - least(adq, bdq)'} - 1e-9 AND d <= {'best' if _kind == 'diameter' else 'best - odq'} + 1e-9 AS inside FROM owner_pairs) GROUP BY query_id, owner""",
        kind=_kind, more=f"""ring_owners AS (SELECT query_id, object_id AS owner, x AS ox, y AS oy, dq AS odq, best FROM ({sql.RING})),
owner_pairs AS (
  SELECT o.query_id, o.owner, o.odq, o.best, a.dq AS adq, b.dq AS bdq, {sql.dist("a", "b")} AS d
  FROM ring_owners o JOIN cands a ON a.query_id = o.query_id AND a.dq <= o.odq + 1e-9 JOIN cands b ON b.query_id = o.query_id AND b.dq <= o.odq + 1e-9 AND a.object_id < b.object_id
  WHERE {sql.dist("a", "b")} + 1e-9 >= greatest(sqrt((a.x - o.ox) * (a.x - o.ox) + (a.y - o.oy) * (a.y - o.oy)), sqrt((b.x - o.ox) * (b.x - o.ox) + (b.y - o.oy) * (b.y - o.oy))))""",
    )
block("disk_candidates", lambda o, q: prepare(o, q, "maxsum")[1].select("query_id", "object_id", r6("dq"), "mask"), "SELECT query_id, object_id, round(dq, 6) AS dq, mask FROM cands")
block("neighborhood_sets", lambda o, q: (lambda lc: neighborhood_sets(ring(lc[1]), lc[1], "maxsum", prune=False).select("query_id", F.col("object_id").alias("owner"), F.explode("items").alias("i")).select("query_id", "owner", "i.id"))(prepare(o, q, "maxsum")), f"SELECT query_id, set_id AS owner, object_id AS id FROM ({sql.OWNER_SETS})", more=sql._around(sql.RING, True))
block("cover_check", lambda o, q: (lambda lc: lc[1].groupBy("query_id").agg((F.bit_or("mask") == (1 << 3) - 1).alias("covered")))(prepare(o, q, "maxsum")), "SELECT query_id, bit_or(mask) = 7 AS covered FROM cands GROUP BY query_id")


def _lens(o: DataFrame, q: DataFrame) -> DataFrame:
    """Objects that may join the nearest set's owners: in the query's disk and both pair owners' disks."""
    limits, cands = prepare(o, q, "maxsum")
    sets = set_cost(limits.where("feasible").select("query_id", "qx", "qy", "items"), "maxsum")
    a = cands.select("query_id", F.col("object_id").alias("pair_a"), F.col("x").alias("ax"), F.col("y").alias("ay"))
    b = cands.select("query_id", F.col("object_id").alias("pair_b"), F.col("x").alias("bx"), F.col("y").alias("by"))
    owners = sets.select("query_id", "query_dist", "pair_dist", "pair_a", "pair_b").join(a, ["query_id", "pair_a"]).join(b, ["query_id", "pair_b"])
    near = cands.select("query_id", "object_id", "x", "y", "dq").join(owners, "query_id")
    near = near.where((F.col("dq") <= loose(F.col("query_dist"))) & within("x", "y", "ax", "ay", loose(F.col("pair_dist"))) & within("x", "y", "bx", "by", loose(F.col("pair_dist"))))
    return near.select("query_id", "object_id")


_LENS = f"""pairs AS (
  SELECT a.query_id, a.object_id AS a, b.object_id AS b, a.x AS ax, a.y AS ay, b.x AS bx, b.y AS by, {sql.dist("a", "b")} AS d,
         row_number() OVER (PARTITION BY a.query_id ORDER BY {sql.dist("a", "b")} DESC, a.object_id, b.object_id) AS place
  FROM nn_members a JOIN nn_members b ON a.query_id = b.query_id AND a.object_id <= b.object_id)"""
block("lens_candidates", _lens, """SELECT c.query_id, c.object_id FROM cands c JOIN pairs p ON c.query_id = p.query_id AND p.place = 1
WHERE c.dq <= c.r_min * (1 + 1e-9) + 1e-9 AND sqrt((c.x - p.ax) * (c.x - p.ax) + (c.y - p.ay) * (c.y - p.ay)) <= p.d * (1 + 1e-9) + 1e-9
  AND sqrt((c.x - p.bx) * (c.x - p.bx) + (c.y - p.by) * (c.y - p.by)) <= p.d * (1 + 1e-9) + 1e-9""", more=_LENS)

# ---- index

PYRAMID = f"""leaves AS (SELECT keyword, least(greatest(floor(x * {index.SIDE} / {index.EXTENT}), 0), {index.SIDE - 1})::BIGINT AS cx, least(greatest(floor(y * {index.SIDE} / {index.EXTENT}), 0), {index.SIDE - 1})::BIGINT AS cy, x, y FROM postings),
pyramid AS (SELECT l AS level, keyword, cx >> l AS cx, cy >> l AS cy, count(*) AS n, min(x) AS min_x, max(x) AS max_x, min(y) AS min_y, max(y) AS max_y
  FROM leaves, range({index.LEVELS}) t(l) GROUP BY ALL)"""
add("pyramid", lambda s, d: index.build_pyramid(datasets.catalog_like(s, d)).select("level", "keyword", "cx", "cy", "n", *(r6(c) for c in ("min_x", "max_x", "min_y", "max_y"))), with_(sql.CATALOG, sql.POSTINGS, PYRAMID, then="SELECT level::INTEGER AS level, keyword, cx, cy, n, round(min_x, 6) AS min_x, round(max_x, 6) AS max_x, round(min_y, 6) AS min_y, round(max_y, 6) AS max_y FROM pyramid"))
block("pyramid_nn", lambda o, q: index.pyramid_nn(o, index.build_pyramid(o), q).select("query_id", "bit", "object_id", F.round("d", 6).alias("d")), "SELECT query_id, bit::INTEGER AS bit, object_id, round(dq, 6) AS d FROM nn")

_layouts: dict[tuple[str, str], str] = {}


def laid_out(s: SparkSession, d: str) -> index.Stored:
    """The catalog as a stored layout, written once a session and folder."""
    key = (s.sparkContext.applicationId, d)
    if key not in _layouts:
        path = f"{shared_folder(s)}/skcover/layout-{uuid.uuid4().hex}"
        index.write_layout(datasets.catalog_like(s, d), path)
        _layouts[key] = path
    return index.open_layout(s, _layouts[key])


def _on_layout(s: SparkSession, d: str, k: int = 3) -> tuple[index.Stored, DataFrame]:
    return laid_out(s, d), catalog(s, d, k)[1]


add("layout_nn", lambda s, d: keyword_nn(*_on_layout(s, d)).select("query_id", "bit", "object_id", F.round("d", 6).alias("d")), sql.chain(sql.CATALOG, 3) + "\nSELECT query_id, bit::INTEGER AS bit, object_id, round(dq, 6) AS d FROM nn")
for _kind in KINDS:
    add(f"layout_nearest_union_{_kind}", lambda s, d, c=_kind: whole(nearest_union(*_on_layout(s, d), c)), sql.nearest_union(sql.CATALOG, 3, _kind))
    add(f"layout_pivot_search_{_kind}", lambda s, d, c=_kind: whole(pivot_search(*_on_layout(s, d), c)), sql.pivot_search(sql.CATALOG, 3, _kind))
    for _k in (3, 9):
        add(f"layout_approx_{_kind}_k{_k}", lambda s, d, k=_k, c=_kind: whole(owner_approx(*_on_layout(s, d, k), c)), sql.owner_approx(sql.CATALOG, _k, _kind))
        add(f"layout_exact_{_kind}_k{_k}", lambda s, d, k=_k, c=_kind: exact_rows(owner_exact(*_on_layout(s, d, k), c), c), sql.exact(sql.CATALOG, _k, _kind))
add("rollup_levels", lambda s, d: index.build_pyramid(datasets.catalog_like(s, d)).rollup("level", "keyword").agg(F.sum("n").alias("n"), F.count("*").alias("cells")), with_(sql.CATALOG, sql.POSTINGS, PYRAMID, then="SELECT level::INTEGER AS level, keyword, sum(n)::BIGINT AS n, count(*) AS cells FROM pyramid GROUP BY ROLLUP (level, keyword)"))

# ---- costs

for _kind in KINDS:
    block(f"cost_{_kind}", lambda o, q, k=_kind: set_cost(bounds(o, q, k).where("feasible").select("query_id", "qx", "qy", "items"), k).select("query_id", r6("cost"), r6("query_dist"), r6("pair_dist")), f"SELECT l.query_id, round(best, 6) AS cost, round(c.r_min, 6) AS query_dist, round(dp, 6) AS pair_dist FROM limits l JOIN nn_cost c ON l.query_id = c.query_id WHERE feasible", kind=_kind)
add("cost_maxsum_alpha", lambda s, d: (lambda o, q: set_cost(bounds(o, q, "maxsum", 0.3).where("feasible").select("query_id", "qx", "qy", "items"), "maxsum", 0.3).select("query_id", r6("cost")))(*catalog(s, d)), sql.chain(sql.CATALOG, 3, "maxsum", 0.3) + "\nSELECT query_id, round(best, 6) AS cost FROM limits WHERE feasible")
block("owners_of_sets", lambda o, q: set_cost(bounds(o, q, "maxsum").where("feasible").select("query_id", "qx", "qy", "items"), "maxsum").select("query_id", "query_owner", "pair_a", "pair_b"), """SELECT p.query_id, f.object_id AS query_owner, a AS pair_a, b AS pair_b FROM pairs p
JOIN (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dq DESC, object_id) AS place FROM nn_members) f ON p.query_id = f.query_id AND f.place = 1 WHERE p.place = 1""", more=_LENS)

# ---- methods, strategies, baselines

for _kind in KINDS:
    for _k in KS:
        add(f"owner_approx_{_kind}_k{_k}", lambda s, d, k=_k, c=_kind: whole(owner_approx(*catalog(s, d, k), c)), sql.owner_approx(sql.CATALOG, _k, _kind))
        add(f"owner_exact_{_kind}_k{_k}", lambda s, d, k=_k, c=_kind: exact_rows(owner_exact(*catalog(s, d, k), c), c), sql.exact(sql.CATALOG, _k, _kind) if (_k, _kind) != (15, "diameter") else None)
    _exact3 = sql.exact(sql.CATALOG, 3, _kind)
    for _name, _set in {"per_owner": {"strategy": "per_owner"}, "rounds": {"strategy": "rounds"}, "frames": {"strategy": "frames"}, "bisect": {"pair_search": "bisect"}, "incremental": {"prune": frozenset(PRUNINGS)}, "seed_approx": {"seed": "approx"}}.items():
        add(f"owner_exact_{_kind}_{_name}", lambda s, d, c=_kind, x=_set: exact_rows(owner_exact(*catalog(s, d), c, **x), c), _exact3)
    add(f"nearest_union_{_kind}", lambda s, d, c=_kind: whole(nearest_union(*catalog(s, d), c)), sql.nearest_union(sql.CATALOG, 3, _kind))
    add(f"pivot_search_{_kind}", lambda s, d, c=_kind: whole(pivot_search(*catalog(s, d), c)), sql.pivot_search(sql.CATALOG, 3, _kind))
    add(f"pivot_search_all_{_kind}", lambda s, d, c=_kind: whole(pivot_search(*catalog(s, d), c, pivot="all")), sql.pivot_search(sql.CATALOG, 3, _kind, every=True))
    add(f"cover_enumeration_{_kind}", lambda s, d, c=_kind: exact_rows(cover_enumeration(*catalog(s, d), c), c), _exact3)
    add(f"cover_enumeration_heap_{_kind}", lambda s, d, c=_kind: exact_rows(cover_enumeration(*catalog(s, d), c, mode="heap"), c), _exact3)
    add(f"brute_force_{_kind}", lambda s, d, c=_kind: exact_rows(brute_force(*catalog(s, d), c), c), _exact3)
    add(f"all_owner_groups_{_kind}", lambda s, d, c=_kind: exact_rows(all_owner_groups(*catalog(s, d), c), c), _exact3)
    add(f"grid_ties_exact_{_kind}", lambda s, d, c=_kind: costs(owner_exact(*_grid(s, d), c)), sql.exact(sql.CATALOG_GRID, 3, _kind, answer=sql.COST_ANSWER))
    add(f"orders_exact_{_kind}_k3", lambda s, d, c=_kind: exact_rows(owner_exact(*_of(datasets.orders_like(s, d)), c), c), sql.exact(sql.ORDERS, 3, _kind))
    add(f"orders_approx_{_kind}_k3", lambda s, d, c=_kind: whole(owner_approx(*_of(datasets.orders_like(s, d)), c)), sql.owner_approx(sql.ORDERS, 3, _kind))
    add(f"docs_exact_{_kind}_k3", lambda s, d, c=_kind: exact_rows(owner_exact(*_of(datasets.docs_like(s, d), band=DOCS_BAND), c), c), sql.exact(sql.DOCS, 3, _kind, band=DOCS_BAND))
    add(f"docs_approx_{_kind}_k3", lambda s, d, c=_kind: whole(owner_approx(*_of(datasets.docs_like(s, d), band=DOCS_BAND), c)), sql.owner_approx(sql.DOCS, 3, _kind, band=DOCS_BAND))
    add(f"supplier_exact_{_kind}_k3", lambda s, d, c=_kind: exact_rows(owner_exact(*_of(datasets.supplier_like(s, d), n=20), c), c), sql.exact(sql.SUPPLIERS, 3, _kind, n=20))


def _members_hold(o: DataFrame, q: DataFrame, kind: str) -> DataFrame:
    """The exact sets read again from the objects: do they hold all words, and what do they cost?"""
    found = owner_exact(o, q, kind).where("feasible").select("query_id", F.explode("members").alias("object_id"))
    m = found.join(o, "object_id").join(q, "query_id")
    sets = m.groupBy("query_id").agg(F.first("qx").alias("qx"), F.first("qy").alias("qy"), F.bit_or(mask_of()).alias("mask"), F.first(F.size("qkw")).alias("k"), F.collect_set(F.struct(F.col("object_id").alias("id"), "x", "y")).alias("items"))
    return set_cost(sets, kind).select("query_id", (F.col("mask") == F.expr("(1L << k) - 1")).alias("covered"), r6("cost"))


for _kind in KINDS:
    for _k in (3, 6, 9):
        add(f"owner_exact_members_{_kind}_k{_k}", lambda s, d, k=_k, c=_kind: _members_hold(*catalog(s, d, k), c), sql.exact(sql.CATALOG, _k, _kind, answer="SELECT query_id, true AS covered, round(cost, 6) AS cost FROM exact_best"))
    for _k in (6, 9):
        add(f"nearest_union_{_kind}_k{_k}", lambda s, d, k=_k, c=_kind: whole(nearest_union(*catalog(s, d, k), c)), sql.nearest_union(sql.CATALOG, _k, _kind))
        add(f"pivot_search_{_kind}_k{_k}", lambda s, d, k=_k, c=_kind: whole(pivot_search(*catalog(s, d, k), c)), sql.pivot_search(sql.CATALOG, _k, _kind))
        add(f"cover_enumeration_{_kind}_k{_k}", lambda s, d, k=_k, c=_kind: exact_rows(cover_enumeration(*catalog(s, d, k), c, mode="heap"), c), sql.exact(sql.CATALOG, _k, _kind))


def _of(objects: DataFrame, k: int = 3, n: int = 50, band=(0.0, 0.4)) -> tuple[DataFrame, DataFrame]:
    return objects, workload.make_queries(objects, k, n, band)


def _grid(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    return _of(datasets.catalog_like(s, d, jitter=False))


ALPHAS = (0.1, 0.3, 0.5, 0.7, 0.9, 1.0)
for _a in ALPHAS:
    _tag = f"{round(_a * 100):03d}"
    add(f"owner_exact_alpha_{_tag}", lambda s, d, a=_a: exact_rows(owner_exact(*catalog(s, d), "maxsum", a), "maxsum" if a < 1 else "diameter"), sql.exact(sql.CATALOG, 3, "maxsum", _a, answer=None if _a < 1 else sql.EXACT_ANSWER["diameter"]))
    add(f"owner_approx_alpha_{_tag}", lambda s, d, a=_a: whole(owner_approx(*catalog(s, d), "maxsum", a)), sql.owner_approx(sql.CATALOG, 3, "maxsum", _a))
add("nearest_union_alpha", lambda s, d: whole(nearest_union(*catalog(s, d), "maxsum", 0.3)), sql.nearest_union(sql.CATALOG, 3, "maxsum", 0.3))

# ---- measures

METHODS = {"owner_approx": owner_approx, "nearest_union": nearest_union, "pivot_search": pivot_search}


def _ratios(o: DataFrame, q: DataFrame, kind: str, alpha: float | None = None) -> DataFrame:
    exact = hold(owner_exact(o, q, kind, alpha))
    every = None
    for f in METHODS.values():
        r = measure.ratios(f(o, q, kind, alpha), exact)
        every = r if every is None else every.union(r)
    return every


def _ratio_ctes(kind: str, k: int = 3, objects: str = sql.CATALOG, alpha: float | None = None, **kw) -> str:
    """All methods' costs beside the least ones, in one text."""
    far = "far AS (SELECT query_id, object_id FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dq DESC, object_id DESC) AS place FROM nn_members) WHERE place = 1)"
    pivots = "pivots AS (SELECT n.query_id, min(n.bit) AS bit FROM nn n JOIN far f ON n.query_id = f.query_id AND n.object_id = f.object_id GROUP BY n.query_id)"
    # no nearest holder of a pivot lies farther out than this; the twins of the pivot search alone do without
    reach = f"(2 * l.best / {alpha or 1.0} + l.r_min) * (1 + 1e-9) + 1e-9"
    whole = f"""free_holders AS (SELECT r.*, h.bit FROM relevant r JOIN hits h ON r.query_id = h.query_id AND r.object_id = h.object_id JOIN limits l ON r.query_id = l.query_id WHERE r.dq <= {reach})"""
    owners = "SELECT DISTINCT c.* FROM cands c JOIN pivots p ON c.query_id = p.query_id WHERE (c.mask >> p.bit::INT) & 1 = 1"
    again = sql._around(owners, False).replace("owners AS", "p_owners AS").replace("FROM owners o", "FROM p_owners o").replace("near AS", "p_near AS").replace("whole AS", "p_whole AS").replace("FROM near GROUP", "FROM p_near GROUP").replace("JOIN holders h", "JOIN free_holders h")
    p_sets = sql.OWNER_SETS.replace("FROM near n JOIN whole w", "FROM p_near n JOIN p_whole w").replace("FROM owners o JOIN whole w", "FROM p_owners o JOIN p_whole w")
    return ",\n".join([
        sql.chain(objects, k, kind, alpha, **kw), sql.exact_ctes(k, kind, alpha), sql._around(sql.RING, True), far, pivots, whole, again,
        sql.pick(sql.SEED_SETS, kind, alpha, "nu"), sql.pick(f"{sql.OWNER_SETS} UNION {sql.SEED_SETS}", kind, alpha, "oa"), sql.pick(f"{p_sets} UNION {sql.SEED_SETS}", kind, alpha, "ps"),
        """ratios AS (SELECT m.method, m.cost, CASE WHEN e.cost > 0 THEN m.cost / e.cost ELSE 1.0 END AS ratio FROM exact_best e JOIN (
  SELECT 'owner_approx' AS method, query_id, cost FROM oa_best UNION ALL SELECT 'nearest_union', query_id, cost FROM nu_best UNION ALL SELECT 'pivot_search', query_id, cost FROM ps_best) m ON m.query_id = e.query_id)""",
    ])


def _bound_curve(o: DataFrame, q: DataFrame, kind: str) -> DataFrame:
    _, cands = prepare(o, q, kind)
    return measure.curve(neighborhood_sets(ring(cands), cands, kind, prune=False), kind)


for _kind in KINDS:
    add(f"ratio_summary_{_kind}", lambda s, d, c=_kind: measure.ratio_summary(_ratios(*catalog(s, d), c)), _ratio_ctes(_kind) + "\nSELECT method, round(avg(ratio), 6) AS mean_ratio, round(max(ratio), 6) AS max_ratio, round(quantile_cont(ratio, 0.5), 6) AS median_ratio, count(*) AS n_queries FROM ratios GROUP BY method")
    add(f"share_exact_{_kind}", lambda s, d, c=_kind: measure.share_exact(_ratios(*catalog(s, d), c)), _ratio_ctes(_kind) + "\nSELECT method, count(*) FILTER (ratio <= 1 + 1e-9) AS n_exact, count(*) AS n_queries FROM ratios GROUP BY method")
    _factor = "CASE method " + " ".join(f"WHEN '{m}' THEN {v!r}::DOUBLE" for (m, k), v in FACTORS.items() if k == _kind) + " END"
    add(f"bound_check_{_kind}", lambda s, d, c=_kind: measure.bound_check(_ratios(*catalog(s, d), c), c), _ratio_ctes(_kind) + f"\nSELECT method, round({_factor}, 6) AS factor, max(ratio) <= {_factor} + 1e-9 AS holds FROM ratios GROUP BY method")
    add(f"bound_curve_{_kind}", lambda s, d, c=_kind: _bound_curve(*catalog(s, d), c), sql.curve(sql.CATALOG, 3, _kind))
    add(f"work_counters_{_kind}", lambda s, d, c=_kind: (lambda r: r.select("query_id", *(F.col("work")[x].alias(x) for x in ("relevant", "owners", "pairs", "checks", "covers"))))(owner_exact(*catalog(s, d, 6), c, prune=BY_PAIRS, counters=True)))

# ---- experiments

#: Published settings: numbers of keywords, growth of the word sets, numbers of objects (of the least one), weights.
DENSITIES = (1, 2, 4, 6, 8, 10)
SCALES = (1, 2, 3, 4, 5)
#: Partial covers of one query after which the exhaustive competitor counts as not finished.
MOST_COVERS = 100_000
_STRIDE = 1000


def _stacked(sets: list[tuple[str, DataFrame, list[tuple[str, DataFrame]]]]) -> tuple[DataFrame, DataFrame, list[str]]:
    """Several object sets with their query sets as one of each: words and ids of a set are marked with its number, so
    one run of a method searches all settings.  Words that no query of a set asks for are left behind.  Query ids are
    setting * ``_STRIDE`` + id."""
    names: list[str] = []
    objects = queries = None
    for n, (mark, o, own) in enumerate(sets):
        o = workload.asked_only(o, *(q for _, q in own))
        tag = lambda c, m=mark: F.transform(c, lambda w: F.concat(F.lit(m), w)) if m else F.col(c)
        o = o.select((F.col("object_id") + n * (1 << 40)).alias("object_id"), "x", "y", tag("kw").alias("kw"))
        objects = o if objects is None else objects.unionByName(o)
        for name, q in own:
            q = q.select((F.col("query_id") + len(names) * _STRIDE).alias("query_id"), "qx", "qy", tag("qkw").alias("qkw"))
            queries = q if queries is None else queries.unionByName(q)
            names.append(name)
    return settle(objects), settle(queries), names


def _written(*frames: DataFrame) -> list[DataFrame]:
    """The frames as written tables; what was held to make them is let go."""
    out = [settle(df) for df in frames]
    let_go()
    return out


def _sweep(stacked: tuple[DataFrame, DataFrame, list[str]], kind: str, alpha: float | None = None, competitor: bool = True) -> DataFrame:
    """(setting, method, mean cost, mean and largest ratio, exact, not finished, queries) for every setting.

    What the methods start from and the rows of each are written tables, the sets being such already: a plan has one
    method's steps, not those of all methods and sets, whose nested plans and their text filled the driver."""
    o, q, names = stacked
    prepared = _written(*prepare(o, q, kind, alpha))
    ways = {"owner_exact": owner_exact, **METHODS}
    if competitor:
        ways["cover_enumeration"] = partial(cover_enumeration, mode="heap", max_partial_covers=MOST_COVERS)
    runs = {m: _written(f(o, q, kind, alpha, prepared=prepared))[0] for m, f in ways.items()}
    least = runs["owner_exact"].where("feasible").select("query_id", F.col("cost").alias("least"))
    setting = F.element_at(F.array(*map(F.lit, names)), (F.floor(F.col("query_id") / _STRIDE) + 1).cast("int"))
    rows = None
    for method, r in runs.items():
        r = r.where("feasible").select("query_id", F.lit(method).alias("method"), "cost", (F.col("status") == "limit").alias("cut"))
        rows = r if rows is None else rows.union(r)
    cost, ratio = (F.when(~F.col("cut"), c) for c in (F.col("cost"), F.when(F.col("least") > 0, F.col("cost") / F.col("least")).otherwise(1.0)))
    return rows.join(least, "query_id").groupBy(setting.alias("setting"), "method").agg(
        F.round(F.avg(cost), 4).alias("mean_cost"), F.round(F.avg(ratio), 6).alias("mean_ratio"), F.round(F.max(ratio), 6).alias("max_ratio"), F.count_if(ratio <= 1 + 1e-9).alias("n_exact"), F.count_if("cut").alias("n_limit"), F.count("*").alias("n_queries")
    )


def _sweep_sql(cells: list[tuple[str, str]], competitor: bool = True) -> str:
    """The same from (setting, CTEs of ``_ratio_ctes``); exact searches are the least cost itself."""
    exact = "UNION ALL SELECT 'owner_exact', cost, 1.0 FROM exact_best" + (" UNION ALL SELECT 'cover_enumeration', cost, 1.0 FROM exact_best" if competitor else "")
    one = "SELECT * FROM ({ctes}\nSELECT '{name}' AS setting, method, round(avg(cost), 4) AS mean_cost, round(avg(ratio), 6) AS mean_ratio, round(max(ratio), 6) AS max_ratio, count(*) FILTER (ratio <= 1 + 1e-9) AS n_exact, 0::BIGINT AS n_limit, count(*) AS n_queries FROM (SELECT method, cost, ratio FROM ratios {exact}) GROUP BY method)"
    return "\nUNION ALL\n".join(one.format(ctes=ctes, name=name, exact=exact) for name, ctes in cells)


def _over_k(make, band=(0.0, 0.4)):
    def run(s: SparkSession, d: str, ks) -> tuple[DataFrame, DataFrame, list[str]]:
        o = hold(make(s, d))
        known, box = hold(workload.dictionary(o)), o.agg(*workload.box_of()).first()
        return _stacked([("", o, [(f"k={k}", workload.make_queries(o, k, 50, band, known=known, box=box)) for k in ks])])

    return run


#: Object sets with their numbers of keywords: those that the SQL twins carry, and those above.
_EXP_SETS = {
    "": (_over_k(datasets.catalog_like), sql.CATALOG, (0.0, 0.4), (3, 6, 9)), "_orders": (_over_k(datasets.orders_like), sql.ORDERS, (0.0, 0.4), (3, 6, 9)),
    "_docs": (_over_k(datasets.docs_like, DOCS_BAND), sql.DOCS, DOCS_BAND, (3, 6)),
}


def _dense(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame, list[str]]:
    base = hold(datasets.catalog_like(s, d))
    sets = [(i, hold(datasets.densify(base, i))) for i in DENSITIES]
    return _stacked([(f"{i}|", o, [(f"i={i}", workload.make_queries(o, 3))]) for i, o in sets])


SCALE_BAND = (0.0, 0.01)


def _scaled(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame, list[str]]:
    """The orders, grown; a smaller set is the part of the largest one with the lower ids.

    The whole grown set is not made: its words are counted by document, and only those that are asked for meet objects."""
    base, docs = settle(datasets.orders_like(s, d)), datasets.read(s, d, "documents")
    counts, boxes = _written(*datasets.grown_counts(base, docs, SCALES[-1]))
    queries = []
    for t in SCALES:
        known = workload.ranked(counts.where(F.col("copy") < t).groupBy("keyword").agg(F.sum("df").alias("df")))
        box = boxes.where(F.col("copy") < t).agg(F.min("x0").alias("x0"), F.max("x1").alias("x1"), F.min("y0").alias("y0"), F.max("y1").alias("y1")).first()
        queries.append(workload.make_queries(base, 3, 50, SCALE_BAND, known=known, box=box))
    n, most = base.count(), settle(datasets.grow(base, docs, SCALES[-1], only=workload.asked_words(*queries)))
    return _stacked([(f"{t}|", most.where(F.col("object_id") < t * n), [(f"x{t}", q)]) for t, q in zip(SCALES, queries, strict=True)])


for _kind in KINDS:
    for _name, (_make, _cte, _band, _ks) in _EXP_SETS.items():
        add(f"exp_k_{_kind}{_name}", lambda s, d, c=_kind, m=_make, ks=_ks: _sweep(m(s, d, ks), c), _sweep_sql([(f"k={k}", _ratio_ctes(_kind, k, _cte, band=_band)) for k in _ks]))
        add(f"exp_k_high_{_kind}{_name}", lambda s, d, c=_kind, m=_make, ks=_ks: _sweep(m(s, d, [k for k in KS if k not in ks]), c))
    add(f"exp_keywords_per_object_{_kind}", lambda s, d, c=_kind: _sweep(_dense(s, d), c), _sweep_sql([(f"i={i}", _ratio_ctes(_kind, 3, _densified(i) if i > 1 else sql.CATALOG)) for i in DENSITIES]))
    add(f"exp_scale_{_kind}", lambda s, d, c=_kind: _sweep(_scaled(s, d), c), _sweep_sql([(f"x{t}", _ratio_ctes(_kind, 3, _grown(t, sql.ORDERS) if t > 1 else sql.ORDERS, band=SCALE_BAND)) for t in SCALES]))


def _alphas(s: SparkSession, d: str) -> DataFrame:
    out = None
    o, q = map(settle, catalog(s, d))
    for a in ALPHAS:
        r = _sweep((o, q, [f"alpha={a}"]), "maxsum", a, competitor=False)
        out = r if out is None else out.union(r)
    return out


add("exp_alpha", _alphas, _sweep_sql([(f"alpha={a}", _ratio_ctes("maxsum", 3, alpha=a)) for a in ALPHAS], competitor=False))


def _ablation(s: SparkSession, d: str) -> DataFrame:
    out = None
    o, q = map(hold, catalog(s, d, 6))
    for off in (None, *(p for p in PRUNINGS if p in BY_PAIRS)):
        r = owner_exact(o, q, "maxsum", prune=BY_PAIRS - {off}, counters=True)
        row = r.agg(F.lit(f"without {off}" if off else "all").alias("setting"), F.round(F.avg("cost"), 6).alias("mean_cost"), *(F.sum(F.col("work")[x]).alias(x) for x in ("owners", "pairs", "checks", "covers")))
        out = row if out is None else out.union(row)
    return out


add("exp_ablation", _ablation)

# ---- surrounding operators

PIVOT = ",\n".join([CHAIN, "far AS (SELECT query_id, object_id FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dq DESC, object_id DESC) AS place FROM nn_members) WHERE place = 1)", "pivots AS (SELECT n.query_id, min(n.bit) AS bit FROM nn n JOIN far f ON n.query_id = f.query_id AND n.object_id = f.object_id GROUP BY n.query_id)"])


def _pivot_terms(o: DataFrame, q: DataFrame) -> DataFrame:
    lim = bounds(o, q, "maxsum").where("feasible")
    return lim.select("query_id", F.element_at("qkw", F.array_min("far_bits") + 1).alias("keyword"), "r_min", "qx", "qy")


add("semi_join_pivot_holders", lambda s, d: (lambda o, q: workload.postings(o).join(_pivot_terms(o, q).select("keyword").distinct(), "keyword", "left_semi").select("object_id", "keyword"))(*catalog(s, d)), PIVOT + "\nSELECT object_id, keyword FROM postings WHERE keyword IN (SELECT qkw[(p.bit + 1)::INT] FROM pivots p JOIN queries q ON p.query_id = q.query_id)")
add(
    "anti_join_closer_holders", lambda s, d: (lambda o, q: keyword_nn(o, q).select("query_id", "bit", "object_id").join(bounds(o, q, "maxsum").select("query_id", F.explode("far_bits").alias("bit")), ["query_id", "bit"], "left_anti"))(*catalog(s, d)),
    PIVOT + "\nSELECT n.query_id, n.bit::INTEGER AS bit, n.object_id FROM nn n WHERE NOT EXISTS (SELECT 1 FROM far f WHERE f.query_id = n.query_id AND f.object_id = n.object_id)",
)
add("interval_join_ring", lambda s, d: (lambda o, q: relevant(o, q).join(everywhere(bounds(o, q, "maxsum").select("query_id", "r_min", "best")), "query_id").where(F.col("dq").between(F.col("r_min") - 1e-6, F.col("best") + 1e-6)).groupBy("query_id").agg(F.count("*").alias("n")))(*catalog(s, d)), CHAIN + "\nSELECT r.query_id, count(*) AS n FROM relevant r JOIN limits l ON r.query_id = l.query_id WHERE r.dq BETWEEN l.r_min - 1e-6 AND l.best + 1e-6 GROUP BY r.query_id")
add("asof_moving_query", lambda s, d: stream.asof_positions(datasets.events_like(datasets.read(s, d, "events"))), with_(sql.EVENTS, then=stream.ASOF_SQL))
add("cube_report", lambda s, d: _reports(s, d, lambda r: r.cube("k", "method").agg(F.round(F.avg("cost"), 6).alias("mean_cost"), F.count("*").alias("n"))))


def _reports(s: SparkSession, d: str, group) -> DataFrame:
    out = None
    for k in (3, 6):
        for m, f in (("nearest_union", nearest_union), ("owner_approx", owner_approx)):
            r = f(*catalog(s, d, k)).where("feasible").select(F.lit(k).alias("k"), F.lit(m).alias("method"), "cost")
            out = r if out is None else out.union(r)
    return group(out)


def _report_sql(group: str) -> str:
    parts = [f"SELECT {k} AS k, '{m}' AS method, cost FROM ({f(sql.CATALOG, k, 'maxsum').replace('round(b.cost, 6)', 'b.cost')}) WHERE feasible" for k in (3, 6) for m, f in (("nearest_union", sql.nearest_union), ("owner_approx", sql.owner_approx))]
    return f"SELECT k, method, round(avg(cost), 6) AS mean_cost, count(*) AS n FROM ({' UNION ALL '.join(parts)}) GROUP BY {group}"


ORACLES["cube_report"] = _report_sql("CUBE (k, method)")
add("grouping_sets_report", lambda s, d: _reports(s, d, _grouping_sets), _report_sql("GROUPING SETS ((k), (method))"))


def _grouping_sets(r: DataFrame) -> DataFrame:
    r.createOrReplaceTempView("skcover_results")
    return r.sparkSession.sql("SELECT k, method, round(avg(cost), 6) AS mean_cost, count(*) AS n FROM skcover_results GROUP BY GROUPING SETS ((k), (method))")


def _owner_costs(o: DataFrame, q: DataFrame) -> DataFrame:
    limits, cands = prepare(o, q, "maxsum")
    return set_cost(neighborhood_sets(ring(cands), cands, "maxsum", prune=False), "maxsum").select("query_id", F.col("object_id").alias("owner"), F.col("query_dist").alias("dq"), "cost")


_PARTS = [CHAIN, sql._around(sql.RING, True), sql.pick(sql.OWNER_SETS, "maxsum", None)]
add("window_running_best", lambda s, d: _owner_costs(*catalog(s, d)).select("query_id", "owner", F.round(F.min("cost").over(W.partitionBy("query_id").orderBy("dq", "owner").rowsBetween(W.unboundedPreceding, 0)), 6).alias("running_best")), ",\n".join(_PARTS) + "\nSELECT query_id, set_id AS owner, round(min(dq + dp) OVER (PARTITION BY query_id ORDER BY dq, set_id ROWS UNBOUNDED PRECEDING), 6) AS running_best FROM sets_parts")
add("topk_sets", lambda s, d: _owner_costs(*catalog(s, d)).withColumn("place", F.row_number().over(W.partitionBy("query_id").orderBy(F.round("cost", 6), "owner"))).where("place <= 3").select("query_id", "place", "owner", r6("cost")), ",\n".join(_PARTS) + "\nSELECT query_id, place::INTEGER AS place, owner, cost FROM (SELECT query_id, set_id AS owner, round(dq + dp, 6) AS cost, row_number() OVER (PARTITION BY query_id ORDER BY round(dq + dp, 6), set_id) AS place FROM sets_parts) WHERE place <= 3")
add("rank_percent_of_sets", lambda s, d: _owner_costs(*catalog(s, d)).withColumn("c", F.round("cost", 6)).select("query_id", "owner", F.rank().over(W.partitionBy("query_id").orderBy("c")).alias("rank"), F.dense_rank().over(W.partitionBy("query_id").orderBy("c")).alias("dense"), F.round(F.percent_rank().over(W.partitionBy("query_id").orderBy("c")), 6).alias("pct")), ",\n".join(_PARTS) + "\nSELECT query_id, set_id AS owner, (rank() OVER w)::INTEGER AS rank, (dense_rank() OVER w)::INTEGER AS dense, round(percent_rank() OVER w, 6) AS pct FROM (SELECT *, round(dq + dp, 6) AS c FROM sets_parts) WINDOW w AS (PARTITION BY query_id ORDER BY c)")


def _setops(o: DataFrame, q: DataFrame) -> DataFrame:
    """Intersection of two disks less a third, as set operations on ids."""
    disk = lambda x, y, r: o.where(within("x", "y", F.lit(x), F.lit(y), r)).select("object_id")
    return disk(400.0, 500.0, 300.0).intersect(disk(600.0, 500.0, 300.0)).exceptAll(disk(500.0, 700.0, 200.0))


_DISK = "SELECT object_id FROM objects WHERE sqrt((x - {0}) * (x - {0}) + (y - {1}) * (y - {1})) <= {2}"
add("setops_disks", lambda s, d: _setops(*catalog(s, d)), with_(sql.CATALOG, then=f"({_DISK.format(400.0, 500.0, 300.0)} INTERSECT {_DISK.format(600.0, 500.0, 300.0)}) EXCEPT {_DISK.format(500.0, 700.0, 200.0)}"))
add("tokenize_docs", lambda s, d: datasets.read(s, d, "documents").select("doc_id", F.array_join(F.array_sort(datasets.tokens("text")), ",").alias("words")), f"SELECT doc_id, coalesce(list_aggregate(list_sort({sql.tokens('text')}), 'string_agg', ','), '') AS words FROM documents")
add("json_event_keywords", lambda s, d: datasets.events_like(datasets.read(s, d, "events")).select("object_id", F.array_join("kw", ",").alias("kw")), with_(sql.EVENTS, then="SELECT object_id, list_aggregate(kw, 'string_agg', ',') AS kw FROM objects"))
add("approx_distinct_keywords", lambda s, d: (lambda w: w.agg(F.count_distinct("keyword").alias("n_keywords"), (F.abs(F.approx_count_distinct("keyword", 0.02) / F.count_distinct("keyword") - 1) <= 0.08).alias("near")))(workload.postings(datasets.docs_like(s, d))), with_(sql.DOCS, sql.POSTINGS, then="SELECT count(DISTINCT keyword) AS n_keywords, true AS near FROM postings"))
add("udf_set_cost", lambda s, d: (lambda o, q: api.udf_costs(bounds(o, q, "maxsum").where("feasible")))(*catalog(s, d)), CHAIN + "\nSELECT query_id, round(best, 6) AS cost FROM limits WHERE feasible")
add("udaf_diameter", lambda s, d: (lambda o, q: api.udaf_diameters(bounds(o, q, "maxsum").where("feasible")))(*catalog(s, d)), CHAIN + "\nSELECT query_id, round(dp, 6) AS diameter FROM nn_cost WHERE query_id IN (SELECT query_id FROM limits WHERE feasible)")
add("udtf_collective_search", lambda s, d: api.search_by_sql(s, *catalog(s, d)).select("query_id", r6("cost")), sql.exact(sql.CATALOG, 3, "maxsum", answer="SELECT l.query_id, round(b.cost, 6) AS cost FROM limits l JOIN exact_best b ON l.query_id = b.query_id WHERE l.feasible"))
add("data_source_queries", lambda s, d: api.queries_from_source(s, datasets.catalog_like(s, d), 3).select("query_id", F.array_join("qkw", ",").alias("qkw")), with_(sql.CATALOG, sql.POSTINGS, sql.DICTIONARY, sql.queries(3), then="SELECT query_id, list_aggregate(qkw, 'string_agg', ',') AS qkw FROM queries"))
add("api_search", lambda s, d: exact_rows(api.collective_search(*catalog(s, d), method="owner_exact"), "maxsum"), sql.exact(sql.CATALOG, 3, "maxsum"))

# ---- stream

for _n, _f in stream.QUERIES.items():
    add(_n, _f, stream.ORACLES.get(_n))
for _kind in KINDS:
    add(f"stream_window_approx_{_kind}", lambda s, d, c=_kind: whole(stream.window_approx(s, d, c)), sql.owner_approx(stream.HOURLY_SQL, 2, _kind, asked=stream.HOURLY_ASKED))
    add(f"moving_search_{_kind}", lambda s, d, c=_kind: whole(stream.moving_search(s, d, c)), sql.owner_approx(sql.EVENTS, 3, _kind, asked=stream.MOVING_ASKED))

# ---- extensions

add("cost_per_object", lambda s, d: owner_approx(*catalog(s, d)).where("feasible").select("query_id", F.round(F.col("cost") / F.col("n_members"), 6).alias("cost_per_object")), ",\n".join([CHAIN, sql._around(sql.RING, True), sql.pick(f"{sql.OWNER_SETS} UNION {sql.SEED_SETS}", "maxsum", None)]) + "\nSELECT query_id, round(cost / n, 6) AS cost_per_object FROM sets_best")
add("route_cost", lambda s, d: api.route_cost(*catalog(s, d)), ",\n".join([CHAIN, sql._around(sql.RING, True), sql.pick(f"{sql.OWNER_SETS} UNION {sql.SEED_SETS}", "maxsum", None)]) + """,
stops AS (SELECT m.query_id, m.object_id, m.x, m.y FROM sets m JOIN sets_best b ON m.query_id = b.query_id AND m.set_id = b.set_id),
ways AS (
  SELECT query_id, qx AS x, qy AS y, []::BIGINT[] AS seen, 0.0::DOUBLE AS route FROM queries WHERE query_id IN (SELECT query_id FROM sets_best)
  UNION ALL SELECT w.query_id, s.x, s.y, list_append(w.seen, s.object_id), w.route + sqrt((s.x - w.x) * (s.x - w.x) + (s.y - w.y) * (s.y - w.y))
  FROM ways w JOIN stops s ON s.query_id = w.query_id AND NOT list_contains(w.seen, s.object_id))
SELECT w.query_id, round(min(route), 6) AS route, 'ok' AS status FROM ways w JOIN sets_best b ON w.query_id = b.query_id AND len(w.seen) = b.n GROUP BY w.query_id""")
