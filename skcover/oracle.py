"""The same data sets, queries and methods in another SQL dialect (DuckDB), for the correctness gate.

Every text is self-contained: it rebuilds objects and queries from the tables.  Costs are compared
after rounding to six digits.
"""

from __future__ import annotations

import math


def u(*parts: str) -> str:
    return f"({h(*parts)} / 4294967296.0)"


def h(*parts: str) -> str:
    return f"(('0x' || substr(md5({' || chr(58) || '.join(parts)}), 1, 8))::BIGINT)"


CATALOG = f"""objects AS (
  SELECT p_partkey AS object_id, (p_retailprice - 900.0) * 10.0 AS x, 20.0 * p_size - 20.0 * {u("'y'", "p_partkey::VARCHAR")} AS y,
         list_distinct(list_concat(string_split(p_name, ' '), [p_brand, p_type])) AS kw
  FROM part)"""
CATALOG_GRID = """objects AS (
  SELECT p_partkey AS object_id, (p_retailprice - 900.0) * 10.0 AS x, 20.0 * p_size AS y,
         list_distinct(list_concat(string_split(p_name, ' '), [p_brand, p_type])) AS kw
  FROM part)"""
ORDERS = """line_words AS (
  SELECT l_orderkey, list_distinct(flatten(list(list_concat(string_split(p_name, ' '), [p_brand, p_type])))) AS words
  FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY l_orderkey),
objects AS (
  SELECT o_orderkey AS object_id, o_totalprice / 500.0 AS x, date_diff('day', DATE '1995-01-01', o_orderdate::DATE) / 2.404::DOUBLE AS y,
         list_distinct(list_filter(list_concat(['st_' || o_orderstatus, o_orderpriority, c_mktsegment, 'nation_' || c_nationkey], coalesce(words, [])), lambda t: t IS NOT NULL)) AS kw
  FROM orders LEFT JOIN customer ON o_custkey = c_custkey LEFT JOIN line_words ON o_orderkey = l_orderkey)"""


def tokens(text: str) -> str:
    return f"list_distinct(list_filter(string_split_regex(lower(coalesce({text}, '')), '[^a-z]+'), lambda w: length(w) >= 3))"


DOCS = f"""places AS (
  SELECT vec_id * 4 + s AS object_id, 500 + 1000 * embedding[(2 * s + 1)::INT]::DOUBLE AS x, 500 + 1000 * embedding[(2 * s + 2)::INT]::DOUBLE AS y
  FROM embeddings, range(4) r(s)),
doc_words AS (SELECT doc_id, {tokens("text")} AS kw FROM documents),
objects AS (
  SELECT object_id, x, y, kw FROM places JOIN doc_words ON doc_id = {h("'doc'", "object_id::VARCHAR")} % (SELECT count(*) FROM documents))"""
GOOD = DOCS.replace("objects AS (", "every_object AS (").replace("SELECT object_id, x, y, kw FROM places", "SELECT object_id, x, y, kw, doc_id FROM places") + """,
objects AS (SELECT object_id, x, y, kw FROM every_object WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1 AND toxic = 0))"""
SUPPLIERS = f"""supplied AS (
  SELECT l_suppkey, list_distinct(flatten(list([p_brand, p_type]))) AS words FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY l_suppkey),
objects AS (
  SELECT s_suppkey AS object_id, (s_acctbal + 1000.0) / 11.0 AS x, 1000.0 * {u("'sy'", "s_suppkey::VARCHAR")} AS y,
         list_distinct(list_filter(list_concat([r_name], coalesce(words, [])), lambda t: t IS NOT NULL)) AS kw
  FROM supplier LEFT JOIN (nation JOIN region ON n_regionkey = r_regionkey) ON s_nationkey = n_nationkey LEFT JOIN supplied ON s_suppkey = l_suppkey)"""
EVENTS = """objects AS (
  SELECT event_id AS object_id, (hour(ts) * 60 + minute(ts)) * 1000.0 / 1440.0 AS x, least(value, 500.0) * 2.0 AS y,
         list_filter([event_type, 'k' || floor((props::JSON ->> '$.k')::INT / 10)::BIGINT, 'u' || (user_id % 20)], lambda t: t IS NOT NULL) AS kw, ts
  FROM events)"""

POSTINGS = "postings AS (SELECT object_id, x, y, unnest(kw) AS keyword FROM objects)"
DICTIONARY = """dictionary AS (
  SELECT keyword, (row_number() OVER (ORDER BY df DESC, keyword) - 1)::INTEGER AS keyword_id, df,
         (row_number() OVER (ORDER BY df DESC, keyword) - 1) / (count(*) OVER ())::DOUBLE AS pct
  FROM (SELECT keyword, count(*) AS df FROM postings GROUP BY keyword))"""


def queries(k: int, n: int = 50, band: tuple[float, float] = (0.0, 0.4), seed: int = 1) -> str:
    return f"""box AS (SELECT min(x) AS x0, max(x) AS x1, min(y) AS y0, max(y) AS y1 FROM objects),
drawn AS (
  SELECT i AS query_id, keyword, row_number() OVER (PARTITION BY i ORDER BY md5('qk:{seed}:' || i || ':' || keyword), keyword) AS place
  FROM range({n}) r(i), (SELECT keyword FROM dictionary WHERE pct >= {band[0]} AND pct < {band[1]})),
queries AS (
  SELECT query_id, min(x0 + (x1 - x0) * {u(f"'qx:{seed}'", "query_id::VARCHAR")}) AS qx, min(y0 + (y1 - y0) * {u(f"'qy:{seed}'", "query_id::VARCHAR")}) AS qy,
         list(keyword ORDER BY place) AS qkw
  FROM drawn, box WHERE place <= {k} GROUP BY query_id)"""


def weigh(kind: str, alpha: float | None, dq: str, dp: str) -> str:
    if kind == "diameter":
        return f"greatest({dq}, {dp})"
    return f"({dq} + {dp})" if alpha is None else f"({alpha} * {dq} + {1 - alpha} * {dp})"


def dist(a: str, b: str) -> str:
    ax, ay = (f"{a}.x", f"{a}.y") if a != "q" else ("q.qx", "q.qy")
    bx, by = (f"{b}.x", f"{b}.y") if b != "q" else ("q.qx", "q.qy")
    return f"sqrt(({ax} - {bx}) * ({ax} - {bx}) + ({ay} - {by}) * ({ay} - {by}))"


RELEVANT = f"""terms AS (SELECT query_id, qx, qy, unnest(qkw) AS keyword, generate_subscripts(qkw, 1) - 1 AS bit FROM queries),
hits AS (SELECT q.query_id, q.bit, p.object_id, p.x, p.y, {dist("p", "q")} AS dq FROM postings p JOIN terms q ON p.keyword = q.keyword),
relevant AS (SELECT query_id, object_id, min(x) AS x, min(y) AS y, min(dq) AS dq, bit_or(1::BIGINT << bit) AS mask FROM hits GROUP BY query_id, object_id)"""


def bounds(kind: str, alpha: float | None) -> str:
    """nn, nearest set members, and one row a query with best and r_min."""
    return f"""nn AS (
  SELECT query_id, bit, object_id, x, y, dq FROM (SELECT *, row_number() OVER (PARTITION BY query_id, bit ORDER BY dq, object_id) AS place FROM hits) WHERE place = 1),
nn_members AS (SELECT DISTINCT query_id, object_id, x, y, dq FROM nn),
nn_cost AS (SELECT a.query_id, max(a.dq) AS r_min, max({dist("a", "b")}) AS dp FROM nn_members a JOIN nn_members b ON a.query_id = b.query_id GROUP BY a.query_id),
limits AS (
  SELECT q.query_id, q.qx, q.qy, len(q.qkw) AS k, coalesce(n.found, 0) = len(q.qkw) AS feasible, c.r_min, {weigh(kind, alpha, "c.r_min", "c.dp")} AS best
  FROM queries q LEFT JOIN (SELECT query_id, count(*) AS found FROM nn GROUP BY query_id) n ON q.query_id = n.query_id LEFT JOIN nn_cost c ON q.query_id = c.query_id)"""


def cands(alpha: float | None = None, kind: str = "maxsum") -> str:
    radius = "l.best" if alpha is None or kind == "diameter" else f"l.best / {alpha}" if alpha > 0 else "1e300"
    return f"""cands AS (
  SELECT r.query_id, r.object_id, r.x, r.y, r.dq, r.mask, l.k, l.best, l.r_min
  FROM relevant r JOIN limits l ON r.query_id = l.query_id WHERE l.feasible AND r.dq <= ({radius}) * (1 + 1e-9) + 1e-9),
holders AS (SELECT c.*, b.bit FROM cands c, LATERAL (SELECT unnest(range(c.k)) AS bit) b WHERE (c.mask >> b.bit::INT) & 1 = 1)"""


def chain(objects: str, k: int, kind: str = "maxsum", alpha: float | None = None, band: tuple[float, float] = (0.0, 0.4), n: int = 50, asked: str | None = None) -> str:
    """``asked``: a CTE of queries in place of the generated ones."""
    return "WITH RECURSIVE " + ",\n".join([objects, POSTINGS, *([asked] if asked else [DICTIONARY, queries(k, n, band)]), RELEVANT, bounds(kind, alpha), cands(alpha, kind)])


def pick(sets: str, kind: str, alpha: float | None, name: str = "sets") -> str:
    """CTEs from member rows (query_id, set_id, object_id, x, y, dq) to the best set a query: least cost, then fewer
    members, then the smaller id list."""
    return f"""{name} AS ({sets}),
{name}_parts AS (
  SELECT a.query_id, a.set_id, max(a.dq) AS dq, max({dist("a", "b")}) AS dp
  FROM {name} a JOIN {name} b ON a.query_id = b.query_id AND a.set_id = b.set_id GROUP BY a.query_id, a.set_id),
{name}_ids AS (SELECT query_id, set_id, count(*) AS n, list(object_id ORDER BY object_id) AS ids FROM {name} GROUP BY query_id, set_id),
{name}_best AS (
  SELECT query_id, set_id, cost, dq, dp, n, ids FROM (
    SELECT p.query_id, p.set_id, {weigh(kind, alpha, "p.dq", "p.dp")} AS cost, p.dq, p.dp, i.n, i.ids,
           row_number() OVER (PARTITION BY p.query_id ORDER BY {weigh(kind, alpha, "p.dq", "p.dp")}, i.n, i.ids, p.set_id) AS place
    FROM {name}_parts p JOIN {name}_ids i ON p.query_id = i.query_id AND p.set_id = i.set_id) WHERE place = 1),
{name}_owner AS (SELECT m.query_id, arg_min(m.object_id, (-m.dq, m.object_id)) AS query_owner FROM {name} m JOIN {name}_best b ON m.query_id = b.query_id AND m.set_id = b.set_id GROUP BY m.query_id),
{name}_pair AS (
  SELECT a.query_id, arg_min((a.object_id, b.object_id), (-({dist("a", "b")}), a.object_id, b.object_id)) AS pair
  FROM {name} a JOIN {name} b ON a.query_id = b.query_id AND a.set_id = b.set_id AND a.object_id <= b.object_id
  JOIN {name}_best f ON a.query_id = f.query_id AND a.set_id = f.set_id GROUP BY a.query_id)"""


STATUS = "CASE WHEN l.feasible THEN 'ok' ELSE 'infeasible' END AS status"
#: Whole result rows, for methods whose choice among equal costs is defined.
ANSWER = "SELECT l.query_id, l.feasible, round(b.cost, 6) AS cost, round(b.dq, 6) AS query_dist, round(b.dp, 6) AS pair_dist, o.query_owner, p.pair[1] AS pair_a, p.pair[2] AS pair_b, b.n::INTEGER AS n_members, array_to_string(b.ids, ',') AS members, " + STATUS + """
FROM limits l LEFT JOIN {name}_best b ON l.query_id = b.query_id LEFT JOIN {name}_owner o ON l.query_id = o.query_id LEFT JOIN {name}_pair p ON l.query_id = p.query_id"""
#: Of an exact search: its cost, and under the sum the two distances (many sets can share a diameter).
EXACT_ANSWER = {
    "maxsum": "SELECT l.query_id, l.feasible, round(b.cost, 6) AS cost, round(b.dq, 6) AS query_dist, round(b.dp, 6) AS pair_dist, " + STATUS + " FROM limits l LEFT JOIN exact_best b ON l.query_id = b.query_id",
    "diameter": "SELECT l.query_id, l.feasible, round(b.cost, 6) AS cost, " + STATUS + " FROM limits l LEFT JOIN exact_best b ON l.query_id = b.query_id",
}
COST_ANSWER = "SELECT l.query_id, l.feasible, round(b.cost, 6) AS cost FROM limits l LEFT JOIN exact_best b ON l.query_id = b.query_id"
SEED_SETS = "SELECT query_id, -1::BIGINT AS set_id, object_id, x, y, dq FROM nn_members WHERE query_id IN (SELECT query_id FROM limits WHERE feasible)"


def nearest_union(objects: str, k: int, kind: str, alpha: float | None = None, **kw) -> str:
    return ",\n".join([chain(objects, k, kind, alpha, **kw), pick(SEED_SETS, kind, alpha)]) + "\n" + ANSWER.format(name="sets")


def _around(owners: str, disk: bool) -> str:
    limit = "AND h.dq <= o.dq" if disk else ""
    return f"""owners AS ({owners}),
near AS (
  SELECT query_id, owner, bit, object_id, x, y, dq FROM (
    SELECT o.query_id, o.object_id AS owner, h.bit, h.object_id, h.x, h.y, h.dq,
           row_number() OVER (PARTITION BY o.query_id, o.object_id, h.bit ORDER BY {dist("o", "h")}, h.object_id) AS place
    FROM owners o JOIN holders h ON o.query_id = h.query_id AND (o.mask >> h.bit::INT) & 1 = 0 {limit}) WHERE place = 1),
whole AS (
  SELECT o.query_id, o.object_id AS owner FROM owners o LEFT JOIN (SELECT query_id, owner, count(*) AS found FROM near GROUP BY query_id, owner) n
  ON o.query_id = n.query_id AND o.object_id = n.owner WHERE coalesce(n.found, 0) = o.k - bit_count(o.mask))"""


OWNER_SETS = """SELECT DISTINCT n.query_id, n.owner AS set_id, n.object_id, n.x, n.y, n.dq FROM near n JOIN whole w ON n.query_id = w.query_id AND n.owner = w.owner
UNION SELECT o.query_id, o.object_id, o.object_id, o.x, o.y, o.dq FROM owners o JOIN whole w ON o.query_id = w.query_id AND o.object_id = w.owner"""
RING = "SELECT * FROM cands WHERE dq * (1 + 1e-9) + 1e-9 >= r_min"


def owner_approx(objects: str, k: int, kind: str, alpha: float | None = None, **kw) -> str:
    sets = f"{OWNER_SETS} UNION {SEED_SETS}"
    return ",\n".join([chain(objects, k, kind, alpha, **kw), _around(RING, True), pick(sets, kind, alpha)]) + "\n" + ANSWER.format(name="sets")


def pivot_search(objects: str, k: int, kind: str, alpha: float | None = None, every: bool = False, **kw) -> str:
    """Unlike the engine, neighbours come from all relevant objects."""
    far = "far AS (SELECT query_id, object_id FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dq DESC, object_id DESC) AS place FROM nn_members) WHERE place = 1)"
    pivots = f"pivots AS (SELECT n.query_id, {'n.bit' if every else 'min(n.bit) AS bit'} FROM nn n JOIN far f ON n.query_id = f.query_id AND n.object_id = f.object_id{'' if every else ' GROUP BY n.query_id'})"
    free = chain(objects, k, kind, alpha, **kw).replace("AND r.dq <= (l.best) * (1 + 1e-9) + 1e-9", "")
    owners = "SELECT DISTINCT c.* FROM cands c JOIN pivots p ON c.query_id = p.query_id WHERE (c.mask >> p.bit::INT) & 1 = 1 AND c.dq <= c.best * (1 + 1e-9) + 1e-9"
    sets = f"{OWNER_SETS} UNION {SEED_SETS}"
    return ",\n".join([free, far, pivots, _around(owners, False), pick(sets, kind, alpha)]) + "\n" + ANSWER.format(name="sets")


def exact_ctes(k: int, kind: str, alpha: float | None = None) -> str:
    """Covers grown keyword by keyword (one object a keyword is enough), cut at the nearest set's cost."""
    steps = [f"s0 AS (SELECT query_id, best, k, 0::BIGINT AS mask, []::DOUBLE[] AS xs, []::DOUBLE[] AS ys, 0.0::DOUBLE AS dq, 0.0::DOUBLE AS dp FROM limits WHERE feasible AND k > 0)"]
    for i in range(k):
        dp = "coalesce(list_max(list_transform(range(1, len(s.xs) + 1), lambda j: sqrt((s.xs[j] - h.x) * (s.xs[j] - h.x) + (s.ys[j] - h.y) * (s.ys[j] - h.y)))), 0.0)"
        steps.append(f"""s{i + 1} AS (
  SELECT * FROM s{i} WHERE (mask >> {i}) & 1 = 1 OR k <= {i}
  UNION ALL SELECT query_id, best, k, mask, xs, ys, dq, dp FROM (
    SELECT s.query_id, s.best, s.k, s.mask | h.mask AS mask, list_append(s.xs, h.x) AS xs, list_append(s.ys, h.y) AS ys, greatest(s.dq, h.dq) AS dq, greatest(s.dp, {dp}) AS dp
    FROM s{i} s JOIN holders h ON s.query_id = h.query_id AND h.bit = {i} WHERE (s.mask >> {i}) & 1 = 0)
  WHERE {weigh(kind, alpha, "dq", "dp")} <= best * (1 + 1e-9) + 1e-9)""")
    cost = weigh(kind, alpha, "dq", "dp")
    steps.append(f"exact_best AS (SELECT query_id, min({cost}) AS cost, arg_min(dq, ({cost}, dq)) AS dq, arg_min(dp, ({cost}, dq)) AS dp FROM s{k} GROUP BY query_id)")
    return ",\n".join(steps)


def exact(objects: str, k: int, kind: str, alpha: float | None = None, answer: str | None = None, **kw) -> str:
    return ",\n".join([chain(objects, k, kind, alpha, **kw), exact_ctes(k, kind, alpha)]) + "\n" + (answer or EXACT_ANSWER[kind])


def curve(objects: str, k: int, kind: str) -> str:
    """The analytic worst ratio at every ring owner's set of nearest holders."""
    z = "z"
    if kind == "maxsum":
        worst = f"(1 + CASE WHEN {z} <= {math.sqrt(2)!r} THEN 2 * sqrt({z} * {z} - {z} * {z} * {z} * {z} / 4) ELSE 2.0 END) / (1 + {z})"
    else:
        worst = f"greatest(CASE WHEN {z} <= {math.sqrt(2)!r} THEN sqrt(4 * {z} * {z} - {z} * {z} * {z} * {z}) ELSE 2.0 END, 1.0) / greatest({z}, 1.0)"
    reaches = f"""sets AS ({OWNER_SETS}),
reaches AS (
  SELECT o.query_id, o.set_id AS owner, CASE WHEN min(o.dq) > 0 THEN max({dist("m", "o")}) / min(o.dq) ELSE 0.0 END AS z
  FROM sets o JOIN sets m ON o.query_id = m.query_id AND o.set_id = m.set_id WHERE o.object_id = o.set_id GROUP BY o.query_id, o.set_id)"""
    return ",\n".join([chain(objects, k, kind), _around(RING, True), reaches]) + f"\nSELECT query_id, owner, round(z, 6) AS z, round({worst}, 6) AS worst_ratio FROM reaches"
