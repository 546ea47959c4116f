"""SQL twins (DuckDB) of the training-data queries that SQL can express."""

from __future__ import annotations

from .mixing import BLOCK_ROWS
from .quality import STOP_WORDS, THRESHOLDS, WINDOW
from .urlfilter import FINE, RULES

WORDS = r"list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda w: w <> '')"


def _rules() -> str:
    out = []
    for name, low, high in THRESHOLDS:
        out += [f"{name} >= {low}"] if low is not None else []
        out += [f"{name} <= {high}"] if high is not None else []
    return " AND ".join(out)


_STOPS = ", ".join("'" + w.replace("'", "''") + "'" for w in STOP_WORDS)
QUALITY = rf"""WITH texts AS (SELECT row_number() OVER () AS row, doc_id, coalesce(text, '') AS text FROM documents),
split AS (SELECT row, doc_id, text, {WORDS} AS words, list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines FROM texts),
windows AS (SELECT row, i, list_aggregate(words[i : i + {WINDOW - 1}], 'string_agg', ' ') AS w FROM split, LATERAL (SELECT unnest(range(1, len(words) - {WINDOW - 2})) AS i)),
twice AS (SELECT row, i FROM (SELECT row, i, count(*) OVER (PARTITION BY row, w) AS n FROM windows) WHERE n > 1),
covered AS (SELECT row, count(DISTINCT i + k) AS n FROM twice, range({WINDOW}) t(k) GROUP BY row),
counts AS (
  SELECT s.row, s.doc_id, len(words)::BIGINT AS n_words, (length(text) - length(regexp_replace(text, '[^\x20\x09-\x0D]+', '', 'g')))::BIGINT AS word_chars,
         length(regexp_replace(text, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols, (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines, coalesce(c.n, 0)::BIGINT AS n_repeat_words,
         len(lines) AS n_lines, length(regexp_replace(text, '[^!]', '', 'g')) AS shouts, len(list_filter(words, lambda w: rtrim(lower(w), '.,;:!?') IN ({_STOPS}))) AS stops,
         len(list_filter(lines, lambda x: regexp_matches(x, '^[\x20\x09]*([-*•·‣▪]|[0-9]+[.)])[\x20\x09]'))) AS marks, len(list_filter(lines, lambda x: regexp_matches(x, '(…|\.\.\.)[\x20\x09\x0D]*$'))) AS ellipses
  FROM split s LEFT JOIN covered c ON s.row = c.row),
measures AS (
  SELECT *, CASE WHEN n_words > 0 THEN word_chars / n_words ELSE 0 END AS mean_word_chars, CASE WHEN n_words > 0 THEN n_symbols / n_words ELSE 0 END AS symbol_ratio,
         CASE WHEN n_words > 0 THEN shouts / n_words ELSE 0 END AS shout_ratio, CASE WHEN n_words > 0 THEN stops / n_words ELSE 0 END AS stop_share,
         CASE WHEN n_lines > 0 THEN n_dup_lines / n_lines ELSE 0 END AS dup_line_share, CASE WHEN n_lines > 0 THEN marks / n_lines ELSE 0 END AS mark_line_share,
         CASE WHEN n_lines > 0 THEN ellipses / n_lines ELSE 0 END AS ellipsis_line_share, (n_words < 10 OR 100 * n_repeat_words > 20 * n_words) AS base_failed
  FROM counts)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, (NOT base_failed AND {_rules()}) AS kept FROM measures"""

VECTORS = """WITH RECURSIVE usable AS (
  SELECT vec_id, label, list_transform(embedding, lambda v: v::DOUBLE) AS v FROM embeddings
  WHERE label IS NOT NULL AND embedding IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda v: v IS NULL OR NOT isfinite(v))) = 0 AND len(list_filter(embedding, lambda v: v <> 0)) > 0),
links AS (SELECT a.vec_id AS a, b.vec_id AS b FROM usable a JOIN usable b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.v) = len(b.v) AND list_cosine_similarity(a.v, b.v) >= 0.93),
reach AS (SELECT vec_id AS id, vec_id AS seen FROM embeddings UNION SELECT r.id, l.b FROM reach r JOIN links l ON r.seen = l.a),
comp AS (SELECT id, min(seen) AS component_id FROM reach GROUP BY id)
SELECT e.vec_id, coalesce(n.n, 0)::BIGINT AS n_links, c.component_id, e.vec_id = c.component_id AS kept
FROM embeddings e JOIN comp c ON e.vec_id = c.id LEFT JOIN (SELECT a, count(*) AS n FROM links GROUP BY a) n ON e.vec_id = n.a"""


def _case() -> str:
    out = []
    for verdict, rule in sorted(RULES, key=lambda r: (-len(r[1]), r[0] != "block", r[1])):
        name, slash, rest = rule.partition("/")
        out.append(f"WHEN (host = '{name}' OR ends_with(host, '.{name}')) AND starts_with(path, '{slash + rest}') THEN {{'rule': '{rule}', 'verdict': '{verdict}'}}")
    return "CASE " + " ".join(out) + " END"


# Witten-Bell probabilities of the third symbol for every trigram; a level's contexts are the last 2, 1, 0 symbols
URLS = f"""WITH parts AS (
  SELECT row_number() OVER () AS row, page_id, CASE WHEN position('://' IN url) > 0 THEN substr(url, position('://' IN url) + 3) END AS rest FROM pages),
split AS (SELECT row, page_id, translate(coalesce(regexp_extract(rest, '^([^/?#]*)', 1), ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host, coalesce(regexp_extract(rest, '^[^/?#]*([^?#]*)', 1), '') AS path FROM parts),
judged AS (SELECT *, {_case()} AS found FROM split),
folded AS (SELECT row, found.verdict AS verdict, '``' || translate(regexp_replace(lower(host || path), '[^a-z0-9/._-]', chr(127), 'g'), '0123456789/.-_', '{{{{{{{{{{{{{{{{{{{{|}}~~') AS t FROM judged),
grams AS (SELECT row, verdict, substr(t, i::INT, 3) AS g, length(t) - 2 AS size FROM folded, LATERAL (SELECT unnest(range(1, length(t) - 1)) AS i)),
n3 AS (SELECT verdict, g, count(*) AS n FROM grams WHERE verdict IS NOT NULL GROUP BY verdict, g),
n2 AS (SELECT verdict, substr(g, 2, 2) AS g, sum(n) AS n FROM n3 GROUP BY ALL),
n1 AS (SELECT verdict, substr(g, 3, 1) AS g, sum(n) AS n FROM n3 GROUP BY ALL),
c3 AS (SELECT verdict, substr(g, 1, 2) AS h, sum(n) AS total, count(*) AS kinds FROM n3 GROUP BY ALL),
c2 AS (SELECT verdict, substr(g, 1, 1) AS h, sum(n) AS total, count(*) AS kinds FROM n2 GROUP BY ALL),
c1 AS (SELECT verdict, sum(n) AS total, count(*) AS kinds FROM n1 GROUP BY ALL),
wanted AS (SELECT DISTINCT v.verdict, s.g FROM (SELECT DISTINCT g FROM grams) s, (VALUES ('block'), ('allow')) v(verdict)),
p1 AS (SELECT w.verdict, w.g, (coalesce(n1.n, 0) + c1.kinds / 32.0) / (c1.total + c1.kinds) AS p FROM wanted w JOIN c1 ON w.verdict = c1.verdict LEFT JOIN n1 ON n1.verdict = w.verdict AND n1.g = substr(w.g, 3, 1)),
p2 AS (SELECT p1.verdict, p1.g, CASE WHEN c2.total IS NULL THEN p1.p ELSE (coalesce(n2.n, 0) + c2.kinds * p1.p) / (c2.total + c2.kinds) END AS p
  FROM p1 LEFT JOIN c2 ON c2.verdict = p1.verdict AND c2.h = substr(p1.g, 2, 1) LEFT JOIN n2 ON n2.verdict = p1.verdict AND n2.g = substr(p1.g, 2, 2)),
p3 AS (SELECT p2.verdict, p2.g, CASE WHEN c3.total IS NULL THEN p2.p ELSE (coalesce(n3.n, 0) + c3.kinds * p2.p) / (c3.total + c3.kinds) END AS p
  FROM p2 LEFT JOIN c3 ON c3.verdict = p2.verdict AND c3.h = substr(p2.g, 1, 2) LEFT JOIN n3 ON n3.verdict = p2.verdict AND n3.g = p2.g),
ratio AS (SELECT b.g, ln(b.p) - ln(a.p) AS r FROM p3 b JOIN p3 a ON a.g = b.g AND b.verdict = 'block' AND a.verdict = 'allow'),
scores AS (SELECT row, any_value(verdict) AS verdict, sum(r) / any_value(size) AS score FROM grams JOIN ratio ON grams.g = ratio.g GROUP BY row),
spread AS (SELECT floor(score * {FINE})::BIGINT AS place, count(*) FILTER (verdict = 'block') AS bad, count(*) FILTER (verdict = 'allow') AS good FROM scores WHERE verdict IS NOT NULL GROUP BY 1),
errors AS (SELECT place, lag(place) OVER (ORDER BY place) AS below, coalesce(sum(bad) OVER (ORDER BY place ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) / (SELECT sum(bad) FROM spread)
  + sum(good) OVER (ORDER BY place ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) / (SELECT sum(good) FROM spread) AS e FROM spread),
edge AS (SELECT coalesce((below + 1 + place) / 2.0, place) / {FINE} AS edge FROM errors ORDER BY round(e, 9), place LIMIT 1)
SELECT page_id, host, path, found.rule AS rule, coalesce(found.verdict, CASE WHEN score >= (SELECT edge FROM edge) THEN 'block' ELSE 'allow' END) AS verdict
FROM judged LEFT JOIN scores ON judged.row = scores.row"""

# ranks by md5, blocks, and slots from an earliest-deadline simulation over one period
MIXING = f"""WITH RECURSIVE ranked AS (
  SELECT doc_id, source, coalesce('=' || source, '') AS s, row_number() OVER (PARTITION BY coalesce('=' || source, '') ORDER BY md5(coalesce(doc_id::VARCHAR, '')), doc_id::VARCHAR) - 1 AS r FROM documents),
shares AS (SELECT s, CASE s WHEN '=src0' THEN 4 WHEN '=src1' THEN 3 WHEN '=src2' THEN 2 ELSE 1 END AS w FROM ranked GROUP BY s),
size AS (SELECT sum(w)::BIGINT AS slots FROM shares),
sim(t, done, s, j) AS (
  SELECT 0::BIGINT, map_from_entries((SELECT list((s, 0::BIGINT)) FROM shares)), NULL::VARCHAR, 0::BIGINT
  UNION ALL
  SELECT t + 1, map_from_entries(list_transform(map_entries(done), lambda e: (e.key, e.value + CASE WHEN e.key = pick.s THEN 1 ELSE 0 END))), pick.s, pick.j
  FROM (SELECT t, done, (SELECT {{'s': h.s, 'j': done[h.s]}} FROM shares h, size
          WHERE done[h.s] < h.w AND done[h.s] * slots // h.w <= t ORDER BY -(-(done[h.s] + 1) * slots // h.w), h.s LIMIT 1) AS pick FROM sim, size WHERE t < slots)),
plan AS (SELECT s, j, t - 1 AS slot FROM sim WHERE s IS NOT NULL),
blocks AS (SELECT r.*, r // {BLOCK_ROWS} AS block, w, slots FROM ranked r JOIN shares h ON r.s = h.s, size)
SELECT doc_id, source, block AS mix_block, (block // w) * slots + slot AS mix_slot, (r % {BLOCK_ROWS})::INTEGER AS mix_row
FROM blocks b JOIN plan p ON b.s = p.s AND b.block % b.w = p.j"""

ORACLES = {"op2_quality_rules": QUALITY, "op6_url_ratio": URLS, "op7_pfair_mix": MIXING, "op10_sorted_projections": VECTORS}
