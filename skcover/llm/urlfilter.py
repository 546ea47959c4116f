"""URL filters: host and path rules, and for the rest a ratio of two character models.

Addresses with a rule are the training set: allowed ones are accepted, blocked ones rejected.  For
each side a variable-order Markov model over an alphabet of 32 folded characters predicts a
character from the two before it; a context gives way to the next shorter one in proportion to
its number of different followers (down to the uniform distribution).  An address is blocked if
the length-normalised difference of its log-likelihoods exceeds a limit, calibrated on the
training addresses to the least mean error of the two sides.

The models are counts by groupBy; at most 2 * 32^3 of them reach the driver, which folds them into
one literal array, so that scoring is a projection.  No Python runs on executors.
"""

from __future__ import annotations

import math
from collections import defaultdict

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower

#: (verdict, rule); a rule is a host and the beginning of a path.
RULES = (("block", "com/en/"), ("allow", "example.com/en/7"), ("allow", "net/de/"), ("block", "example.net/de/8"), ("block", "org/es/"))

#: Characters 96 to 127 stand for: start, a-z, digit, "/", ".", "-" or "_", any other.
_FOLDED = (("[0-9]", "{"), ("/", "|"), ("[.]", "}"), ("[-_]", "~"))
SYMBOLS = 32
#: Buckets a unit of the score when the limit is calibrated.
FINE = 100


def split_url(url: Column) -> tuple[Column, Column]:
    """(host, path): both empty for null and for texts without ``://``."""
    after = F.when(F.locate("://", url) > 0, F.substr(url, F.locate("://", url) + 3))
    host = ascii_lower(F.regexp_extract(after, r"^([^/?#]*)", 1))
    path = F.regexp_extract(after, r"^[^/?#]*([^?#]*)", 1)
    return F.coalesce(host, F.lit("")), F.coalesce(path, F.lit(""))


def by_rule(host: Column, path: Column, rules=RULES) -> Column:
    """Struct (rule, verdict) of the longest rule that fits, null if none does.  Equal lengths: block first, then by name."""
    found = None
    for verdict, rule in sorted(rules, key=lambda r: (-len(r[1]), r[0] != "block", r[1])):
        name, slash, rest = rule.partition("/")
        fits = ((host == name) | host.endswith(f".{name}")) & path.startswith(slash + rest)
        one = F.struct(F.lit(rule).alias("rule"), F.lit(verdict).alias("verdict"))
        found = F.when(fits, one) if found is None else found.when(fits, one)
    return found if found is not None else F.lit(None).cast("struct<rule:string,verdict:string>")


def folded(host: Column, path: Column) -> Column:
    """The address in the model's alphabet, with two start marks."""
    text = F.lower(F.concat(host, path))
    text = F.regexp_replace(text, r"[^a-z0-9/._-]", "\x7f")
    for pattern, to in _FOLDED:
        text = F.regexp_replace(text, pattern, to)
    return F.concat(F.lit("``"), text)


def _codes(text: Column) -> Column:
    """Trigram numbers of a folded address, below 32^3."""
    return F.transform(F.split(text, ""), lambda c: F.ascii(c) - 96)


def _trigrams(codes: str) -> Column:
    at = lambda i: F.get(codes, i)
    size = F.size(codes)
    return F.when(size > 2, F.transform(F.sequence(F.lit(0), size - 3), lambda i: at(i) * 1024 + at(i + 1) * 32 + at(i + 2)))


def _log_probs(counts: dict[int, int]) -> list[float]:
    """log P(third | first two) for all trigrams, from trigram counts."""
    levels = []
    for left in (SYMBOLS**3, SYMBOLS**2, SYMBOLS):  # the last 3, 2, 1 symbols
        n: dict[int, int] = defaultdict(int)
        for k, v in counts.items():
            n[k % left] += v
        total, kinds = defaultdict(int), defaultdict(int)
        for k, v in n.items():
            total[k // SYMBOLS] += v
            kinds[k // SYMBOLS] += 1
        levels.append((n, total, kinds))

    def p(gram: int, level: int) -> float:
        if level == 3:
            return 1 / SYMBOLS
        n, total, kinds = levels[level]
        gram %= SYMBOLS ** (3 - level)
        short = p(gram, level + 1)
        context = gram // SYMBOLS
        return (n.get(gram, 0) + kinds[context] * short) / (total[context] + kinds[context]) if total[context] else short

    return [math.log(p(g, 0)) for g in range(SYMBOLS**3)]


def _mean(codes: str, table: Column) -> Column:
    """Mean over the trigrams of what the table has for them; null without a trigram."""
    total = F.aggregate(_trigrams(codes), F.lit(0.0), lambda a, g: a + F.get(table, g))
    return total / (F.size(codes) - 2)


def fit(urls: DataFrame, rules=RULES, url_col: str = "url") -> tuple[list[float], float] | None:
    """(log-ratio of every trigram, limit) from the addresses that a rule decides; None if a side has none."""
    host, path = split_url(F.col(url_col).cast("string"))
    seen = urls.select(by_rule(host, path, rules)["verdict"].alias("verdict"), _codes(folded(host, path)).alias("codes")).where("verdict is not null")
    counts = seen.select("verdict", F.explode(_trigrams("codes")).alias("gram")).groupBy("verdict", "gram").count().collect()
    side = {v: {r["gram"]: r["count"] for r in counts if r["verdict"] == v} for v in ("block", "allow")}
    if not side["block"] or not side["allow"]:
        return None
    ratio = [b - a for b, a in zip(_log_probs(side["block"]), _log_probs(side["allow"]), strict=True)]
    spread = seen.groupBy("verdict", F.floor(_mean("codes", _literal(ratio)) * FINE).alias("at")).count().where("at is not null").collect()
    total = {v: sum(r["count"] for r in spread if r["verdict"] == v) for v in side}
    if not all(total.values()):
        return None
    best, limit = 2.0, 0.0
    missed = 0.0  # rejected addresses under the limit
    wrong = 1.0  # accepted addresses over it
    by_place: dict[int, dict[str, int]] = defaultdict(lambda: {"block": 0, "allow": 0})
    for r in spread:
        by_place[r["at"]][r["verdict"]] += r["count"]
    before = None
    for at in sorted(by_place):
        if missed + wrong < best - 1e-12:
            # half-way between this place and the one below it
            best, limit = missed + wrong, (at if before is None else (before + 1 + at) / 2) / FINE
        before = at
        missed += by_place[at]["block"] / total["block"]
        wrong -= by_place[at]["allow"] / total["allow"]
    return ratio, limit


def _literal(values: list[float]) -> Column:
    return F.split(F.lit(",".join(map(repr, values))), ",").cast("array<double>")


def judge(urls: DataFrame, rules=RULES, url_col: str = "url") -> DataFrame:
    """``urls`` with host, path, rule, score (null where a rule decides or nothing is to be scored) and verdict.

    Null and unusable addresses have empty host and path; without a rule and a score the verdict is
    allow, as it is for all if one side has no training addresses.  Columns of these names are replaced.
    """
    made = ("host", "path", "rule", "score", "verdict")
    model = fit(urls, rules, url_col)
    host, path = split_url(F.col(url_col).cast("string"))
    keep = [c for c in urls.columns if c not in made]
    df = urls.select(*(F.col(f"`{c}`") for c in keep), host.alias("host"), path.alias("path"))
    df = df.withColumn("found", by_rule(F.col("host"), F.col("path"), rules)).withColumn("codes", F.when(F.col("found").isNull(), _codes(folded(F.col("host"), F.col("path")))))
    score, limit = (_mean("codes", _literal(model[0])), model[1]) if model else (F.lit(None).cast("double"), 0.0)
    df = df.withColumn("score", score)
    verdict = F.coalesce(F.col("found.verdict"), F.when(F.col("score") >= limit, "block").otherwise("allow"))
    return df.select(*(F.col(f"`{c}`") for c in keep), "host", "path", F.col("found.rule").alias("rule"), "score", verdict.alias("verdict"))
