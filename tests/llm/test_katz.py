"""Katz scores against a direct evaluation of the definition, and normalisation of every history."""

import functools
import math
import random
import zlib
from collections import Counter, defaultdict

import pytest

from skcover.llm import katz
from skcover.llm.common import id_crc


def brute(rows, trained, order):
    docs = [(i, (t or "").encode().lower().split() + [b""]) for i, t in rows]
    counts = [Counter() for _ in range(order + 1)]
    for i, w in docs:
        if trained(i):
            counts[1].update((x,) for x in w)
            front = [b"", *w]
            for m in range(2, order + 1):
                counts[m].update(zip(*(front[j:] for j in range(m))))
    n = sum(counts[1].values())
    types = len(counts[1])
    d = [None, *(katz.discounts([sum(v == r for v in c.values()) for r in range(1, katz.K + 2)]) for c in counts[1:])]
    after = defaultdict(dict)
    for m in range(2, order + 1):
        for g, c in counts[m].items():
            after[g[:-1]][g[-1]] = c
    loose = lambda m, found: sum((1 - d[m][c]) * c for c in found if c <= katz.K)
    kept = lambda m, c: (d[m][c] if c <= katz.K else 1.0) * c

    @functools.cache
    def p(h, w):
        m = len(h) + 1
        found = {g[0]: c for g, c in counts[1].items()} if m == 1 else after.get(h, {})
        if m == 1:
            free = unknown
            return kept(1, found[w]) / (n if free else n + 1) if w in found else (free / n if free else 1 / (n + 1))
        if not found:
            return p(h[1:], w)
        free, count = loose(m, found.values()), sum(found.values())
        total = count if free else count + 1
        if w in found:
            return kept(m, found[w]) / total
        return weight(h) * p(h[1:], w)

    @functools.cache
    def weight(h):
        found = after[h]
        free, count = loose(len(h) + 1, found.values()), sum(found.values())
        return (free / count if free else 1 / (count + 1)) / (1 - sum(p(h[1:], x) for x in found))

    unknown = loose(1, counts[1].values())
    out = {}
    for i, w in docs:
        base = sum(math.log10((counts[1][x,] + 0.1) / (n + 0.1 * (types + 1))) for x in w)
        front = [b"", *w]
        score = sum(math.log10(p(tuple(front[max(0, t + 2 - order) : t + 1]) if order > 1 else (), x)) for t, x in enumerate(w))
        out[i] = (len(w), sum(counts[1][x,] > 0 for x in w), base, score)
    vocabulary = [*(g[0] for g in counts[1]), b"\x00never seen"]
    for h in [*list(after)[:25], *list(after)[-25:], (b"\x00never seen",)]:
        assert sum(p(h, w) for w in vocabulary) == pytest.approx(1, abs=1e-9)
    return out, n, {h: weight(h) for h in after}, counts


def corpus(n, seed=3):
    r = random.Random(seed)
    word = lambda: r.choice("the of a to in".split()) if r.random() < 0.5 else "".join(r.choice("abcd") for _ in range(r.randint(1, 4)))
    return [(i, r.choice([" ", "\n"]).join(word().title() if r.random() < 0.1 else word() for _ in range(r.randint(0, 60)))) for i in range(n)]


@pytest.mark.parametrize("block, order", [(katz.BLOCK, 3), (3000, 3), (3000, 4), (3000, 2), (3000, 1)])
def test_scores_are_the_definition(spark, monkeypatch, block, order):
    monkeypatch.setattr(katz, "BLOCK", block)
    rows = corpus(300) + [(1000, None), (1001, ""), (1002, "été É x y"), (1003, "the " * 5000)]
    trained = lambda i: zlib.crc32(str(i).encode()) % 10 != 0
    want, n, weights, counts = brute(rows, trained, order)
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    model = katz.fit(df, train=id_crc() % 10 != 0, order=order)
    assert model.bottom.tokens == n
    assert all(level.divided for level in model.levels.values())  # the most frequent words are over a shard's share
    got = {r["id"]: r for r in model.scores().collect()}
    assert len(got) == len(rows)
    for i, (tokens, known, base, score) in want.items():
        r = got[i]
        assert (r["n_tokens"], r["n_known"]) == (tokens, known)
        assert r["base_score"] == pytest.approx(base, rel=1e-9)
        assert r["score"] == pytest.approx(score, rel=1e-7)
    assert model.unigrams().count() == model.bottom.types
    if order > 1:
        assert model.ngrams(2).groupBy().sum("count").first()[0] == n


def test_stored_tables_spell_the_model(spark, tmp_path):
    """Joined by their numbers, the rows on disk give every n-gram with its count and every history with its weight."""
    rows = corpus(150, seed=5) + [(1003, "the " * 2000)]
    _, _, weights, counts = brute(rows, lambda i: True, 3)
    katz.fit(spark.createDataFrame(rows, "doc_id long, text string")).save(str(tmp_path))
    read = lambda name: spark.read.parquet(f"{tmp_path}/{name}").collect()
    words = read("words")
    assert "shard" in words[0].asDict()
    spelled = {1: {r["number"]: (bytes(r["word"]),) for r in words}}
    assert len(spelled[1]) == len(words) == len(counts[1])
    for m in (2, 3):
        grams = read(f"ngrams/order={m}")
        spelled[m] = {r["number"]: spelled[m - 1][r["history"]] + spelled[1][r["word"]] for r in grams}
        assert {spelled[m][r["number"]]: r["count"] for r in grams} == dict(counts[m])
        found = {spelled[m - 1][r["history"]]: r["weight"] for r in read(f"weights/order={m}")}
        assert found == pytest.approx({h: w for h, w in weights.items() if len(h) == m - 1}, rel=1e-9)


def test_edges(spark):
    none = spark.createDataFrame([], "doc_id long, text string")
    assert katz.fit(none).scores().count() == 0
    # nothing to learn from: one unknown word has all mass
    rows = spark.createDataFrame([(1, "a b"), (1, "a b"), (None, None)], "doc_id long, text string")
    from pyspark.sql import functions as F

    got = katz.fit(rows, train=F.lit(False)).scores().collect()
    assert len(got) == 3 and all(r["score"] == 0 and r["n_known"] == 0 for r in got)
    assert sorted((r["id"] is None, r["n_tokens"]) for r in got) == [(False, 3), (False, 3), (True, 1)]
    clash = rows.selectExpr("doc_id", "text", "1 as block", "2 as shard", "3 as payload")
    assert katz.fit(clash).scores().count() == 3
