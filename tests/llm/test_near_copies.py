"""SimHash and vector near copies against brute force; components; the pipeline's stages."""

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

import corpus_pipeline
from skcover.llm import pii, segment, shingles, simhash, vectors
from skcover.llm.common import table, words_of
from skcover.llm.components import components


def roots(n, links):
    p = list(range(n))

    def find(x):
        while p[x] != x:
            p[x] = p[p[x]]
            x = p[x]
        return x

    for a, b in links:
        a, b = find(a), find(b)
        p[max(a, b)] = min(a, b)
    return [find(i) for i in range(n)]


def test_components(spark):
    r = np.random.default_rng(1)
    links = [(int(a), int(b)) for a, b in r.integers(0, 400, (250, 2))] + [(i, i + 1) for i in range(400, 500)] + [(600, i) for i in range(601, 900)] + [(7, 7)]
    want = roots(900, links)
    for one_task in (0, 10**6):
        found = components(spark.createDataFrame([*links, (None, 3)], "a long, b long"), one_task=one_task)
        got = {x["id"]: x["root"] for x in found.collect()}
        assert all(got.get(i, i) == want[i] for i in range(900))
        assert found.columns == ["id", "root"] and set(got) == {i for i in range(900) if want[i] != i}
    chain = spark.range(5000).selectExpr("id as a", "id + 1 as b")
    assert {x["root"] for x in components(chain).collect()} == {0}
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_fingerprint_is_the_definition():
    for text in ("a", "a b c", "a b c d", "A b C d e f g a b c d e", "été Ü x y z 1 2 3"):
        w = words_of(text)
        shingles = [b" ".join(w[i : i + 4]) for i in range(max(1, len(w) - 3))]
        h = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
        assert simhash.fingerprint(w) == sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))
    assert simhash.fingerprint([]) == 0


def test_hash_is_sparks(spark):
    got = spark.createDataFrame([("a b c d",)], "t string").select(F.xxhash64("t")).first()[0]
    assert got % 2**64 == xxhash.xxh64_intdigest(b"a b c d", 42)


def test_blocks_of_a_key_follow_the_fingerprints():
    assert [simhash._kept(n, 4) for n in (0, 10**6, 10**8, 10**10, 10**11, 10**15)] == [2, 2, 3, 4, 5, 6]
    for kept in (2, 3, 5):  # any four bits leave the blocks of some mask untouched
        masks = [m % 2**64 for m in simhash._masks(4, kept)]
        r = np.random.default_rng(kept)
        for _ in range(200):
            flipped = sum(1 << int(b) for b in r.choice(64, 4, replace=False))
            assert any(not m & flipped for m in masks)


@pytest.mark.parametrize(("limit", "kept"), [(simhash.LIMIT, None), (8, None), (8, 3), (simhash.LIMIT, 4)])
def test_hamming_links_join_all_close_pairs(spark, limit, kept):
    r = np.random.default_rng(5)
    base = r.integers(0, 2**63, 120, dtype=np.uint64)
    fps = set(base.tolist())
    for b in base[:40]:
        for _ in range(int(r.integers(1, 30))):
            x = int(b)
            for bit in r.integers(0, 64, r.integers(1, 4)):
                x ^= 1 << int(bit)
            fps.add(x)
    fps = np.array(sorted(fps), np.uint64)
    close = np.bitwise_count(fps[:, None] ^ fps) <= 4
    want = roots(len(fps), np.argwhere(np.triu(close, 1)).tolist())
    place = {int(f): i for i, f in enumerate(fps.view(np.int64))}
    rows = simhash.hamming_links(spark.createDataFrame([(int(f),) for f in fps.view(np.int64)], "fp long"), 4, limit, kept).collect()
    links = [(place[x["a"]], place[x["b"]]) for x in rows]
    assert all(close[a, b] for a, b in links)
    assert roots(len(fps), links) == want


def test_simhash_documents(spark, sf):
    docs = table(spark, sf, "documents").select("doc_id", "text")
    odd = spark.createDataFrame([(9000, None), (9001, ""), (None, "only here without an id " * 5), (9002, "same text"), (9002, "same text"), (9003, "SAME  text")], "doc_id long, text string")
    both = docs.union(odd).withColumn("fp", F.lit("clash")).withColumn("component", F.lit(0))
    rows = simhash.near_duplicates(both).collect()
    assert len(rows) == both.count()
    fp = np.array([r["fp"] for r in rows], np.int64).view(np.uint64)
    close = np.bitwise_count(fp[:, None] ^ fp) <= 4
    comp = roots(len(rows), np.argwhere(np.triu(close, 1)).tolist())
    least = {}
    for r, c in zip(rows, comp, strict=True):
        if r["id"] is not None:
            least[c] = min(least.get(c, r["id"]), r["id"])
    assert all(r["component"] == least.get(c) for r, c in zip(rows, comp, strict=True))
    assert simhash.near_duplicates(both.limit(0)).count() == 0


def vector_table(spark):
    r = np.random.default_rng(3)
    rows, n = [], 0
    for label in (0, 1, 2):
        for _ in range(60):
            c = r.standard_normal(16)
            for _ in range(int(r.integers(1, 12))):
                v = c + 0.12 * r.standard_normal(16)
                rows.append((n, [float(x) for x in v.astype(np.float32)], label))
                n += 1
    rows += [(n, rows[0][1], 0), (n + 1, rows[0][1], 1), (n + 2, None, 0), (n + 3, [], 0), (n + 4, [0.0] * 16, 0), (n + 5, [float("nan")] + [1.0] * 15, 0), (n + 6, rows[0][1], None), (n + 7, [1.0, None] + [0.0] * 14, 0), (n + 8, [float("inf")] * 16, 1), (n + 9, [1e-30] * 16, 2), (n + 10, rows[0][1][:8], 0)]
    return spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int"), rows


@pytest.mark.parametrize("limit", [vectors.LIMIT, 4])
def test_vectors(spark, limit):
    df, rows = vector_table(spark)
    good = [i for i, (_, v, k) in enumerate(rows) if k is not None and v and all(x is not None and np.isfinite(x) for x in v) and any(v)]
    want = np.zeros((len(rows), len(rows)), bool)
    for i in good:
        for j in good:
            if i != j and rows[i][2] == rows[j][2] and len(rows[i][1]) == len(rows[j][1]):
                a, b = np.array(rows[i][1], float), np.array(rows[j][1], float)
                want[i, j] = a @ b / np.linalg.norm(a) / np.linalg.norm(b) >= 0.93
    comp = roots(len(rows), np.argwhere(np.triu(want, 1)).tolist())
    got = {r["id"]: r for r in vectors.near_duplicates(df.withColumn("n", F.lit("clash")), limit=limit).collect()}
    assert len(got) == len(rows)
    links = np.array([got[i]["n_links"] for i in range(len(rows))])
    assert (links <= want.sum(1)).all()
    print("op10 recall against brute force", links.sum() / want.sum())
    assert links.sum() >= 0.98 * want.sum()
    assert np.mean([got[i]["component"] == comp[i] for i in range(len(rows))]) > 0.98
    assert vectors.near_duplicates(df.limit(0)).count() == 0


def test_vectors_are_linked_by_row_and_not_by_id(spark):
    rows = [(1, [1.0, 0.0], "a"), (2, [0.0, 1.0], "a"), (2, [1.0, 0.01], "a"), (None, [1.0, 0.02], "a"), (None, [-1.0, 0.0], "a"), (5, [0.0, 2.0], "b"), (6, [0.0, 2.0], None), (7, [1.0, 0.0], "b"), (8, [1.0, 0.0], "b"), (8, [1.0, 0.0], "b")]
    got = [(r["id"], r["n_links"], r["component"]) for r in vectors.near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<double>, label string")).collect()]
    want = [(1, 2, 1), (2, 0, 2), (2, 2, 1), (None, 2, 1), (None, 0, None), (5, 0, 5), (6, 0, 6), (7, 2, 7), (8, 2, 7), (8, 2, 7)]
    assert sorted(got, key=str) == sorted(want, key=str)
    # labels of other types keep their values
    df = spark.createDataFrame([(1, [1.0, 0.0], 1.2), (2, [1.0, 0.0], 1.7), (3, [1.0, 0.0], 1.7)], "vec_id long, embedding array<double>, label double")
    assert {r["id"]: r["n_links"] for r in vectors.near_duplicates(df).collect()} == {1: 0, 2: 1, 3: 1}


def test_vectors_around_one_centre_are_no_group(spark):
    # 1,500 vectors at cosine about 0.8 to each other: alike in most signs, but no pair reaches 0.93
    r = np.random.default_rng(6)
    x = r.standard_normal((1500, 64))
    x = x / np.linalg.norm(x, axis=1, keepdims=True) + 2 * np.eye(64)[0]
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    most = (x @ x.T - np.eye(len(x))).max()
    df = spark.createDataFrame([(i, v.tolist(), 0) for i, v in enumerate(x)], "vec_id long, embedding array<double>, label int")
    seen = []
    own = vectors.components
    vectors.components = lambda links: (seen.append(links.count()), own(links))[1]
    try:
        got = vectors.near_duplicates(df, cosine=float(most) + 1e-6).collect()
    finally:
        vectors.components = own
    assert seen[0] == 0 and all(r["n_links"] == 0 for r in got)


def test_windows_reach_over_partition_edges():
    import pyarrow as pa

    n = 40
    rows = pa.record_batch([pa.array(np.zeros(n, np.int32)), pa.array(np.zeros(n, np.int64)), pa.array(np.arange(n)), pa.array(np.arange(n)), pa.array([b"\0" * 32] * n, pa.binary())], names=["pass", "grp", "key", "node", "sketch"])
    want = {(a, b) for a in range(n) for b in range(a + 1, min(n, a + 4))}
    for cuts in ([0, 10, 25, 40], [0, 2, 3, 20, 21, 40], [0, 40]):
        found, edge = set(), []
        for a, b in zip(cuts[:-1], cuts[1:], strict=True):
            for out in vectors._neighbours(iter([rows.slice(a, (b - a) // 2), rows.slice(a + (b - a) // 2, b - a - (b - a) // 2)]), 3, 0):
                for r in out.to_pylist():
                    found.add((r["a"], r["b"])) if r["b"] is not None else edge.append(r)
        assert len({r["a"] for r in edge}) == len(edge)
        ends = pa.Table.from_pylist(sorted(edge, key=lambda r: r["key"]), schema=pa.schema([("a", pa.int64()), ("b", pa.int64()), ("pass", pa.int32()), ("grp", pa.int64()), ("key", pa.int64()), ("sketch", pa.binary())]))
        ends = ends.drop_columns(["b"]).rename_columns(["node", "pass", "grp", "key", "sketch"]).to_batches()
        for out in vectors._neighbours(iter(ends), 3, 0):
            found |= {(r["a"], r["b"]) for r in out.to_pylist() if r["b"] is not None}
        assert want <= found


def test_vector_passes_follow_the_rows_of_a_label(spark):
    # isolated pairs at cosine 0.935 in one large label, found with a small window
    r = np.random.default_rng(4)
    x = r.standard_normal((6000, 48))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    for i in range(300):
        side = x[300 + i] - (x[300 + i] @ x[i]) * x[i]
        x[300 + i] = 0.935 * x[i] + np.sqrt(1 - 0.935**2) * side / np.linalg.norm(side)
    df = spark.createDataFrame([(i, v.tolist(), 0) for i, v in enumerate(x)], "vec_id long, embedding array<double>, label int")
    got = {q["id"]: q["component"] for q in vectors.near_duplicates(df, window=2).where("id < 600").collect()}
    found = sum(got[300 + i] == i for i in range(300))
    assert found >= 297, found


@pytest.mark.parametrize("limit", [shingles.LIMIT, 4])
def test_near_copies_of_the_pipeline_are_the_definition(spark, limit):
    r = np.random.default_rng(11)
    texts = []
    for _ in range(40):
        base = [f"w{x}" for x in r.integers(0, 5000, r.integers(40, 400))]
        for changes in (0, 1, 1, 2, 3, 5, 8):
            own = list(base)
            for at in r.integers(0, len(own), changes):
                own[at] = f"x{r.integers(10**6)}"
            texts.append(" ".join(own))
    texts += [None, "", "one two", "ONE  two", "one two three", "a " * 300, "a " * 200]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").withColumn("lang", F.lit("")).withColumn("source", F.lit("")).withColumn("n_chars", F.lit(0))
    sets = [{tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set() for w in map(words_of, texts)]
    near = [(i, j) for i in range(len(texts)) for j in range(i) if sets[i] == sets[j] or len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])]
    want = roots(len(texts), near)
    got = {x["id"]: x["component"] for x in shingles.near_copies(df, limit=limit).collect()}
    assert [got[i] for i in range(len(texts))] == want
    if limit == shingles.LIMIT:
        assert {x["doc_id"] for x in corpus_pipeline.drop_copies(spark, df, "").collect()} == set(want)
        assert shingles.near_copies(df.limit(0)).count() == 0


def test_pipeline_stages(spark, sf):
    docs = table(spark, sf, "documents")
    kept = docs
    seen = {}
    for name, stage in corpus_pipeline.STAGES:
        before = kept.count()
        kept = stage(spark, kept, sf).persist()
        seen[name] = (before, kept)
        if name != "segmentation":
            assert tuple(kept.columns) == corpus_pipeline.COLUMNS
    toxic = {r[0] for r in table(spark, sf, "labels").where("toxic = 1").select("doc_id").collect()}
    left = {r["doc_id"] for r in seen["toxicity"][1].collect()}
    assert len(toxic & left) <= 0.3 * len(toxic)
    # the near copies by brute force: five-word shingles, similarity 0.8 or more
    texts = {r["doc_id"]: r["text"] for r in seen["toxicity"][1].collect()}
    ids = sorted(texts)
    sets = [{tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set() for w in (words_of(texts[i]) for i in ids)]
    near = [(i, j) for i in range(len(ids)) for j in range(i) if sets[i] == sets[j] or len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])]
    once = {r["doc_id"] for r in seen["near_copies"][1].collect()}
    assert once == {ids[r] for r in roots(len(ids), near)}
    clean = {r["doc_id"]: r for r in seen["personal_data"][1].collect()}
    field = pii.default_field()
    for r in seen["near_copies"][1].collect():
        spans = pii.find([r["text"]], field)[0][1]
        assert clean[r["doc_id"]]["text"] == pii.redacted(r["text"], spans)
        assert clean[r["doc_id"]]["n_chars"] == len(clean[r["doc_id"]]["text"])
    assert {r["doc_id"] for r in seen["mixing"][1].collect()} == set(clean)
    vocabulary = segment.load()
    for r in seen["segmentation"][1].collect():
        assert segment.decode(r["ids"], vocabulary) == clean[r["doc_id"]]["text"]
