"""Wrappers, URL filters, mixing."""

import pytest
from pyspark.sql import functions as F

from skcover.llm import mixing, urlfilter, wrappers
from skcover.llm.common import table

PAGE = (
    "<!DOCTYPE html><html><head><title>T</title><script>var a='</p>';</script><style>p{}</style></head><body><header>Top</header><nav><ul><li><a href=/a>A</a></li><li><a>B</a></ul></nav>"
    "<div class='cookie-notice'>We use cookies</div><aside>Side</aside><!-- hidden <p>no</p> --><article><h1>Head &amp; line</h1><p><b>First\n  para<br>graph.<p>Sec&#111;nd <a href=x>link</a></p>"
    "<form><input value=q>Name</form><div class=\"ad\">Buy</div><ul><li>one<li>two</ul><section class='comments'><p>Nice!</p></section></article><footer>&copy; x</footer></body></html>"
)


def test_main_text():
    assert wrappers.main_text(PAGE, {}) == "Head & line\nFirst para graph.\nSecond link\none\ntwo"
    assert wrappers.main_text("", {}) == "" and wrappers.main_text(None, {}) == ""
    assert wrappers.main_text("plain < text", {}) == "plain < text"
    assert wrappers.main_text("<p>a<p>b<div>c</div>d", {}) == "a\nb\nc\nd"
    assert wrappers.main_text("<body><main><p>in</p></main><p>out</p></body>", {}) == "in"
    assert wrappers.main_text("<div>" * 5000 + "deep" + "</div>" * 5000, {}) == "deep"
    assert wrappers.main_text("<article>x<script>if (a<b) '<p>'", {}) == "x"


def test_odd_tags_and_long_class_lists_lose_nothing():
    for odd in ("</3>", "</>", "</ div>", "</é>"):
        assert wrappers.main_text(f"<p>a</p>{odd}<p>b</p>", {}) == "a\nb"
    assert wrappers.main_text("<p>a <été> b</p><p>c</p>", {}) == "a <été> b\nc"
    assert wrappers.main_text("<p>a</p></3 never ends", {}) == "a"
    long = " ".join(f"aa-utility-{c}" for c in "abcdefghijkl")
    assert wrappers.main_text(f"<div class='{long}' role=navigation>menu</div><div class='{long} sidebar'>side</div><div class='{long}' id=main-content>text</div><p>out</p>", {}) == "text"


def test_alignment_makes_options_and_repeats():
    a, b = wrappers.tree("<ul><li>1</li><li>2</li></ul><p>x</p>"), wrappers.tree("<ul><li>1</li></ul><h2>y</h2><p>x</p>")
    found = wrappers.align([a], [b])[0]
    assert wrappers.expression(found) == "<ul> ( <li> # </> )+ </> ( <h2> # </> )? <p> # </>"
    again = wrappers.align([found], [wrappers.tree("<p>x</p><p>z</p>")])[0]
    assert wrappers.expression(again) == "( <ul> ( <li> # </> )+ </> )? ( <h2> # </> )? ( <p> # </> )+"


def test_alignment_of_many_children():
    import random
    import time

    r = random.Random(3)
    for _ in range(300):  # short stretches: as long as the longest common subsequence
        a, b = ([r.choice("abcde") for _ in range(r.randint(0, 12))] for _ in range(2))
        found = wrappers._pairs(a, b)
        best = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
        for i, x in enumerate(a):
            for j, y in enumerate(b):
                best[i + 1][j + 1] = best[i][j] + 1 if x == y else max(best[i][j + 1], best[i + 1][j])
        assert len(found) == best[-1][-1]
        assert all(a[i] == b[j] for i, j in found) and all(p[0] < q[0] and p[1] < q[1] for p, q in zip(found, found[1:]))
    cells, wrappers.CELLS = wrappers.CELLS, 0
    try:  # the ways of long stretches give common subsequences too
        for _ in range(300):
            a, b = ([r.choice("abcdefghijkl") for _ in range(r.randint(0, 12))] for _ in range(2))
            found = wrappers._pairs(a, b)
            assert all(a[i] == b[j] for i, j in found) and all(p[0] < q[0] and p[1] < q[1] for p, q in zip(found, found[1:]))
    finally:
        wrappers.CELLS = cells
    began = time.perf_counter()
    for names in ([lambda i: f"a{i}", lambda i: f"b{i}"], [lambda i: f"c{i}", lambda i: f"c{i * 7919 % 10_007}"], [lambda i: "ab"[i % 2] + "x" * (i % 3), lambda i: "ba"[i % 2] + "x" * (i % 5)]):
        pages = ["".join(f"<div class='{wrappers.re.sub('[0-9]', lambda m: 'klmnopqrst'[int(m[0])], name(i))}'>t</div>" for i in range(10_000)) for name in names]
        one, two = map(wrappers.tree, pages)
        assert wrappers.expression(wrappers.align([one], [two])[0])
    assert time.perf_counter() - began < 15


def test_side_words_beside_main_words():
    assert wrappers.main_text("<article><div class='tags story'>Body</div><div class='tags'>t</div></article>", {}) == "Body"


def test_extract_learns_constant_slots(spark):
    rows = [(i, "u", f"<html><body><div>Always the same words</div><div><p>Body of page {i} is long enough.</p></div></body></html>", "h") for i in range(5)]
    rows += [(9, None, None, None), (10, "u", "", "h"), (1, "u", rows[1][2], "h")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, host string").withColumn("text", F.lit("clash"))
    got = wrappers.extract(pages).collect()
    assert len(got) == len(rows)
    by = {r["page_id"]: r for r in got}
    assert by[3]["text"] == "Body of page 3 is long enough." and by[3]["n_chars"] == 30
    assert by[9]["text"] == "" and by[10]["n_chars"] == 0
    assert wrappers.extract(pages.limit(0)).count() == 0
    wrapper = {r["host"]: r["wrapper"] for r in wrappers.infer(pages).collect()}["h"]
    assert "(" in wrapper and "#" in wrapper
    wrappers_join = wrappers.BROADCAST_BYTES
    wrappers.BROADCAST_BYTES = -1
    try:  # the way for large wrapper tables
        assert {(r["page_id"], r["text"]) for r in wrappers.extract(pages).collect()} == {(r["page_id"], r["text"]) for r in got}
    finally:
        wrappers.BROADCAST_BYTES = wrappers_join


def test_extract_reads_the_aligned_wrapper(spark):
    # a menu and a notice with names that no list knows, inside the article, around a link in the text
    page = "<html><body><article><div class=zz1>Our house rules</div><p>Story {0} has <a href=x>a link {0}</a> in it.</p><ul class=zz2><li><a href=y>more {0}</a></li><li><a href=z>even more {0}</a></li></ul></article></body></html>"
    bare = "<html><body><div class=q1><p>Menu</p></div><h2>t{0}</h2><div class=q1><p>Story {0}.</p></div></body></html>"
    rows = [(i, "u", page.format(i), "h") for i in range(4)] + [(10 + i, "u", bare.format(i), "b") for i in range(4)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, host string")
    by = {r["page_id"]: r["text"] for r in wrappers.extract(pages).collect()}
    assert by[2] == "Story 2 has a link 2 in it."
    assert by[11] == "t1\nStory 1."  # the same path twice: only the wrapper tells them apart
    tree = [["", "", [["p", "", [["#", "", []]]]]]]
    place = wrappers.form(tree[0])
    assert wrappers.main_text("<p>a</p><p>b</p>", (place, frozenset({(1, 1)}))) == ""
    assert wrappers.main_text("<p>a</p><p>b</p>", (place, frozenset())) == "a\nb"


def test_copies_of_a_page_keep_their_text(spark):
    one = "<html><body><div><p>The only page of this host.</p></div></body></html>"
    also = "<html><body><div><p>Page {0} of a host.</p></div><section><p>Only here.</p></section></body></html>"
    rows = [(i, "u", one, "h") for i in range(5)] + [(10 + i, "u", also.format(0) if i < 4 else f"<html><body><div><p>Page {i} of a host.</p></div></body></html>", "k") for i in range(8)]
    by = {r["page_id"]: r["text"] for r in wrappers.extract(spark.createDataFrame(rows, "page_id long, url string, html string, host string")).collect()}
    assert all(by[i] == "The only page of this host." for i in range(5))
    assert all(by[10 + i] == "Page 0 of a host.\nOnly here." for i in range(4)) and by[15] == "Page 5 of a host."


def test_pages_of_the_tables(spark, sf):
    import html
    import re

    pages = table(spark, sf, "pages").withColumn("host", urlfilter.split_url(F.col("url"))[0])
    got = {r["page_id"]: r["text"] for r in wrappers.extract(pages).collect()}
    for r in pages.collect():
        body = re.search("<article>(.*)</article>", r["html"], re.S)[1]
        want = [" ".join(html.unescape(re.sub("<[^>]*>", "", b)).split()) for b in re.split("</?(?:p|h1)>", body)]
        assert got[r["page_id"]] == "\n".join(b for b in want if b)


URLS = [
    (1, "http://a.example.com/en/1"), (2, "https://EXAMPLE.com/en/78?x"), (3, "x://sub.example.net/de/8#f"), (4, "x://example.net/de/9"), (5, "x://other.org/es/"),
    (6, "x://other.org/fr/1"), (7, None), (8, "no scheme"), (9, "x://notcom/en/"), (10, "x://"), (11, "x://host?q"), (12, "http://a.org/" + "z" * 50_000), (1, "http://a.example.com/en/1"),
]


def test_url_rules(spark):
    df = spark.createDataFrame(URLS, "page_id long, url string").withColumn("codes", F.lit("clash")).withColumn("rule", F.lit("old"))
    rows = urlfilter.judge(df).collect()
    assert len(rows) == len(URLS)
    by = {r["page_id"]: r for r in rows}
    assert (by[1]["rule"], by[1]["verdict"], by[1]["host"], by[1]["path"]) == ("com/en/", "block", "a.example.com", "/en/1")
    assert (by[2]["rule"], by[2]["verdict"]) == ("example.com/en/7", "allow")
    assert (by[3]["rule"], by[3]["verdict"]) == ("example.net/de/8", "block")
    assert (by[4]["rule"], by[4]["verdict"]) == ("net/de/", "allow")
    assert (by[5]["rule"], by[5]["verdict"]) == ("org/es/", "block")
    assert all(by[i]["host"] == "" and by[i]["path"] == "" for i in (7, 8, 10))
    assert by[11]["host"] == "host" and by[11]["path"] == ""
    assert all(r["verdict"] in ("allow", "block") for r in rows)
    assert urlfilter.judge(df.limit(0)).count() == 0
    assert urlfilter.judge(df.where("page_id in (6, 7)")).where("verdict = 'allow'").count() == 2  # nothing to learn from


def test_url_model_probabilities_sum_to_one():
    logs = urlfilter._log_probs({5 * 1024 + 3 * 32 + 7: 4, 5 * 1024 + 3 * 32 + 9: 1, 77: 2})
    import math

    for history in (5 * 32 + 3, 0, 900):
        assert sum(math.exp(logs[history * 32 + c]) for c in range(32)) == pytest.approx(1)


def test_url_model_learns(spark):
    rows = [(i, f"http://spam-pills-{i}.com/en/") for i in range(300)] + [(1000 + i, f"http://quiet.net/de/paper{i}") for i in range(300)]
    new = [(5000, "http://spam-pills-x.info/fr/"), (5001, "http://quiet.info/de/paper7")]
    got = {r["page_id"]: r["verdict"] for r in urlfilter.judge(spark.createDataFrame(rows + new, "page_id long, url string")).where("page_id >= 5000").collect()}
    assert got == {5000: "block", 5001: "allow"}


# ---- mixing


@pytest.mark.parametrize("weights", [{"a": 1}, {"a": 3, "b": 2, "c": 1}, {"a": 7, "b": 1, "c": 1, "d": 4}, {f"s{i:02d}": i % 5 + 1 for i in range(40)}])
def test_period_keeps_lag_under_one(weights):
    plan = mixing.period(weights)
    slots = sum(weights.values())
    assert sorted(t for s in plan.values() for t in s) == list(range(slots))
    for name, w in weights.items():
        for t in range(1, slots + 1):
            assert abs(w * t / slots - sum(x < t for x in plan[name])) < 1
        for j, t in enumerate(plan[name]):
            assert j * slots // w <= t < -(-(j + 1) * slots // w)


def test_interleave(spark):
    rows = [(i, "hot" if i % 3 else None if i % 5 == 0 else f"s{i % 4}", i) for i in range(2000)] + [(5, "hot", 5), (None, "hot", 0)]
    df = spark.createDataFrame(rows, "doc_id long, source string, slots int").withColumn("hash", F.lit("clash"))
    got = mixing.interleave(df, {"hot": 3}, block_rows=4).orderBy("mix_slot", "mix_row").collect()
    assert len(got) == len(rows)
    assert sorted(str((r["doc_id"], r["source"])) for r in got) == sorted(str(r[:2]) for r in rows)
    blocks = {}
    for r in got:
        blocks.setdefault((r["source"], r["mix_block"]), set()).add((r["mix_slot"], r["mix_row"]))
    for own in blocks.values():
        assert len({s for s, _ in own}) == 1 and len({x for _, x in own}) == len(own) <= 4
    assert len({(r["mix_slot"], r["source"]) for r in got}) == len(blocks)
    # until the first source ends, every source has its share to within a block
    weights = {s: 3 if s == "hot" else 1 for s in {r["source"] for r in got}}
    total = sum(weights.values())
    ends = min(max(r["mix_slot"] for r in got if r["source"] == s) for s in weights)
    for t in range(1, ends, 7):
        for s, w in weights.items():
            assert abs(w * t / total - len({r["mix_slot"] for r in got if r["source"] == s and r["mix_slot"] < t})) < 1
    assert mixing.interleave(df.limit(0)).count() == 0
    assert mixing.mixed(df, weights={"hot": 3}, block_rows=4).columns == df.columns
    with pytest.raises(ValueError):
        mixing.interleave(df, {"hot": 0})


def test_interleave_deals_a_repeated_key(spark):
    # a key and the missing key on a third of the rows each, other columns with a map and clashing names
    rows = [(None if i % 3 == 0 else 7 if i % 3 == 1 else i, "a", f"text {i // 2}", {"k": i}) for i in range(900)]
    df = spark.createDataFrame(rows, "doc_id long, source string, mark string, bucket map<string,int>")
    got = mixing.interleave(df, {"a": 2}, block_rows=4, bucket_rows=20).collect()
    places = sorted((r["mix_slot"], r["mix_row"]) for r in got)
    assert len(got) == 900 and len(set(places)) == 900 and places == [(i // 4, i % 4) for i in range(900)]
    import hashlib

    order = [r["doc_id"] for r in sorted(got, key=lambda r: (r["mix_slot"], r["mix_row"]))]
    mark = lambda i: hashlib.md5(("" if i is None else str(i)).encode()).hexdigest()
    assert [mark(i) for i in order] == sorted(map(mark, order))
    again = mixing.interleave(df.repartition(7), {"a": 2}, block_rows=4, bucket_rows=20).collect()
    assert sorted((r["mix_slot"], r["mix_row"], str(r["bucket"])) for r in got) == sorted((r["mix_slot"], r["mix_row"], str(r["bucket"])) for r in again)
