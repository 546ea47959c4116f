"""Every registered query of the operators, as the driver calls it: columns, types and one row a row."""

import pytest

from skcover.llm import queries
from skcover.llm.common import id_crc, table

CONTRACTS = {
    "op1_katz_backoff": ("documents", "doc_id bigint, held_out boolean, n_tokens bigint, n_known bigint, train_tokens bigint, base_score double, score double"),
    "op2_quality_rules": ("documents", "doc_id bigint, n_words bigint, word_chars bigint, n_symbols bigint, n_dup_lines bigint, n_repeat_words bigint, base_failed boolean, kept boolean"),
    "op3_crf_pii": ("documents", "doc_id bigint, n_email bigint, n_ip bigint, n_card bigint, n_phone bigint, base_sha256 string, spans string"),
    "op5_wrapper_text": ("pages", "page_id bigint, url string, text string, n_chars bigint"),
    "op6_url_ratio": ("pages", "page_id bigint, host string, path string, rule string, verdict string"),
    "op7_pfair_mix": ("documents", "doc_id bigint, source string, mix_block bigint, mix_slot bigint, mix_row int"),
    "op8_simhash": ("documents", "doc_id bigint, fingerprint string, component_id bigint"),
    "op9_kneser_ney_toxicity": ("documents", "doc_id bigint, held_out boolean, score double, predicted int"),
    "op10_sorted_projections": ("embeddings", "vec_id bigint, n_links bigint, component_id bigint, kept boolean"),
}


def test_every_operator_has_a_query():
    assert sorted({int(n.split("_")[0][2:]) for n in queries.QUERIES}) == list(range(1, 11))


@pytest.mark.parametrize("name", sorted(CONTRACTS))
def test_query_keeps_its_contract(spark, sf, name):
    source, columns = CONTRACTS[name]
    df = queries.QUERIES[name](spark, sf)
    types = dict(df.dtypes)
    for c in columns.split(", "):
        own, kind = c.split()
        assert types[own] == kind, (own, types[own])
    rows = df.collect()
    key = columns.split()[0]
    given = [r[0] for r in table(spark, sf, source).select(key).collect()]
    assert sorted(r[key] for r in rows) == sorted(given)
    if name in ("op1_katz_backoff", "op9_kneser_ney_toxicity"):
        out = {r["doc_id"]: r["c"] for r in table(spark, sf, source).select("doc_id", id_crc().alias("c")).collect()}
        assert all(r["held_out"] == (out[r["doc_id"]] % 10 == 0 if name.startswith("op1") else out[r["doc_id"]] % 4 == 2) for r in rows)
    if name == "op9_kneser_ney_toxicity":
        assert all(r["predicted"] == int(r["score"] >= 0.3) for r in rows)
    if name == "op8_simhash":
        assert all(len(r["fingerprint"]) == 16 for r in rows)
    if name == "op5_wrapper_text":
        assert all(r["n_chars"] == len(r["text"]) for r in rows)


def test_segmentation_query(spark, sf):
    rows = queries.QUERIES["op4_gumbel_segmentation"](spark, sf).select("doc_id", "sample", "n_ids").collect()
    assert {r["doc_id"] for r in rows} == {r[0] for r in table(spark, sf, "documents").select("doc_id").collect()}
