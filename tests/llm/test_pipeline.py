"""The pipeline's stages on awkward rows, and that a run computes every stage once."""

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from skcover.llm import segment

ROWS = [
    (1, "clean words " * 20, "en", "a", 240), (2, None, None, None, None), (3, "", "en", "a", 0), (4, "mail me at a.b@c.de " + "x y z w v " * 30, "en", None, 1), (5, "q" * 150_000, "de", "b", 150_000),
    (6, "same text of a copy here", "en", "a", 24), (7, "same text of a copy here", "en", "a", 24), (7, "same text of a copy here", "en", "a", 24), (8, "one id", "en", "a", 6), (8, "another text of that id", "en", "b", 23),
    (None, "no id at all here", "en", "a", 17), (None, "no id at all here", "en", "a", 17), (9, "word " * 40_000, "en", "hot", 200_000),
]
LABELS = [(1, 1, 0), (4, 1, 0), (20, 0, 1), (None, 1, 1), (6, None, None)]


@pytest.fixture
def place(spark, tmp_path):
    docs = spark.createDataFrame(ROWS, "doc_id long, text string, lang string, source string, n_chars long")
    docs = docs.withColumn("score", F.lit("clash")).withColumn("id", F.lit(1)).withColumn("mix_slot", F.lit("clash"))
    docs.coalesce(1).write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame(LABELS, "doc_id long, quality int, toxic int").coalesce(1).write.parquet(str(tmp_path / "labels.parquet"))
    return str(tmp_path)


def test_stages_take_awkward_rows(spark, place):
    docs = spark.read.parquet(f"{place}/documents.parquet")
    kept = {}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, place)
        kept[name] = [r.asDict() for r in out.collect()]
        empty = stage(spark, docs.limit(0), place)
        assert empty.count() == 0 and empty.columns == out.columns
        if name != "segmentation":
            assert tuple(out.columns) == corpus_pipeline.COLUMNS
            docs = spark.createDataFrame(kept[name], out.schema)
    plain = lambda rows: sorted(str((r["doc_id"], r["text"])) for r in rows)
    assert plain(kept["toxicity"]) == sorted(str((r[0], r[1])) for r in ROWS)  # nothing to learn toxicity from
    # 2 and 3 have no words, 6 and 7 one text, 8 two texts of which one stays, rows without an id stay
    assert sorted(str(r["doc_id"]) for r in kept["near_copies"]) == ["1", "2", "4", "5", "6", "8", "9", "None", "None"]
    by = {r["doc_id"]: r for r in kept["personal_data"]}
    assert by[2]["text"] is None and by[4]["text"].startswith("mail me at <EMAIL> x") and by[4]["n_chars"] == len(by[4]["text"]) and by[5]["n_chars"] == 150_000
    assert plain(kept["mixing"]) == plain(kept["personal_data"])
    vocabulary = segment.load()
    texts = {r["doc_id"]: r["text"] or "" for r in kept["mixing"]}
    assert all(segment.decode(r["ids"], vocabulary) == texts[r["doc_id"]] for r in kept["segmentation"])


def test_a_run_computes_every_stage_once(spark, place, monkeypatch):
    seen = spark.sparkContext.accumulator(0)

    def count(spark, docs, sf_dir):
        def run(batches):
            for b in batches:
                seen.add(b.num_rows)
                yield b

        return docs.select(*corpus_pipeline.COLUMNS).mapInArrow(run, docs.select(*corpus_pipeline.COLUMNS).schema)

    monkeypatch.setattr(corpus_pipeline, "STAGES", [("count", count), *corpus_pipeline.STAGES[1:]])
    rows = corpus_pipeline.run(spark, place).collect()
    assert seen.value == len(ROWS)
    assert {r["doc_id"] for r in rows} == {1, 2, 4, 5, 6, 8, 9, None}
