"""The pipeline's stages on rows with nulls, copies, clashing columns, and against brute force."""

import corpus_pipeline
import pytest
from pyspark.sql import functions as F

CLASH = "doc_id long, text string, source string, kept string, score string, n_words string, n_hits string, n_removed string, findings string, n_candidates string, redacted string, n_chars long"


@pytest.fixture(scope="module")
def docs(spark):
    passage = " ".join(f"p{k}" for k in range(60))
    body = [" ".join(f"b{i}x{k}" for k in range(40)) for i in range(4)]
    texts = [(0, None), (1, ""), (2, body[0]), (3, body[0]), (4, f"{body[1]} {passage}"), (5, f"{body[2]} {passage} end"), (5, f"{body[2]} {passage} end"),
             (6, f"token=ghp_A7dK29xPq83LmZt64RwYbC15vNhJ0sUe {body[3]}"), (None, "without an id"), (None, "without an id")]
    return spark.createDataFrame([(i, t, "s", *["own"] * 8, 7) for i, t in texts], CLASH)


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    where = str(tmp_path_factory.mktemp("tables"))
    spark.createDataFrame([], "doc_id long, lang string, quality double, toxic int").write.parquet(f"{where}/labels.parquet")
    return where


def test_stages_keep_the_columns_of_documents(spark, docs, folder):
    rows = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        rows = corpus_pipeline.common.materialise(stage(spark, rows, folder), name)
        assert rows.columns == docs.columns, name
        assert {r.kept for r in rows.select("kept").distinct().collect()} == {"own"}
        assert {r.score for r in rows.select("score").distinct().collect()} == {"own"}
    got = {r.doc_id: r.text for r in rows.collect()}
    assert rows.count() == 7 and set(got) == {0, 1, 2, 4, 5, 6, None}
    assert got[0] is None and got[1] == "" and got[None] == "without an id"
    assert got[4] == " ".join(f"b1x{k}" for k in range(40)) and got[5].endswith("b2x39 end")
    assert "ghp_" not in got[6] and "[secret]" in got[6]
    pieces = corpus_pipeline.STAGES[-1][1](spark, rows, folder)
    assert pieces.agg(F.sum("length")).first()[0] == pieces.dropDuplicates(["doc_id"]).agg(F.sum("doc_tokens")).first()[0]


def test_stages_on_an_empty_table(spark, docs, folder):
    rows = docs.limit(0)
    for _, stage in corpus_pipeline.STAGES:
        rows = stage(spark, rows, folder)
        assert rows.count() == 0
