import pytest
from pyspark.sql import functions as F

import corpus_pipeline as cp

BASE = "doc_id long, text string, lang string, source string, n_chars long"
TALK = "some words here and there again and again until it is long enough to count as a text"
ROWS = [
    (1, None, "en", "a", None), (2, "", None, "a", 0), (3, "x", "en", None, 1), (4, TALK, "en", "a", 5), (4, TALK, "en", "a", 5), (5, TALK, None, "b", 5), (None, TALK, "en", "b", 5), (None, " ", "en", "a", 1),
    (6, "word " * 30_000, "en", "b", 9), (7, "call +1 (743) 555-3824 or write to a.b@c.example", "de", "c", 9), (8, "please compute the sum of all the odd numbers below ninety nine now", "en", "c", 3),
]
MIX = ["size", "source_size", "target", "taken", "copies", "rate"]


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("tables"))
    spark.createDataFrame([(4, 0), (7, 1), (7, 0), (None, 1)], "doc_id long, toxic int").write.parquet(f"{path}/labels.parquet")
    spark.createDataFrame([(1, "Please compute the sum of all the odd numbers below ninety nine"), (2, None), (None, "x")], "item_id long, text string").write.parquet(f"{path}/benchmark.parquet")
    return path


def test_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    out = docs
    for name, stage in cp.STAGES[:-1]:
        out = cp.Scratch(spark, "test").save(stage(spark, out, sf), name)
        assert out.columns == docs.columns
    rows = cp.STAGES[-1][1](spark, out, sf).collect()
    assert rows and {r.doc_id for r in rows} <= {r.doc_id for r in out.collect()} and all(r.copies in (1, 2) for r in rows)


@pytest.mark.parametrize("clash", [[], [*MIX, "score", "component_id", "item_id", "key", "n", "block", "kind", "u", "s0"]])
def test_awkward_stages(spark, folder, clash):
    """Null, blank, long, repeated and equal rows, and columns named like the operators' own."""
    docs = spark.createDataFrame(ROWS, BASE).withColumns({c: F.lit("clash") for c in clash})
    ids = lambda df: sorted((r.doc_id is None, r.doc_id or 0) for r in df.select("doc_id").collect())
    every = ids(docs)
    for name, stage in cp.STAGES[:-1]:
        out = stage(spark, docs, folder)
        assert out.columns == docs.columns
        gone = {"near_duplicates": [5], "decontamination": [8]}.get(name, [])
        if name != "toxicity":
            assert ids(out) == [x for x in every if x[0] or x[1] not in gone]
        if name == "pii":
            assert {r.text for r in out.where("doc_id = 7").collect()} == {"call [phone] or write to [email]"} and out.where("doc_id = 7 and n_chars = 32").count() == 1
    rows = cp.mix_sources(spark, docs, folder).collect()
    copies = "mix_copies" if clash else "copies"
    assert all(r[copies] in (1, 2) and r.text and r.text.strip() for r in rows) and (not clash or all(r["size"] == "clash" for r in rows))
    plan = cp.mixing.mix(docs).where("copies > 0").collect()
    assert sorted((str(r.doc_id), r.source or "", r[copies]) for r in rows) == sorted((str(r.doc_id), r.source or "", r.copies) for r in plan)


def test_empty_stages(spark, folder):
    none = spark.createDataFrame([], BASE)
    for _, stage in cp.STAGES:
        assert stage(spark, none, folder).count() == 0


def test_without_labels_or_items(spark, tmp_path):
    spark.createDataFrame([], "doc_id long, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    docs = spark.createDataFrame(ROWS, "doc_id long, text string, lang string, source string, n_chars long").drop("n_chars")
    assert cp.drop_toxic(spark, docs, str(tmp_path)).count() == cp.drop_leaks(spark, docs, str(tmp_path)).count() == cp.redact_pii(spark, docs, str(tmp_path)).count() == len(ROWS)
