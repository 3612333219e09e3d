import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from grainmine.llm import jaccard, lines, quality


@pytest.fixture(scope="module")
def stages(spark, tmp_path_factory):
    """Each stage's input and output over the given table."""
    sf = "/root/testdata/sf0.01"
    docs, out = spark.read.parquet(f"{sf}/documents.parquet"), {}
    for name, stage in corpus_pipeline.STAGES:
        path = f"file://{tmp_path_factory.mktemp(name)}/rows"
        stage(spark, docs, sf).write.parquet(path)
        found = spark.read.parquet(path)
        out[name] = docs, found
        docs = found
    return out


def test_order_and_columns(stages):
    assert list(stages) == ["quality_classifier", "line_dedup", "ngram_jaccard_join", "source_mixing", "packing"]
    for before, after in list(stages.values())[:-1]:
        assert after.columns == before.columns


def test_quality_keeps_clean_documents(spark, stages):
    before, after = stages["quality_classifier"]
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    kept = after.select("doc_id", F.lit(1).alias("kept"))
    share = {r["quality"]: r["s"] for r in before.join(labels, "doc_id").join(kept, "doc_id", "left").groupBy("quality").agg(F.avg(F.coalesce("kept", F.lit(0))).alias("s")).collect()}
    assert share[1] > 0.98 and share[0] < 0.25
    assert quality.REJECT_BELOW == 0.5


def test_lines_go_and_documents_stay(stages):
    before, after = stages["line_dedup"]
    assert after.select("doc_id").exceptAll(before.select("doc_id")).isEmpty() and after.count() == before.count()
    own = {r["doc_id"]: r["text"] for r in lines.drop_recurring_lines(before).collect()}
    rows = after.collect()
    texts = {r["doc_id"]: r["text"] for r in before.collect()}
    assert all(r["text"] == own[r["doc_id"]] for r in rows)
    cut = [r for r in rows if r["text"] != texts[r["doc_id"]]]
    assert cut and all(r["n_chars"] == len(r["text"]) for r in cut)


@pytest.mark.parametrize("place", range(5))
def test_stages_of_odd_rows_and_of_none(spark, place):
    """Nulls, empty and long texts, repeated rows and columns of clashing names; then an empty table."""
    name, stage = corpus_pipeline.STAGES[place]
    long = " ".join(f"word{i % 977} and" for i in range(30_000))
    rows = [(1, None, None, None, None), (2, "", "en", "a", 0), (3, " \n\t ", "en", "a", 4), (None, "some words without an id stand here", None, "b", 9), (4, long, "en", "b", len(long)), (4, long, "en", "b", len(long)), (5, "é漢😀 \x00 odd signs", "de", "c", 3)]
    docs = spark.createDataFrame([(*r, "x", "y", "z", 1, 2) for r in rows], "doc_id bigint, text string, lang string, source string, n_chars bigint, h string, entry string, size string, label int, tree int")
    sf_dir = "/root/testdata/sf0.001"
    out = stage(spark, docs, sf_dir)
    found = out.collect()
    if name != "packing":
        assert out.columns == docs.columns and {r["doc_id"] for r in found} <= {r[0] for r in rows}
    if name == "line_dedup":
        assert len(found) == len(rows)
    if name == "ngram_jaccard_join":
        assert len(found) == 4  # wordless texts, the text without an id, the long one, the odd one
    if name == "packing":
        assert {r["doc_id"] for r in found} == {r[0] for r in rows}
    assert stage(spark, docs.limit(0), sf_dir).count() == 0


def test_one_of_each_class_stays(stages):
    before, after = stages["ngram_jaccard_join"]
    assert after.count() == jaccard.join(before).select("class_id").distinct().count()
    assert jaccard.join(after).where("n_links > 0").where("class_id <> doc_id").count() <= 2


def test_mix_takes_nine_tenths(stages):
    before, after = stages["source_mixing"]
    words = lambda df: df.agg(F.sum(F.size(F.split(F.trim("text"), r"\s+")))).first()[0]
    assert 0.85 < words(after) / words(before) < 0.95
    assert after.groupBy("doc_id").count().where("count > 1").isEmpty()


def test_packing_takes_every_document(stages):
    before, after = stages["packing"]
    assert after.select("doc_id").distinct().count() == before.select("doc_id").distinct().count()


def test_run_returns_the_last_stage(spark, stages):
    got = corpus_pipeline.run(spark, "/root/testdata/sf0.01")
    last = stages["packing"][1]
    assert got.columns == last.columns and got.agg(F.sum("length")).first()[0] == last.agg(F.sum("length")).first()[0]
