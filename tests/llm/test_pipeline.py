from pyspark.sql import functions as F

import corpus_pipeline
from ccengine.llm import registry
from tests.helpers import SMALL


def test_stages_follow_one_another(spark, tmp_path):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    junk = spark.createDataFrame([(10**6, "123 456", None, None, 7), (10**6 + 1, None, "en", "s", 0)], docs.schema)
    docs = docs.unionByName(junk)
    items = {r.item_id: r.text for r in spark.read.parquet(f"{SMALL}/benchmark.parquet").collect()}
    before = docs
    for name, stage in corpus_pipeline.STAGES:
        stage(spark, before, SMALL).write.parquet(str(tmp_path / name))
        after = spark.read.parquet(str(tmp_path / name))
        if name != "mixing":
            assert after.columns == docs.columns
        if name == "language_id":
            assert before.join(after, "doc_id", "left_anti").count() == 2
        if name == "line_dedup":
            assert after.count() == before.count()
        if name == "near_duplicates":
            assert after.select("text").distinct().count() >= after.where("text <> ''").count()
        if name == "decontamination":
            texts = [r.text for r in after.collect()]
            assert not any(item in t for item in items.values() for t in texts)
        before = after
    assert before.agg(F.sum("n_words")).first()[0] > 0 and dict(before.dtypes)["doc_ids"] == "array<bigint>"


def test_run_and_registry(spark):
    assert corpus_pipeline.run(spark, SMALL).count() > 0
    assert {n.split("_")[0] for n in registry.QUERIES} == {f"op{i}" for i in range(1, 11)}
    assert set(registry.ORACLES) <= set(registry.QUERIES)


def test_rows_go_by_their_own_text(spark):
    """Repeated and missing ids: a row is dropped for its own text, and one row of a group stays."""
    item = spark.read.parquet(f"{SMALL}/benchmark.parquet").first().text
    text = lambda k: " ".join(f"{k}{i}" for i in range(60))
    rows = [(1, text("a")), (5, text("a")), (5, text("b")), (6, text("c")), (6, text("c")), (None, text("d")), (None, text("d")), (None, text("e")), (7, text("e")), (8, None), (8, None), (9, text("f")), (9, item), (None, item), (None, text("g"))]
    docs = spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in rows], "doc_id bigint, text string, lang string, source string, n_chars bigint")
    key = lambda r: (r[0] is None, r[0] or 0, r[1] or "")
    tell = lambda df: sorted(((r.doc_id, r.text) for r in df.collect()), key=key)
    near = corpus_pipeline.near_duplicates(spark, docs, SMALL)
    assert near.columns == docs.columns
    assert tell(near) == sorted([(1, text("a")), (5, text("b")), (6, text("c")), (None, text("d")), (7, text("e")), (8, None), (8, None), (9, text("f")), (9, item), (None, text("g"))], key=key)
    assert tell(corpus_pipeline.decontamination(spark, docs, SMALL)) == sorted([r for r in rows if r[1] != item], key=key)
