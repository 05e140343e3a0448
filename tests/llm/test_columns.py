"""All operators and stages over nulls, empty and long texts, repeats, ties, empty tables and columns that are called like their own."""

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from ccengine.llm import decontaminate, html_text, langid, line_dedup, mixing, ngram_join, token_counts, topk, toxicity, url_filter
from tests.helpers import SMALL

LONG = "the cat sat on the mat and " * 30_000
ROWS = [(1, "one line\nthe cat sat on a mat\n", "en", "a", 9), (1, "one line\nthe cat sat on a mat\n", "en", "a", 9), (2, None, None, None, None), (3, "", "en", "a", 0), (None, "le chat dort là\n\n", "fr", None, 4), (4, LONG, "en", "b", len(LONG)), (5, LONG, None, "b", len(LONG)), (6, "\x00   é 123", "fr", "", 5), (7, "123 !", "fr", "c", 5)]
#: Columns that operators use inside, or add, in other cases and with characters that SQL would quote.
EXTRA = ["r1", "r2", "at", "s", "__r1", "__at", "__bad", "bad", "salt_", "c0", "m0", "sig", "f1", "Rep", "N_LINES", "N_Dropped", "SCORE", "Predicted", "N_Tokens", "Lang_Pred", "TEXT", "Doc_Id", "a`b", "x.y", "kept", "bucket", "host", "row", "n", "size"]


def table(spark, rows=ROWS):
    plain = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint")
    odd = F.struct(F.lit(1).alias("a b"), F.lit("z").alias("c`d"))
    return plain.select("*", *(F.lit("z") for _ in EXTRA), odd).toDF(*plain.columns, *EXTRA, "Odd struct").repartition(3)


def counted(spark, df):
    return token_counts.count_tokens(df, __import__("ccengine._tokenizer_assets", fromlist=["path"]).path("piece_bpe_32k.model"))


def toxic(spark, df):
    labels = spark.createDataFrame([(1, 1, "z"), (4, 0, "z"), (None, 1, "z"), (3, None, "z")], "doc_id bigint, toxic int, DOC_ID string")
    return toxicity.score_toxicity(df, toxicity.fit_toxicity(toxicity.join_labels(df, labels)))


OPERATORS = {
    "line_dedup": (lambda s, d: line_dedup.drop_shared_lines(d), ["n_lines", "n_dropped"]),
    "mixing": (lambda s, d: mixing.mix_sources(d).documents, None),
    "mixing_blocks": (lambda s, d: mixing.mix_sources(d).blocks, None),
    "toxicity": (toxic, ["score", "predicted"]),
    "decontaminate": (lambda s, d: decontaminate.drop_contaminated(d, d.limit(0).withColumn("item_id", F.lit(1))), []),
    "contaminated": (lambda s, d: decontaminate.containment_pairs(d, d, item_id="n_chars"), None),
    "ngram_join": (lambda s, d: ngram_join.similarity_components(d), None),
    "token_counts": (counted, ["n_bytes", "n_tokens", "over_limit"]),
    "language_id": (lambda s, d: langid.label_languages(d), ["lang_pred", "score", "bits_per_byte"]),
    "html_text": (lambda s, d: html_text.extract_text(d, "text"), None),
    "url_filter": (lambda s, d: url_filter.filter_urls(d, id_col="doc_id", url_col="text"), None),
    "topk": (lambda s, d: topk.exact_top_k(d.withColumn("v", F.array("n_chars")), d.withColumn("v", F.array("n_chars")), id_col="doc_id", vector_col="v"), None),
}


@pytest.mark.parametrize("name", OPERATORS)
def test_operators(spark, name):
    run, made = OPERATORS[name]
    df = table(spark)
    out = run(spark, df)
    if made is not None:
        gone = {m.lower() for m in made}
        assert out.columns == [c for c in df.columns if c.lower() not in gone] + made
        assert out.count() == len(ROWS)
        # Each column is still where its name says, whatever the others are called.
        same = out.toDF(*(f"k{i}" for i in range(len(out.columns))))
        at = [out.columns.index(c) for c in ("doc_id", "Odd struct")]
        assert sorted((r[0] or 0, r[1][0]) for r in same.select(*(f"k{i}" for i in at)).collect()) == sorted((i or 0, 1) for i, *_ in ROWS)
    elif name in ("mixing", "ngram_join", "url_filter", "html_text"):
        assert out.count() == len(ROWS)
    else:
        out.count()
    empty = run(spark, table(spark).limit(0))
    assert empty.columns == out.columns and empty.count() == 0


@pytest.mark.parametrize("name,stage", corpus_pipeline.STAGES)
def test_stages(spark, name, stage):
    out = stage(spark, table(spark), SMALL)
    if name == "mixing":
        assert out.agg(F.sum("n_words")).first()[0] > 0
    else:
        assert out.columns == corpus_pipeline.COLUMNS
        kept = out.count()
        # language_id rejects rows without a letter; of the equal rows one stays, and of the two long ones.
        assert kept == {"language_id": 6, "line_dedup": 9, "near_duplicates": 7, "decontamination": 9}[name]
    empty = stage(spark, table(spark).limit(0), SMALL)
    assert empty.columns == out.columns and empty.count() == 0


def test_without_labels_language_id_keeps_all(spark):
    docs = table(spark).withColumn("lang", F.lit(None).cast("string"))
    assert corpus_pipeline.language_id(spark, docs, SMALL).count() == len(ROWS)
