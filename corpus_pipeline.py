"""A corpus pipeline of five text operators; each stage works on what the one before it kept.

Every stage but the last returns the columns of documents. A stage's function
takes (spark, docs, sf_dir). Stages read their input from Parquet that the
stage before has written.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ccengine.llm.common import if_small, pick
from ccengine.llm.decontaminate import drop_contaminated, row_key
from ccengine.llm.langid import fit_languages, held_out, label_with
from ccengine.llm.line_dedup import drop_shared_lines
from ccengine.llm.mixing import mix_sources
from ccengine.llm.ngram_join import similarity_components
from ccengine.plans.checkpoints import cut, cut_observed, ensure_folder

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def _own(docs: DataFrame) -> DataFrame:
    """The columns of documents; others go, also if they are called alike but for case."""
    return pick(docs, **{name: name for name in COLUMNS})


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which no language can be told (no text, or no letter in it) go; lang becomes the predicted one.

    Without any labelled document nothing can be learned: all stay as they are.
    """
    own = _own(docs)
    model = fit_languages(own.where(~held_out()))
    if not model.languages:
        return own
    known = label_with(own, model)
    return known.where(F.col("lang_pred") != "und").withColumn("lang", F.col("lang_pred")).select(COLUMNS)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that ten documents share go. A document that consisted of such lines stays, with an empty text."""
    return drop_shared_lines(_own(docs)).withColumn("n_chars", F.char_length("text").cast("long")).select(COLUMNS)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of the documents that are linked by a Jaccard similarity of 0.8 in five-word shingles, the smallest id stays.

    A pair at 0.8 is missed with a probability of 4e-9 at most (ngram_join.MAX_MISS).
    Rows are told apart by id and text: rows that share an id, or have none, go
    or stay by their own text, and one row of each group stays, a row without an
    id only if none of the group has one. Rows without words are all kept.
    """
    keyed = _own(docs).withColumn("row", row_key("doc_id", "text")[0])
    classes = cut(similarity_components(keyed.select("row", "text"), width=5, numerator=4, denominator=5, id_col="row").where("n_links > 0").select(F.col("doc_id").alias("row"), "component_id"))
    once = classes.groupBy("row").agg(F.count(F.lit(1)).alias("n"), F.first("component_id").alias("group"))
    told = keyed.select("row", "doc_id").distinct().join(once, "row")
    stays = F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row"))
    stay = told.groupBy("group").agg(stays.alias("s")).select("s.row")
    # Copies of the row that stays are dealt with apart, as there are few.
    many, seen = cut_observed(once.where("n > 1").select("row").join(stay, "row", "left_semi"), rows=F.count(F.lit(1)))
    gone = once.select("row").join(stay, "row", "left_anti").unionByName(many)
    kept = keyed.join(gone, "row", "left_anti")
    if seen["rows"]:
        kept = kept.unionByName(keyed.join(if_small(seen["rows"])(many), "row", "left_semi").dropDuplicates(["row"]), allowMissingColumns=False)
    return kept.select(COLUMNS)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold four fifths of a benchmark item's five-word shingles go, each row by its own text, whatever its id."""
    return drop_contaminated(_own(docs), spark.read.parquet(f"{sf_dir}/benchmark.parquet")).select(COLUMNS)


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mixed blocks: shard, slot, source, block, epoch, doc_ids, doc_words, n_words, text."""
    return mix_sources(_own(docs)).blocks


STAGES = [
    ("language_id", language_id),
    ("line_dedup", line_dedup),
    ("near_duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("mixing", mixing),
]

#: Language ID and mixing can't be said in SQL; the tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; what each returns is written beside the checkpoints and read again."""
    ensure_folder(spark)
    base = f"{spark.sparkContext.getCheckpointDir()}/pipeline-{uuid.uuid4().hex}"
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        stage(spark, docs, sf_dir).write.parquet(f"{base}/{name}")
        docs = spark.read.parquet(f"{base}/{name}")
    return docs
