"""Benchmark decontamination: which documents hold (nearly) all word shingles of a benchmark item.

Native. Documents are partitioned by the size of their shingle set; a set of
class c (up to 2^c shingles) is sketched by one-permutation MinHash with
2^(c+b) bins, the least hash of each bin. An item is sketched with the same
bins for each class. A document and an item that agree in one bin's minimum
are a candidate pair; candidates are verified by exact shingle containment.

The bins per shingle are tuned to the shortest item, so that a pair at the
threshold is missed with a probability below max_miss; where items are too
short for that, each shingle has a bin of its own and nothing can be missed.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ccengine.llm.common import by_place, fingerprint, if_small, pick, place, read
from ccengine.plans.checkpoints import cut_observed

WORD_GAP = "[^\\p{L}\\p{N}]+"


def shingle_hashes(text: Column, width: int) -> Column:
    """Sorted distinct hashes of all runs of width words; words are lower-cased runs of letters and digits."""
    words = F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), WORD_GAP), lambda w: w != "")
    hashed = F.transform(words, lambda w: F.xxhash64(w))
    # An array inside an array keeps the word hashes from being computed again for each shingle.
    runs = F.transform(
        F.array(hashed),
        lambda h: F.when(F.size(h) >= width, F.transform(F.sequence(F.lit(0), F.greatest(F.size(h) - width, F.lit(0))), lambda i: F.xxhash64(*(F.get(h, i + k) for k in range(width))))).otherwise(F.array().cast("array<bigint>")),
    )
    return F.sort_array(F.array_distinct(F.get(runs, F.lit(0))))


def with_shingles(df: DataFrame, width: int) -> DataFrame:
    """df(text, ...) with s, the shingles. The generator keeps the optimizer from computing them once for each use."""
    return df.select("*", F.explode(F.array(shingle_hashes(F.col("text"), width))).alias("s"))


def tuned_bits(shortest: int | None, containment: float, max_miss: float) -> int:
    """Extra bins as a power of two per shingle, or 64 for a bin of its own for each."""
    shared = math.ceil((shortest or 1) * containment)
    for bits in range(0, 9):
        load = 2.0**-bits
        found = (1 - math.exp(-load)) / load
        if (1 - found) ** shared <= max_miss:
            return bits
    return 64


def _prefix_bits(h: Column, before: Column) -> Column:
    """How many leading bits tell h from the hash before it."""
    return F.lit(65) - F.char_length(F.bin(h.bitwiseXOR(before)))


def containment_pairs(docs: DataFrame, items: DataFrame, width: int = 5, containment: float = 0.8, max_miss: float = 1e-9, doc_id: str = "doc_id", item_id: str = "item_id", text_col: str = "text") -> DataFrame:
    """Pairs (doc_id, item_id, n_shared, n_item, containment) of documents that hold at least that share of an item's distinct shingles.

    Items and documents of fewer than width words have no shingles: they match
    nothing. Null texts are empty. Rows of docs that repeat an id are one
    document whose rows are tried one by one, with the best row reported; the
    same holds for items. Pairs with a null id on either side are reported with
    that null. Extra columns are ignored. Empty tables give no pairs.
    """
    pairs = row_pairs(docs, items, width, containment, max_miss, doc_id, item_id, text_col)
    best = F.max(F.struct("containment", "n_shared", "n_item"))
    return pairs.groupBy("doc_id", "item_id").agg(best.alias("b")).select("doc_id", "item_id", "b.n_shared", "b.n_item", "b.containment")


def row_key(doc_id: str, text_col: str) -> list[Column]:
    """What tells rows of docs apart: two hashes of id and text."""
    return fingerprint(F.col(doc_id), F.coalesce(F.col(text_col), F.lit("")))


def row_pairs(docs: DataFrame, items: DataFrame, width: int = 5, containment: float = 0.8, max_miss: float = 1e-9, doc_id: str = "doc_id", item_id: str = "item_id", text_col: str = "text") -> DataFrame:
    """As containment_pairs, but for each row of docs: (doc_id, r1, r2, item_id, ...) with its row_key."""
    wanted = with_shingles(pick(items, item_id=item_id, text=text_col), width)
    fp = fingerprint(F.col("item_id"), F.concat_ws(",", F.col("s").cast("array<string>")))
    wanted = wanted.where(F.size("s") > 0).select("item_id", fp[0].alias("q"), "s", F.size("s").alias("n_item")).dropDuplicates(["q"])
    wanted, stats = cut_observed(wanted, shortest=F.min("n_item"), rows=F.coalesce(F.sum("n_item"), F.lit(0)))
    bits = tuned_bits(stats["shortest"], containment, max_miss)

    # Least class in which the shingle is the minimum of its bin: the one before it must fall in another bin.
    least = F.when(F.col("at") == 0, F.lit(0)).otherwise(F.greatest(F.lit(0), _prefix_bits(F.col("h"), F.get("s", F.col("at") - 1)) - bits))
    sketch = wanted.select("q", "item_id", "n_item", "s", F.posexplode("s").alias("at", "h")).select("h", "q", least.cast("int").alias("least"))
    hint = if_small(stats["rows"])

    row = row_key("doc_id", "text")
    rows = pick(docs, doc_id=doc_id, text=text_col).select("doc_id", "text", row[0].alias("r1"), row[1].alias("r2"))
    sets = with_shingles(rows, width).select("r1", "r2", "s").where(F.size("s") > 0)
    classed = sets.withColumn("c", F.ceil(F.log2(F.size("s"))).cast("int"))
    if bits < 64:
        shift = F.lit(64) - F.least(F.col("c") + bits, F.lit(64))
        # Runs next to each other in order share a bin if their leading bits agree; -1 marks what isn't a minimum.
        before = F.concat(F.array(F.lit(None).cast("bigint")), F.slice("s", 1, F.greatest(F.size("s") - 1, F.lit(1))))
        least_of = lambda h, b: F.when(b.isNull() | (F.call_function("shiftrightunsigned", h.bitwiseXOR(b), shift) != 0), h)
        classed = classed.select("r1", "r2", "c", F.filter(F.zip_with("s", before, least_of), lambda h: h.isNotNull()).alias("s"))
    # explode_outer: else the optimizer computes the array once more, to drop empty ones.
    found = classed.select("r1", "r2", "c", F.explode_outer("s").alias("h")).join(hint(sketch), "h").where(F.col("c") >= F.col("least"))
    candidates, seen = cut_observed(found.select("r1", "r2", "q").distinct(), rows=F.count(F.lit(1)))

    # Exact containment of the candidates: their documents are shingled again, whole.
    again = rows.join(if_small(seen["rows"])(candidates.select("r1", "r2").distinct()), ["r1", "r2"], "left_semi")
    held = with_shingles(again, width).select("doc_id", "r1", "r2", F.explode_outer("s").alias("h"))
    parts = wanted.select("q", F.explode("s").alias("h"))
    # Copies of a row count once: the set holds no more than the item's shingles.
    shared = held.join(hint(parts), "h").groupBy("doc_id", "r1", "r2", "q").agg(F.size(F.collect_set("h")).cast("long").alias("n_shared"))
    pairs = shared.join(candidates, ["r1", "r2", "q"], "left_semi").join(hint(wanted.select("q", "item_id", F.col("n_item").cast("long"))), "q")
    return pairs.where(F.col("n_shared") >= F.lit(containment) * F.col("n_item")).withColumn("containment", F.col("n_shared") / F.col("n_item"))


def drop_contaminated(docs: DataFrame, items: DataFrame, **options) -> DataFrame:
    """docs without the rows that hold an item; rows and columns are otherwise as they were.

    Each row goes or stays by its own text, also where rows share an id or have none.
    """
    bad = row_pairs(docs, items, **options).select("r1", "r2").distinct()
    key = row_key(*(f"c{place(docs, options.get(name, usual))}" for name, usual in (("doc_id", "doc_id"), ("text_col", "text"))))
    kept = by_place(docs).withColumns({"r1": key[0], "r2": key[1]}).join(bad, ["r1", "r2"], "left_anti")
    return kept.drop("r1", "r2").toDF(*docs.columns)


def op5_decontamination(spark, sf_dir: str) -> DataFrame:
    return containment_pairs(read(spark, sf_dir, "documents").select("doc_id", "text"), read(spark, sf_dir, "benchmark"))


OP5_SQL = r"""
WITH dw AS (SELECT doc_id, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[^\p{L}\p{N}]+'), lambda x: x <> '') AS w FROM documents),
bw AS (SELECT item_id, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[^\p{L}\p{N}]+'), lambda x: x <> '') AS w FROM benchmark),
ds AS (SELECT DISTINCT doc_id, unnest(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i+4], ' '))) AS s FROM dw WHERE len(w) >= 5),
bs AS (SELECT DISTINCT item_id, unnest(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i+4], ' '))) AS s FROM bw WHERE len(w) >= 5),
n AS (SELECT item_id, count(*) AS n_item FROM bs GROUP BY item_id),
p AS (SELECT doc_id, item_id, count(*) AS n_shared FROM ds JOIN bs USING (s) GROUP BY doc_id, item_id)
SELECT doc_id, item_id, n_shared, n_item, n_shared / n_item AS containment
FROM p JOIN n USING (item_id) WHERE n_shared >= 0.8::DOUBLE * n_item
"""
