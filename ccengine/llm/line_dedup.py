"""Line deduplication: lines that many documents share go, in every document.

Native: exploded line hashes, counted by distinct documents, then dropped by
position. Only hashes are shuffled for counting; the shared lines are broadcast
if they are few, else joined with hot lines split; each text moves once, to
meet the positions of its dropped lines.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ccengine.llm.common import SPACE_CHARS, ascii_lower, by_place, fingerprint, met, others, place, read
from ccengine.plans.checkpoints import cut_observed


def drop_shared_lines(docs: DataFrame, min_docs: int = 10, min_key_chars: int = 1, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs with text_col rewritten, plus n_lines and n_dropped (replaced if docs has such columns).

    A line's key is the line without white space at its ends, A-Z lower-cased.
    Keys of at least min_key_chars code points that occur in at least min_docs
    documents are dropped wherever they occur; the rest is joined by \\n again.

    A null or empty text is one empty line and becomes (stays) an empty text. A
    document is an id: rows that repeat an id count once, and so do all rows
    without an id. A key that repeats within a document counts once. Ties don't
    arise. All other columns pass through; an empty table gives an empty table.
    Keys are compared by 128 bits of hash.
    """
    plain, at_text = by_place(docs), f"c{place(docs, text_col)}"
    text = F.coalesce(F.col(at_text), F.lit(""))
    ident, body = F.col(f"c{place(docs, id_col)}"), text
    row = fingerprint(ident, body)
    keys = F.transform(F.split(ascii_lower(text), "\n"), lambda line: F.btrim(line, F.lit(SPACE_CHARS)))
    hashed = F.transform(keys, lambda k: F.struct(F.xxhash64(F.lit(3), k).alias("h1"), F.xxhash64(F.lit(5), k).alias("h2"), (F.char_length(k) >= min_key_chars).alias("long")))
    held = plain.select(ident.alias("d"), row[0].alias("r1"), row[1].alias("r2"), hashed.alias("lines"))

    # One row for each key of each row, before anything moves.
    once = held.select("d", F.explode(F.array_distinct(F.filter("lines", lambda x: x["long"]))).alias("k")).select("d", "k.h1", "k.h2")
    shared = once.distinct().groupBy("h1", "h2").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_docs).select("h1", "h2")
    shared, seen = cut_observed(shared, rows=F.count(F.lit(1)))

    places = held.select("r1", "r2", F.posexplode("lines").alias("at", "k")).where("k.long").select("r1", "r2", "at", "k.h1", "k.h2")
    # Few lines are shared by many: they go to the places, so that those of a hot line need not meet.
    dropped = met(places, shared, ["h1", "h2"], seen["rows"], ["r1"], "left_semi").groupBy("r1", "r2").agg(F.collect_set("at").alias("at"))

    keep = plain.withColumns({"r1": row[0], "r2": row[1]}).join(dropped, ["r1", "r2"], "left")
    lines = F.split(text, "\n")
    at = F.coalesce(F.col("at"), F.array().cast("array<int>"))
    left = F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), at)
    kept = F.when(F.size(at) == 0, text).otherwise(F.array_join(F.transform(left, lambda i: F.get(lines, i)), "\n"))
    rest = others(docs, "n_lines", "n_dropped")
    columns = [kept.alias("kept") if f"c{i}" == at_text else F.col(f"c{i}") for i in rest]
    out = keep.select(*columns, F.size(lines).cast("long"), F.size(at).cast("long"))
    return out.toDF(*(docs.columns[i] for i in rest), "n_lines", "n_dropped")


def op1_line_dedup(spark, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    return drop_shared_lines(docs).select("doc_id", "n_lines", "n_dropped", F.sha2(F.encode("text", "UTF-8"), 256).alias("kept_sha256"))


OP1_SQL = r"""
WITH lines AS (
  SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line,
         generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS pos FROM documents),
keyed AS (
  SELECT *, translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)),
                      'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k FROM lines),
shared AS (SELECT k FROM keyed WHERE length(k) >= 1 GROUP BY k HAVING count(DISTINCT doc_id) >= 10),
marked AS (SELECT keyed.*, shared.k IS NOT NULL AS gone FROM keyed LEFT JOIN shared ON keyed.k = shared.k)
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (gone) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT gone), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""
