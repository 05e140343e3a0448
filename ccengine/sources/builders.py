"""Graphs over the given tables: for each name a builder of edges(a, b), and SQL for the same edges."""

from __future__ import annotations

from dataclasses import dataclass
from typing import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ccengine.functions.ids import dense_ids, typed_id
from ccengine.functions.scalars import micros
from ccengine.plans.checkpoints import cut
from ccengine.sources.tables import read_table
from ccengine.sources.vectors import cosine_pairs, nearest


@dataclass(frozen=True)
class Graph:
    edges: Callable[[SparkSession, str], DataFrame]
    sql: str


def _pair(df: DataFrame, a, b) -> DataFrame:
    return df.select(a.alias("a"), b.alias("b"))


def _lines(spark, d, where: str | None = None) -> DataFrame:
    df = read_table(spark, d, "lineitem")
    return df.where(where) if where else df


def _order_part(spark, d, where=None):
    return _pair(_lines(spark, d, where), typed_id("l_orderkey", 0), typed_id("l_partkey", 2))


def _copurchase(where: str | None):
    def build(spark, d):
        by = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey")
        steps = _lines(spark, d, where).select("l_partkey", F.lag("l_partkey").over(by).alias("before"))
        return _pair(steps.dropna().where("l_partkey <> before"), F.greatest("l_partkey", "before"), F.least("l_partkey", "before")).distinct()

    return build


def _copurchase_sql(where: str) -> str:
    return f"SELECT DISTINCT greatest(p, q) AS a, least(p, q) AS b FROM (SELECT l_partkey AS p, lag(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey) AS q FROM lineitem WHERE {where}) WHERE q IS NOT NULL AND p <> q"


def _chain(table: str, key: str, group: str, order: tuple[str, ...], gap: int | None = None):
    def build(spark, d):
        by = Window.partitionBy(group).orderBy(*order)
        rows = read_table(spark, d, table).withColumn("t", micros(order[0])).select(key, F.lag(key).over(by).alias("before"), (F.col("t") - F.lag("t").over(by)).alias("gap"))
        rows = rows.where("before is not null")
        return _pair(rows.where(F.col("gap") <= gap * 1_000_000) if gap else rows, F.col(key), F.col("before"))

    return build


def _user_key(spark, d):
    return _pair(read_table(spark, d, "events"), typed_id("user_id", 0, 2), typed_id(F.get_json_object("props", "$.k"), 1, 2))


def _doc_exact(spark, d):
    docs = read_table(spark, d, "documents").where("text is not null").select("doc_id", F.md5(F.col("text").cast("binary")).alias("h"))
    first = docs.groupBy("h").agg(F.min("doc_id").alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1").select("h", "first")
    return _pair(docs.join(first, "h").where("doc_id > first"), F.col("doc_id"), F.col("first"))


def _doc_line(spark, d):
    lines = F.array_distinct(F.filter(F.split("text", "\n"), lambda x: F.char_length(x) >= 40))
    rows = read_table(spark, d, "documents").select("doc_id", F.explode(F.transform(lines, lambda x: F.md5(x.cast("binary")))).alias("h"))
    first = rows.groupBy("h").agg(F.min("doc_id").alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1").select("h", "first")
    return _pair(rows.join(first, "h").where("doc_id > first"), F.col("doc_id"), F.col("first")).distinct()


def _vectors(spark, d):
    return read_table(spark, d, "embeddings").where("embedding is not null").select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("x"))


_HOST = "^[a-z]+://([^/?#]+)"


def _page_host(spark, d):
    pages = read_table(spark, d, "pages").select("page_id", F.regexp_extract("url", _HOST, 1).alias("host"))
    first = pages.groupBy("host").agg(F.min("page_id").alias("hub"))
    return _pair(pages.join(first, "host"), typed_id("page_id", 0, 2), typed_id("hub", 1, 2))


def href_edges(spark, d) -> DataFrame:
    found = F.regexp_extract_all("html", F.lit('href="(/[^"]*)"'), F.lit(1))
    return read_table(spark, d, "pages").select("page_id", F.explode(F.array_distinct(found)).alias("target"))


def _page_link(spark, d):
    links = cut(href_edges(spark, d))
    ids = dense_ids(links.select("target"))
    return _pair(links.join(ids, links.target == ids.key), typed_id("page_id", 0, 2), typed_id("vid", 1, 2))


def _starts(n: int) -> Column:
    """Hashes of all runs of n characters of a text."""
    places = F.sequence(F.lit(1), F.greatest(F.char_length("text") - n + 1, F.lit(1)))
    return F.transform(F.array_distinct(F.transform(places, lambda i: F.substring(F.col("text"), i, F.lit(n)))), lambda x: F.xxhash64(F.lit("c"), x))


def contained_items(spark, d) -> DataFrame:
    """(item_id, doc_id) where the document holds the item's text as it stands.

    What an item has to share with a document makes an equi-join: the inner words
    of an item are whole words of any document that holds it, so five of them in
    a row, or the longest one of fewer; items without an inner word share the
    beginning of their text, three characters of it if there are so many.
    """
    items = read_table(spark, d, "benchmark").where("text is not null").select("item_id", F.col("text").alias("item"))
    docs = read_table(spark, d, "documents").where("text is not null").select("doc_id", "text")
    words, w = F.split("item", "\\s+"), F.split("text", "\\s+")
    inner = F.filter(F.slice(words, 2, F.greatest(F.size(words) - 2, F.lit(0))), lambda x: x != "")
    longest = F.array_max(F.transform(inner, lambda x: F.struct(F.char_length(x).alias("n"), x.alias("x"))))["x"]
    many, one = F.size(inner) >= 5, F.size(inner) > 0
    start = F.substring("item", 1, 3)
    key = F.when(many, F.xxhash64(F.lit("5"), *(F.get(inner, F.lit(k)) for k in range(5)))).when(one, F.xxhash64(F.lit("1"), longest)).otherwise(F.xxhash64(F.lit("c"), start))
    keyed = items.select("item_id", key.alias("h"), F.when(many, 5).when(one, 1).otherwise(-F.char_length(start)).alias("kind"))
    kinds = {r[0] for r in keyed.select("kind").distinct().collect()}  # 5, 1, 0, -1, -2 or -3
    no = F.array().cast("array<bigint>")
    runs = F.transform(F.array(F.filter(w, lambda x: x != "")), lambda s: F.when(F.size(s) >= 5, F.transform(F.sequence(F.lit(0), F.greatest(F.size(s) - 5, F.lit(0))), lambda i: F.xxhash64(F.lit("5"), *(F.get(s, i + k) for k in range(5))))).otherwise(no))
    told = [F.get(runs, F.lit(0))] if 5 in kinds else []
    told += [F.transform(w, lambda x: F.xxhash64(F.lit("1"), x))] if 1 in kinds else []
    told += [_starts(n) for n in sorted(-k for k in kinds if k <= 0)]
    hits = docs.select("doc_id", F.explode(F.array_distinct(F.concat(no, *told))).alias("h")).join(keyed.select("item_id", "h"), "h").select("doc_id", "item_id").distinct()
    return hits.join(docs, "doc_id").join(items, "item_id").where(F.col("text").contains(F.col("item"))).select("item_id", "doc_id")


GRAPHS: dict[str, Graph] = {
    "order_customer": Graph(lambda s, d: _pair(read_table(s, d, "orders"), typed_id("o_orderkey", 0), typed_id("o_custkey", 1)), "SELECT o_orderkey * 4 AS a, o_custkey * 4 + 1 AS b FROM orders"),
    "order_part": Graph(_order_part, "SELECT l_orderkey * 4 AS a, l_partkey * 4 + 2 AS b FROM lineitem"),
    "order_supplier": Graph(lambda s, d: _pair(_lines(s, d), typed_id("l_orderkey", 0), typed_id("l_suppkey", 3)), "SELECT l_orderkey * 4 AS a, l_suppkey * 4 + 3 AS b FROM lineitem"),
    "part_supplier": Graph(lambda s, d: _pair(_lines(s, d), typed_id("l_partkey", 2), typed_id("l_suppkey", 3)).distinct(), "SELECT DISTINCT l_partkey * 4 + 2 AS a, l_suppkey * 4 + 3 AS b FROM lineitem"),
    "returns_month": Graph(lambda s, d: _order_part(s, d, "l_shipdate >= timestamp '1995-01-01' and l_shipdate < timestamp '1995-02-01'"), "SELECT l_orderkey * 4 AS a, l_partkey * 4 + 2 AS b FROM lineitem WHERE l_shipdate >= TIMESTAMP '1995-01-01' AND l_shipdate < TIMESTAMP '1995-02-01'"),
    "bulk_discount": Graph(lambda s, d: _order_part(s, d, "l_quantity >= 50 and l_discount >= 0.09D"), "SELECT l_orderkey * 4 AS a, l_partkey * 4 + 2 AS b FROM lineitem WHERE l_quantity >= 50 AND l_discount >= 0.09::DOUBLE"),
    "copurchase_45": Graph(_copurchase("l_quantity >= 45"), _copurchase_sql("l_quantity >= 45")),
    "copurchase": Graph(_copurchase(None), _copurchase_sql("true")),
    "customer_nation": Graph(lambda s, d: _pair(read_table(s, d, "customer"), typed_id("c_custkey", 1), typed_id("c_nationkey", 0)), "SELECT c_custkey * 4 + 1 AS a, CAST(c_nationkey AS BIGINT) * 4 AS b FROM customer"),
    "geo": Graph(lambda s, d: _pair(read_table(s, d, "supplier"), typed_id("s_suppkey", 3), typed_id("s_nationkey", 0)), "SELECT s_suppkey * 4 + 3 AS a, CAST(s_nationkey AS BIGINT) * 4 AS b FROM supplier"),
    "geo_region": Graph(
        lambda s, d: _pair(read_table(s, d, "supplier"), typed_id("s_suppkey", 1, 10), typed_id("s_nationkey", 2, 10)).unionByName(_pair(read_table(s, d, "nation"), typed_id("n_nationkey", 2, 10), typed_id("n_regionkey", 3, 10))),
        "SELECT s_suppkey * 10 + 1 AS a, CAST(s_nationkey AS BIGINT) * 10 + 2 AS b FROM supplier UNION ALL SELECT CAST(n_nationkey AS BIGINT) * 10 + 2, CAST(n_regionkey AS BIGINT) * 10 + 3 FROM nation"),
    "event_chain": Graph(_chain("events", "event_id", "user_id", ("ts", "event_id")), "SELECT a, b FROM (SELECT event_id AS a, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS b FROM events) WHERE b IS NOT NULL"),
    "event_session": Graph(_chain("events", "event_id", "user_id", ("ts", "event_id"), 3600), "SELECT a, b FROM (SELECT event_id AS a, lag(event_id) OVER w AS b, epoch_us(ts) - epoch_us(lag(ts) OVER w) AS gap FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) WHERE b IS NOT NULL AND gap <= 3600000000"),
    "user_key": Graph(_user_key, "SELECT user_id * 2 AS a, CAST(json_extract_string(props, '$.k') AS BIGINT) * 2 + 1 AS b FROM events"),
    "order_chain": Graph(_chain("orders", "o_orderkey", "o_custkey", ("o_orderdate", "o_orderkey")), "SELECT a, b FROM (SELECT o_orderkey AS a, lag(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS b FROM orders) WHERE b IS NOT NULL"),
    "doc_exact": Graph(_doc_exact, "SELECT doc_id AS a, first AS b FROM (SELECT doc_id, min(doc_id) OVER (PARTITION BY text) AS first FROM documents WHERE text IS NOT NULL) WHERE doc_id > first"),
    "doc_line": Graph(_doc_line, "WITH l AS (SELECT DISTINCT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents), f AS (SELECT doc_id, min(doc_id) OVER (PARTITION BY line) AS first FROM l WHERE length(line) >= 40) SELECT DISTINCT doc_id AS a, first AS b FROM f WHERE doc_id > first"),
    "embed_cos": Graph(lambda s, d: cosine_pairs(_vectors(s, d), 0.4), "SELECT v.vec_id AS a, w.vec_id AS b FROM embeddings v JOIN embeddings w ON v.vec_id < w.vec_id WHERE list_cosine_similarity(v.embedding::DOUBLE[], w.embedding::DOUBLE[]) > 0.4"),
    "embed_nn": Graph(lambda s, d: nearest(_vectors(s, d)), "SELECT a, b FROM (SELECT v.vec_id AS a, w.vec_id AS b, row_number() OVER (PARTITION BY v.vec_id ORDER BY list_cosine_similarity(v.embedding::DOUBLE[], w.embedding::DOUBLE[]) DESC, w.vec_id) AS r FROM embeddings v JOIN embeddings w ON v.vec_id <> w.vec_id) WHERE r = 1"),
    "page_host": Graph(_page_host, "SELECT page_id * 2 AS a, min(page_id) OVER (PARTITION BY regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)) * 2 + 1 AS b FROM pages"),
    "page_link": Graph(_page_link, "WITH l AS (SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href=\"(/[^\"]*)\"', 1)) AS t FROM pages), n AS (SELECT t, row_number() OVER (ORDER BY t) - 1 AS vid FROM (SELECT DISTINCT t FROM l)) SELECT page_id * 2 AS a, vid * 2 + 1 AS b FROM l JOIN n USING (t)"),
    "contamination": Graph(lambda s, d: _pair(contained_items(s, d), typed_id("item_id", 0, 2), typed_id("doc_id", 1, 2)), "SELECT item_id * 2 AS a, doc_id * 2 + 1 AS b FROM benchmark b JOIN documents d ON contains(d.text, b.text)"),
    "conversation": Graph(
        lambda s, d: _pair(read_table(s, d, "conversations").where("turn > 0").select("conv_id", "turn").join(read_table(s, d, "conversations").select("conv_id", (F.col("turn") + 1).alias("turn")), ["conv_id", "turn"], "left_semi"), F.col("conv_id") * 1000 + F.col("turn"), F.col("conv_id") * 1000 + F.col("turn") - 1),
        "SELECT c.conv_id * 1000 + c.turn AS a, c.conv_id * 1000 + c.turn - 1 AS b FROM conversations c WHERE c.turn > 0 AND EXISTS (SELECT 1 FROM conversations p WHERE p.conv_id = c.conv_id AND p.turn = c.turn - 1)"),
}


def closure_sql(edges: str) -> str:
    """Labels by repeated minima over neighbours, kept by key: another way than any of this library."""
    return f"""WITH RECURSIVE e AS ({edges}), s AS (SELECT a AS x, b AS y FROM e UNION SELECT b, a FROM e),
cc(id, label) USING KEY (id) AS (
  SELECT x AS id, min(least(x, y)) AS label FROM s GROUP BY x
  UNION
  SELECT s.y AS id, min(c.label) AS label FROM cc AS c JOIN s ON s.x = c.id JOIN recurring.cc AS r ON r.id = s.y WHERE c.label < r.label GROUP BY s.y)
SELECT CAST(id AS BIGINT) AS vertex, CAST(label AS BIGINT) AS component FROM cc"""
