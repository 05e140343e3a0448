"""Queries of the operators around the method, each with SQL that says the same.

Every entry is name: (query, sql). Components come from the engine; the SQL's
come from a closure of its own.
"""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ccengine.functions.color import color_portable, color_portable_sql
from ccengine.functions.ids import dense_ids, typed_id
from ccengine.functions.scalars import micros, seconds
from ccengine.measures import theory
from ccengine.operators import balance, views
from ccengine.operators.components import connected_components
from ccengine.plans.conf import CCConf
from ccengine.sources.builders import GRAPHS, closure_sql, contained_items, href_edges
from ccengine.sources.model import canonical_edges, degrees, filter_edges, induced_subgraph
from ccengine.sources.tables import read_table
from ccengine.sources.vectors import cosine_pairs

RHO = 8
#: Graphs in which every line of lineitem takes part.
WHOLE_GRAPHS = ("copurchase", "order_part")


def edges_of(name: str, spark, d) -> DataFrame:
    return canonical_edges(GRAPHS[name].edges(spark, d))


def components_of(name: str, spark, d, conf: CCConf | None = None) -> DataFrame:
    return connected_components(GRAPHS[name].edges(spark, d), conf=conf).components


def canonical_sql(name: str) -> str:
    return f"SELECT greatest(a, b) AS u, least(a, b) AS v FROM ({GRAPHS[name].sql}) WHERE a <> b"


def _cc(name: str) -> str:
    return f"({closure_sql(GRAPHS[name].sql)})"


def _by_flag(flag: str):
    def build(spark, d) -> DataFrame:
        rows = read_table(spark, d, "lineitem").where(F.col("l_returnflag") == flag)
        return rows.select(typed_id("l_partkey", 2).alias("u"), typed_id("l_suppkey", 3).alias("v"))

    return build


def _flag_sql(flag: str) -> str:
    return f"SELECT l_partkey * 4 + 2 AS u, l_suppkey * 4 + 3 AS v FROM lineitem WHERE l_returnflag = '{flag}'"


def _customers(spark, d) -> DataFrame:
    """vertex, component of customers with their nation and region."""
    c = read_table(spark, d, "customer").select(typed_id("c_custkey", 1).alias("vertex"), "c_nationkey")
    n = F.broadcast(read_table(spark, d, "nation")).join(F.broadcast(read_table(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    geo = c.join(n.select("n_nationkey", "n_name", "r_name"), F.col("c_nationkey") == F.col("n_nationkey"))
    return components_of("order_customer", spark, d).join(geo, "vertex").select("vertex", "component", F.col("n_name").alias("nation"), F.col("r_name").alias("region"))


_CUSTOMERS_SQL = f"SELECT vertex, component, n_name AS nation, r_name AS region FROM {_cc('order_customer')} cc JOIN customer ON vertex = c_custkey * 4 + 1 JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def _isolated(spark, d, graph: str = "copurchase_45") -> DataFrame:
    used = edges_of(graph, spark, d).select(F.explode(F.array("u", "v")).alias("p_partkey"))
    return read_table(spark, d, "part").select("p_partkey").join(used, "p_partkey", "left_anti")


def _induced(spark, d) -> DataFrame:
    brand = read_table(spark, d, "part").where("p_brand = 'Brand#1'").select("p_partkey")
    return induced_subgraph(edges_of("copurchase", spark, d), brand)


def _rank_in_nation(spark, d) -> DataFrame:
    size = views.component_sizes(components_of("order_customer", spark, d))
    rows = _customers(spark, d).join(size, "component")
    by = Window.partitionBy("nation").orderBy(F.col("size").desc())
    return rows.select("nation", "component", "size", F.rank().over(by).alias("rank"), F.dense_rank().over(by).alias("dense"))


def _coverage(spark, d, graph: str = "copurchase_45") -> DataFrame:
    return views.coverage_curve(components_of(graph, spark, d))


def _quantiles(spark, d) -> DataFrame:
    size = views.component_sizes(components_of("order_chain", spark, d))
    return size.agg(*(F.expr(f"percentile(size, {q})").alias(name) for name, q in (("q25", 0.25), ("q50", 0.5), ("q90", 0.9))))


def _totals(kind: str):
    def build(spark, d) -> DataFrame:
        rows = _customers(spark, d)
        grouped = rows.rollup("region", "nation") if kind == "rollup" else rows.cube("region", "nation")
        return grouped.agg(F.count_distinct("component").alias("components"), F.count(F.lit(1)).alias("vertices"))

    return build


def _revenue(spark, d) -> DataFrame:
    orders = read_table(spark, d, "orders").select(typed_id("o_orderkey", 0).alias("vertex"), F.round(F.col("o_totalprice") * 100).cast("long").alias("cents"))
    return components_of("order_customer", spark, d).join(orders, "vertex").groupBy("component").agg(F.sum("cents").alias("cents"), F.count(F.lit(1)).alias("orders"))


def _quality(spark, d) -> DataFrame:
    labels = read_table(spark, d, "labels").select(F.col("doc_id").alias("vertex"), "quality", "toxic")
    rows = components_of("doc_line", spark, d).join(labels, "vertex", "left")
    return rows.groupBy("component").agg(F.count(F.lit(1)).alias("docs"), F.sum(F.col("quality").cast("long")).alias("good"), F.max("toxic").alias("any_toxic"), F.count(F.when(F.col("toxic") == 1, 1)).alias("toxic_docs"))


def _pairs(spark, d) -> DataFrame:
    ids = read_table(spark, d, "part").select(F.col("p_partkey").alias("a"))
    return ids.select("a", (F.pmod(F.col("a") * 7, F.lit(1000)) + 1).alias("b"))


def _hinted(hint: str):
    def build(spark, d) -> DataFrame:
        n = read_table(spark, d, "nation").select(F.col("n_nationkey").alias("c_nationkey"), "n_name")
        return read_table(spark, d, "customer").select("c_custkey", "c_nationkey").join(n.hint(hint), "c_nationkey").select("c_custkey", "n_name")

    return build


_HINT_SQL = "SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey"


def band_join(spark, d, minutes: int = 30) -> DataFrame:
    """(a, b): events of one user at most so far apart, a before b, by equi-joins on time buckets."""
    width = minutes * 60_000_000
    rows = read_table(spark, d, "events").select("event_id", "user_id", micros("ts").alias("t"))
    left = rows.select("user_id", F.col("event_id").alias("a"), F.col("t").alias("ta"), F.floor(F.col("t") / width).alias("bucket"))
    spread = F.explode(F.array(F.floor(F.col("t") / width), F.floor(F.col("t") / width) - 1))
    right = rows.select("user_id", F.col("event_id").alias("b"), F.col("t").alias("tb"), spread.alias("bucket"))
    return left.join(right, ["user_id", "bucket"]).where(F.col("tb").between(F.col("ta"), F.col("ta") + width) & ((F.col("ta") < F.col("tb")) | (F.col("a") < F.col("b")))).where("a <> b").select("a", "b")


def asof_join(spark, d) -> DataFrame:
    """(event_id, view_id): each purchase and the user's last view before it, if any; one sort for each user."""
    by = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    rows = read_table(spark, d, "events").where(F.col("event_type").isin("purchase", "view"))
    rows = rows.withColumn("view_id", F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(by))
    return rows.where("event_type = 'purchase'").select("event_id", "view_id")


def session_ids(spark, d, gap_s: int = 3600) -> DataFrame:
    """user, first event and size of each run of events without a gap above gap_s."""
    by = Window.partitionBy("user_id").orderBy("ts", "event_id")
    rows = read_table(spark, d, "events").withColumn("t", micros("ts")).select("user_id", "event_id", "ts", (F.col("t") - F.lag("t").over(by) > gap_s * 1_000_000).alias("cut"))
    marked = rows.withColumn("session", F.sum(F.coalesce(F.col("cut").cast("int"), F.lit(1))).over(by))
    return marked.groupBy("user_id", "session").agg(F.min("event_id").alias("least"), F.count(F.lit(1)).alias("n")).select("user_id", "least", "n")


def _windows(kind: str):
    def build(spark, d) -> DataFrame:
        w = F.window("ts", "1 hour") if kind == "tumbling" else F.window("ts", "2 hours", "1 hour")
        return read_table(spark, d, "events").groupBy(w).agg(F.count(F.lit(1)).alias("events")).select(seconds("window.start").alias("start_s"), "events")

    return build


def session_window(spark, d) -> DataFrame:
    w = F.session_window("ts", "1 hour")
    return read_table(spark, d, "events").groupBy("user_id", w).agg(F.count(F.lit(1)).alias("events")).select("user_id", seconds("session_window.start").alias("start_s"), "events")


def _outer(spark, d) -> DataFrame:
    """Customers with the size of their component, null for those without orders."""
    size = views.component_sizes(components_of("order_customer", spark, d))
    cc = components_of("order_customer", spark, d).join(size, "component")
    c = read_table(spark, d, "customer").select("c_custkey", typed_id("c_custkey", 1).alias("vertex"))
    return c.join(cc, "vertex", "left").select("c_custkey", "size")


def _string_functions(spark, d) -> DataFrame:
    """Hosts, path depth and query flags of urls, by scalar functions."""
    host = F.lower(F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1))
    return read_table(spark, d, "pages").select("page_id", host.alias("host"), F.size(F.split(host, "\\.")).cast("long").alias("labels"), (F.instr("url", "?") > 0).alias("has_query"), F.concat_ws("-", F.lit("p"), F.trim(F.col("page_id").cast("string"))).alias("tag"))


def _date_functions(spark, d) -> DataFrame:
    o = read_table(spark, d, "orders")
    return o.groupBy(F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("month")).agg(F.count(F.lit(1)).alias("orders"), F.max(F.datediff("o_orderdate", F.date_trunc("month", "o_orderdate"))).cast("long").alias("last_day"))


def _json_functions(spark, d) -> DataFrame:
    """Components' sizes as JSON text and back."""
    size = views.component_sizes(components_of("bulk_discount", spark, d))
    text = F.to_json(F.struct(F.col("component").alias("c"), F.col("size").alias("s")))
    back = F.from_json(text, "c bigint, s bigint")
    return size.select(text.alias("json"), (back["c"] + back["s"]).alias("total"))


def _array_functions(spark, d) -> DataFrame:
    m = views.component_members(components_of("bulk_discount", spark, d))
    tags = F.transform("members", lambda x: F.pmod(x, F.lit(4)))
    return m.select("component", F.size("members").cast("long").alias("n"), F.array_min("members").alias("least"), F.aggregate("members", F.lit(0).cast("long"), lambda a, x: a + x).alias("total"), F.size(F.filter(tags, lambda t: t == 2)).cast("long").alias("parts"), F.size(F.array_distinct(tags)).cast("long").alias("kinds"))


def _map_functions(spark, d) -> DataFrame:
    sizes = views.size_map(components_of("returns_month", spark, d))
    return sizes.select("component", F.coalesce(F.element_at("sizes", F.lit("0")), F.lit(0).cast("long")).alias("orders"), F.coalesce(F.element_at("sizes", F.lit("2")), F.lit(0).cast("long")).alias("parts"), F.array_join(F.map_keys("sizes"), ",").alias("tags"))


def _filters(spark, d) -> DataFrame:
    rows = read_table(spark, d, "lineitem").where(F.col("l_quantity").between(10, 12) & F.col("l_returnflag").isin("A", "R") & F.col("l_shipdate").isNotNull() & ~F.col("l_linestatus").eqNullSafe("F") | (F.col("l_returnflag").like("N%") & (F.col("l_quantity") == 1)))
    return rows.select(typed_id("l_orderkey", 0).alias("a"), typed_id("l_partkey", 2).alias("b"))


def _returned(spark, d) -> DataFrame:
    """Edges between orders and suppliers by an attribute of the line that made them."""
    rows = read_table(spark, d, "lineitem").select(typed_id("l_suppkey", 3).alias("u"), typed_id("l_orderkey", 0).alias("v"), "l_returnflag")
    return filter_edges(rows, "l_returnflag = 'R'").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))


_FILTER_SQL = "SELECT l_orderkey * 4 AS a, l_partkey * 4 + 2 AS b FROM lineitem WHERE (l_quantity BETWEEN 10 AND 12 AND l_returnflag IN ('A','R') AND l_shipdate IS NOT NULL AND l_linestatus IS DISTINCT FROM 'F') OR (l_returnflag LIKE 'N%' AND l_quantity = 1)"

_COLOR = lambda v: color_portable_sql(v, RHO)
_FOREST = f"SELECT vertex, component, CASE WHEN vertex = lead THEN component ELSE lead END AS parent FROM (SELECT vertex, component, min(vertex) OVER (PARTITION BY component, {_COLOR('vertex')}) AS lead FROM {_cc('copurchase_45')} cc)"


def _bounds(spark, d, graph: str = "copurchase_45") -> DataFrame:
    cc = components_of(graph, spark, d)
    m = edges_of(graph, spark, d).agg(F.count(F.lit(1)).alias("m"))
    n = cc.agg(F.count(F.lit(1)).alias("n"), F.count_distinct("component").alias("c"))
    return n.join(F.broadcast(m)).select("n", "m", "c", ((F.col("n") - F.col("c")) / (F.col("c") * RHO)).alias("factor"), (F.col("n") / RHO + F.col("m") * (2 * RHO - 1) / (RHO * RHO)).alias("memory_rows"))


QUERIES: dict[str, tuple] = {
    "op_canonical_edges": (lambda s, d: edges_of("order_part", s, d), canonical_sql("order_part")),
    "op_typed_ids": (lambda s, d: read_table(s, d, "orders").select(typed_id("o_orderkey", 0).alias("order_v"), typed_id("o_custkey", 1).alias("customer_v")), "SELECT o_orderkey * 4 AS order_v, o_custkey * 4 + 1 AS customer_v FROM orders"),
    "op_dense_ids": (lambda s, d: dense_ids(href_edges(s, d).select("target")), "SELECT row_number() OVER (ORDER BY t) - 1 AS vid, t AS key FROM (SELECT DISTINCT unnest(regexp_extract_all(html, 'href=\"(/[^\"]*)\"', 1)) AS t FROM pages)"),
    "op_degree": (lambda s, d: degrees(edges_of("order_part", s, d)), f"SELECT vertex, count(*) AS degree FROM (SELECT u AS vertex FROM ({canonical_sql('order_part')}) UNION ALL SELECT v FROM ({canonical_sql('order_part')})) GROUP BY vertex"),
    "op_degree_histogram": (lambda s, d: degrees(edges_of("order_part", s, d)).groupBy("degree").agg(F.count(F.lit(1)).alias("vertices")), f"SELECT degree, count(*) AS vertices FROM (SELECT count(*) AS degree FROM (SELECT u AS x FROM ({canonical_sql('order_part')}) UNION ALL SELECT v FROM ({canonical_sql('order_part')})) GROUP BY x) GROUP BY degree"),
    "op_isolated_parts": (_isolated, f"SELECT p_partkey FROM part WHERE p_partkey NOT IN (SELECT u FROM ({canonical_sql('copurchase_45')}) UNION ALL SELECT v FROM ({canonical_sql('copurchase_45')}))"),
    "op_induced_subgraph": (_induced, f"SELECT u, v FROM ({canonical_sql('copurchase')}) WHERE u IN (SELECT p_partkey FROM part WHERE p_brand = 'Brand#1') AND v IN (SELECT p_partkey FROM part WHERE p_brand = 'Brand#1')"),
    "op_filter_edges": (_filters, _FILTER_SQL),
    "op_filter_predicate": (lambda s, d: filter_edges(edges_of("order_supplier", s, d), "u % 3 = 0 and v < 100"), f"SELECT u, v FROM ({canonical_sql('order_supplier')}) WHERE u % 3 = 0 AND v < 100"),
    "op_edge_union": (lambda s, d: _by_flag("A")(s, d).union(_by_flag("R")(s, d)).distinct(), f"{_flag_sql('A')} UNION {_flag_sql('R')}"),
    "op_edge_intersect": (lambda s, d: _by_flag("A")(s, d).intersect(_by_flag("R")(s, d)), f"{_flag_sql('A')} INTERSECT {_flag_sql('R')}"),
    "op_edge_except": (lambda s, d: _by_flag("N")(s, d).subtract(_by_flag("R")(s, d)), f"{_flag_sql('N')} EXCEPT {_flag_sql('R')}"),
    "op_edge_except_all": (lambda s, d: _by_flag("N")(s, d).exceptAll(_by_flag("R")(s, d)), f"{_flag_sql('N')} EXCEPT ALL {_flag_sql('R')}"),
    "op_edge_intersect_all": (lambda s, d: _by_flag("N")(s, d).intersectAll(_by_flag("R")(s, d)), f"{_flag_sql('N')} INTERSECT ALL {_flag_sql('R')}"),
    "op_component_size": (lambda s, d: views.component_sizes(components_of("copurchase_45", s, d)), f"SELECT component, count(*) AS size FROM {_cc('copurchase_45')} cc GROUP BY component"),
    "op_component_members": (lambda s, d: views.component_members(components_of("doc_exact", s, d)).select("component", F.array_join(F.col("members").cast("array<string>"), ",").alias("members")), f"SELECT component, string_agg(CAST(vertex AS VARCHAR), ',' ORDER BY vertex) AS members FROM {_cc('doc_exact')} cc GROUP BY component"),
    "op_size_histogram": (lambda s, d: views.size_histogram(components_of("returns_month", s, d)), f"SELECT size, count(*) AS components FROM (SELECT count(*) AS size FROM {_cc('returns_month')} cc GROUP BY component) GROUP BY size"),
    "op_largest_k": (lambda s, d: views.largest_components(components_of("order_customer", s, d), 10), f"SELECT component, size, CAST(row_number() OVER (ORDER BY size DESC, component) AS INTEGER) AS rank FROM (SELECT component, count(*) AS size FROM {_cc('order_customer')} cc GROUP BY component ORDER BY size DESC, component LIMIT 10)"),
    "op_rank_in_nation": (_rank_in_nation, f"SELECT nation, component, size, CAST(rank() OVER w AS INTEGER) AS rank, CAST(dense_rank() OVER w AS INTEGER) AS dense FROM ({_CUSTOMERS_SQL}) JOIN (SELECT component, count(*) AS size FROM {_cc('order_customer')} k GROUP BY component) USING (component) WINDOW w AS (PARTITION BY nation ORDER BY size DESC)"),
    "op_coverage_curve": (_coverage, f"SELECT component, CAST(row_number() OVER w AS INTEGER) AS rank, CAST(sum(size) OVER w AS BIGINT) AS covered FROM (SELECT component, count(*) AS size FROM {_cc('copurchase_45')} cc GROUP BY component) WINDOW w AS (ORDER BY size DESC, component ROWS UNBOUNDED PRECEDING)"),
    "op_size_quantiles": (_quantiles, f"SELECT quantile_cont(size, 0.25) AS q25, quantile_cont(size, 0.5) AS q50, quantile_cont(size, 0.9) AS q90 FROM (SELECT CAST(count(*) AS DOUBLE) AS size FROM {_cc('order_chain')} cc GROUP BY component)"),
    "op_size_rollup": (_totals("rollup"), f"SELECT region, nation, count(DISTINCT component) AS components, count(*) AS vertices FROM ({_CUSTOMERS_SQL}) GROUP BY ROLLUP (region, nation)"),
    "op_size_cube": (_totals("cube"), f"SELECT region, nation, count(DISTINCT component) AS components, count(*) AS vertices FROM ({_CUSTOMERS_SQL}) GROUP BY CUBE (region, nation)"),
    "op_component_revenue": (_revenue, f"SELECT component, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS BIGINT) AS cents, count(*) AS orders FROM {_cc('order_customer')} cc JOIN orders ON vertex = o_orderkey * 4 GROUP BY component"),
    "op_component_quality": (_quality, f"SELECT component, count(*) AS docs, CAST(sum(quality) AS BIGINT) AS good, max(toxic) AS any_toxic, count(*) FILTER (toxic = 1) AS toxic_docs FROM {_cc('doc_line')} cc LEFT JOIN labels ON vertex = doc_id GROUP BY component"),
    "op_dedupe_keep_first": (lambda s, d: views.dedupe_by_component(read_table(s, d, "documents").select("doc_id", "source"), components_of("doc_exact", s, d), "doc_id"), f"SELECT doc_id, source FROM documents WHERE doc_id NOT IN (SELECT vertex FROM {_cc('doc_exact')} cc WHERE vertex <> component)"),
    "op_same_component": (lambda s, d: views.same_component(components_of("copurchase_45", s, d), _pairs(s, d)), f"WITH cc AS {_cc('copurchase_45')} SELECT a, b, coalesce(x.component = y.component, false) AS connected FROM (SELECT p_partkey AS a, (p_partkey * 7) % 1000 + 1 AS b FROM part) LEFT JOIN cc x ON a = x.vertex LEFT JOIN cc y ON b = y.vertex"),
    "op_join_broadcast": (_hinted("broadcast"), _HINT_SQL),
    "op_join_merge": (_hinted("merge"), _HINT_SQL),
    "op_join_hash": (_hinted("shuffle_hash"), _HINT_SQL),
    "op_join_outer": (_outer, f"WITH cc AS {_cc('order_customer')} SELECT c_custkey, size FROM customer LEFT JOIN (SELECT vertex, count(*) OVER (PARTITION BY component) AS size FROM cc) ON vertex = c_custkey * 4 + 1"),
    "op_join_range": (band_join, "SELECT x.event_id AS a, y.event_id AS b FROM events x JOIN events y ON x.user_id = y.user_id AND x.event_id <> y.event_id AND y.ts BETWEEN x.ts AND x.ts + INTERVAL 30 MINUTE AND (x.ts < y.ts OR x.event_id < y.event_id)"),
    "op_join_asof": (asof_join, "SELECT p.event_id, (SELECT arg_max(v.event_id, (v.ts, v.event_id)) FROM events v WHERE v.user_id = p.user_id AND v.event_type = 'view' AND (v.ts < p.ts OR (v.ts = p.ts AND v.event_id < p.event_id))) AS view_id FROM events p WHERE p.event_type = 'purchase'"),
    "op_join_theta": (contained_items, "SELECT item_id, doc_id FROM benchmark b JOIN documents d ON contains(d.text, b.text)"),
    "op_session_ids": (session_ids, "WITH r AS (SELECT user_id, event_id, ts, epoch_us(ts) - epoch_us(lag(ts) OVER w) > 3600000000 AS cut FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), m AS (SELECT *, sum(CASE WHEN cut IS NULL OR cut THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS session FROM r) SELECT user_id, min(event_id) AS least, count(*) AS n FROM m GROUP BY user_id, session"),
    "op_tumbling": (_windows("tumbling"), "SELECT CAST(floor(epoch(ts) / 3600) * 3600 AS BIGINT) AS start_s, count(*) AS events FROM events GROUP BY 1"),
    "op_sliding": (_windows("sliding"), "SELECT CAST(floor(epoch(ts) / 3600) * 3600 - o.x * 3600 AS BIGINT) AS start_s, count(*) AS events FROM events, (VALUES (0), (1)) o(x) GROUP BY 1"),
    "op_session_window": (session_window, "WITH r AS (SELECT user_id, ts, epoch_us(ts) - epoch_us(lag(ts) OVER w) >= 3600000000 AS cut FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), m AS (SELECT *, sum(CASE WHEN cut IS NULL OR cut THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM r) SELECT user_id, CAST(floor(epoch(min(ts))) AS BIGINT) AS start_s, count(*) AS events FROM m GROUP BY user_id, k"),
    "op_json_key_graph": (lambda s, d: GRAPHS["user_key"].edges(s, d).select(F.col("a").alias("user_v"), F.col("b").alias("key_v")), "SELECT user_id * 2 AS user_v, CAST(json_extract_string(props, '$.k') AS BIGINT) * 2 + 1 AS key_v FROM events"),
    "op_href_edges": (href_edges, "SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href=\"(/[^\"]*)\"', 1)) AS target FROM pages"),
    "op_host_of_url": (lambda s, d: read_table(s, d, "pages").select("page_id", F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1).alias("host")), "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host FROM pages"),
    "op_cosine_pairs": (lambda s, d: cosine_pairs(read_table(s, d, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("x")), 0.35), "SELECT v.vec_id AS a, w.vec_id AS b FROM embeddings v JOIN embeddings w ON v.vec_id < w.vec_id WHERE list_cosine_similarity(v.embedding::DOUBLE[], w.embedding::DOUBLE[]) > 0.35"),
    "op_approx_components": (lambda s, d: components_of("returns_month", s, d).agg(F.approx_count_distinct("component").alias("components")), None),
    "op_local_roots": (lambda s, d: balance.local_roots(components_of("copurchase_45", s, d), RHO), f"SELECT component, CAST({_COLOR('vertex')} AS INTEGER) AS color, min(vertex) AS local_root FROM {_cc('copurchase_45')} cc GROUP BY 1, 2"),
    "op_rebalanced_forest": (lambda s, d: balance.rebalanced_forest(components_of("copurchase_45", s, d), RHO), f"SELECT vertex, parent FROM ({_FOREST})"),
    "op_partition_key": (lambda s, d: components_of("copurchase_45", s, d).select("vertex", color_portable(F.col("component"), RHO).alias("part")), f"SELECT vertex, CAST({_COLOR('component')} AS INTEGER) AS part FROM {_cc('copurchase_45')} cc"),
    "measure_traffic_star": (lambda s, d: theory.converged_traffic(components_of("copurchase_45", s, d), RHO, "star"), f"SELECT count(*) FILTER ({_COLOR('vertex')} <> {_COLOR('component')}) AS edges FROM {_cc('copurchase_45')} cc"),
    "measure_traffic_balanced": (lambda s, d: theory.converged_traffic(components_of("copurchase_45", s, d), RHO), f"SELECT count(*) FILTER ({_COLOR('vertex')} <> {_COLOR('parent')}) AS edges FROM ({_FOREST})"),
    "measure_children_star": (lambda s, d: theory.max_children(components_of("copurchase_45", s, d), RHO, "star"), f"SELECT max(n) AS children FROM (SELECT count(*) AS n FROM {_cc('copurchase_45')} cc WHERE vertex <> component GROUP BY component)"),
    "measure_children_balanced": (lambda s, d: theory.max_children(components_of("copurchase_45", s, d), RHO), f"SELECT max(n) AS children FROM (SELECT count(*) AS n FROM ({_FOREST}) WHERE vertex <> parent GROUP BY parent)"),
    "op_theory_bounds": (_bounds, f"WITH k AS (SELECT count(*) AS n, count(DISTINCT component) AS c FROM {_cc('copurchase_45')} cc), e AS (SELECT count(*) AS m FROM ({canonical_sql('copurchase_45')})) SELECT n, m, c, (n - c) / (c * {RHO}) AS factor, n / {RHO} + m * {2 * RHO - 1} / {RHO * RHO} AS memory_rows FROM k, e"),
    "op_string_functions": (_string_functions, "SELECT page_id, lower(regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)) AS host, CAST(len(string_split(lower(regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)), '.')) AS BIGINT) AS labels, contains(url, '?') AS has_query, 'p-' || page_id AS tag FROM pages"),
    "op_date_functions": (_date_functions, "SELECT strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month, count(*) AS orders, CAST(max(date_diff('day', date_trunc('month', o_orderdate), o_orderdate)) AS BIGINT) AS last_day FROM orders GROUP BY 1"),
    "op_json_functions": (_json_functions, f"SELECT '{{\"c\":' || component || ',\"s\":' || count(*) || '}}' AS json, component + count(*) AS total FROM {_cc('bulk_discount')} cc GROUP BY component"),
    "op_array_functions": (_array_functions, f"SELECT component, count(*) AS n, min(vertex) AS least, CAST(sum(vertex) AS BIGINT) AS total, count(*) FILTER (vertex % 4 = 2) AS parts, count(DISTINCT vertex % 4) AS kinds FROM {_cc('bulk_discount')} cc GROUP BY component"),
    "op_map_functions": (_map_functions, f"SELECT component, count(*) FILTER (vertex % 4 = 0) AS orders, count(*) FILTER (vertex % 4 = 2) AS parts, string_agg(DISTINCT CAST(vertex % 4 AS VARCHAR), ',' ORDER BY CAST(vertex % 4 AS VARCHAR)) AS tags FROM {_cc('returns_month')} cc GROUP BY component"),
}

#: What runs on the whole graphs too, and the cut graph that its text above names.
_ON: dict[str, tuple] = {
    "op_component_size": (lambda g, s, d: views.component_sizes(components_of(g, s, d)), "copurchase_45"),
    "op_size_histogram": (lambda g, s, d: views.size_histogram(components_of(g, s, d)), "returns_month"),
    "op_coverage_curve": (lambda g, s, d: _coverage(s, d, g), "copurchase_45"),
    "op_local_roots": (lambda g, s, d: balance.local_roots(components_of(g, s, d), RHO), "copurchase_45"),
    "op_rebalanced_forest": (lambda g, s, d: balance.rebalanced_forest(components_of(g, s, d), RHO), "copurchase_45"),
    "op_partition_key": (lambda g, s, d: components_of(g, s, d).select("vertex", color_portable(F.col("component"), RHO).alias("part")), "copurchase_45"),
    "op_theory_bounds": (lambda g, s, d: _bounds(s, d, g), "copurchase_45"),
    "measure_traffic_star": (lambda g, s, d: theory.converged_traffic(components_of(g, s, d), RHO, "star"), "copurchase_45"),
    "measure_traffic_balanced": (lambda g, s, d: theory.converged_traffic(components_of(g, s, d), RHO), "copurchase_45"),
    "measure_children_star": (lambda g, s, d: theory.max_children(components_of(g, s, d), RHO, "star"), "copurchase_45"),
    "measure_children_balanced": (lambda g, s, d: theory.max_children(components_of(g, s, d), RHO), "copurchase_45"),
}


def _on_graph(sql: str, cut_graph: str, graph: str) -> str:
    """The same text over another graph."""
    return sql.replace(_cc(cut_graph), _cc(graph)).replace(canonical_sql(cut_graph), canonical_sql(graph))


for _name, (_query, _cut) in _ON.items():
    for _graph in WHOLE_GRAPHS:
        QUERIES[f"{_name}_{_graph}"] = (partial(_query, _graph), _on_graph(QUERIES[_name][1], _cut, _graph))
QUERIES |= {
    "op_isolated_parts_copurchase": (partial(_isolated, graph="copurchase"), _on_graph(QUERIES["op_isolated_parts"][1], "copurchase_45", "copurchase")),
    "op_same_component_copurchase": (lambda s, d: views.same_component(components_of("copurchase", s, d), _pairs(s, d)), _on_graph(QUERIES["op_same_component"][1], "copurchase_45", "copurchase")),
    "op_filter_attribute": (_returned, "SELECT greatest(l_suppkey * 4 + 3, l_orderkey * 4) AS u, least(l_suppkey * 4 + 3, l_orderkey * 4) AS v FROM lineitem WHERE l_returnflag = 'R'"),
}
