import pytest
from pyspark.sql import functions as F

from ccengine import queries as library
from ccengine.functions.ids import dense_ids, encode_edges, hash_ids
from ccengine.operators import views
from ccengine.operators.components import connected_components
from ccengine.sources import rmat as rmat_module
from ccengine.sources import tables
from ccengine.sources.model import sample_edges
from ccengine.streaming.incremental import ComponentStore, incremental_components, stream_dedup, with_watermark
from tests.helpers import SMALL, agrees, closure

CHECKED = ["cc_order_customer", "cc_copurchase_45", "cc_event_session", "cc_doc_exact", "cc_doc_line", "cc_embed_cos", "cc_embed_nn", "cc_page_link", "cc_contamination", "cc_isolated_parts", "cc_encoded_links"]
CHECKED += ["cc_rmat_14", "cc_auto_rho_copurchase_45"] + [n for n in library.ORACLES if n.startswith("op_") and n not in ("op_size_cube", "op_join_hash")] + ["measure_traffic_star", "measure_traffic_balanced", "measure_children_balanced", "stream_incremental"]


@pytest.mark.parametrize("name", CHECKED)
def test_query_agrees_with_sql(spark, name):
    assert agrees(library.QUERIES[name](spark, SMALL), library.ORACLES[name], SMALL)


def test_edge_formats(spark, tmp_path):
    (tmp_path / "e.txt").write_text("# from to\n1\t2\n2\t3\nx\ty\n")
    assert {tuple(r) for r in tables.read_edge_text(spark, str(tmp_path / "e.txt")).dropna().collect()} == {(1, 2), (2, 3)}
    (tmp_path / "adj.txt").write_text("1 2 3\n\n9\n")
    assert sorted(map(tuple, tables.read_adjacency(spark, str(tmp_path / "adj.txt")).collect())) == [(1, 2), (1, 3), (9, 9)]
    edges = spark.createDataFrame([(1, 2), (4, 5)], "a bigint, b bigint")
    for format in ("parquet", "orc", "json", "csv"):
        edges.write.format(format).option("header", True).save(str(tmp_path / format))
        assert {tuple(r) for r in tables.read_edges(spark, str(tmp_path / format), format).collect()} == {(1, 2), (4, 5)}
    tables.write_components(connected_components(edges).components, str(tmp_path / "cc"), 4)
    assert spark.read.parquet(str(tmp_path / "cc")).count() == 4
    assert tables.load_blocks(spark, f"{SMALL}/orders.parquet", 16_000).rdd.getNumPartitions() > 1


def test_ids(spark):
    keys = spark.createDataFrame([("b",), ("a",), (None,), ("b",), ("c",)], "k string")
    assert sorted(map(tuple, dense_ids(keys).collect())) == [(0, "a"), (1, "b"), (2, "c")]
    edges, ids = encode_edges(spark.createDataFrame([("x", "y"), ("z", "y")], "s string, t string"), "s", "t")
    assert len(closure(map(tuple, edges.collect()))) == 3 == ids.count()
    assert hash_ids(keys).count() == 3


def test_synthetic_graphs(spark):
    a, b = rmat_module.rmat(spark, 8), rmat_module.rmat(spark, 8)
    assert a.count() == 15 * 256 and a.exceptAll(b).isEmpty()
    assert a.where("a < 128").count() > 2 * a.where("a >= 128").count()
    spark.dataSource.register(rmat_module.RmatDataSource)
    got = spark.read.format("rmat").option("scale", 6).option("partitions", 3).load()
    assert got.count() == 15 * 64 and got.agg(F.max("a")).first()[0] < 64


def test_views(spark):
    cc = spark.createDataFrame([(1, 1), (2, 1), (5, 5)], "vertex bigint, component bigint")
    assert {r.component: r.members for r in views.component_members(cc).collect()} == {1: [1, 2], 5: [5]}
    pairs = spark.createDataFrame([(1, 2), (1, 5), (1, 99)], "a bigint, b bigint")
    assert [r.connected for r in views.same_component(cc, pairs).orderBy("b").collect()] == [True, False, False]
    assert views.partition_key(cc, 4).groupBy("vertex").count().where("count > 1").isEmpty()
    edges = spark.createDataFrame([(i, i + 1) for i in range(500)], "u bigint, v bigint")
    assert 100 < sample_edges(edges, 0.5).count() < 400


def test_stream_in_steps_equals_batch(spark, tmp_path):
    pairs = [(1, 2), (3, 4), (2, 3), (8, 9), (9, 1), (20, 21)]
    for i, pair in enumerate(pairs):
        spark.createDataFrame([pair], "a bigint, b bigint").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    store = ComponentStore(spark)
    stream = spark.readStream.schema("a bigint, b bigint").option("maxFilesPerTrigger", 2).parquet(str(tmp_path / "in"))
    incremental_components(stream, store).awaitTermination()
    assert {r.vertex: r.component for r in store.load().collect()} == closure(pairs)
    with pytest.raises(ValueError):
        store.add(spark.createDataFrame([(1, 2, "delete")], "a bigint, b bigint, op string"), 99)
    rate = spark.readStream.format("rate").load()
    assert with_watermark(rate, "timestamp", "1 minute").isStreaming and stream_dedup(rate, ["value"], "timestamp", "1 minute").isStreaming


def test_sql_surface(spark):
    from ccengine.sql.udtf import create_view, register

    register(spark)
    edges = spark.createDataFrame([(1, 2, 0), (2, 3, 0), (7, 8, 1), (9, 10, 1)], "a bigint, b bigint, g int")
    edges.createOrReplaceTempView("e3")
    assert [r.n for r in spark.sql("SELECT g, cc_count(a, b) AS n FROM e3 GROUP BY g ORDER BY g").collect()] == [1, 2]
    assert len(spark.sql("SELECT cc_agg(a, b) AS x FROM e3").first().x) == 7
    create_view(edges.select("a", "b"), "found")
    assert spark.sql("SELECT count(DISTINCT component) AS n FROM found").first().n == 3
    from ccengine.functions.color import color_portable

    same = spark.sql("SELECT id, vertex_color(id, CAST(8 AS BIGINT)) AS c FROM range(500)").where(F.col("c") != color_portable(F.col("id"), 8))
    assert same.isEmpty()


def test_table_function_by_partition(spark):
    from ccengine.sql.udtf import ComponentsOf, register

    register(spark)
    rows = [(g, a, a + 1) for g in (1, 2) for a in range(g * 10, g * 10 + 5)] + [(1, 100, None), (None, 7, 8)]
    spark.createDataFrame(rows, "g int, a bigint, b int").createOrReplaceTempView("e4")
    got = spark.sql("SELECT vertex, component FROM components_of(TABLE(e4) PARTITION BY g)").collect()
    assert sorted(map(tuple, got)) == sorted([(v, 10) for v in range(10, 16)] + [(v, 20) for v in range(20, 26)] + [(7, 7), (8, 7)])
    one = ComponentsOf()
    one.ROWS = 3
    import pyarrow as pa

    for a in range(9):
        assert list(one.eval(pa.record_batch({"a": [a], "b": [a + 1]}))) == []
    assert next(one.terminate()).column("component").to_pylist() == [0] * 10
    assert next(ComponentsOf().terminate()).num_rows == 0


def test_short_items_are_found(spark, tmp_path):
    from ccengine.sources.builders import contained_items

    docs = [(1, "one two three four five six seven eight nine"), (2, "xone twoy z"), (3, ""), (4, None), (5, "q")]
    items = [(1, "two three four five six seven eight"), (2, "one two"), (3, "e two three f"), (4, "o"), (5, ""), (6, "ne"), (7, None), (8, " three "), (9, "no such words are here to be found"), (10, "z")]
    spark.createDataFrame(docs, "doc_id bigint, text string").write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame(items, "item_id bigint, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    got = sorted(map(tuple, contained_items(spark, str(tmp_path)).collect()))
    assert got == sorted((i, d) for i, t in items for d, x in docs if t is not None and x is not None and t in x)


def test_state_and_buckets_are_written(spark, tmp_path):
    state = spark.createDataFrame([(0, 4, 2), (1, 5, 5), (0, 8, 4)], "pid int, v bigint, a bigint")
    tables.write_state(state, str(tmp_path / "state"))
    assert sorted(map(tuple, spark.read.parquet(str(tmp_path / "state")).select("pid", "v", "a").collect())) == [(0, 4, 2), (0, 8, 4), (1, 5, 5)]
    spark.sql("DROP TABLE IF EXISTS cc_bucketed")
    tables.write_bucketed(spark.createDataFrame([(1, 1), (2, 1)], "vertex bigint, component bigint"), "cc_bucketed", 4)
    one = spark.table("cc_bucketed")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        plan = one.join(one.withColumnRenamed("component", "c"), "vertex")._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert "Exchange" not in plan and one.count() == 2
    spark.sql("DROP TABLE cc_bucketed")


def test_windows_of_streams(spark, tmp_path):
    from ccengine.streaming.incremental import stateful_components, windowed_components, windowed_edges

    rows = [(1, 1, 2, "2024-01-01 00:00:00"), (1, 2, 3, "2024-01-01 00:30:00"), (2, 1, 9, "2024-01-01 01:10:00"), (2, 5, 6, "2024-01-01 01:20:00")]
    df = spark.createDataFrame(rows, "k bigint, a bigint, b bigint, t string").withColumn("t", F.to_timestamp("t"))
    for part in (df.where("k = 1"), df.where("k = 2")):
        part.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    want = [(1, 1, 1), (1, 2, 1), (1, 3, 1), (2, 1, 1), (2, 5, 5), (2, 6, 5), (2, 9, 1)]
    assert sorted(map(tuple, windowed_components(df.select("k", "a", "b"), "k", 2).collect())) == want
    stream = spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    windowed_edges(stream, "t", "1 hour").writeStream.format("memory").queryName("w_edges").outputMode("complete").trigger(availableNow=True).start().awaitTermination()
    assert sorted(r.edges for r in spark.table("w_edges").collect()) == [2, 2]
    store, before = "spark.sql.streaming.stateStore.providerClass", spark.conf.get("spark.sql.streaming.stateStore.providerClass")
    spark.conf.set(store, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        stateful_components(stream.select("k", "a", "b"), "k").writeStream.format("memory").queryName("w_state").outputMode("update").option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start().awaitTermination()
        last = {(r.key, r.vertex): r.component for r in spark.table("w_state").collect()}
    finally:
        spark.conf.set(store, before)
    assert sorted((k, v, c) for (k, v), c in last.items()) == want


def test_scans_are_pruned_and_filtered(spark):
    plan = library.GRAPHS["returns_month"].edges(spark, SMALL)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(l_shipdate)" in plan
    assert "l_extendedprice" not in plan and "l_comment" not in plan


def test_entry_points():
    import __spark_entry__ as entry

    assert set(library.QUERIES) <= set(entry.queries()) and set(entry.oracle_sql()) <= set(entry.queries())


def test_the_method_runs_on_whole_tables(spark):
    """Every variant, baseline and measure is registered on graphs of all lines, and agrees there with a search."""
    from ccengine.operators.baselines import BASELINES
    from ccengine.plans.conf import VARIANTS

    for graph in ("copurchase", "order_part"):
        names = [f"cc_{v}_{graph}" for v in VARIANTS] + [f"baseline_{b}_{graph}" for b in BASELINES] + [f"op_udtf_components_{graph}"]
        assert {*names, *(f"measure_{m}_{graph}" for m in ("traffic", "outer_edges", "balance", "traffic_star", "traffic_balanced", "children_star", "children_balanced")), f"op_rebalanced_forest_{graph}"} <= set(library.QUERIES)
        want = closure(map(tuple, library.GRAPHS[graph].edges(spark, SMALL).collect()))
        for name in (f"cc_no_balance_no_discard_{graph}", f"baseline_agnostic_{graph}", f"baseline_star_mapreduce_{graph}"):
            assert {r.vertex: r.component for r in library.QUERIES[name](spark, SMALL).collect()} == want
        assert {r.variant for r in library.QUERIES[f"measure_traffic_{graph}"](spark, SMALL).collect()} == {"original", "balance_no_exclude", "no_balance_no_exclude"}
    assert not any("copurchase_45" in n for n in library.QUERIES if n.endswith("_copurchase")) and spark.read.parquet(f"{SMALL}/lineitem.parquet").count() == library.GRAPHS["order_part"].edges(spark, SMALL).count()
