"""All queries of the library by name, and the SQL that says the same."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ccengine.functions.ids import encode_edges
from ccengine.functions.scalars import seconds
from ccengine.measures import runs
from ccengine.operators import relational
from ccengine.operators.baselines import BASELINES
from ccengine.operators.components import connected_components
from ccengine.plans.conf import VARIANTS, CCConf
from ccengine.sources.builders import GRAPHS, closure_sql
from ccengine.sources.rmat import rmat, rmat_sql
from ccengine.sources.tables import read_table
from ccengine.sql.udtf import register
from ccengine.streaming.incremental import replay, windowed_components

#: Owners in the queries of the graphs, and in those of the ablations.
GRAPH_RHO, ABLATION_RHO = 4, 8
BASELINE_GRAPHS = ("returns_month", "copurchase_45", "order_chain", *relational.WHOLE_GRAPHS)
#: Graphs of the ablations and of the measures: the small one has the plain names in measures.
ABLATION_GRAPHS = ("copurchase_45", *relational.WHOLE_GRAPHS)


def components(graph: str, conf: CCConf, spark: SparkSession, d: str) -> DataFrame:
    return connected_components(GRAPHS[graph].edges(spark, d), conf=conf).components


def baseline(name: str, graph: str, spark: SparkSession, d: str) -> DataFrame:
    return BASELINES[name](GRAPHS[graph].edges(spark, d))


def _run(graph: str, variant: str, spark: SparkSession, d: str, rho: int = ABLATION_RHO):
    return connected_components(GRAPHS[graph].edges(spark, d), conf=CCConf(**({"rho": rho} | VARIANTS[variant])))


def with_isolated(spark: SparkSession, d: str, graph: str = "copurchase_45") -> DataFrame:
    """Components of the co-purchase graph with all parts as vertices."""
    parts = read_table(spark, d, "part").select("p_partkey")
    return connected_components(GRAPHS[graph].edges(spark, d), parts, CCConf(rho=GRAPH_RHO)).components


def measure_traffic(spark: SparkSession, d: str, graph: str = "copurchase_45") -> DataFrame:
    """Edges sent and received by round and owner in the three versions of the traffic experiment."""
    out = None
    for name in ("no_balance_no_exclude", "balance_no_exclude", "original"):
        part = runs.traffic(_run(graph, name, spark, d).metrics).withColumn("variant", F.lit(name))
        out = part if out is None else out.unionByName(part)
    return out


def measure_outer_edges(spark: SparkSession, d: str, graph: str = "copurchase_45") -> DataFrame:
    out = None
    for name in ("no_balance_no_discard", "balance_no_discard", "original"):
        part = runs.outer_edges(_run(graph, name, spark, d).metrics).withColumn("variant", F.lit(name))
        out = part if out is None else out.unionByName(part)
    return out


def measure_balance(spark: SparkSession, d: str, graph: str = "copurchase_45") -> DataFrame:
    """Imbalance by round of the three versions of the load experiment, with ten owners."""
    out = None
    for name in ("no_balance", "balance_initial", "original"):
        part = runs.imbalance(_run(graph, name, spark, d, 10).metrics).withColumn("variant", F.lit(name))
        out = part if out is None else out.unionByName(part)
    return out


def udtf_components(spark: SparkSession, d: str, graph: str = "bulk_discount") -> DataFrame:
    register(spark)
    GRAPHS[graph].edges(spark, d).createOrReplaceTempView(f"cc_udtf_{graph}")
    return spark.sql(f"SELECT vertex, component FROM components_of(TABLE(cc_udtf_{graph}) WITH SINGLE PARTITION)")


def stream_incremental(spark: SparkSession, d: str) -> DataFrame:
    """The order-customer graph as a stream of four batches by date."""
    orders = read_table(spark, d, "orders").select((F.col("o_orderkey") * 4).alias("a"), (F.col("o_custkey") * 4 + 1).alias("b"), seconds("o_orderdate").alias("t"))
    return replay(spark, orders, 4, "t")


def windowed(spark: SparkSession, d: str) -> DataFrame:
    """Components of users and keys by day."""
    e = read_table(spark, d, "events").select(F.floor(seconds("ts") / 86400).alias("day"), (F.col("user_id") * 2).alias("a"), (F.get_json_object("props", "$.k").cast("bigint") * 2 + 1).alias("b"))
    return windowed_components(e.select("day", "a", "b"), "day")


def encoded_links(spark: SparkSession, d: str) -> DataFrame:
    """Components of pages and link targets by encoded string keys, told by the least page's key."""
    links = GRAPHS["page_link"].edges(spark, d).select(F.concat(F.lit("v"), F.lpad(F.col("a").cast("string"), 12, "0")).alias("x"), F.concat(F.lit("v"), F.lpad(F.col("b").cast("string"), 12, "0")).alias("y"))
    edges, ids = encode_edges(links, "x", "y")
    found = connected_components(edges, conf=CCConf(rho=GRAPH_RHO)).components
    name = lambda v, k: ids.select(F.col("vid").alias(v), F.col("key").alias(k))
    return found.join(name("vertex", "vertex_key"), "vertex").join(name("component", "component_key"), "component").select("vertex_key", "component_key")


def rmat_components(spark: SparkSession, d: str) -> DataFrame:
    """Sizes of the components of a synthetic graph of 2^14 possible vertices."""
    found = connected_components(rmat(spark, 14, portable=True), conf=CCConf(rho=GRAPH_RHO)).components
    return found.groupBy("component").agg(F.count(F.lit(1)).alias("size"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
for _name, _graph in GRAPHS.items():
    QUERIES[f"cc_{_name}"] = partial(components, _name, CCConf(rho=GRAPH_RHO))
    ORACLES[f"cc_{_name}"] = closure_sql(_graph.sql)
for _name, _changes in VARIANTS.items():
    for _on in ABLATION_GRAPHS:
        QUERIES[f"cc_{_name}_{_on}"] = partial(components, _on, CCConf(**({"rho": ABLATION_RHO} | _changes)))
        ORACLES[f"cc_{_name}_{_on}"] = closure_sql(GRAPHS[_on].sql)
for _name in BASELINES:
    for _on in BASELINE_GRAPHS:
        QUERIES[f"baseline_{_name}_{_on}"] = partial(baseline, _name, _on)
        ORACLES[f"baseline_{_name}_{_on}"] = closure_sql(GRAPHS[_on].sql)
for _name, (_query, _sql) in relational.QUERIES.items():
    QUERIES[_name] = _query
    if _sql:
        ORACLES[_name] = _sql

_COPURCHASE = closure_sql(GRAPHS["copurchase_45"].sql)
QUERIES |= {
    "cc_isolated_parts": with_isolated, "measure_traffic": measure_traffic, "measure_outer_edges": measure_outer_edges, "measure_balance": measure_balance, "op_udtf_components": udtf_components,
    "stream_incremental": stream_incremental, "op_windowed_components": windowed, "cc_encoded_links": encoded_links, "cc_rmat_14": rmat_components,
}
ORACLES |= {
    "cc_isolated_parts": f"WITH cc AS ({_COPURCHASE}) SELECT p_partkey AS vertex, coalesce(component, p_partkey) AS component FROM part LEFT JOIN cc ON p_partkey = vertex",
    "op_udtf_components": closure_sql(GRAPHS["bulk_discount"].sql),
    "stream_incremental": closure_sql(GRAPHS["order_customer"].sql),
    "op_windowed_components": "WITH c AS (" + closure_sql("SELECT CAST(floor(epoch(ts) / 86400) AS BIGINT) * 100000000 + user_id * 2 AS a, CAST(floor(epoch(ts) / 86400) AS BIGINT) * 100000000 + CAST(json_extract_string(props, '$.k') AS BIGINT) * 2 + 1 AS b FROM events") + ") SELECT vertex // 100000000 AS day, vertex % 100000000 AS vertex, component % 100000000 AS component FROM c",
    "cc_rmat_14": f"SELECT component, count(*) AS size FROM ({closure_sql(rmat_sql(14))}) GROUP BY component",
    "cc_encoded_links": "WITH c AS (" + closure_sql(GRAPHS["page_link"].sql) + ") SELECT 'v' || lpad(CAST(vertex AS VARCHAR), 12, '0') AS vertex_key, 'v' || lpad(CAST(component AS VARCHAR), 12, '0') AS component_key FROM c",
}
for _on in relational.WHOLE_GRAPHS:
    QUERIES |= {f"measure_{_name}_{_on}": partial(_query, graph=_on) for _name, _query in (("traffic", measure_traffic), ("outer_edges", measure_outer_edges), ("balance", measure_balance))}
    QUERIES[f"op_udtf_components_{_on}"] = partial(udtf_components, graph=_on)
    ORACLES[f"op_udtf_components_{_on}"] = closure_sql(GRAPHS[_on].sql)
QUERIES["cc_isolated_parts_copurchase"] = partial(with_isolated, graph="copurchase")
ORACLES["cc_isolated_parts_copurchase"] = ORACLES["cc_isolated_parts"].replace(_COPURCHASE, closure_sql(GRAPHS["copurchase"].sql))
