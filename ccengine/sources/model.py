"""The graph as DataFrames: edges(u, v) with u > v, and optional vertices."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def canonical_edges(df: DataFrame, a: str | None = None, b: str | None = None, dedupe: bool = False, loops: bool = False, nulls: str = "drop") -> DataFrame:
    """Two id columns as edges from the larger to the smaller end.

    Rows with a null end are dropped (nulls="drop") or stop the run
    (nulls="error"). Loops are dropped unless loops=True, where they stay as
    u = v to register their vertex. Ids must be integers.
    """
    a, b = a or df.columns[0], b or df.columns[1]
    for name, kind in df.select(a, b).dtypes:
        if kind not in ("tinyint", "smallint", "int", "bigint"):
            raise TypeError(f"{name} is {kind}; encode ids as integers first (ccengine.functions.ids)")
    x, y = F.col(a).cast("bigint"), F.col(b).cast("bigint")
    if nulls == "error":
        x, y = (F.when(c.isNotNull(), c).otherwise(F.raise_error(F.lit("null vertex id"))) for c in (x, y))
    out = df.select(F.greatest(x, y).alias("u"), F.least(x, y).alias("v"), (x.isNotNull() & y.isNotNull()).alias("ok"))
    out = out.where(F.col("ok") & (F.lit(True) if loops else F.col("u") > F.col("v"))).select("u", "v")
    return out.distinct() if dedupe else out


def symmetric(edges: DataFrame) -> DataFrame:
    """Each edge in both directions, as (src, dst)."""
    both = F.array(F.struct(F.col("u").alias("src"), F.col("v").alias("dst")), F.struct(F.col("v").alias("src"), F.col("u").alias("dst")))
    return edges.select(F.inline(both))


def vertices_of(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("u", "v")).alias("vertex")).distinct()


def filter_edges(edges: DataFrame, predicate) -> DataFrame:
    return edges.where(predicate)


def induced_subgraph(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """Edges with both ends in the first column of vertices."""
    ends = vertices.select(F.col(vertices.columns[0]).cast("bigint").alias("id"))
    return edges.join(ends.withColumnRenamed("id", "u"), "u", "left_semi").join(ends.withColumnRenamed("id", "v"), "v", "left_semi").select("u", "v")


def sample_edges(edges: DataFrame, fraction: float, seed: int = 0) -> DataFrame:
    """A seeded share of the edges chosen by their ends, so that reruns and other partitionings agree."""
    return edges.where(F.pmod(F.xxhash64(F.lit(seed), "u", "v"), F.lit(1_000_000)) < int(fraction * 1_000_000))


def degrees(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("u", "v")).alias("vertex")).groupBy("vertex").agg(F.count("*").alias("degree"))
