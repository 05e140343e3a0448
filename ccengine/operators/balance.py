"""Relational twins of rebalancing, and what follows from it: the tests' oracle for the kernels, in plain Catalyst."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ccengine.functions.color import color


def local_roots(components: DataFrame, rho: int, kind: str = "portable") -> DataFrame:
    """component, color, local_root: the least vertex of each color in each component."""
    return components.groupBy("component", color(kind, F.col("vertex"), rho).alias("color")).agg(F.min("vertex").alias("local_root"))


def rebalanced_forest(components: DataFrame, rho: int, kind: str = "portable") -> DataFrame:
    """vertex, parent: under its local root, or as a local root under the root."""
    by = Window.partitionBy("component", color(kind, F.col("vertex"), rho))
    lead = F.min("vertex").over(by)
    return components.select("vertex", F.when(F.col("vertex") == lead, F.col("component")).otherwise(lead).alias("parent"))


def star_forest(components: DataFrame) -> DataFrame:
    return components.select("vertex", F.col("component").alias("parent"))
