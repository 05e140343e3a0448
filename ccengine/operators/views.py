"""Components as sets: sizes, members, histograms, ranks, rollups and questions about pairs."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ccengine.plans.checkpoints import cut


def component_sizes(components: DataFrame) -> DataFrame:
    return components.groupBy("component").agg(F.count(F.lit(1)).alias("size"))


def component_members(components: DataFrame) -> DataFrame:
    """component, members: all members of each component in one row, so for components that fit in one."""
    return components.groupBy("component").agg(F.sort_array(F.collect_list("vertex")).alias("members"))


def size_histogram(components: DataFrame) -> DataFrame:
    return component_sizes(components).groupBy("size").agg(F.count(F.lit(1)).alias("components"))


def largest_components(components: DataFrame, k: int) -> DataFrame:
    """component, size, rank of the k largest, ties to the smaller label; a bounded heap in each task."""
    top = component_sizes(components).orderBy(F.col("size").desc(), "component").limit(k)
    return top.withColumn("rank", F.row_number().over(Window.orderBy(F.col("size").desc(), "component")))


def coverage_curve(components: DataFrame) -> DataFrame:
    """component, rank, covered: components from the largest, ties to the smaller label, with the vertices that all up to there hold.

    Ranges of sizes are counted on their own and offset by those before; a row a
    range is all that meets in a task.
    """
    cut_ = cut(component_sizes(components).repartitionByRange(F.col("size").desc(), "component").withColumn("part", F.spark_partition_id()))
    inside = Window.partitionBy("part").orderBy(F.col("size").desc(), "component")
    local = cut_.select("component", "part", F.row_number().over(inside).alias("at"), F.sum("size").over(inside.rowsBetween(Window.unboundedPreceding, 0)).alias("so_far"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    nil = F.lit(0).cast("long")
    base = cut_.groupBy("part").agg(F.count(F.lit(1)).alias("n"), F.sum("size").alias("held")).select("part", F.coalesce(F.sum("n").over(before), nil).alias("n"), F.coalesce(F.sum("held").over(before), nil).alias("held"))
    return local.join(F.broadcast(base), "part").select("component", (F.col("n") + F.col("at")).cast("int").alias("rank"), (F.col("held") + F.col("so_far")).alias("covered"))


def same_component(components: DataFrame, pairs: DataFrame) -> DataFrame:
    """pairs(a, b) with connected; false if an end isn't a vertex."""
    left = components.select(F.col("vertex").alias("a"), F.col("component").alias("ca"))
    right = components.select(F.col("vertex").alias("b"), F.col("component").alias("cb"))
    return pairs.join(left, "a", "left").join(right, "b", "left").select("a", "b", F.coalesce(F.col("ca") == F.col("cb"), F.lit(False)).alias("connected"))


def size_map(components: DataFrame) -> DataFrame:
    """component, sizes: per component a map of member tag (id mod 4) to how many members have it."""
    tagged = components.groupBy("component", F.pmod("vertex", F.lit(4)).cast("string").alias("tag")).agg(F.count(F.lit(1)).alias("n"))
    return tagged.groupBy("component").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("tag", "n")))).alias("sizes"))


def dedupe_by_component(items: DataFrame, components: DataFrame, key: str) -> DataFrame:
    """items without those that have a smaller item in their component; items outside the graph stay."""
    return items.join(components.where("vertex <> component").select(F.col("vertex").alias(key)), key, "left_anti")


def partition_key(components: DataFrame, parts: int) -> DataFrame:
    """vertex, part: vertices of a component get the same part, so that later work on edges stays in one place."""
    return components.select("vertex", F.pmod(F.xxhash64("component"), F.lit(parts)).cast("int").alias("part"))
