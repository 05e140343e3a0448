"""Ids as longs: typed, dense and hashed."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ccengine.plans.checkpoints import cut


def typed_id(key: Column | str, tag: int, tags: int = 4) -> Column:
    """key * tags + tag: ids of several tables without overlap, in plain arithmetic."""
    return (F.col(key) if isinstance(key, str) else key).cast("bigint") * F.lit(tags) + F.lit(tag)


def dense_ids(keys: DataFrame) -> DataFrame:
    """(vid, key): distinct non-null keys numbered 0.. in their order.

    Range partitions are numbered on their own and offset by the counts of those
    before; only one count a partition meets in a task.
    """
    key = keys.columns[0]
    sorted_ = keys.select(F.col(key).alias("key")).dropna().distinct()
    parts = cut(sorted_.repartitionByRange("key").withColumn("part", F.spark_partition_id()))
    local = parts.withColumn("at", F.row_number().over(W.partitionBy("part").orderBy("key")))
    counts = parts.groupBy("part").agg(F.count(F.lit(1)).alias("n"))
    before = counts.select("part", F.coalesce(F.sum("n").over(W.orderBy("part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("base"))
    return local.join(F.broadcast(before), "part").select((F.col("base") + F.col("at") - 1).cast("bigint").alias("vid"), "key")


def encode_edges(edges: DataFrame, a: str, b: str) -> tuple[DataFrame, DataFrame]:
    """Edges of any comparable keys as dense ids, and the dictionary (vid, key)."""
    ids = cut(dense_ids(edges.select(F.explode(F.array(a, b)).alias("key"))))
    left, right = (ids.select(F.col("key").alias(c), F.col("vid").alias(v)) for c, v in ((a, "u"), (b, "v")))
    return edges.join(left, a).join(right, b).select("u", "v"), ids


def hash_ids(keys: DataFrame, check: bool = True) -> DataFrame:
    """(vid, key) by a 64-bit hash; a collision raises if check is on."""
    key = keys.columns[0]
    out = keys.select(F.col(key).alias("key")).dropna().distinct().select(F.xxhash64("key").alias("vid"), "key")
    if check and not out.groupBy("vid").count().where("count > 1").isEmpty():
        raise ValueError("two keys have one hash; use dense_ids")
    return out
