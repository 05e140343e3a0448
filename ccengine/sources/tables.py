"""Readers and writers: tables, edge lists in several formats, components and state."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load_blocks(spark: SparkSession, path: str, block_bytes: int | None = None) -> DataFrame:
    """Edges from Parquet in consecutive blocks: the scan's own splits, at most block_bytes each."""
    if block_bytes is None:
        return spark.read.parquet(path)
    key, before = "spark.sql.files.maxPartitionBytes", spark.conf.get("spark.sql.files.maxPartitionBytes")
    spark.conf.set(key, str(block_bytes))
    try:
        df = spark.read.parquet(path)
        df.rdd.getNumPartitions()  # plans the scan while the setting holds
        return df
    finally:
        spark.conf.set(key, before)


def read_edge_text(spark: SparkSession, path: str, sep: str = "\t", comment: str = "#") -> DataFrame:
    """One edge a line, two ids, comment lines skipped; lines that don't parse become nulls, which the engine drops."""
    return spark.read.csv(path, sep=sep, comment=comment, schema="a bigint, b bigint", mode="PERMISSIVE")


def read_edges(spark: SparkSession, path: str, format: str = "parquet", a: str = "a", b: str = "b") -> DataFrame:
    """Edges from parquet, orc, json or csv with named columns."""
    options = {"header": True} if format == "csv" else {}
    reader = spark.read.format(format).options(**options)
    if format in ("csv", "json"):
        reader = reader.schema(f"`{a}` bigint, `{b}` bigint")
    return reader.load(path).select(F.col(a).cast("bigint").alias("a"), F.col(b).cast("bigint").alias("b"))


def read_adjacency(spark: SparkSession, path: str, sep: str = " ") -> DataFrame:
    """Lines of a vertex and its neighbours; a vertex without neighbours becomes a loop."""
    parts = F.split(F.trim("value"), sep)
    rest = F.slice(parts, 2, F.greatest(F.size(parts) - 1, F.lit(0)))
    rows = spark.read.text(path).where(F.trim("value") != "").select(F.get(parts, F.lit(0)).try_cast("bigint").alias("a"), F.when(F.size(rest) == 0, F.array(F.get(parts, F.lit(0)))).otherwise(rest).alias("to"))
    return rows.select("a", F.explode("to").alias("b")).select("a", F.col("b").try_cast("bigint").alias("b"))


def write_components(components: DataFrame, path: str, buckets: int = 64, mode: str = "overwrite") -> None:
    """Components in Parquet, partitioned by a hash of the component, so that a component lies in one folder."""
    components.withColumn("part", F.pmod(F.xxhash64("component"), F.lit(buckets)).cast("int")).repartition(buckets, "part").write.mode(mode).partitionBy("part").parquet(path)


def write_state(state: DataFrame, path: str, mode: str = "overwrite") -> None:
    """Pointers or archives (a column pid and others), a folder for each owner."""
    state.repartition("pid").write.mode(mode).partitionBy("pid").parquet(path)


def write_bucketed(components: DataFrame, table: str, buckets: int = 64) -> None:
    """Components as a table bucketed and sorted by vertex: joins on vertex need no shuffle."""
    components.write.mode("overwrite").bucketBy(buckets, "vertex").sortBy("vertex").saveAsTable(table)
