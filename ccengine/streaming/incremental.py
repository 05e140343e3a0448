"""Components of a growing stream of edges. Edges are only added: union-find can't undo, so deletions are refused."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ccengine.kernel.unionfind import stars
from ccengine.operators.components import connected_components
from ccengine.plans.checkpoints import ensure_folder
from ccengine.plans.conf import CCConf


class ComponentStore:
    """Versions of components in a shared folder; the last complete one is current.

    Each batch: the stars of what came before keep its connectivity, so the
    labels of (labels that new edges touch, new edges) relabel the rest by one join.
    """

    def __init__(self, spark: SparkSession, path: str | None = None, conf: CCConf | None = None):
        ensure_folder(spark)
        self.spark, self.conf = spark, conf or CCConf()
        self.path = path or f"{spark.sparkContext.getCheckpointDir()}/components-{uuid.uuid4().hex}"
        self.version: int | None = None

    def load(self) -> DataFrame:
        if self.version is None:
            return self.spark.createDataFrame([], "vertex bigint, component bigint")
        return self.spark.read.parquet(f"{self.path}/v={self.version}")

    def add(self, edges: DataFrame, number: int) -> None:
        """Take in a batch; a batch that is sent again gives the same version."""
        if "op" in edges.columns and not edges.where("op = 'delete'").isEmpty():
            raise ValueError("edges can't be deleted")
        old = self.load()
        named = edges.select(F.col(edges.columns[0]).alias("a"), F.col(edges.columns[1]).alias("b"))
        label = lambda side: old.select(F.col("vertex").alias(side), F.col("component").alias(f"{side}_c"))
        lifted = named.join(label("a"), "a", "left").join(label("b"), "b", "left").select(F.coalesce("a_c", "a").alias("u"), F.coalesce("b_c", "b").alias("v"))
        merged = connected_components(lifted, conf=self.conf).components
        to = merged.select(F.col("vertex").alias("component"), F.col("component").alias("root"))
        kept = old.join(to, "component", "left").select("vertex", F.coalesce("root", "component").alias("component"))
        fresh = merged.join(old.select("vertex"), "vertex", "left_anti")
        kept.unionByName(fresh).write.mode("overwrite").parquet(f"{self.path}/v={number}")
        self.version = number


def incremental_components(stream: DataFrame, store: ComponentStore, checkpoint: str | None = None):
    """Start a query over a stream of edges (first two columns) that keeps the store up to date."""
    place = checkpoint or f"{store.path}-progress"
    return stream.writeStream.foreachBatch(lambda df, n: store.add(df, n)).option("checkpointLocation", place).trigger(availableNow=True).start()


def with_watermark(stream: DataFrame, column: str, delay: str) -> DataFrame:
    """Rows later than delay behind the latest time are dropped by the stateful steps that follow."""
    return stream.withWatermark(column, delay)


def stream_dedup(stream: DataFrame, keys: list[str], column: str, delay: str) -> DataFrame:
    """Each edge once, as far as repeats come within delay."""
    return stream.withWatermark(column, delay).dropDuplicatesWithinWatermark(keys)


def windowed_edges(stream: DataFrame, column: str, size: str, slide: str | None = None) -> DataFrame:
    return stream.groupBy(F.window(column, size, slide or size)).agg(F.count(F.lit(1)).alias("edges"))


def windowed_components(edges: DataFrame, window_key: str, parts: int = 32) -> DataFrame:
    """Components of each window's own edges(a, b, window_key).

    Each window's edges are first shrunk to forests in `parts` tasks, so that the
    task which joins them gets that many rows a vertex at most, however many
    edges a window has.
    """

    def run(key, table):
        v, root = stars(table.column("a").to_numpy(), table.column("b").to_numpy())
        return pa.table({"w": pa.array([key[0].as_py()] * len(v), pa.int64()), "a": v, "b": root})

    kept = edges.select(F.col(window_key).cast("bigint").alias("w"), F.col("a").cast("bigint").alias("a"), F.col("b").cast("bigint").alias("b")).where("a is not null and b is not null")
    forests = kept.groupBy("w", F.pmod(F.xxhash64("a", "b"), F.lit(parts)).alias("part")).applyInArrow(run, "w bigint, a bigint, b bigint")
    return forests.groupBy("w").applyInArrow(run, "w bigint, a bigint, b bigint").toDF(window_key, "vertex", "component")


class OwnerProcessor(StatefulProcessor):
    """Union-find of one key's edges in state: vertex -> root, rewritten where a batch changes it."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.roots = handle.getMapState("roots", "vertex bigint", "root bigint")

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
        batch = pd.concat(list(rows))
        held = [(k[0], v[0]) for k, v in self.roots.iterator()]
        old = np.array(held, np.int64).reshape(-1, 2)
        ids, root = stars(np.concatenate((old[:, 0], batch["a"].to_numpy(np.int64))), np.concatenate((old[:, 1], batch["b"].to_numpy(np.int64))))
        known = dict(held)
        changed = [(int(v), int(r)) for v, r in zip(ids, root) if known.get(int(v)) != int(r)]
        for v, r in changed:
            self.roots.updateValue((v,), (r,))
        yield pd.DataFrame({"key": [int(key[0])] * len(changed), "vertex": [c[0] for c in changed], "component": [c[1] for c in changed]}, columns=["key", "vertex", "component"])

    def close(self) -> None:
        pass


def stateful_components(stream: DataFrame, key: str) -> DataFrame:
    """Components of each key's edges (key, a, b) as updates (key, vertex, component); needs the RocksDB state store."""
    return stream.groupBy(key).transformWithStateInPandas(OwnerProcessor(), "key bigint, vertex bigint, component bigint", "Update", "None")


def replay(spark: SparkSession, edges: DataFrame, batches: int, order: str) -> DataFrame:
    """edges(a, b, order) taken in as a stream of files in so many batches; the components after the last one."""
    store = ComponentStore(spark)
    source = f"{store.path}-input"
    cuts = edges.stat.approxQuantile(order, [k / batches for k in range(1, batches)], 0.01) if batches > 1 else []
    part = sum(((F.col(order) > c).cast("int") for c in cuts), F.lit(0))
    rows = edges.withColumn("part", part)
    for n in range(batches):
        rows.where(F.col("part") == n).select("a", "b").coalesce(1).write.mode("append").parquet(source)
    stream = spark.readStream.schema("a bigint, b bigint").option("maxFilesPerTrigger", 1).parquet(source)
    incremental_components(stream, store).awaitTermination()
    return store.load()
