"""The families of algorithms that the method is compared with. All return components(vertex, component)."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ccengine.kernel.unionfind import stars
from ccengine.operators.components import CCResult, connected_components
from ccengine.plans.checkpoints import cut, cut_observed
from ccengine.plans.conf import AGNOSTIC, INITIAL_BALANCE, CCConf
from ccengine.sources.model import canonical_edges, symmetric

PAIRS = "u bigint, v bigint"


def _ready(edges: DataFrame) -> DataFrame:
    return canonical_edges(edges, loops=True)


def _emit(v: np.ndarray, root: np.ndarray, names=("u", "v")) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(v, pa.int64()), pa.array(root, pa.int64())], names=list(names))


def _absorb(kernel: str, chunk_rows: int | None):
    """Edges of one task to its stars: all at once, or chunk by chunk over one table of pointers."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        us, vs, held = [np.empty(0, np.int64)], [np.empty(0, np.int64)], 0
        for batch in batches:
            us.append(batch.column(0).to_numpy())
            vs.append(batch.column(1).to_numpy())
            held += batch.num_rows
            if chunk_rows and held >= chunk_rows:
                ids, root = stars(np.concatenate(us), np.concatenate(vs), kernel)
                us, vs, held = [ids], [root], 0
        yield _emit(*stars(np.concatenate(us), np.concatenate(vs), kernel))

    return run


def _as_components(df: DataFrame) -> DataFrame:
    return df.select(F.col("u").alias("vertex"), F.col("v").alias("component"))


def sequential(edges: DataFrame, kernel: str = "splice") -> DataFrame:
    """Classic union-find: all edges and vertices in one task."""
    return _as_components(_ready(edges).coalesce(1).mapInArrow(_absorb(kernel, None), PAIRS))


def external(edges: DataFrame, chunk_rows: int = 100_000, kernel: str = "vector") -> DataFrame:
    """One machine, edges streamed in chunks: memory for the vertices' states and one chunk."""
    return _as_components(_ready(edges).coalesce(1).mapInArrow(_absorb(kernel, chunk_rows), PAIRS))


def shared_memory(edges: DataFrame, threads: int = 8, kernel: str = "vector") -> DataFrame:
    """Forests of each thread, merged pairwise in levels until one is left; the last merge holds all vertices."""
    level = _ready(edges).repartition(threads).mapInArrow(_absorb(kernel, None), PAIRS)
    for left in range(math.ceil(math.log2(max(threads, 2))) - 1, -1, -1):
        level = cut(level).coalesce(1 << left).mapInArrow(_absorb(kernel, None), PAIRS)
    return _as_components(level)


def processor_agnostic(edges: DataFrame, conf: CCConf | None = None) -> CCResult:
    """Distributed union-find without regard to owners: this engine without rebalancing, exclusion and discarding."""
    return connected_components(edges, conf=(conf or CCConf(rho=8)).but(**AGNOSTIC))


def initially_balanced(edges: DataFrame, conf: CCConf | None = None) -> CCResult:
    """Distributed union-find balanced at the start only."""
    return connected_components(edges, conf=(conf or CCConf(rho=8)).but(**INITIAL_BALANCE))


def _start(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Both directions of each edge, and each vertex with itself as label; both kept by vertex."""
    both = cut(symmetric(_ready(edges)).distinct())
    return both, cut(both.select(F.col("src").alias("vertex")).distinct().withColumn("label", F.col("vertex")))


def _loop(labels: DataFrame, step, limit: int, name: str) -> DataFrame:
    """step(labels) -> (vertex, label, old): repeat until no label falls."""
    for _ in range(limit):
        new, seen = cut_observed(step(labels), fell=F.coalesce(F.sum((F.col("label") < F.col("old")).cast("long")), F.lit(0)))
        labels = new.select("vertex", "label")
        if not seen["fell"]:
            return labels.select("vertex", F.col("label").alias("component"))
    raise RuntimeError(f"{name} is not settled after {limit} rounds")


def label_propagation(edges: DataFrame, shortcut: bool = False, max_rounds: int = 10_000) -> DataFrame:
    """Each round takes the least label among a vertex and its neighbours; with shortcut, then the label's own label.

    Rounds: the largest distance to a component's least vertex; about its logarithm with shortcut.
    """
    both, labels = _start(edges)

    def step(labels: DataFrame) -> DataFrame:
        told = both.join(labels, both.src == labels.vertex).groupBy("dst").agg(F.min("label").alias("near"))
        new = labels.join(told, labels.vertex == told.dst, "left").select("vertex", F.least("label", "near").alias("label"), F.col("label").alias("old"))
        if not shortcut:
            return new
        up = labels.select(F.col("vertex").alias("label"), F.col("label").alias("above"))
        return new.join(up, "label").select("vertex", F.least("label", "above").alias("label"), "old")

    return _loop(labels, step, max_rounds, "label propagation")


def linear_algebra(edges: DataFrame, max_rounds: int = 1000) -> DataFrame:
    """Matrix-vector products over (min, second): least grandparent among neighbours, hooking, shortcut.

    f is the vector of parents, gf of grandparents. Each round: y = least gf of
    the neighbours; f takes the least y of the vertices that point at it, its
    own y, and its gf; it ends when gf stays.
    """
    both, f = _start(edges)
    f = f.select("vertex", F.col("label").alias("f"), F.col("label").alias("gf"))
    for _ in range(max_rounds):
        y = cut(both.join(f, both.dst == f.vertex).groupBy("src").agg(F.min("gf").alias("y")).join(f, F.col("src") == f.vertex).select("vertex", "f", "gf", "y"))
        hooked = y.groupBy(F.col("f").alias("h")).agg(F.min("y").alias("hook"))
        new_f = y.join(hooked, y.vertex == hooked.h, "left").select("vertex", F.least("f", "gf", "y", "hook").alias("f"), F.col("gf").alias("old"))
        new_f = cut(new_f)
        up = new_f.select(F.col("vertex").alias("f"), F.col("f").alias("gf"))
        f, seen = cut_observed(new_f.join(up, "f").select("vertex", "f", "gf", "old"), fell=F.coalesce(F.sum((F.col("gf") != F.col("old")).cast("long")), F.lit(0)), open=F.coalesce(F.sum((F.col("gf") != F.col("f")).cast("long")), F.lit(0)))
        f = f.select("vertex", "f", "gf")
        if not seen["fell"] and not seen["open"]:
            return f.select("vertex", F.col("f").alias("component"))
    raise RuntimeError(f"not settled after {max_rounds} rounds")


def star_mapreduce(edges: DataFrame, max_rounds: int = 1000) -> DataFrame:
    """Alternate rewriting of edges: large-star, then small-star, until the edge set stays; each is a shuffle of all edges."""
    whole = cut(_ready(edges).distinct())
    now = whole.where("u > v")

    def toward_least(near: DataFrame, large: bool) -> DataFrame:
        # near(x, y): x with a neighbour y. All get x's least neighbour or x itself; only larger ones in a large star.
        least = near.groupBy("x").agg(F.min("y").alias("m")).select("x", F.least("x", "m").alias("m"))
        joined = near.join(least, "x")
        if large:
            return joined.where("y > x").select(F.col("y").alias("u"), F.col("m").alias("v")).where("u > v").distinct()
        kept = joined.where("y <> m").select(F.col("y").alias("u"), F.col("m").alias("v"))
        return kept.unionByName(least.where("x <> m").select(F.col("x").alias("u"), F.col("m").alias("v"))).distinct()

    mark = {"n": F.count(F.lit(1)), "h": F.coalesce(F.sum(F.pmod(F.xxhash64("u", "v"), F.lit(1 << 40))), F.lit(0))}
    before = None
    for _ in range(max_rounds):
        large = toward_least(symmetric(now).select(F.col("src").alias("x"), F.col("dst").alias("y")), True)
        now, seen = cut_observed(toward_least(cut(large).select(F.col("u").alias("x"), F.col("v").alias("y")), False), **mark)
        if seen == before:
            labels = now.groupBy("u").agg(F.min("v").alias("c"))
            vertices = whole.select(F.explode(F.array("u", "v")).alias("vertex")).distinct()
            return vertices.join(labels, vertices.vertex == labels.u, "left").select("vertex", F.coalesce("c", "vertex").alias("component"))
        before = seen
    raise RuntimeError(f"not settled after {max_rounds} rounds")


def traversal(edges: DataFrame, max_rounds: int = 10_000) -> DataFrame:
    """Breadth-first search from all vertices at once: only vertices whose least seed has just fallen are expanded."""
    both, reached = _start(edges)
    frontier = reached
    for _ in range(max_rounds):
        told = both.join(frontier, both.src == frontier.vertex).groupBy("dst").agg(F.min("label").alias("seed"))
        new, seen = cut_observed(told.join(reached, told.dst == reached.vertex).where("seed < label").select("vertex", F.col("seed").alias("label")), n=F.count(F.lit(1)))
        if not seen["n"]:
            return reached.select("vertex", F.col("label").alias("component"))
        frontier = new
        fresh = frontier.withColumnRenamed("label", "better")
        reached = cut(reached.join(fresh, "vertex", "left").select("vertex", F.coalesce("better", "label").alias("label")))
    raise RuntimeError(f"not settled after {max_rounds} rounds")


BASELINES = {
    "sequential": sequential,
    "shared_memory": shared_memory,
    "external": external,
    "agnostic": lambda e: processor_agnostic(e).components,
    "initial_balance": lambda e: initially_balanced(e).components,
    "label_propagation": label_propagation,
    "label_shortcut": lambda e: label_propagation(e, shortcut=True),
    "linear_algebra": linear_algebra,
    "star_mapreduce": star_mapreduce,
    "traversal": traversal,
}

