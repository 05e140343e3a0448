"""Recursive-matrix graphs, made on the executors from row numbers and hashes."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ccengine.functions.color import FACTOR, PRIME, SHIFT

#: The quadrants' shares of the experiments, and edges for each possible vertex.
QUADRANTS, EDGE_FACTOR = (0.57, 0.19, 0.19, 0.05), 15


def portable_draw(row: str, level: int, seed: int) -> str:
    """A number below PRIME as SQL text of plain 64-bit arithmetic: squares that no step lets grow beyond 62 bits."""
    x = f"(({row}) * {FACTOR} + {SHIFT + 7919 * level + 104729 * seed}) % {PRIME}"
    for more in (3 * level + 1, 7 * level + 5):
        x = f"(({x}) * ({x}) + {more}) % {PRIME}"
    return x


def rmat_sql(scale: int, edge_factor: int = EDGE_FACTOR, quadrants: tuple[float, ...] = QUADRANTS, seed: int = 1) -> str:
    """The portable graph as DuckDB text."""
    a, b, c, _ = quadrants
    bounds = [int(x * PRIME) for x in (a, a + b, a + b + c)]
    draws = ", ".join(f"{portable_draw('id', level, seed)} AS u{level}" for level in range(scale))
    row = " + ".join(f"(u{k} >= {bounds[1]})::BIGINT * {1 << (scale - 1 - k)}" for k in range(scale))
    col = " + ".join(f"((u{k} >= {bounds[0]} AND u{k} < {bounds[1]}) OR u{k} >= {bounds[2]})::BIGINT * {1 << (scale - 1 - k)}" for k in range(scale))
    return f"SELECT {row} AS a, {col} AS b FROM (SELECT {draws} FROM range({edge_factor << scale}) AS t(id))"


def rmat(spark: SparkSession, scale: int, edge_factor: int = EDGE_FACTOR, quadrants: tuple[float, ...] = QUADRANTS, seed: int = 1, portable: bool = False) -> DataFrame:
    """edges(a, b) over ids below 2^scale: each level draws a quadrant by a hash of (seed, row, level); a portable one can be repeated in other engines."""
    a, b, c, _ = quadrants
    whole = PRIME if portable else 1 << 30
    bounds = [int(x * whole) for x in (a, a + b, a + b + c)]

    def draw(level: int) -> Column:
        if not portable:
            return F.pmod(F.xxhash64(F.lit(seed), F.col("id"), F.lit(level)), F.lit(1 << 30))
        return F.expr(portable_draw("id", level, seed))

    def bit(kind: str) -> Column:
        total = F.lit(0).cast("bigint")
        for level in range(scale):
            u = draw(level)
            row = (u >= bounds[1]).cast("bigint")
            col = ((u >= bounds[0]) & (u < bounds[1]) | (u >= bounds[2])).cast("bigint")
            total = total * 2 + (row if kind == "row" else col)
        return total

    return spark.range(edge_factor << scale).select(bit("row").alias("a"), bit("col").alias("b"))


try:
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
except ImportError:  # an older Spark has no Python data sources; rmat() is the same graph model
    DataSource = object

if DataSource is not object:

    class _Slice(InputPartition):
        def __init__(self, number: int, rows: int):
            self.number, self.rows = number, rows

    class _Reader(DataSourceReader):
        def __init__(self, options: dict):
            self.scale, self.factor = int(options["scale"]), int(options.get("edgefactor", EDGE_FACTOR))
            self.seed, self.parts = int(options.get("seed", 1)), int(options.get("partitions", 8))

        def partitions(self):
            total = self.factor << self.scale
            return [_Slice(i, total // self.parts + (i < total % self.parts)) for i in range(self.parts)]

        def read(self, part):
            import pyarrow as pa

            rng = np.random.default_rng((self.seed, part.number))
            for start in range(0, part.rows, 1 << 16):
                n = min(1 << 16, part.rows - start)
                draw = rng.choice(4, (n, self.scale), p=QUADRANTS)
                weight = 1 << np.arange(self.scale - 1, -1, -1)
                yield pa.RecordBatch.from_arrays([pa.array((draw >> 1) @ weight), pa.array((draw & 1) @ weight)], names=["a", "b"])

    class RmatDataSource(DataSource):
        """spark.read.format("rmat").option("scale", 20): register with spark.dataSource.register(RmatDataSource)."""

        @classmethod
        def name(cls):
            return "rmat"

        def schema(self):
            return "a bigint, b bigint"

        def reader(self, schema):
            return _Reader(self.options)
