"""Pairs of vectors by cosine, in blocks: each cell of a grid holds two bounded blocks and returns what passes."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

BLOCK = 4096


def _grid(vectors: DataFrame, blocks: int) -> DataFrame:
    own = F.pmod(F.xxhash64(F.lit(1), "id"), F.lit(blocks)).cast("int")
    rows = vectors.withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    rows = rows.select(F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), F.col("own").alias("side"), "id", "x")
    return rows.repartition("i", "j").sortWithinPartitions("i", "j", "id")


def _unit(x: np.ndarray) -> np.ndarray:
    return x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-300)


def _by_cell(vectors: DataFrame, answer, schema: str, names: list[str]) -> DataFrame:
    blocks = max(1, -(-vectors.count() // BLOCK))

    def close(key: tuple, held: list) -> pa.RecordBatch:
        side, ident, x = (np.concatenate(part) for part in zip(*held))
        return pa.RecordBatch.from_arrays([pa.array(c) for c in answer(key, side, ident, _unit(x))], names=names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, held = None, []
        for batch in batches:
            i, j, side, ident = (batch.column(k).to_numpy() for k in range(4))
            edge = np.flatnonzero((np.diff(i) != 0) | (np.diff(j) != 0)) + 1
            for a, b in zip([0, *edge.tolist()], [*edge.tolist(), batch.num_rows]):
                if a == b:
                    continue
                if (now := (int(i[a]), int(j[a]))) != key:
                    if held:
                        yield close(key, held)
                    key, held = now, []
                # All vectors have one length: the list's values are the matrix.
                x = batch.column(4).slice(a, b - a).flatten().to_numpy().astype(np.float64)
                held.append((side[a:b], ident[a:b], x.reshape(b - a, -1)))
        if held:
            yield close(key, held)

    return _grid(vectors, blocks).mapInArrow(run, schema)


def cosine_pairs(vectors: DataFrame, threshold: float) -> DataFrame:
    """(a, b), a < b, of vectors(id, x) with a cosine above threshold."""

    def answer(key, sides, ids, cos):
        hit = np.argwhere(np.triu(cos @ cos.T > threshold, 1))
        if key[0] != key[1]:
            hit = hit[sides[hit[:, 0]] != sides[hit[:, 1]]]
        ends = np.sort(ids[hit], axis=1) if len(hit) else np.empty((0, 2), np.int64)
        return ends[:, 0], ends[:, 1]

    return _by_cell(vectors, answer, "a bigint, b bigint", ["a", "b"])


def nearest(vectors: DataFrame) -> DataFrame:
    """(a, b): the vector b of the largest cosine with each a, ties to the smaller id."""

    def answer(key, sides, ids, unit):
        cos = unit @ unit.T
        np.fill_diagonal(cos, -np.inf)
        if key[0] != key[1]:
            cos[sides[:, None] == sides[None, :]] = -np.inf
        best = cos.argmax(1)
        score = cos[np.arange(len(ids)), best]
        ok = np.isfinite(score)
        return ids[ok], ids[best[ok]], score[ok]

    cells = _by_cell(vectors, answer, "a bigint, b bigint, score double", ["a", "b", "score"])
    return cells.groupBy("a").agg(F.max_by("b", F.struct("score", -F.col("b"))).alias("b"))
