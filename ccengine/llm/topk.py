"""Exact top-k by inner product with the threshold algorithm over sorted lists of each dimension.

Vectors and queries are dealt into a grid of cells of bounded size. A cell
sorts its vectors once for each dimension and answers its queries: it walks
down the lists (from the top for a positive query component, from the bottom
for a negative one), scores every vector it meets in full, and stops when the
best that an unseen vector could reach is below the k-th score. The bounds at
doubling depths are known for all queries at once; with the k-th score of the
first vectors they tell how deep a query has to go. Where that is so deep that
the walk would meet most vectors of the cell, the cell's vectors are scored in
order instead, for all such queries together. Cells return k rows a query, and
these are merged.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ccengine.llm.common import pick, read

CELL_VECTORS, CELL_QUERIES = 16_384, 4_096
LONG = (1 << 63) - 1


class Lists:
    """Vectors of one length with their per-dimension lists. Components are whole numbers: doubles, or Python's where those aren't exact."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray):
        by = np.argsort(ids, kind="stable")
        self.ids, self.vectors = ids[by], vectors[by]
        n, dims = vectors.shape
        if not self.vectors.size or self.vectors.dtype == object:
            return
        self.largest = float(np.abs(self.vectors).max())
        self.order = np.argsort(self.vectors, axis=0, kind="stable")
        self.depths = np.unique(np.minimum(2 ** np.arange(2, max(3, n.bit_length() + 1)), n))
        every = np.arange(dims)[None, :]
        self.high, self.low = self.vectors[self.order[n - self.depths], every], self.vectors[self.order[self.depths - 1], every]

    def top(self, own: np.ndarray, queries: np.ndarray, k: int) -> list[list[tuple[int, int]]]:
        """For each query (score, id), best first, ties to the smaller id; the query's own id takes no part."""
        n, dims = self.vectors.shape
        if not n:
            return [[] for _ in own]
        if not dims:
            return [[(0, int(i)) for i in self.ids[self.ids != o][:k]] for o in own.tolist()]
        # Sums of products below 2^53 are exact in doubles.
        if self.vectors.dtype == object or queries.dtype == object or self.largest * float(np.abs(queries).max(initial=0)) * dims >= 2.0**53:
            return [self._best(np.arange(n), self._whole() @ _whole(q), o, k) for o, q in zip(own.tolist(), queries)]
        bound = np.maximum(queries, 0) @ self.high.T + np.minimum(queries, 0) @ self.low.T
        out: list = [None] * len(own)
        whole = []
        for at, (o, q) in enumerate(zip(own.tolist(), queries)):
            used = np.flatnonzero(q)
            if used.size * 4 >= n or not used.size:
                whole.append(at)
                continue
            rows = self._met(q, used, 0, min(n, max(4, k)))
            best = self._best(rows, self.vectors[rows] @ q, o, k)
            # An unseen vector of the same score could have a smaller id: only a strictly lower bound stops.
            deep = np.flatnonzero(bound[at] < best[-1][0]) if len(best) == k else []
            if not len(deep) or used.size * int(self.depths[deep[0]]) * 2 >= n:
                whole.append(at)
                continue
            rows = self._met(q, used, 0, int(max(self.depths[deep[0]], k)))
            out[at] = self._best(rows, self.vectors[rows] @ q, o, k)
        for start in range(0, len(whole), step := max(1, (1 << 21) // n)):
            part = whole[start : start + step]
            for at, scores in zip(part, queries[part] @ self.vectors.T):
                out[at] = self._best(None, scores, int(own[at]), k)
        return out

    def _whole(self) -> np.ndarray:
        if not hasattr(self, "exact"):
            self.exact = _whole(self.vectors)
        return self.exact

    def _met(self, q: np.ndarray, used: np.ndarray, start: int, stop: int) -> np.ndarray:
        """Vectors at the first places of the lists, in order of id."""
        n, ranks = len(self.ids), np.arange(start, stop)
        return np.unique(np.concatenate((self.order[ranks][:, used[q[used] < 0]].ravel(), self.order[n - 1 - ranks][:, used[q[used] > 0]].ravel())))

    def _best(self, rows: np.ndarray | None, scores: np.ndarray, own: int, k: int) -> list[tuple[int, int]]:
        """The k best of rows (all, if none are told), which are in order of id."""
        left, right = np.searchsorted(self.ids, own, "left"), np.searchsorted(self.ids, own, "right")
        if left < right:
            keep = np.ones(len(scores), bool)
            if rows is None:
                keep[left:right] = False
            else:
                keep = (rows < left) | (rows >= right)
            rows, scores = np.flatnonzero(keep) if rows is None else rows[keep], scores[keep]
        if len(scores) > k and scores.dtype != object:
            at = np.flatnonzero(scores >= np.partition(scores, len(scores) - k)[len(scores) - k])
            rows, scores = at if rows is None else rows[at], scores[at]
        rows = np.arange(len(scores)) if rows is None else rows
        best = np.lexsort((rows, -scores))[:k] if scores.dtype != object else sorted(range(len(rows)), key=lambda i: (-scores[i], rows[i]))[:k]
        return [(max(-LONG - 1, min(LONG, int(scores[i]))), int(self.ids[rows[i]])) for i in best]


def _whole(real: np.ndarray) -> np.ndarray:
    """Doubles that are whole numbers as Python's integers, however large."""
    return np.array([int(x) for x in real.ravel().tolist()], object).reshape(real.shape)


def _distinct(ids: np.ndarray, vectors: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each vector of an id once."""
    if np.unique(ids).size == ids.size:
        return ids, vectors
    kept = list({(i, tuple(x)): at for at, (i, x) in enumerate(zip(ids.tolist(), vectors.tolist()))}.values())
    return ids[kept], vectors[kept]


def finite(x) -> Column:
    """Whether a vector is there, and all its components are, and are numbers."""
    bad = lambda c: c.isNull() | F.isnan(c) | (F.abs(c) == float("inf"))
    return x.isNotNull() & ~F.coalesce(F.exists(x, bad), F.lit(False))


def exact_top_k(queries: DataFrame, vectors: DataFrame, k: int = 5, scale: int = 256, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """(query_id, rank, vec_id, score): the k best of vectors for each query by integer inner product, ties to the smaller id.

    Components become floor(scale * x) with x as a double, exactly at any size.
    Vectors that are null or hold null or non-finite components take no part on
    either side, nor do rows without an id. A query meets vectors of its own
    length only, and never those with its own id. Repeated rows of an id count
    once for each distinct vector; a query id with several vectors has one list
    of k over all of them. Scores are exact at any size; those beyond 64 bits are
    told as the nearest long. Fewer than k candidates give fewer rows; empty
    tables give none. Extra columns are ignored.
    """
    def ready(df: DataFrame) -> DataFrame:
        out = pick(df, id=id_col, x=vector_col).select(F.col("id").cast("bigint").alias("id"), "x")
        kind = out.schema["x"].dataType.elementType.typeName()
        return out.where(F.col("id").isNotNull() & finite(F.col("x"))).withColumn("x", F.col("x") if kind == "float" else F.col("x").cast("array<double>"))

    v, q = ready(vectors), ready(queries)
    if v.schema["x"].dataType != q.schema["x"].dataType:
        v, q = (df.withColumn("x", F.col("x").cast("array<double>")) for df in (v, q))
    n_v, n_q = v.count(), q.count()
    v_parts, q_parts = max(1, -(-n_v // CELL_VECTORS)), max(1, -(-n_q // CELL_QUERIES))
    spread = lambda n: F.pmod(F.xxhash64(F.lit(3), "id"), F.lit(n)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    side_v = v.select(spread(v_parts).alias("i"), every(q_parts).alias("j"), F.lit(0).alias("side"), "id", "x")
    side_q = q.select(every(v_parts).alias("i"), spread(q_parts).alias("j"), F.lit(1).alias("side"), "id", "x")
    both = side_v.unionByName(side_q).repartition(v_parts * q_parts, "i", "j").sortWithinPartitions("i", "j", "side", "id")

    def answer(held: list) -> Iterator[pa.RecordBatch]:
        """held: (side, id, size, components one vector after the other) by batch."""
        side, ids, size = (np.concatenate([h[c] for h in held]) for c in (0, 1, 2))
        flat = np.concatenate([h[3] for h in held]).astype(np.float64)
        # Doubles as large as this are whole numbers; times the scale they may be none any more.
        flat = np.floor(flat * scale) if np.abs(flat).max(initial=0) < 1e300 else np.array([int(x) * scale if abs(x) > 2.0**60 else int(np.floor(x * scale)) for x in flat.tolist()], object)
        start = np.cumsum(size) - size
        for dims in np.unique(size[side == 1]).tolist():
            own, theirs = (_distinct(ids[at], flat[start[at][:, None] + np.arange(dims)]) for at in (np.flatnonzero((side == s) & (size == dims)) for s in (1, 0)))
            found = Lists(*theirs).top(*own, k)
            rows = [(o, vec, score) for o, best in zip(own[0].tolist(), found) for score, vec in best]
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows)], names=["query_id", "vec_id", "score"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, held = None, []
        for batch in batches:
            i, j, side, ids = (batch.column(c).to_numpy() for c in range(4))
            change = np.flatnonzero((np.diff(i) != 0) | (np.diff(j) != 0)) + 1
            for a, b in zip([0, *change.tolist()], [*change.tolist(), batch.num_rows]):
                if a == b:
                    continue
                if (now := (int(i[a]), int(j[a]))) != key:
                    if held:
                        yield from answer(held)
                    key, held = now, []
                x = batch.column(4).slice(a, b - a)
                held.append((side[a:b], ids[a:b], x.value_lengths().to_numpy().astype(np.int64), x.flatten().to_numpy()))
        if held:
            yield from answer(held)

    found = both.mapInArrow(run, "query_id bigint, vec_id bigint, score bigint")
    best = Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op2_topk(spark, sf_dir: str) -> DataFrame:
    rows = read(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    return exact_top_k(rows.where(F.col("vec_id") % 50 == 0), rows)


OP2_SQL = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(256 * CAST(x AS DOUBLE)) AS BIGINT)) AS x FROM embeddings
           WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, v.vec_id, CAST(list_sum(list_transform(list_zip(q.x, v.x), lambda p: p[1] * p[2])) AS BIGINT) AS score
      FROM v AS q JOIN v ON q.vec_id <> v.vec_id AND q.vec_id % 50 = 0),
r AS (SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM s)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5
"""
