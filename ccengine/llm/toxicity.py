"""Toxicity: logistic regression on character n-grams that are scaled by naive Bayes log-count ratios.

Counts over all labelled rows give each hashed n-gram its log-count ratio. The
n-grams whose ratios are the surest become features, as many as are asked for or
all: presence in the text times the ratio. The weights are fitted on a bounded
sample of labelled rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, IntegerType

from ccengine.llm.common import if_small, pick, read, with_columns_of
from ccengine.plans.checkpoints import cut_observed

BITS, SIZES = 18, (3, 4, 5)
#: Bounds of the sample that the weights are fitted on: labelled rows, and buckets that occur in them, all together.
FIT_ROWS, FIT_GRAMS = 4000, 32_000_000
#: Which buckets become features: how many, and in how many rows and how many standard errors apart between the labels they must be at least.
FEATURES, LEAST_ROWS, LEAST_ERRORS = 4096, 5, 1.0
_PIECE = 1 << 18
_MULT = np.uint64(0x9E3779B97F4A7C15)


def gram_mask(text: str | None, bits: int = BITS, sizes: tuple[int, ...] = SIZES) -> np.ndarray:
    """Which of the 2^bits n-gram buckets occur in a text, lower-cased; each end of the text counts as a space."""
    seen = np.zeros(1 << bits, bool)
    whole = " " + (text or "").lower() + " "
    reach = max(sizes) - 1
    for at in range(0, len(whole), _PIECE):
        # Pieces overlap by the longest n-gram less one, so that none is lost; presence needs no care for doubles.
        chars = np.frombuffer(whole[at : at + _PIECE + reach].encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
        for n in sizes:
            if chars.size < n:
                continue
            h = np.full(chars.size - n + 1, np.uint64(n))
            for k in range(n):
                h = (h ^ chars[k : k + h.size]) * _MULT
                h ^= h >> np.uint64(29)
            seen[(h * _MULT) >> np.uint64(64 - bits)] = True
    return seen


@dataclass
class ToxicModel:
    """bits: of the buckets; buckets: those with a weight; weight: ratio times fitted weight of each; bias."""

    bits: int
    buckets: np.ndarray
    weight: np.ndarray
    bias: float

    @classmethod
    def of(cls, weight: np.ndarray, bias: float) -> ToxicModel:
        used = np.flatnonzero(weight)
        return cls(weight.size.bit_length() - 1, used, weight[used], bias)

    def score(self, text: str | None) -> float:
        z = self.bias + float(self.weight[gram_mask(text, self.bits)[self.buckets]].sum())
        return float(1 / (1 + np.exp(-np.clip(z, -40, 40))))


def log_count_ratios(counts: np.ndarray, alpha: float = 1.0) -> np.ndarray:
    """counts: documents with each bucket, of label 0 and 1 (2 x buckets) -> log of smoothed shares' quotient."""
    p = counts + alpha
    return np.log(p[1] / p[1].sum()) - np.log(p[0] / p[0].sum())


def surest(counts: np.ndarray, totals: np.ndarray, features: int | None, least_rows: int, least_errors: float) -> np.ndarray:
    """A mask of the buckets whose shares in the two labels lie farthest apart, in standard errors; of all that qualify without a number."""
    share = counts / np.maximum(totals[:, None], 1)
    pooled = counts.sum(0) / max(totals.sum(), 1)
    error = np.sqrt(pooled * (1 - pooled) * (1 / np.maximum(totals, 1)).sum()) + 1e-9
    z = np.abs(share[1] - share[0]) / error
    z[(counts.sum(0) < max(least_rows, 1)) | (z < least_errors)] = -1
    out = np.zeros(z.size, bool)
    out[np.lexsort((np.arange(z.size), -z))[:features]] = True
    return out & (z >= 0)


@dataclass
class Rows:
    """Rows of a sample: the buckets that occur in each, one row after the other."""

    buckets: np.ndarray
    lengths: np.ndarray

    def times(self, weight: np.ndarray) -> np.ndarray:
        """For each row the sum of its buckets' weights."""
        out = np.zeros(self.lengths.size)
        full = self.lengths > 0
        start = np.cumsum(self.lengths) - self.lengths
        if self.buckets.size:
            out[full] = np.add.reduceat(weight[self.buckets], start[full])
        return out

    def back(self, row: np.ndarray, size: int) -> np.ndarray:
        """For each bucket the sum over the rows in which it occurs."""
        return np.bincount(self.buckets, np.repeat(row, self.lengths), size)


def fit_logistic(x: Rows, scale: np.ndarray, y: np.ndarray, penalty: float = 1.0, steps: int = 300) -> tuple[np.ndarray, float]:
    """Weights and bias of a logistic regression on x times scale with a squared penalty, by accelerated gradient steps."""
    n, m = y.size, scale.size
    w, b = np.zeros(m), float(np.log((y.sum() + 1) / (n - y.sum() + 1)))
    if not n or y.min() == y.max() or not x.buckets.size:
        return w, b
    times, back = lambda v: x.times(scale * v), lambda g: scale * x.back(g, m)
    # A few power steps give the largest curvature.
    v = np.where(x.back(np.ones(n), m) > 0, 1.0, 0.0)
    for _ in range(8):
        v /= np.linalg.norm(v) + 1e-12
        v = back(times(v))
    top = float(np.linalg.norm(v))
    rate, pw, pb = 1 / (0.25 * (top + n) + penalty), w.copy(), b
    for t in range(steps):
        move = t / (t + 3)
        lw, lb = w + move * (w - pw), b + move * (b - pb)
        g = 1 / (1 + np.exp(-np.clip(times(lw) + lb, -40, 40))) - y
        pw, pb = w, b
        w, b = lw - rate * (back(g) + penalty * lw), lb - rate * float(g.sum())
    return w, b


def _packed(mask: np.ndarray) -> bytes:
    """The buckets of a mask: as numbers, or as bits where that is shorter."""
    at = np.flatnonzero(mask).astype(np.int32)
    return b"n" + at.tobytes() if at.nbytes < mask.size // 8 else b"b" + np.packbits(mask).tobytes()


def _unpacked(data: bytes) -> np.ndarray:
    return np.frombuffer(data, np.int32, offset=1) if data[:1] == b"n" else np.flatnonzero(np.unpackbits(np.frombuffer(data, np.uint8, offset=1))).astype(np.int32)


def fit_toxicity(labelled: DataFrame, fit_rows: int = FIT_ROWS, fit_grams: int = FIT_GRAMS, features: int | None = FEATURES, least_rows: int = LEAST_ROWS, least_errors: float = LEAST_ERRORS, bits: int = BITS, sizes: tuple[int, ...] = SIZES) -> ToxicModel:
    """A model from labelled(doc_id, text, toxic), toxic 0 or 1.

    Counts cover all rows; the weights are fitted on the rows with the least
    hashed ids, fit_rows of them at most, and no more than hold fit_grams buckets
    together. features=None, least_rows=1, least_errors=0 make a feature of every
    bucket that occurs in a labelled row. What comes to the driver is one count for each bucket and label,
    and the sample, 32 KB a row at most. Without rows of both labels the score
    is a constant: the smoothed share of label 1, one half without any row.
    """
    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, totals = np.zeros((2, 1 << bits), np.int64), np.zeros(2, np.int64)
        for batch in batches:
            for i, label in enumerate(batch.column("toxic").to_pylist()):
                held[label] += gram_mask(batch.column("text")[i].as_py(), bits, sizes)
                totals[label] += 1
        if totals.sum():
            at = np.flatnonzero(held.any(0))
            yield pa.RecordBatch.from_arrays([pa.array(np.append(at, -1)), *(pa.array(np.append(held[k][at], totals[k])) for k in (0, 1))], names=["bucket", "n0", "n1"])

    rows = pick(labelled, doc_id="doc_id", text="text", toxic="toxic").withColumn("toxic", F.col("toxic").cast("int"))
    table = rows.select("text", "toxic").mapInArrow(count, "bucket bigint, n0 bigint, n1 bigint").groupBy("bucket").agg(F.sum("n0").alias("n0"), F.sum("n1").alias("n1")).toArrow()
    bucket, n0, n1 = (table.column(c).to_numpy() for c in ("bucket", "n0", "n1"))
    counts = np.zeros((2, 1 << bits))
    real = bucket >= 0
    counts[0, bucket[real]], counts[1, bucket[real]] = n0[real], n1[real]
    totals = np.array([n0[~real].sum(), n1[~real].sum()], float)
    chosen = surest(counts, totals, features, least_rows, least_errors)
    ratio = np.where(chosen, log_count_ratios(counts), 0.0)
    if not totals.all():
        return ToxicModel.of(np.zeros(1 << bits), float(np.log((totals[1] + 1) / (totals[0] + 1))))

    def present(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            packed = [_packed(gram_mask(batch.column("text")[i].as_py(), bits, sizes) & chosen) for i in range(batch.num_rows)]
            yield pa.RecordBatch.from_arrays([batch.column("key"), batch.column("toxic"), pa.array(packed, pa.binary())], names=["key", "toxic", "held"])

    # About a fifth more rows than are needed are let through by their hash; the least of them are taken.
    key = F.call_function("shiftrightunsigned", F.xxhash64(F.lit(31), "doc_id"), F.lit(2))
    bound = min(1.0, 1.2 * fit_rows / totals.sum() + 100 / totals.sum())
    drawn = rows.select(key.alias("key"), "toxic", "text").where(F.col("key") <= F.lit(int(bound * (1 << 62))))
    sample = drawn.mapInArrow(present, "key bigint, toxic int, held binary").toArrow().sort_by([("key", "ascending"), ("toxic", "ascending"), ("held", "ascending")]).slice(0, fit_rows)
    held, grams = [], 0
    for data in sample.column("held"):
        held.append(_unpacked(data.as_py()))
        grams += held[-1].size
        if grams > fit_grams:
            break
    y = sample.column("toxic").to_numpy()[: len(held)].astype(float)
    weight, bias = fit_logistic(Rows(np.concatenate(held), np.array([h.size for h in held])), ratio, y)
    return ToxicModel.of(weight * ratio, float(bias))


def join_labels(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """docs(doc_id, text) with toxic; an id that has both labels counts as toxic, null labels and ids are left out."""
    own = pick(labels, doc_id="doc_id", toxic="toxic").where("toxic is not null and doc_id is not null").groupBy("doc_id").agg(F.max(F.least(F.greatest(F.col("toxic").cast("int"), F.lit(0)), F.lit(1))).alias("toxic"))
    own, seen = cut_observed(own, rows=F.count(F.lit(1)))
    return pick(docs, doc_id="doc_id", text="text").join(if_small(seen["rows"])(own), "doc_id")


def score_toxicity(docs: DataFrame, model: ToxicModel, text_col: str = "text") -> DataFrame:
    """docs plus score (0 to 1) and predicted (1 from 0.5 up), replacing columns of these names; a null text is empty."""
    told = docs.sparkSession.sparkContext.broadcast(model)

    def fill(texts: pa.Array) -> list[pa.Array]:
        score = np.array([told.value.score(texts[i].as_py()) for i in range(len(texts))])
        return [pa.array(score, pa.float64()), pa.array((score >= 0.5).astype(np.int32))]

    return with_columns_of(docs, text_col, [("score", DoubleType()), ("predicted", IntegerType())], fill)


def held_out(id_col: str = "doc_id"):
    return F.pmod(F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit("")).cast("binary")), F.lit(5)) == 0


def op4_toxicity(spark, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    labels = read(spark, sf_dir, "labels").select("doc_id", "toxic")
    model = fit_toxicity(join_labels(docs.where(~held_out()), labels.where(~held_out())))
    return score_toxicity(docs, model).select("doc_id", held_out().alias("held_out"), "score", "predicted")
