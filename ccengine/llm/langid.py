"""Language identification by prediction by partial matching over bytes.

Each language has a byte context tree of depth `order`, kept as counts of
(context, next byte) at each depth. After fitting, the statistics are frozen: a
byte costs -log2 of its count share in the longest context that has seen it,
plus the cost of the escapes from longer contexts (escape weight: the number of
distinct bytes seen there). Below depth 0 all 256 bytes are equally likely. A
text's code length in a language is the exact sum over all its bytes; the
shortest wins.

Code lengths of all languages for each known (context, byte) are put into one
sorted table when the model is frozen, so that scoring a byte is one look-up,
and escapes are only followed for the bytes that the deepest table lacks.
"""

from __future__ import annotations

import unicodedata
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StringType

from ccengine.llm.common import met, pick, read, with_columns_of
from ccengine.plans.checkpoints import cut_observed

#: Bounds of the sample that a model is fitted on: rows for each language, and bytes of a row.
FIT_ROWS, FIT_BYTES = 400, 32_768
UNKNOWN = "und"


def _grams(data: np.ndarray, depth: int) -> np.ndarray:
    """depth bytes of context and one byte, as one number each; a text starts after line ends."""
    padded = np.concatenate((np.full(depth, 10, np.uint8), data)).astype(np.uint64)
    key = np.zeros(data.size, np.uint64)
    for k in range(depth + 1):
        key = (key << np.uint64(8)) | padded[k : k + data.size]
    return key


@dataclass
class Model:
    """languages in order; for each depth the sorted known grams with costs, and the sorted contexts with escape costs."""

    languages: list[str]
    order: int
    grams: list[np.ndarray]
    costs: list[np.ndarray]
    contexts: list[np.ndarray]
    escapes: list[np.ndarray]

    @classmethod
    def fit(cls, counts: dict[str, dict[int, tuple[np.ndarray, np.ndarray]]], order: int) -> Model:
        """counts: for each language and depth, the sorted grams and how often each was seen."""
        languages = sorted(counts)
        grams, costs, contexts, escapes = [], [], [], []
        for depth in range(order + 1):
            known = np.unique(np.concatenate([counts[x][depth][0] for x in languages] or [np.empty(0, np.uint64)]))
            heads = np.unique(known >> np.uint64(8))
            esc = np.zeros((heads.size, len(languages)))
            own = np.full((known.size, len(languages)), np.nan)
            for at, name in enumerate(languages):
                gram, seen = counts[name][depth]
                head = gram >> np.uint64(8)
                first = np.flatnonzero(np.concatenate(([True], head[1:] != head[:-1]))) if gram.size else np.empty(0, np.int64)
                total = np.add.reduceat(seen, first) if gram.size else np.empty(0)
                kinds = np.diff(np.concatenate((first, [gram.size])))
                esc[np.searchsorted(heads, head[first]), at] = -np.log2(kinds / (total + kinds))
                own[np.searchsorted(known, gram), at] = -np.log2(seen / np.repeat(total + kinds, kinds))
            # Where a language hasn't seen the byte in this context, it escapes to the shorter one.
            lower = np.full((known.size, len(languages)), 8.0)
            if depth:
                lower = cls._cost(known & np.uint64((1 << (8 * depth)) - 1), depth - 1, grams, costs, contexts, escapes, len(languages))
            over = esc[np.searchsorted(heads, known >> np.uint64(8))] + lower
            costs.append(np.where(np.isnan(own), over, own))
            grams.append(known)
            contexts.append(heads)
            escapes.append(esc)
        return cls(languages, order, grams, costs, contexts, escapes)

    @staticmethod
    def _cost(keys, depth, grams, costs, contexts, escapes, width) -> np.ndarray:
        """Code lengths (keys x languages) of bytes in contexts of this depth."""
        if depth < 0:
            return np.full((keys.size, width), 8.0)
        known = grams[depth]
        spot = np.minimum(np.searchsorted(known, keys), max(known.size - 1, 0))
        hit = known[spot] == keys if known.size else np.zeros(keys.size, bool)
        out = costs[depth][spot] if known.size else np.zeros((keys.size, width))
        if not hit.all():
            rest = keys[~hit]
            head, heads = rest >> np.uint64(8), contexts[depth]
            at = np.minimum(np.searchsorted(heads, head), max(heads.size - 1, 0))
            seen = heads[at] == head if heads.size else np.zeros(rest.size, bool)
            esc = np.where(seen[:, None], escapes[depth][at], 0.0) if heads.size else 0.0
            out[~hit] = esc + Model._cost(rest & np.uint64((1 << (8 * depth)) - 1), depth - 1, grams, costs, contexts, escapes, width)
        return out

    def bits(self, text: bytes, piece: int = 1 << 18) -> np.ndarray:
        """Exact code length of the whole text in each language."""
        data = np.frombuffer(text, np.uint8)
        total = np.zeros(len(self.languages))
        keys = _grams(data, self.order)
        for at in range(0, data.size, piece):
            total += self._cost(keys[at : at + piece], self.order, self.grams, self.costs, self.contexts, self.escapes, len(self.languages)).sum(0)
        return total

    def label(self, text: str | None) -> tuple[str, float, float]:
        """(language, share of its likelihood among all, bits a byte)."""
        if not text or not self.languages or not has_letter(text):
            return UNKNOWN, 0.0, 0.0
        data = text.encode("utf-8", "surrogatepass")
        bits = self.bits(data)
        best = int(bits.argmin())
        return self.languages[best], float(1 / np.exp2(np.clip(bits[best] - bits, -1000, 0)).sum()), float(bits[best] / len(data))


def has_letter(text: str) -> bool:
    return any(c.isalpha() for c in text) if text.isascii() else any(unicodedata.category(c)[0] == "L" for c in text)


def fit_languages(labelled: DataFrame, order: int = 3, fit_rows: int = FIT_ROWS, fit_bytes: int = FIT_BYTES, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> Model:
    """A model from a bounded sample: of each language the fit_rows rows with the least hashed ids, those of at most fit_bytes bytes first.

    Longer texts fill up what is left, each by its first fit_bytes bytes, so that
    a language of long texts is learned as well.
    Rows without text or language are left out. Counting runs on the executors;
    the driver gets the counts of a sample that is bounded by the parameters and
    the number of languages.
    """
    rows = pick(labelled, doc_id=id_col, text=text_col, lang=lang_col)
    rows = rows.where(F.col("text").isNotNull() & F.col("lang").isNotNull())
    key = F.call_function("shiftrightunsigned", F.xxhash64(F.lit(9), "doc_id", F.octet_length("text")), F.lit(2))
    keyed = rows.select("lang", (F.octet_length("text") > fit_bytes).alias("long"), key.alias("key"), "doc_id", F.substring("text", 1, fit_bytes).alias("text"))
    # Each language's rows are thinned by their hash where they are, to about a fifth more than are needed; only what is left is ranked.
    sizes, seen = cut_observed(keyed.groupBy("lang").agg(F.count(F.when(~F.col("long"), 1)).alias("short_rows"), F.count(F.when(F.col("long"), 1)).alias("long_rows")), rows=F.count(F.lit(1)))
    wanted = F.when(F.col("long"), F.greatest(F.lit(fit_rows) - F.col("short_rows"), F.lit(0))).otherwise(F.lit(fit_rows))
    share = (wanted * 1.2 + F.when(wanted > 0, 60).otherwise(0)) / F.when(F.col("long"), F.col("long_rows")).otherwise(F.col("short_rows"))
    drawn = met(keyed, sizes, ["lang"], seen["rows"], ["doc_id"]).where(F.col("key") / F.lit(float(1 << 62)) < share)
    first = Window.partitionBy("lang").orderBy("long", "key", "doc_id", F.xxhash64("text"))
    sample = drawn.withColumn("k", F.row_number().over(first)).where(F.col("k") <= fit_rows).select("lang", "text")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            by: dict[str, list[bytes]] = {}
            for lang, text in zip(batch.column("lang").to_pylist(), batch.column("text").to_pylist()):
                data = text.encode("utf-8", "surrogatepass")
                by.setdefault(lang, []).append(data if len(data) <= fit_bytes else data[:fit_bytes].decode("utf-8", "ignore").encode())
            for lang, texts in by.items():
                for depth in range(order + 1):
                    gram, n = np.unique(np.concatenate([_grams(np.frombuffer(t, np.uint8), depth) for t in texts]), return_counts=True)
                    yield pa.RecordBatch.from_arrays([pa.array([lang] * gram.size, pa.string()), pa.array(np.full(gram.size, depth, np.int32)), pa.array(gram.view(np.int64)), pa.array(n)], names=["lang", "depth", "gram", "n"])

    counted = sample.mapInArrow(count, "lang string, depth int, gram bigint, n bigint").groupBy("lang", "depth", "gram").agg(F.sum("n").alias("n"))
    table = counted.toArrow()
    lang = np.array(table.column("lang").to_pylist(), object)
    depth, gram, n = (table.column(c).to_numpy() for c in ("depth", "gram", "n"))
    counts = {}
    for name in sorted(set(lang.tolist())):
        counts[name] = {}
        for d in range(order + 1):
            own = (lang == name) & (depth == d)
            by = np.argsort(gram[own].view(np.uint64))
            counts[name][d] = gram[own].view(np.uint64)[by], n[own][by].astype(float)
    return Model.fit(counts, order)


def label_with(docs: DataFrame, model: Model, text_col: str = "text") -> DataFrame:
    """docs plus lang_pred, score and bits_per_byte, replacing columns of these names."""
    told = docs.sparkSession.sparkContext.broadcast(model)

    def fill(texts: pa.Array) -> list[pa.Array]:
        got = list(zip(*(told.value.label(texts[i].as_py()) for i in range(len(texts))))) or [(), (), ()]
        return [pa.array(got[0], pa.string()), pa.array(got[1], pa.float64()), pa.array(got[2], pa.float64())]

    return with_columns_of(docs, text_col, [("lang_pred", StringType()), ("score", DoubleType()), ("bits_per_byte", DoubleType())], fill)


def held_out(id_col: str = "doc_id"):
    return F.pmod(F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit("")).cast("binary")), F.lit(4)) == 2


def label_languages(docs: DataFrame, order: int = 3, **fit) -> DataFrame:
    """docs plus lang_pred, score (0 to 1) and bits_per_byte, by a model of their own labelled rows that aren't held out.

    Null texts and texts without a letter are `und` with score 0, and so is
    everything if no row is labelled. Rows without an id count as id ''. Ties
    go to the first language by code points. All columns pass through; an empty
    table gives an empty one.
    """
    return label_with(docs, fit_languages(pick(docs, doc_id="doc_id", text="text", lang="lang").where(~held_out()), order, **fit))


def op9_language_id(spark, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    model = fit_languages(docs.where(~held_out()))
    return label_with(docs.select("doc_id", "text"), model).select("doc_id", held_out().alias("held_out"), "lang_pred", "score", "bits_per_byte")
