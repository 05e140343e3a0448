"""Token counts by a public tokenizer, in Arrow batches that return lengths only."""

from __future__ import annotations

import re
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql.types import BooleanType, LongType

from ccengine.llm.common import read, with_columns_of

BATCH_BYTES, PIECE_CHARS = 4 << 20, 1 << 14
#: A single space between two characters of words that are letters or digits in ASCII: no piece of a vocabulary of word-initial pieces spans it.
_SAFE = re.compile(r"(?<=[A-Za-z0-9]) (?=[A-Za-z0-9])")


def pieces(text: str, size: int = PIECE_CHARS) -> list[str]:
    """Cut a text at single spaces between ASCII letters or digits, each cut space left out; pieces have about `size` characters.

    A tokenizer that puts a space before each text, and none of whose pieces
    holds a space after another character, gives the pieces of a text the same
    tokens as the text. Without such a space a text stays whole.
    """
    out, at = [], 0
    while len(text) - at > size:
        gap = _SAFE.search(text, at + size)
        if gap is None:
            break
        out.append(text[at : gap.start()])
        at = gap.end()
    return [*out, text[at:]]


def piece_counter(path: str) -> Callable[[list[str]], list[int]]:
    """Token counts of texts for a .model of sentencepiece."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    splits = not any("▁" in model.id_to_piece(i).lstrip("▁") for i in range(model.get_piece_size()))
    ready = splits and len(model.encode("a")) == len(model.encode("x a")) - len(model.encode("x"))

    def count(texts: list[str]) -> list[int]:
        cut = [pieces(t) if ready else [t] for t in texts]
        ends = np.cumsum([len(c) for c in cut])
        sizes = np.concatenate(([0], np.cumsum([len(x) for x in model.encode([p for c in cut for p in c], num_threads=1)])))
        return np.diff(sizes[np.concatenate(([0], ends))]).tolist()

    return count


def library_counter(path: str) -> Callable[[list[str]], list[int]]:
    """Token counts of texts for a .json of tokenizers; texts stay whole, as its splitting rules may look ahead."""
    from tokenizers import Tokenizer

    model = Tokenizer.from_file(path)
    model.no_truncation()
    model.no_padding()
    return lambda texts: [len(x.ids) for x in model.encode_batch(texts, add_special_tokens=False)]


def counter(path: str) -> Callable[[list[str]], list[int]]:
    return (piece_counter if path.endswith(".model") else library_counter)(path)


def count_tokens(docs: DataFrame, path: str, limit: int = 4096, text_col: str = "text") -> DataFrame:
    """docs plus n_bytes, n_tokens and over_limit (n_tokens > limit), replacing columns of these names.

    path: the tokenizer's file on every executor. Whole texts are counted,
    without begin, end or other added tokens; special strings in a text are
    what the library's default makes of them. A null text counts as empty.
    Rows are handed to the tokenizer in groups of about 4 MB of text. All other
    columns pass through; an empty table gives an empty one.
    """
    held: list = []

    def fill(texts: pa.Array) -> list[pa.Array]:
        if not held:
            held.append(counter(path))
        n_bytes, n_tokens, group, size = [], [], [], 0
        for i in range(len(texts)):
            text = texts[i].as_py() or ""
            n_bytes.append(len(text.encode("utf-8", "surrogatepass")))
            group.append(text)
            size += n_bytes[-1]
            if size >= BATCH_BYTES or i == len(texts) - 1:
                n_tokens += held[0](group)
                group, size = [], 0
        return [pa.array(n_bytes, pa.int64()), pa.array(n_tokens, pa.int64()), pa.array([n > limit for n in n_tokens], pa.bool_())]

    return with_columns_of(docs, text_col, [("n_bytes", LongType()), ("n_tokens", LongType()), ("over_limit", BooleanType())], fill)


def op8_token_counts(spark, sf_dir: str) -> DataFrame:
    from ccengine import _tokenizer_assets

    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    return count_tokens(docs, _tokenizer_assets.path("piece_bpe_32k.model")).drop("text")
