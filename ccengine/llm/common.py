"""Shared pieces: white space as the contracts define it, columns by place, row fingerprints."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DataType, StructField, StructType

#: The six characters that separate words, and the letters that are lower-cased.
SPACE_CHARS = " \t\n\x0b\x0c\r"
NOT_SPACE = "[^\\x20\\x09-\\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def ascii_lower(text: Column) -> Column:
    """Lower-case A-Z only."""
    return F.translate(text, UPPER, LOWER)


def fingerprint(*columns: Column) -> list[Column]:
    """Two independent 64-bit hashes of the columns' values; nulls count as values."""
    marked = [c for column in columns for c in (column.isNull(), column)]
    return [F.xxhash64(F.lit(salt), *marked) for salt in (11, 23)]


def place(df: DataFrame, name: str) -> int:
    """Where a column stands: the one of just that name, else the first that differs in case only."""
    names = df.columns
    at = names.index(name) if name in names else next((i for i, n in enumerate(names) if n.lower() == name.lower()), -1)
    if at < 0:
        raise ValueError(f"no column {name!r}")
    return at


def by_place(df: DataFrame) -> DataFrame:
    """df with its columns named c0, c1, ...: whatever they are called, nothing can clash with them."""
    return df.toDF(*(f"c{i}" for i in range(len(df.columns))))


def pick(df: DataFrame, **columns: str) -> DataFrame:
    """The columns told, each under its keyword, also if others are called alike but for case."""
    return by_place(df).select(*(F.col(f"c{place(df, name)}").alias(alias) for alias, name in columns.items()))


def others(df: DataFrame, *names: str) -> list[int]:
    """The places of all columns but those of these names, whatever the case."""
    gone = {name.lower() for name in names}
    return [i for i, name in enumerate(df.columns) if name.lower() not in gone]


def with_columns_of(df: DataFrame, used: str, made: list[tuple[str, DataType]], fill: Callable[[pa.Array], list[pa.Array]], keep_used: bool = True) -> DataFrame:
    """df plus columns that Python makes of one of its columns, batch by batch; they replace columns of their names, whatever the case."""
    at, names = place(df, used), df.columns
    rest = [i for i in others(df, *(name for name, _ in made)) if keep_used or i != at]
    plain = by_place(df)
    asked = rest if at in rest else [*rest, at]
    spot, n = asked.index(at), len(rest)
    schema = StructType([StructField(f"c{i}", plain.schema[i].dataType) for i in rest] + [StructField(f"m{i}", kind) for i, (_, kind) in enumerate(made)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([*batch.columns[:n], *fill(batch.column(spot))], names=schema.names)

    return plain.select(*(f"c{i}" for i in asked)).mapInArrow(run, schema).toDF(*(names[i] for i in rest), *(name for name, _ in made))


#: Rows that a broadcast may hold, counted before: some 50 bytes each, 50 MB in memory at most.
BROADCAST_ROWS = 1_000_000
#: Into how many a hot key is split where a table is too large to be broadcast; how often a key may be met before it counts as hot, as a share of all.
SALTS, HOT_SHARE = 32, 1e-3


def if_small(rows: int):
    """A broadcast for a counted table within the bound, else the table as it is, for a shuffled join."""
    return F.broadcast if rows <= BROADCAST_ROWS else lambda df: df


def met(big: DataFrame, small: DataFrame, keys: list[str], rows: int, by: list[str], how: str = "inner") -> DataFrame:
    """big joined with a table of `rows` rows, each key once: by broadcast within the bound, beyond it by shuffles with each key split by the columns `by`."""
    if rows <= BROADCAST_ROWS:
        return big.join(F.broadcast(small), keys, how)
    split = big.withColumn("salt_", F.pmod(F.xxhash64(*by), F.lit(SALTS)).cast("int"))
    many = small.withColumn("salt_", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return split.join(many, [*keys, "salt_"], how).drop("salt_")


def met_by_weight(big: DataFrame, small: DataFrame, keys: list[str], weight: str, total: int) -> DataFrame:
    """big joined with small, each key once, whose column weight tells how many of big's `total` rows have the key.

    Keys with more than HOT_SHARE of the rows, 1 / HOT_SHARE of them at most,
    are broadcast; so no task gets all rows of a hot key.
    """
    hot = F.col(weight) > F.lit(total * HOT_SHARE)
    few = F.broadcast(small.where(hot))
    return big.join(few, keys).unionByName(big.join(few.select(*keys), keys, "left_anti").join(small.where(~hot), keys))


def read(spark, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")
