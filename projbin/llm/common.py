"""Shared pieces of the text operators: byte-level words and Arrow column mapping."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import partial

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

#: Rows that a Python worker holds as Python objects at once.
SLICE_ROWS = 256

_WORD_BYTES = bytes(
    b + 32 if 65 <= b <= 90 else b if b >= 0x80 or 48 <= b <= 57 or 97 <= b <= 122 else 32 for b in range(256)
)


def alnum_words(text: str | None) -> list[bytes]:
    """Words ``[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+`` after lower-casing A-Z; null gives none.

    All bytes of a non-ASCII character are word bytes in UTF-8, so bytes can be classed one by one.
    """
    return (text or "").encode("utf-8", "surrogatepass").translate(_WORD_BYTES).split()


def space_words(text: str | None) -> list[bytes]:
    """Words ``[^\\x20\\x09-\\x0D]+``; null gives none."""
    return (text or "").encode("utf-8", "surrogatepass").split()


def sql_space_words(text: Column) -> Column:
    """The same words as an array column, without Python."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), "[ \\t-\\r]+"), "")


def map_columns(df: DataFrame, inputs: list[str], schema: StructType, setup: Callable[[], Callable]) -> DataFrame:
    """Map the ``inputs`` columns in Arrow batches; ``setup()`` runs once a task and gives a function of one row.

    That function gets the values of ``inputs`` and returns a tuple in the order of ``schema``.
    Other columns of ``df`` are not read, so extra columns of any name do no harm.
    """
    arrow = to_arrow_schema(schema)
    return df.select(*inputs).mapInArrow(partial(_mapped, setup=setup, arrow=arrow), schema)


def _mapped(batches: Iterator[pa.RecordBatch], setup: Callable, arrow: pa.Schema) -> Iterator[pa.RecordBatch]:
    row = setup()
    for batch in batches:
        for at in range(0, batch.num_rows, SLICE_ROWS):
            columns = [c.to_pylist() for c in batch.slice(at, SLICE_ROWS).columns]
            out = list(zip(*(row(*values) for values in zip(*columns))))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(v, type=f.type) for v, f in zip(out, arrow)], schema=arrow)


#: Groups of more than this part of all rows meet a table by a broadcast of at most so many of its rows.
HEAVY = 2048


def joined_spread(rows: DataFrame, found: DataFrame, keys: list[str], n: int) -> DataFrame:
    """``rows`` with the columns of ``found``, which has one row a key, by an equal join that no hot key takes to one task.

    Keys of more than the HEAVYth part of the ``n`` rows are at most HEAVY: those rows of ``found`` are broadcast. Rows without a
    match are lost; null keys match nothing.
    """
    heavy = rows.groupBy(*keys).agg(F.count("*").alias("__n")).where(F.col("__n") * HEAVY > n).select(*keys)
    heavy = F.broadcast(heavy.where(" AND ".join(f"`{k}` IS NOT NULL" for k in keys)))
    hot = F.broadcast(found.join(heavy, keys, "left_semi"))
    return rows.join(hot, keys).unionByName(rows.join(heavy, keys, "left_anti").join(found.join(heavy, keys, "left_anti"), keys))


def free_prefix(df: DataFrame) -> str:
    """A prefix that no column of ``df`` begins with, for columns that come and go."""
    prefix = "__own_"
    while any(c.lower().startswith(prefix) for c in df.columns):
        prefix += "_"
    return prefix


def table(spark, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
