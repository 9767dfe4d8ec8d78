"""Helpers shared by the training-data operators."""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..lineage import cut

DOCUMENT_COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_or_empty(column: str = "text") -> Column:
    return F.coalesce(F.col(column).cast("string"), F.lit(""))


def cut_lineage(frame: DataFrame) -> DataFrame:
    """Write the rows to the shared checkpoint folder and go on from there."""
    return cut(frame)


def texts_of(column: pa.Array, rows: int = 1024) -> Iterator[str]:
    """The texts of an Arrow column, nulls as empty ones; few are Python objects at a time."""
    for at in range(0, len(column), rows):
        for text in column.slice(at, rows).to_pylist():
            yield text or ""


def release_memory() -> None:
    """Hands freed memory back to the machine: a Python worker outlives its task, and what it keeps counts against its executor."""
    pa.default_memory_pool().release_unused()
    if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):
        trim(0)


def tidy(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """The same function over batches; when a task ends, its memory goes back."""

    def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            release_memory()

    return whole


def crc_bucket(column: str, modulus: int) -> Column:
    """crc32 of an id written as text, modulo."""
    return F.crc32(F.col(column).cast("string").cast("binary")) % F.lit(modulus)


def bound(value: Column, use: Callable[[Column], Column]) -> Column:
    """use(value) with the value computed once; an expression named in a lambda is computed for every element."""
    return F.get(F.transform(F.array(value), use), F.lit(0))
