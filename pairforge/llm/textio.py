"""Shared pieces of the training-data operators: reading, held-out folds, Arrow helpers."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pairforge.session import ship_package

ASCII_UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
ASCII_LOWER = ASCII_UPPER.lower()


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    ship_package(spark)
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship_package(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fold(col: str = "doc_id", parts: int = 5) -> Column:
    """crc32 of the id's decimal text, modulo parts."""
    return (F.crc32(F.col(col).cast("string")) % parts).cast("int")


def ascii_lower(text: Column) -> Column:
    """Lower-case A-Z only.

    The built-in lower() differs on what stays non-ASCII, and on two letters that it turns into
    ASCII ones; texts with those take the exact path. So ASCII words come out right on the fast path.
    """
    odd = text.contains("K") | text.contains("İ")
    return F.when(odd, F.translate(text, ASCII_UPPER, ASCII_LOWER)).otherwise(F.lower(text))


def utf8(batch: pa.RecordBatch, name: str = "text") -> list[bytes]:
    """Texts of a batch as UTF-8, null as empty."""
    col = batch.column(batch.schema.get_field_index(name))
    if pa.types.is_string(col.type) or pa.types.is_large_string(col.type):
        col = col.cast(pa.large_binary() if pa.types.is_large_string(col.type) else pa.binary())
    return [b if b is not None else b"" for b in col.to_pylist()]


def sliced(batches: Iterator[pa.RecordBatch], rows: int = 512) -> Iterator[pa.RecordBatch]:
    """The same rows in smaller batches, so that what a worker holds at a time stays small."""
    for b in batches:
        for lo in range(0, b.num_rows, rows):
            yield b.slice(lo, rows)


def fresh(df: DataFrame, name: str) -> str:
    """A column name that df does not have."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name
