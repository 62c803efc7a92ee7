"""Shared pieces of the training-data operators.

A *word* is a maximal run of characters outside space and 0x09-0x0D; on UTF-8
bytes that is exactly what ``bytes.split()`` yields.
"""

from __future__ import annotations

import contextlib
import ctypes
from collections.abc import Iterable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nullfuse.shipping import ship
from nullfuse.storage import materialize, shared_dir  # noqa: F401

#: Java and DuckDB pattern of a word separator.
SPACE = r"[ \t-\r]+"
#: Bytes of text that a Python step holds decoded at once.
SLICE_BYTES = 2 << 20

def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def slices(batches: Iterable[pa.RecordBatch], column: str = "text", limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut batches into runs of rows of about limit bytes of text, so that the
    memory of a step follows one slice; a longer text is a slice of its own."""
    for batch in batches:
        sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_pylist()
        start = held = 0
        for i, n in enumerate(sizes):
            if held and held + n > limit:
                yield batch.slice(start, i - start)
                start, held = i, 0
            held += n
        if start < batch.num_rows:
            yield batch.slice(start)
    release()


def release() -> None:
    """Give memory that a finished step has freed back to the system: Python workers live on."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(AttributeError, OSError):  # no such function beside glibc
        ctypes.CDLL(None).malloc_trim(0)


def texts_of(batch: pa.RecordBatch, column: str = "text") -> list[str]:
    return ["" if t is None else t for t in batch.column(column).to_pylist()]


def bytes_of(batch: pa.RecordBatch, column: str = "text") -> list[bytes]:
    return [b"" if t is None else t for t in batch.column(column).cast(pa.binary()).to_pylist()]


def ids_and_text(docs: DataFrame) -> DataFrame:
    """Only the two columns that the Python steps read, whatever else docs has."""
    ship(docs.sparkSession)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
