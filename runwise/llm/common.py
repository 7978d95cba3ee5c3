"""Helpers shared by the training-data operators: scratch tables, Arrow maps, chunking.

Scratch tables live in the folder that ``spark.checkpoint.dir`` names, which every executor
sees, so that losing an executor never loses a stage that was already written.
"""
from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from runwise.session import delete_path, discard, materialize, scratch_root, ship_code  # noqa: F401

#: White space of the contracts, as a character class body and as plain characters.
WS_CLASS = r"\x20\x09-\x0D"
WS_CHARS = " \t\n\x0b\x0c\r"


def word_count(text: Column) -> Column:
    """Number of white-space separated words; null text has none."""
    flat = F.translate(text, "\t\n\x0b\x0c\r", "     ")
    n = F.size(F.filter(F.split(flat, " "), lambda w: w != ""))
    return F.when(text.isNull(), F.lit(0)).otherwise(n).cast("long")


def arrow_map(df: DataFrame, work: Callable[[pa.RecordBatch], Iterator[pa.RecordBatch]], schema) -> DataFrame:
    """``mapInArrow`` whose function gets one record batch and yields record batches."""

    def run(batches):
        for batch in batches:
            if batch.num_rows:
                yield from work(batch)

    ship_code(df.sparkSession)
    return df.mapInArrow(run, schema)


def text_chunks(batch: pa.RecordBatch, column: str, max_bytes: int) -> Iterator[tuple[int, int]]:
    """Row ranges whose texts hold about ``max_bytes`` together; a longer single text stands alone."""
    arr = batch.column(column)
    lengths = np.asarray(pa.compute.fill_null(pa.compute.binary_length(arr), 0)).astype(np.int64)
    start, held = 0, 0
    for i, n in enumerate(lengths):
        if i > start and held + n > max_bytes:
            yield start, i
            start, held = i, 0
        held += n
    if start < len(lengths):
        yield start, len(lengths)


def text_bytes(batch: pa.RecordBatch, column: str, lo: int, hi: int) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of rows ``lo..hi`` end to end, and their hi - lo + 1 offsets; null is empty."""
    arr = pa.compute.fill_null(batch.column(column).slice(lo, hi - lo), "").cast(pa.large_string())
    _, off, data = arr.buffers()
    offsets = np.frombuffer(off, np.int64, hi - lo + 1, arr.offset * 8)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[offsets[0]:offsets[-1]], offsets - offsets[0]
