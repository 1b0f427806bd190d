"""Shared ground of the operators: Arrow settings, resident objects, word splitting, and the written tables of ``storage``."""

from __future__ import annotations

import gc
import json

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import scratch, shared_dir, written

__all__ = ["scratch", "shared_dir", "written"]

#: The white space of the word contracts: blank and the control characters 9 to 13.
WORD = r"[^\x20\x09-\x0D]+"
BATCH_BYTES = 8 << 20


def bounded_batches(spark: SparkSession) -> None:
    """Arrow batches are limited by bytes as well as by rows, so that long texts do not add up in a worker."""
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))


def inline_rows(spark: SparkSession, rows: list, schema: str) -> DataFrame:
    """A table from rows of plain values, made by the JVM from one JSON literal. For tables of a fixed bound."""
    names = [x.strip().split(" ")[0] for x in schema.split(",")]
    text = json.dumps([dict(zip(names, r, strict=True)) for r in rows])
    return spark.range(1).select(F.inline(F.from_json(F.lit(text), f"array<struct<{', '.join(x.strip().replace(' ', ':', 1) for x in schema.split(','))}>>")))


def text_bytes(text: str | Column) -> Column:
    """Number of UTF-8 bytes; 0 for null."""
    return F.coalesce(F.octet_length(text), F.lit(0)).cast("long")


def crc_text(text: str | Column) -> Column:
    """Unsigned CRC-32 of the UTF-8 bytes; null counts as empty."""
    return F.crc32(F.coalesce(F.col(text) if isinstance(text, str) else text, F.lit("")).cast("binary"))


def word_count(text: str) -> Column:
    """Number of words of the contracts; 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


_resident: dict = {}


def resident(key: tuple, make):
    """The one large object that a worker process keeps from task to task; asking for another lets the former go.

    Workers are reused, so what each operator remembers would add up over the stages of a job. ``make`` None keeps nothing.
    """
    if key not in _resident:
        if _resident:
            _resident.clear()
            gc.collect()
        pa.default_memory_pool().release_unused()
        if make is not None:
            _resident[key] = make()
    return _resident.get(key)


def lean() -> None:
    """Called by tasks that remember nothing."""
    resident((), None)


def slices(column: pa.Array, most: int = 4 << 20):
    """(start, length) of runs of rows with about so many bytes of text; one row at least."""
    size = pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    ends, at = np.cumsum(size), 0
    while at < len(size):
        before = ends[at - 1] if at else 0
        stop = max(at + 1, int(np.searchsorted(ends, before + most, side="right")))
        yield at, stop - at
        at = stop


def words_of(column: pa.Array, lower: bool = True) -> tuple[list[str], np.ndarray, np.ndarray]:
    """Distinct words, each word's place among them, and where each row's words begin (one more than rows)."""
    column = pc.fill_null(column, "")
    column = pc.replace_substring_regex(pc.ascii_lower(column) if lower else column, "[\t-\r ]+", " ")
    lists = pc.split_pattern(pc.utf8_trim(column, " "), " ")
    flat = lists.flatten()
    codes = flat.dictionary_encode()
    index, distinct = codes.indices.to_numpy(zero_copy_only=False), codes.dictionary.to_pylist()
    starts = lists.offsets.to_numpy()
    starts = (starts - starts[0]).astype(np.int64)
    if "" in distinct:  # a row without words
        keep = index != distinct.index("")
        starts = np.concatenate(([0], np.cumsum(keep)))[starts]
        index = index[keep]
    return distinct, index, starts
