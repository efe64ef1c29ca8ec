"""Running numpy kernels over Arrow batches, in slices of bounded bytes."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from ..sources.folders import written
from ..sources.packages import ship

#: Text bytes that a kernel sees at once; a longer text comes alone.
SLICE = 1 << 18


def utf8(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All bytes of a string array, and the n + 1 offsets in them; null counts as empty."""
    if pa.types.is_null(texts.type):
        texts = texts.cast(pa.large_string())
    if texts.null_count:
        texts = texts.fill_null("")
    if not pa.types.is_large_string(texts.type):
        texts = texts.cast(pa.large_string())
    _, offsets, data = texts.buffers()
    if not len(texts):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    at = np.frombuffer(offsets, np.int64)[texts.offset : texts.offset + len(texts) + 1]
    whole = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return whole[at[0] : at[-1]], at - at[0]


def slices(batch: pa.RecordBatch, column: str = "text", size: int = SLICE) -> Iterator[pa.RecordBatch]:
    _, at = utf8(batch.column(column))
    begin = 0
    while begin < batch.num_rows:
        end = max(begin + 1, int(np.searchsorted(at, at[begin] + size, "right")) - 1)
        yield batch.slice(begin, end - begin)
        begin = end


def map_slices(frame: DataFrame, make: Callable[[], Callable[[pa.RecordBatch], list]], schema: T.StructType, size: int = SLICE) -> DataFrame:
    """``frame`` through a kernel that turns a slice into the columns of ``schema``.

    ``make`` runs once in each worker and returns the kernel, so that models are set up there.
    """
    ship(frame.sparkSession)
    names = schema.fieldNames()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kernel = None
        for batch in batches:
            kernel = kernel or make()
            for part in slices(batch, size=size):
                yield pa.RecordBatch.from_arrays([x if isinstance(x, pa.Array) else pa.array(x) for x in kernel(part)], names)

    return frame.mapInArrow(run, schema)


def schema_of(frame: DataFrame, columns: list[str], rest: str) -> T.StructType:
    """Types of some columns of a frame, followed by columns given as DDL."""
    return T.StructType([frame.schema[c] for c in columns] + T._parse_datatype_string(rest).fields)


def checkpointed(frame: DataFrame) -> DataFrame:
    """The frame with its lineage cut: a table in the shared folder."""
    return written(frame)
