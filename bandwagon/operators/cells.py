"""Packed items: tokens as bytes, a little-endian number of 32 bits for each attribute, where all items have the same attributes and no gaps.

An array costs a step for each of its numbers whenever a row is copied on its way to a kernel; bytes are copied at once.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T


def is_packed(items: DataFrame, column: str = "tokens") -> bool:
    return isinstance(items.schema[column].dataType, T.BinaryType)


def cells_of(column: pa.Array) -> np.ndarray:
    """items x attributes, as they lie in the column."""
    n = len(column)
    _, offsets, data = column.buffers()
    if not n or data is None:
        return np.zeros((0, 0), np.int32)
    first, last = np.frombuffer(offsets, np.int32)[[column.offset, column.offset + n]].tolist()
    return np.frombuffer(data, np.uint8)[first:last].view("<i4").reshape(n, -1)


def packed_cells(cells: np.ndarray) -> pa.Array:
    """The column of items x attributes numbers; an error beyond 32 bits."""
    n, m = cells.shape
    limits = np.iinfo(np.int32)
    if cells.size and (cells.min() < limits.min or cells.max() > limits.max):
        raise ValueError("numbers beyond 32 bits can't be packed")
    data = np.ascontiguousarray(cells, "<i4")
    return pa.BinaryArray.from_buffers(pa.binary(), n, [None, pa.py_buffer((np.arange(n + 1) * (4 * m)).astype(np.int32)), pa.py_buffer(data)])


def lists_of_cells(cells: np.ndarray) -> pa.Array:
    n, m = cells.shape
    return pa.ListArray.from_arrays(pa.array(np.arange(n + 1) * m, pa.int32()), pa.array(cells.astype(np.int64).ravel()))


def unpacked(items: DataFrame, column: str = "tokens") -> DataFrame:
    """The column as arrays; items that aren't packed stay as they are."""
    if not is_packed(items, column):
        return items
    where = items.columns.index(column)

    def unpack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            arrays = list(batch.columns)
            arrays[where] = lists_of_cells(cells_of(batch.column(where)))
            yield pa.RecordBatch.from_arrays(arrays, names=batch.schema.names)

    fields = [T.StructField(f.name, T.ArrayType(T.LongType()) if f.name == column else f.dataType) for f in items.schema.fields]
    return items.mapInArrow(unpack, T.StructType(fields))
