"""Reading a sorted Arrow stream group by group inside a task."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def in_blocks(rows: DataFrame, sizes: DataFrame, key: str, deal: str, block: int) -> DataFrame:
    """Rows of each key in parts of bounded size in which all pairs meet once.

    ``sizes`` has (key, count) of the keys with over two blocks.  Their rows are
    dealt into blocks by the hash of ``deal`` and each goes to every pair of
    blocks that holds its own.  Adds ``block`` and ``part``; in odd parts only
    pairs of different blocks are to be made.
    """
    from distagg.sources.scratch import broadcast_if_small

    big = sizes.select(F.col(key).alias("_k"), F.ceil(F.col("count") / block).cast("int").alias("_blocks"))
    rows = rows.join(broadcast_if_small(big), F.col(key) == F.col("_k"), "left")
    rows = rows.withColumn("block", F.coalesce(F.pmod(F.xxhash64(deal), F.col("_blocks")), F.lit(0)).cast("int"))
    other = F.when(F.col("_blocks").isNull(), F.array(F.lit(0))).otherwise(F.sequence(F.lit(0), F.col("_blocks") - 1))
    rows = rows.withColumn("_other", F.explode(other))
    pair = F.least("block", "_other").cast("long") * F.coalesce("_blocks", F.lit(1)) + F.greatest("block", "_other")
    return rows.withColumn("part", pair * 2 + (F.col("block") != F.col("_other")).cast("int")).drop("_k", "_blocks", "_other")


def groups(batches: Iterator[pa.RecordBatch], keys: list[str]) -> Iterator[tuple[pa.Table, np.ndarray]]:
    """Tables of whole groups, with the bounds of the groups in each.

    Rows of a group are adjacent; one still open at the end of a batch is held
    back, so what is held is one group and one batch.
    """
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        held.append(batch)
        edges = _edges(batch, keys)
        same = len(held) > 1 and all(held[-2].column(k)[-1].as_py() == batch.column(k)[0].as_py() for k in keys)
        if len(edges) == 1 and (same or len(held) == 1):
            continue
        table = pa.Table.from_batches(held)
        cut = table.num_rows - (batch.num_rows - edges[-1])
        held = [batch.slice(edges[-1])]
        if cut:
            yield _whole(table.slice(0, cut), keys)
    if held:
        yield _whole(pa.Table.from_batches(held), keys)


def _edges(columns, keys: list[str]) -> np.ndarray:
    new = np.zeros(columns.num_rows, bool)
    new[:1] = True
    for k in keys:
        v = columns.column(k).to_numpy() if isinstance(columns, pa.Table) else columns.column(k).to_numpy(zero_copy_only=False)
        new[1:] |= v[1:] != v[:-1]
    return np.flatnonzero(new)


def _whole(table: pa.Table, keys: list[str]) -> tuple[pa.Table, np.ndarray]:
    table = table.combine_chunks()
    return table, np.append(_edges(table, keys), table.num_rows)


def matrix(column, dtype, width: int | None = None) -> np.ndarray:
    """Rows of equally long binary values as a two-dimensional array."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
        column = column.chunk(0) if isinstance(column, pa.ChunkedArray) else column
    n = len(column)
    size = column.type.bit_width // 8 if pa.types.is_fixed_size_binary(column.type) else 0
    if size:
        raw = np.frombuffer(column.buffers()[1], np.uint8)[column.offset * size : (column.offset + n) * size]
    else:
        kind = np.int64 if pa.types.is_large_binary(column.type) else np.int32
        ends = np.frombuffer(column.buffers()[1], kind)[column.offset : column.offset + n + 1]
        raw = np.frombuffer(column.buffers()[2], np.uint8)[ends[0] : ends[-1]]
    return raw.view(dtype).reshape(n, -1 if width is None else width)


def binary_rows(values: np.ndarray) -> pa.Array:
    """Rows of a two-dimensional array as binary values."""
    values = np.ascontiguousarray(values)
    width = values.shape[1] * values.itemsize
    ends = pa.array(np.arange(len(values) + 1, dtype=np.int32) * np.int32(width))
    return pa.Array.from_buffers(pa.binary(), len(values), [None, ends.buffers()[1], pa.py_buffer(values.tobytes())])
