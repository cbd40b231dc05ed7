"""Rows of ids as blobs: what one task takes of many edges without a row each."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from spanforest.operators.unionfind import made_of

#: Rows of a blob, and rows from which a task makes blobs at once.  Spark hands on 10,000 blobs at a time.
BLOB, BLOCK = 512, 1 << 17
PACKED = "kind int, narrow boolean, a binary, b binary, c binary"
_SCHEMA = pa.schema([("kind", pa.int32()), ("narrow", pa.bool_()), ("a", pa.binary()), ("b", pa.binary()), ("c", pa.binary())])


def _blobs(x: np.ndarray) -> pa.Array:
    at = np.r_[np.arange(0, len(x), BLOB), len(x)] * x.itemsize
    return pa.Array.from_buffers(pa.binary(), len(at) - 1, [None, pa.py_buffer(at.astype(np.int32)), pa.py_buffer(np.ascontiguousarray(x))])


def pack(rows: DataFrame, kind: int = 0) -> DataFrame:
    """``rows`` of one to three long columns without NULL as blobs of ``kind``, made where the rows are.  Ids below 2^32
    take 4 bytes; in kind 0 a third column that is made of the first two (``pair_id``) is left out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0

        def blobs() -> pa.RecordBatch:
            x = [np.concatenate(c) for c in zip(*held)]
            narrow = all(c.min() >= 0 and c.max() < 1 << 32 for c in x[:2])
            ends = [_blobs(c.astype(np.uint32) if narrow else c) for c in x[:2]]
            size = len(ends[0])
            ends += [pa.nulls(size, pa.binary())] * (2 - len(ends))
            c = pa.nulls(size, pa.binary()) if len(x) < 3 or kind == 0 and made_of(*x) else _blobs(x[2])
            return pa.RecordBatch.from_arrays([pa.array(np.full(size, kind, np.int32)), pa.array(np.full(size, narrow)), *ends, c], schema=_SCHEMA)

        for batch in batches:
            if batch.num_rows:
                held.append([x.to_numpy(zero_copy_only=False).astype(np.int64, copy=False) for x in batch.columns])
                n += batch.num_rows
            if n >= BLOCK:
                yield blobs()
                held, n = [], 0
        if n:
            yield blobs()

    return rows.mapInArrow(run, PACKED)


def in_one_task(*packed: DataFrame) -> DataFrame:
    """All blobs in one partition; they are made in the partitions that their rows are in, or read."""
    parts = [p.coalesce(1) if hasattr(p, "_staged_at") else p.repartition(1) for p in packed]
    whole = parts[0]
    for p in parts[1:]:
        whole = whole.unionByName(p)
    return whole.coalesce(1)


def unpacked(batches: Iterator[pa.RecordBatch]) -> dict[int, list[list[np.ndarray | None]]]:
    """By kind the columns of each batch, the third one None if it was left out, an absent second one empty."""
    out: dict[int, list[list[np.ndarray | None]]] = {}

    def column(c: pa.Array, kind: type) -> np.ndarray:
        if c.null_count:
            return np.array([], kind)
        at = np.frombuffer(c.buffers()[1], np.int32, len(c) + 1, 4 * c.offset)
        return np.frombuffer(c.buffers()[2], np.uint8)[at[0] : at[-1]].view(kind) if len(c) else np.array([], kind)

    for b in batches:
        if not b.num_rows:
            continue
        sort = b.column(0).to_numpy() * 4 + b.column(1).to_numpy(zero_copy_only=False) * 2 + b.column(4).is_null().to_numpy(zero_copy_only=False)
        kinds = np.unique(sort).tolist()
        for k in kinds:
            part = b if len(kinds) == 1 else b.filter(pa.array(sort == k))
            ends = [column(part.column(c), np.uint32 if k & 2 else np.int64) for c in (2, 3)]
            out.setdefault(k >> 2, []).append([*ends, None if k & 1 else column(part.column(4), np.int64)])
    return out
