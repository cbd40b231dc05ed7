"""Forests of edge blocks and labels of small remainders inside tasks, on arrays."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

#: Edges that a task takes before it reduces them to a forest.
BLOCK_EDGES = 1 << 19


class Places:
    """Sorted different ``ids`` of some blocks of ids, and the place of any of them.  Ids that lie close together are
    ranked by marks, without a sort or a search."""

    def __init__(self, blocks: list[np.ndarray]) -> None:
        blocks = [x for x in blocks if len(x)]
        self.rank, self.low = None, min((int(x.min()) for x in blocks), default=0)
        span = max((int(x.max()) for x in blocks), default=-1) - self.low + 1
        if not blocks or span > 4 * sum(map(len, blocks)) or span >= 1 << 31:
            self.ids = np.unique(np.concatenate([np.unique(x).astype(np.int64) for x in blocks])) if blocks else np.array([], np.int64)
            return
        mark = np.zeros(span, bool)
        for x in blocks:
            mark[x.astype(np.int64, copy=False) - self.low] = True
        self.ids = np.flatnonzero(mark) + self.low
        if len(self.ids) < span:
            self.rank = np.cumsum(mark, dtype=np.int32) - 1
        else:  # no id is missing
            self.rank = False

    def of(self, x: np.ndarray) -> np.ndarray:
        """Places of ids that the blocks hold."""
        if self.rank is None:
            return np.searchsorted(self.ids, x).astype(np.int32)
        at = x.astype(np.int64, copy=False) - self.low
        return at.astype(np.int32) if self.rank is False else self.rank[at]


def made_of(src: np.ndarray, dst: np.ndarray, eid: np.ndarray) -> bool:
    """Whether edge ids are made of their ends, as by ``pair_id``."""
    return bool(np.array_equal(eid, (np.minimum(src, dst).astype(np.int64, copy=False) << 32) | np.maximum(src, dst).astype(np.int64, copy=False)))


def places(src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sorted ids of the ends, and the place of each end among them."""
    p = Places([src, dst])
    return p.ids, p.of(src), p.of(dst)


def settled(up: np.ndarray) -> np.ndarray:
    """The root of each place by pointer doubling; a cycle never settles and is refused."""
    for _ in range(64):
        above = up[up]
        if np.array_equal(above, up):
            return up
        up = above
    raise RuntimeError("parent pointers did not settle: they hold a cycle")


def merged(n: int, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Rows whose edges (a, b) between n places, taken in order, join two trees, and each place's smallest place of
    its tree.

    Every tree takes its first row that leads out, until none does: as rows are ordered, these are the rows that a
    union-find over all of them in turn would take.
    """
    row, label, kept = np.arange(len(a), dtype=np.int32), np.arange(n, dtype=np.int32), []
    while True:
        out = a != b
        a, b, row = a[out], b[out], row[out]
        m = len(a)
        if not m:
            break
        at = np.arange(m, dtype=np.int32)[::-1]
        first, other = np.full(n, m, np.int32), np.full(n, m, np.int32)
        first[a[::-1]] = at  # of repeated places the last one written stays, which is the first row
        other[b[::-1]] = at
        np.minimum(first, other, out=first)
        tree = np.flatnonzero(first < m)
        edge = first[tree]
        up = np.arange(n, dtype=np.int32)
        up[tree] = a[edge] + b[edge] - tree
        pair = tree[(up[up[tree]] == tree) & (tree < up[tree])]
        up[pair] = pair
        up = settled(up)
        kept.append(row[np.unique(edge)])
        label, a, b = up[label], up[a], up[b]
    low = np.empty(n, np.int32)
    low[label[::-1]] = np.arange(n, dtype=np.int32)[::-1]
    return np.sort(np.concatenate(kept)) if kept else np.array([], np.int64), low[label]


def spanning_rows(src: np.ndarray, dst: np.ndarray) -> np.ndarray:
    """Rows whose edges, taken in order, join two trees."""
    ids, a, b = places(src, dst)
    return merged(len(ids), a, b)[0]


def block_full(n: int, kept: int) -> bool:
    """Whether a task with ``n`` edges reduces them: ``kept`` are a forest already, and taking them again for each
    block would cost the square of a forest that hardly shrinks."""
    return n - kept >= max(BLOCK_EDGES, kept)


def local_forests(edges: DataFrame) -> DataFrame:
    """Edges of a spanning forest of each partition: connectivity is kept, cycles inside blocks go.

    A task reduces what it holds whenever it has gathered a block and as much as it kept, so its memory is bounded
    by a block and twice the forest of its vertices.  With weights the minimum forest of the block stays.
    """
    weighted = "weight" in edges.columns
    names = ["src", "dst", "eid"] + (["weight"] if weighted else [])
    schema = edges.select(*names).schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        n, kept = 0, 0

        def reduced() -> pa.Table:
            t = pa.Table.from_batches(held)
            if weighted:
                t = t.sort_by([("weight", "ascending"), ("eid", "ascending")])
            return t.take(pa.array(spanning_rows(t.column("src").to_numpy(), t.column("dst").to_numpy()), pa.int64()))

        for b in batches:
            held.append(b)
            n += b.num_rows
            if block_full(n, kept):
                t = reduced()
                held, n = t.to_batches(), t.num_rows
                kept = n
        if n:
            yield from reduced().to_batches(max_chunksize=65536)

    return edges.select(*names).mapInArrow(run, schema)


def partition_trees(edges: DataFrame) -> DataFrame:
    """Rows ``(src, dst, eid)`` of a spanning forest of each partition, and rows ``(id, root, NULL)`` of the
    vertices in it with the smallest id of their tree."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = list(batches)
        if not held:
            return
        t = pa.Table.from_batches(held)
        ids, a, b = places(t.column(0).to_numpy(), t.column(1).to_numpy())
        kept, root = merged(len(ids), a, b)
        yield from t.take(pa.array(kept, pa.int64())).to_batches(max_chunksize=1 << 16)
        yield from _labelled(ids, root, pa.schema([("src", pa.int64()), ("dst", pa.int64()), ("eid", pa.int64())]))

    return edges.select("src", "dst", "eid").mapInArrow(run, "src long, dst long, eid long")


def _labelled(ids: np.ndarray, root: np.ndarray, schema: pa.Schema) -> Iterator[pa.RecordBatch]:
    """Ids with the ids of their roots, further columns NULL, a bounded number of rows at a time."""
    for at in range(0, len(ids), 1 << 16):
        part = slice(at, at + (1 << 16))
        own = [pa.array(ids[part]), pa.array(ids[root[part]])]
        yield pa.RecordBatch.from_arrays(own + [pa.nulls(len(own[0]), f.type) for f in list(schema)[2:]], schema=schema)


def _two_columns(batches: Iterator[pa.RecordBatch]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """:func:`places` of packed pairs, a block of each at a time."""
    from spanforest.operators.packed import unpacked

    ends = unpacked(batches).get(0, [])
    p = Places([x for e in ends for x in e[:2]])
    m, at = sum(len(e[0]) for e in ends), 0
    a, b = np.empty(m, np.int32), np.empty(m, np.int32)
    while ends:
        x, y, _ = ends.pop(0)
        part = slice(at, at + len(x))
        a[part], b[part] = p.of(x), p.of(y)
        at += len(x)
    return p.ids, a, b


def min_labels(edges: DataFrame) -> DataFrame:
    """``(id, root)`` of the ends of few edges ``(x, y)`` in one task; roots are smallest ids."""
    from spanforest.operators.packed import in_one_task, pack

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, a, b = _two_columns(batches)
        if not len(ids):
            return
        yield from _labelled(ids, merged(len(ids), a, b)[1], pa.schema([("id", pa.int64()), ("root", pa.int64())]))

    return in_one_task(pack(edges.select("x", "y"))).mapInArrow(run, "id long, root long")


def task_roots(hooks: DataFrame) -> DataFrame:
    """``(id, parent)`` of few pointers ``hooks(id, parent)`` with the root of each in place of its parent, in one task."""
    from spanforest.operators.packed import in_one_task, pack

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, a, b = _two_columns(batches)
        if not len(ids):
            return
        up = np.arange(len(ids), dtype=np.int32)
        up[a] = b
        up = settled(up)
        names = pa.schema([("id", pa.int64()), ("parent", pa.int64())])
        for at in range(0, len(a), 1 << 16):
            part = a[at : at + (1 << 16)]
            yield pa.RecordBatch.from_arrays([pa.array(ids[part]), pa.array(ids[up[part]])], schema=names)

    return in_one_task(pack(hooks.select("id", "parent"))).mapInArrow(run, "id long, parent long")
