"""One-task baselines: traversals with a stack or queue, union-find, Kruskal."""

from __future__ import annotations

import heapq
from collections import deque
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from spanforest.graph import Graph
from spanforest.operators.packed import in_one_task, pack, unpacked
from spanforest.operators.unionfind import Places, made_of, spanning_rows
from spanforest.schema import FOREST

#: Vertices and arcs that one task of a sorting or heap baseline, or of one component, may hold.
LIMIT = 5_000_000


#: Arcs that are sorted at once.
SORTED_ARCS = 1 << 23


def arrays_of(ids: np.ndarray, src: np.ndarray, dst: np.ndarray, at_once: int = SORTED_ARCS) -> tuple[np.ndarray, np.ndarray]:
    """Adjacency of edges between places in sorted ``ids``: where each place's neighbours begin, and all neighbours,
    ascending.  Takes 4 bytes an arc, and 8 for each of the ``at_once`` arcs of a share of the places while those are
    sorted."""
    n, m = len(ids), len(src)
    begin = np.zeros(n + 1, np.int64)
    for x in (src, dst):
        begin[1:] += np.bincount(x, minlength=n)[:n] if m else 0
    np.cumsum(begin, out=begin)
    heads = np.empty(2 * m, np.int32)
    cuts = np.unique(np.r_[0, np.searchsorted(begin, np.arange(at_once, 2 * m, at_once)), n])
    for lo, hi in zip(cuts[:-1].tolist(), cuts[1:].tolist()):
        keys = []
        for a, b in ((src, dst), (dst, src)):
            own = (a >= lo) & (a < hi) if len(cuts) > 2 else slice(None)
            keys.append((a[own].astype(np.int64) << 32) | b[own])
        key = np.concatenate(keys)
        del keys
        key.sort()
        heads[begin[lo] : begin[hi]] = key & 0xFFFFFFFF
    return begin, heads


def traverse_arrays(n: int, begin: np.ndarray, heads: np.ndarray, order: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Parent (or -1), root and depth of each place by one traversal.

    ``dfs`` claims neighbours when they are pushed, ``bfs`` uses a queue, ``dfs_true`` claims a
    vertex when it is entered.  Roots are the smallest unvisited places; neighbours go in ascending order.
    """
    parent, top, depth = np.full(n, -1, np.int32), np.arange(n, dtype=np.int32), np.zeros(n, np.int32)
    up, root, level, near, first = memoryview(parent), memoryview(top), memoryview(depth), memoryview(heads), memoryview(begin)
    seen = bytearray(n)
    for start in range(n):
        if seen[start]:
            continue
        seen[start] = 1
        if order == "dfs_true":
            path, ats = [start], [first[start]]
            while path:
                v, at = path[-1], ats[-1]
                stop = first[v + 1]
                while at < stop and seen[near[at]]:
                    at += 1
                ats[-1] = at + 1
                if at == stop:
                    path.pop()
                    ats.pop()
                    continue
                w = near[at]
                seen[w], up[w], root[w], level[w] = 1, v, start, len(path)
                path.append(w)
                ats.append(first[w])
            continue
        todo = deque([start])
        take = todo.popleft if order == "bfs" else todo.pop
        while todo:
            v = take()
            d = level[v] + 1
            for w in near[first[v] : first[v + 1]]:
                if not seen[w]:
                    seen[w], up[w], root[w], level[w] = 1, v, start, d
                    todo.append(w)
    return parent, top, depth


class EdgeIds:
    """Ids of the edges between places in sorted ``ids``; of parallel edges the smallest.  Ids that are all made of
    their ends (``pair_id``) are made again; others are looked up among sorted pairs."""

    def __init__(self, ids: np.ndarray) -> None:
        self.ids, self.pairs, self.eid = ids, None, None

    made_of = staticmethod(made_of)

    def hold(self, src: np.ndarray, dst: np.ndarray, eid: np.ndarray) -> None:
        pairs = self._pair(src, dst)
        turn = np.lexsort((eid, pairs))
        self.pairs, self.eid = pairs[turn], eid[turn]

    def _pair(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return np.multiply(np.minimum(a, b), len(self.ids), dtype=np.int64) + np.maximum(a, b)

    def of(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        if self.pairs is None:
            return (self.ids[np.minimum(a, b)] << 32) | self.ids[np.maximum(a, b)]
        return self.eid[np.minimum(np.searchsorted(self.pairs, self._pair(a, b)), len(self.eid) - 1)]


def placed(spots: Places, ends: list[list[np.ndarray]]) -> tuple[np.ndarray, np.ndarray, EdgeIds]:
    """Places of both ends of edges, and their ids; ``ends`` holds blocks of src, dst and eid, which is None if it is made
    of both ends, and is emptied."""
    m, at, via = sum(len(e[0]) for e in ends), 0, EdgeIds(spots.ids)
    made = all(e[2] is None or made_of(*e) for e in ends)
    src, dst, eid = np.empty(m, np.int32), np.empty(m, np.int32), None if made else np.empty(m, np.int64)
    while ends:
        a, b, e = ends.pop()
        part = slice(at, at + len(a))
        src[part], dst[part] = spots.of(a), spots.of(b)
        if not made:
            eid[part] = e if e is not None else (np.minimum(a, b).astype(np.int64) << 32) | np.maximum(a, b)
        at += len(a)
    a = b = e = None
    pa.default_memory_pool().release_unused()  # of the blocks
    if not made:
        via.hold(src, dst, eid)
    return src, dst, via


class TaskGraph:
    """Edges of a task on arrays: neighbours of places in sorted ``ids``, ascending, and edge ids of pairs."""

    def __init__(self, ends: list[list[np.ndarray]], more: np.ndarray) -> None:
        spots = Places([x for e in ends for x in e[:2]] + [more])
        self.ids = spots.ids
        src, dst, edge_ids = placed(spots, ends)
        self.via = edge_ids.of
        self.begin, self.heads = arrays_of(self.ids, src, dst)

    def near(self, v: int) -> list[tuple[int, int]]:
        """Neighbours of an id and the edges to them."""
        i = np.searchsorted(self.ids, v)
        to = self.heads[self.begin[i] : self.begin[i + 1]]
        return list(zip(self.ids[to].tolist(), self.via(np.full(len(to), i), to).tolist()))


def _frames(src: np.ndarray, dst: np.ndarray, edge_ids: EdgeIds, order: str, worker: int = 1) -> Iterator[pd.DataFrame]:
    """Rows of ``FOREST`` of the edges between places, a bounded number at a time."""
    ids = edge_ids.ids
    n = len(ids)
    parent, root, depth = traverse_arrays(n, *arrays_of(ids, src, dst), order)
    for at in range(0, n, 1 << 17):
        v = np.arange(at, min(at + (1 << 17), n))
        p = parent[v].astype(np.int64)
        has = p >= 0
        via = np.full(len(v), -1, np.int64)
        via[has] = edge_ids.of(v[has], p[has])
        yield pd.DataFrame({
            "id": ids[v], "parent": pd.arrays.IntegerArray(ids[p], ~has), "root": ids[root[v]],
            "eid": pd.arrays.IntegerArray(via, ~has), "worker": np.full(len(v), worker, np.int32), "round": depth[v],
        })


def _rows_of(graph: Graph) -> DataFrame:
    v = graph.vertices.select(F.col("id").alias("src"), F.lit(None).cast("long").alias("dst"), F.lit(None).cast("long").alias("eid"))
    return v.unionByName(graph.edges.select("src", "dst", "eid"))


def sequential_forest(graph: Graph, order: str = "dfs", limit: int | None = None) -> DataFrame:
    """The sequential baseline: all vertices and edges in one task, on arrays of about 16 bytes an edge, if edge ids are
    made of their ends.

    With a ``limit`` it refuses more vertices and arcs than that; without one the task's memory is the limit."""
    if order not in ("dfs", "bfs", "dfs_true"):
        raise ValueError(order)
    if limit is not None and (size := graph.n() + 2 * graph.m()) > limit:
        raise ValueError(f"{size} vertices and arcs are too many for one task; the limit is {limit}")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = unpacked(batches)
        alone = [e[0] for e in held.pop(1, [])]
        if not alone:
            return
        ids = np.concatenate(alone)
        del alone
        for f in _forest_of(ids, held.pop(0, []), order):
            yield pa.RecordBatch.from_pandas(f, schema=_FOREST, preserve_index=False)

    v = graph.vertices.filter("id is not null").select("id")
    return in_one_task(pack(v, 1), graph.packed).mapInArrow(run, FOREST)


_FOREST = pa.schema([("id", pa.int64()), ("parent", pa.int64()), ("root", pa.int64()), ("eid", pa.int64()), ("worker", pa.int32()), ("round", pa.int32())])


def _forest_of(ids: np.ndarray, ends: list[list[np.ndarray]], order: str) -> Iterator[pd.DataFrame]:
    """The forest's rows; ``ends`` holds blocks of src, dst and eid and is emptied."""
    lone = Places([ids])
    if len(Places([lone.ids] + [x for e in ends for x in e[:2]]).ids) > len(lone.ids):
        raise ValueError("an edge ends at no vertex")
    src, dst, via = placed(lone, ends)
    return _frames(src, dst, via, order)


def _one(rows: pd.DataFrame, order: str) -> pd.DataFrame:
    alone = rows["dst"].isna()
    e = rows[~alone]
    return pd.concat(_forest_of(rows[alone]["src"].to_numpy(dtype=np.int64), [[e[c].to_numpy(dtype=np.int64) for c in ("src", "dst", "eid")]], order))


def sequential_by_component(graph: Graph, labels: DataFrame, order: str = "dfs", limit: int = LIMIT) -> DataFrame:
    """A traversal per component, components in parallel; ``labels(id, root)``.  Refuses larger components."""
    rows = _rows_of(graph).join(labels.select(F.col("id").alias("src"), "root"), "src")
    size = F.sum(F.when(F.col("dst").isNull(), 1).otherwise(2))
    most = rows.groupBy("root").agg(size.alias("n")).agg(F.max("n")).first()[0] or 0
    if most > limit:
        raise ValueError(f"a component of {most} vertices and arcs is too large for one task")
    return rows.groupBy("root").applyInPandas(lambda g: _one(g, order), FOREST)


def kruskal(graph: Graph, limit: int = LIMIT) -> DataFrame:
    """Minimum spanning forest edges by sorting and union-find in one task; ties by eid."""
    if graph.m() > limit:
        raise ValueError("too many edges for one task")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        got = [b for b in batches if len(b)]
        if got:
            e = pd.concat(got).sort_values(["weight", "eid"])
            yield e.iloc[spanning_rows(e["src"].to_numpy(), e["dst"].to_numpy())]

    return graph.edges.select("src", "dst", "eid", "weight").coalesce(1).mapInPandas(run, "src long, dst long, eid long, weight double")


def cheapest_edge(graph: Graph, limit: int = LIMIT) -> DataFrame:
    """Minimum spanning forest edges by growing one tree at a time over its cheapest edge out, from a heap, in one
    task; ties by eid.  Sequential twin of the cheapest-edge contraction."""
    if 2 * graph.m() > limit:
        raise ValueError("too many edges for one task")
    names = ["src", "dst", "eid", "weight"]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        near: dict[int, list[tuple]] = {}
        for b in batches:
            for src, dst, eid, weight in b[names].itertuples(index=False):
                near.setdefault(src, []).append((weight, eid, dst, src))
                near.setdefault(dst, []).append((weight, eid, src, dst))
        seen, out = set(), []
        for start in sorted(near):
            if start in seen:
                continue
            seen.add(start)
            heap = list(near[start])
            heapq.heapify(heap)
            while heap:
                weight, eid, to, by = heapq.heappop(heap)
                if to in seen:
                    continue
                seen.add(to)
                out.append((min(to, by), max(to, by), eid, weight))
                for e in near[to]:
                    if e[2] not in seen:
                        heapq.heappush(heap, e)
        if out:
            yield pd.DataFrame(out, columns=names)

    return graph.edges.select(*names).coalesce(1).mapInPandas(run, "src long, dst long, eid long, weight double")
