"""The stub tree: a short random walk whose vertices seed all workers."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window as W, functions as F

from spanforest.functions.portable import SEED, u01_value
from spanforest.graph import Graph
from spanforest.operators.packed import in_one_task, unpacked
from spanforest.operators.sequential import TaskGraph
from spanforest.session import heavy, stage

#: Rows of the neighbourhood that is read to the driver, and neighbours read of one vertex.
BALL_ROWS, HUB_CAP = 20_000, 64
#: Edges that one task holds for a walk: about 16 bytes each.
WALK_EDGES = 1 << 26
#: Vertices of that neighbourhood per vertex of the stub, and reads that it may take.
REACH, MAX_READS = 8, 48


def _fetch(arcs: DataFrame, ids: list[int], hub_cap: int, seed: int) -> dict[int, list[tuple[int, int]]]:
    """Neighbours of a few vertices.  Of a vertex with more than ``hub_cap`` a draw by hash is read, in which
    each neighbour is as likely as any other."""
    spark = arcs.sparkSession
    asked = F.broadcast(spark.createDataFrame([(i,) for i in ids], "src long")) if len(ids) > 50 else None
    some = arcs.join(asked, "src") if asked is not None else arcs.filter(F.col("src").isin(ids))
    near = some.withColumn("rn", F.row_number().over(W.partitionBy("src").orderBy(F.xxhash64(F.lit(seed), "src", "dst"), "dst"))).filter(F.col("rn") <= hub_cap)
    out: dict[int, list[tuple[int, int]]] = {i: [] for i in ids}
    for r in near.select("src", "dst", "eid").collect():  # at most len(ids) * hub_cap rows
        out[r.src].append((r.dst, r.eid))
    return {k: sorted(v) for k, v in out.items()}


def neighbourhood(arcs: DataFrame, root: int, vertices: int, seed: int = SEED, hub_cap: int = HUB_CAP, n_arcs: int | None = None) -> dict[int, list[tuple[int, int]]]:
    """Adjacency of a breadth-first ball of at least ``vertices`` vertices around ``root``, a level per read.

    A graph of at most ``BALL_ROWS`` arcs is read at once.  Nothing that grows with the graph is collected.
    """
    if (arcs.count() if n_arcs is None else n_arcs) <= BALL_ROWS:
        near: dict[int, list[tuple[int, int]]] = {root: []}
        for r in arcs.select("src", "dst", "eid").collect():
            near.setdefault(r.src, []).append((r.dst, r.eid))
        return {k: sorted(v) for k, v in near.items()}
    near, level = {}, [root]
    for _ in range(MAX_READS):
        near.update(_fetch(arcs, level, hub_cap, seed))
        level = sorted({w for v in level for w, _ in near[v] if w not in near})[: BALL_ROWS // hub_cap]
        if len(near) >= vertices or not level:
            break
    return near


def stub_tree(
    graph: Graph, workers: int, size_factor: int = 10, max_steps: int | None = None, root: int | None = None,
    seed: int = SEED, kind: str = "walk", restart: bool = False, hub_cap: int = HUB_CAP, arcs: DataFrame | None = None, n_arcs: int | None = None,
) -> DataFrame:
    """``(id, parent, pos, eid)`` of up to ``size_factor * workers`` vertices.

    The driver walks at random inside a ball around the root that it reads level by level; a vertex's parent is
    that from which the walk first entered it.  ``max_steps`` bounds the walk (a chain needs many steps for few
    vertices; a smaller stub is as valid).  Up to ``WALK_EDGES`` edges the walk is in a task that holds the whole graph,
    if edge ids are made of both ends; ``restart`` goes back to the root after each tenth step;
    ``kind="ball"`` takes the ball's first vertices instead.
    """
    spark = graph.edges.sparkSession
    schema = "id long, parent long, pos int, eid long"
    arcs = graph.arcs() if arcs is None else arcs
    if root is None:
        first = graph.edges.agg(F.min("src")).first()[0]
        root = first if first is not None else graph.vertices.agg(F.min("id")).first()[0]
    if root is None:
        return spark.createDataFrame([], schema)
    want, steps = size_factor * workers, max_steps or 50 * size_factor * workers
    if kind == "walk" and graph.paired and BALL_ROWS // 2 < (m := graph.m()) <= WALK_EDGES:
        with heavy(m):
            return stage(walk_in_task(graph, root, want, steps, seed, restart), "stub")
    near = neighbourhood(arcs, root, REACH * want, seed, hub_cap, n_arcs)
    if kind == "ball":
        rows, seen = [(root, None, 0, None)], {root}
        at = 0
        while at < len(rows) and len(rows) < want:
            v = rows[at][0]
            for w, e in near.get(v, ()):
                if w not in seen and len(rows) < want:
                    seen.add(w)
                    rows.append((w, v, len(rows), e))
            at += 1
        return spark.createDataFrame(rows, schema)
    inside = {v: [(w, e) for w, e in ns if w in near] for v, ns in near.items()}
    return spark.createDataFrame(walk_from(root, inside.__getitem__, want, steps, seed, restart), schema)


def walk_in_task(graph: Graph, root: int, want: int, steps: int, seed: int, restart: bool) -> DataFrame:
    """The walk over all edges in one task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        g = TaskGraph(unpacked(batches).pop(0, []), np.array([root], np.int64))
        rows = walk_from(root, g.near, want, steps, seed, restart)
        kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int64())
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=["id", "parent", "pos", "eid"])

    return in_one_task(graph.packed).mapInArrow(run, "id long, parent long, pos int, eid long")


def walk_from(root: int, near: Callable[[int], list[tuple[int, int]]], want: int, steps: int | None = None, seed: int = SEED, restart: bool = False) -> list[tuple]:
    """Rows (id, parent, pos, eid) of a random walk that ends with ``want`` vertices or after ``steps`` steps;
    ``near`` gives a vertex's neighbours and the edges to them in a fixed order."""
    rows, seen, v = [(root, None, 0, None)], {root}, root
    for step in range(steps or 50 * want):
        if len(rows) >= want or not (around := near(v)):
            break
        w, e = around[int(u01_value("walk", step, seed=seed) * len(around))]
        if w not in seen:
            seen.add(w)
            rows.append((w, v, len(rows), e))
        v = root if restart and step % 10 == 9 else w
    return rows


def deal_stub(stub: DataFrame, workers: int, how: str = "cycle") -> DataFrame:
    """Adds ``worker`` 1..p: round robin by position, or in contiguous shares.  The stub is tiny."""
    w = W.orderBy("pos")
    worker = F.pmod(F.row_number().over(w) - 1, F.lit(workers)) + 1 if how == "cycle" else F.ntile(workers).over(w)
    return stub.withColumn("worker", worker.cast("int"))
