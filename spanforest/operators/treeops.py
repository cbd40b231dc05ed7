"""Rooted trees from edge sets, without walking down level by level."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window as W, functions as F

from spanforest.functions.portable import pair_id
from spanforest.graph import Graph, graph_of
from spanforest.operators.components import TASK_ROWS, component_labels
from spanforest.operators.packed import in_one_task, pack, unpacked
from spanforest.operators.unionfind import Places, merged
from spanforest.session import drop_stage, heavy, side_by_side, stage


def edges_of(forest: DataFrame) -> DataFrame:
    """Undirected edges of a parent table."""
    return forest.filter("parent is not null").select(F.least("id", "parent").alias("src"), F.greatest("id", "parent").alias("dst"), "eid")


def euler_tour(tree: DataFrame) -> DataFrame:
    """``(src, dst, eid, root, left)`` for both arcs of each tree edge; ``left`` counts the arcs from it to the
    end of its component's tour, which begins and ends at the component's smallest vertex.

    The arc after u-v is that which follows v-u around v; the last one around the root ends the tour.  The
    list is ranked by pointer doubling: log2 of its length joins, whatever the tree's depth.
    """
    both = tree.select("src", "dst", "eid").unionByName(tree.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "eid"))
    w = W.partitionBy("src").orderBy("dst")
    ring = stage(
        both.withColumn("after", F.lead("dst").over(w)).withColumn("first", F.first("dst").over(w)), "ring"
    )
    roots = component_labels(tree)
    # around v, the arc that follows v-u is v-after, or v-first from the last one
    turn = ring.select(F.col("src").alias("v"), F.col("dst").alias("u"), F.coalesce("after", "first").alias("to"), F.col("after").isNull().alias("wraps"))
    at = ring.select("src", "dst", "eid").join(turn, (F.col("src") == F.col("u")) & (F.col("dst") == F.col("v")))
    at = at.join(roots.select(F.col("id").alias("v2"), "root"), F.col("v") == F.col("v2"))
    ends = F.col("wraps") & (F.col("v") == F.col("root"))
    code = lambda a, b: F.struct(F.col(a).alias("a"), F.col(b).alias("b"))
    links = stage(
        at.select("src", "dst", "eid", "root", code("src", "dst").alias("arc"), F.when(~ends, code("v", "to")).alias("next"), F.lit(1).cast("long").alias("left")), "tour"
    )
    while links.filter("next is not null").limit(1).count():
        ahead = links.select(F.col("arc").alias("next"), F.col("next").alias("next2"), F.col("left").alias("left2"))
        new = stage(
            links.join(ahead, "next", "left").select("src", "dst", "eid", "root", "arc", F.col("next2").alias("next"), (F.col("left") + F.coalesce("left2", F.lit(0))).alias("left")), "tour"
        )
        drop_stage(links)
        links = new
    return links.select("src", "dst", "eid", "root", "left")


def orient(tree: DataFrame, vertices: DataFrame) -> DataFrame:
    """``(id, parent, root, eid, size)`` of all vertices: the arc that enters a vertex first on the tour comes
    from its parent, and a subtree's tour tells its size.  Isolated vertices are their own roots."""
    t = euler_tour(tree)
    back = t.select(F.col("src").alias("dst"), F.col("dst").alias("src"), F.col("left").alias("left_back"))
    down = t.join(back, ["src", "dst"]).filter("left > left_back")
    kids = down.select(F.col("dst").alias("id"), F.col("src").alias("parent"), "root", "eid", F.expr("(left - left_back + 1) div 2").alias("size"))
    totals = t.groupBy("root").agg((F.count("*") / 2 + 1).cast("long").alias("total"))
    rest = vertices.select("id").join(kids.select("id"), "id", "left_anti").join(totals.withColumnRenamed("root", "r"), F.col("id") == F.col("r"), "left")
    heads = rest.select("id", F.lit(None).cast("long").alias("parent"), F.col("id").alias("root"), F.lit(None).cast("long").alias("eid"), F.coalesce("total", F.lit(1)).alias("size"))
    return kids.unionByName(heads)


def depths(forest: DataFrame, max_jumps: int = 64) -> DataFrame:
    """``(id, depth)`` of a parent table by doubling; a cycle never ends and is refused."""
    cur = stage(forest.select("id", F.col("parent").alias("up"), F.when(F.col("parent").isNull(), 0).otherwise(1).cast("long").alias("depth")), "depths")
    for _ in range(max_jumps):
        if not cur.filter("up is not null").limit(1).count():
            return cur.select("id", "depth")
        above = cur.select(F.col("id").alias("up"), F.col("up").alias("up2"), F.col("depth").alias("d2"))
        new = stage(cur.join(above, "up", "left").select("id", F.col("up2").alias("up"), (F.col("depth") + F.coalesce("d2", F.lit(0))).alias("depth")), "depths")
        drop_stage(cur)
        cur = new
    raise ValueError("parent pointers hold a cycle")


def subtree_sizes(forest: DataFrame, vertices: DataFrame) -> DataFrame:
    return orient(edges_of(forest), vertices).select("id", "size")


def lifts(forest: DataFrame) -> list[DataFrame]:
    """Staged ``(id, up)`` tables by power: table k holds the 2^k-th ancestor of every vertex that has one."""
    levels = [stage(forest.filter("parent is not null").select("id", F.col("parent").alias("up")), "lift")]
    while True:
        low = levels[-1]
        new = stage(low.join(low.select(F.col("id").alias("up"), F.col("up").alias("up2")), "up").select("id", F.col("up2").alias("up")), "lift")
        if not new.limit(1).count():
            drop_stage(new)
            return levels
        levels.append(new)


def _climbed(forest: DataFrame, others: DataFrame, levels: list[DataFrame], mark: bool = False) -> tuple[DataFrame, list[list[DataFrame]]]:
    """Both ends of ``others(src, dst, eid)`` jump up to where they meet, longest jumps first: staged
    ``(eid, length)`` of the closed cycles and, with ``mark``, the vertices ``(id)`` that jumps of each power left.

    Two joins per power of two of the depth: first the deeper end closes the gap, then both ends go as far
    as they stay apart, then one step more.
    """
    height = stage(depths(forest), "height")
    near, far = height.toDF("src", "ds"), height.toDF("dst", "dd")
    deep, gap = F.col("ds") >= F.col("dd"), F.abs(F.col("ds") - F.col("dd"))
    ends = F.when(deep, F.col("src")).otherwise(F.col("dst")).alias("x"), F.when(deep, F.col("dst")).otherwise(F.col("src")).alias("y")
    cur = stage(others.join(near, "src").join(far, "dst").select("eid", *ends, gap.alias("gap"), (gap + 1).alias("length")), "climb")
    drop_stage(height)
    left: list[list[DataFrame]] = [[] for _ in levels]
    for k in range(len(levels) - 1, -1, -1):
        due = F.col("gap").bitwiseAND(F.lit(1 << k)) > 0
        if mark:
            left[k].append(stage(cur.filter(due).select(F.col("x").alias("id")).distinct(), "left"))
        moved = cur.filter(due).join(levels[k].toDF("x", "ux"), "x").select("eid", F.col("ux").alias("x"), "y", "gap", "length")
        new = stage(cur.filter(~due).unionByName(moved), "climb")
        drop_stage(cur)
        cur = new
    level = cur
    met, cur = cur.filter("x = y").select("eid", "length"), cur.filter("x <> y").select("eid", "x", "y", "length")
    held = None
    for k in range(len(levels) - 1, -1, -1):
        both = cur.join(levels[k].toDF("x", "ux"), "x", "left").join(levels[k].toDF("y", "uy"), "y", "left")
        step = stage(both.withColumn("apart", F.coalesce(F.col("ux") != F.col("uy"), F.lit(False))), "climb")
        if mark:
            left[k].append(stage(step.filter("apart").select(F.explode(F.array("x", "y")).alias("id")).distinct(), "left"))
        go = lambda far, near: F.when(F.col("apart"), F.col(far)).otherwise(F.col(near)).alias(near)
        cur = step.select("eid", go("ux", "x"), go("uy", "y"), (F.col("length") + F.when(F.col("apart"), 2 << k).otherwise(0)).alias("length"))
        drop_stage(held)
        held = step
    if mark:
        left[0].append(stage(cur.select(F.explode(F.array("x", "y")).alias("id")).distinct(), "left"))
    out = stage(met.unionByName(cur.select("eid", (F.col("length") + 2).alias("length"))), "cycles")
    drop_stage(level)
    drop_stage(held)
    return out, left


def fundamental_cycles(forest: DataFrame, others: DataFrame) -> DataFrame:
    """``(eid, length)``: edges of the cycle that each non-tree edge ``others(src, dst, eid)`` closes.

    The ends climb by powers of two, so rounds grow with the logarithm of the depth.
    """
    levels = lifts(forest)
    cycles, _ = _climbed(forest, others, levels)
    for t in levels:
        drop_stage(t)
    return cycles


def bridges(graph: Graph, forest: DataFrame) -> DataFrame:
    """Tree edges that no fundamental cycle covers: edges whose removal disconnects.

    A jump of 2^k from a vertex covers the tree edges below its 2^k ancestors.  It is handed down as two jumps
    of half the length, each vertex once per power, until single edges are left.
    """
    tree = edges_of(forest)
    others = graph.edges.join(tree.select("eid"), "eid", "left_anti").select("src", "dst", "eid")
    levels = lifts(forest)
    cycles, left = _climbed(forest, others, levels, mark=True)
    drop_stage(cycles)
    covered = None
    for k in range(len(levels) - 1, -1, -1):
        jumps = left[k] + ([covered] if covered is not None else [])
        whole = jumps[0]
        for j in jumps[1:]:
            whole = whole.unionByName(j)
        if k:
            whole = whole.distinct()
            whole = whole.unionByName(whole.join(levels[k - 1], "id").select(F.col("up").alias("id")))
        covered = stage(whole.distinct(), "covered")
        for t in jumps:
            drop_stage(t)
    for t in levels:
        drop_stage(t)
    return edges_of(forest.filter("parent is not null").join(covered, "id", "left_anti"))


def tree_counts(vertices: DataFrame, tree: DataFrame) -> DataFrame:
    """``(component, n_vertices, n_tree_edges)`` of a tree of few edges in one task; vertices without an edge are
    components of their own."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = unpacked(batches)
        ends, alone = held.pop(0, []), [e[0] for e in held.pop(1, [])]
        spots = Places([x for e in ends for x in e[:2]] + alone)
        n = len(spots.ids)
        if not n:
            return
        own = np.zeros(n, np.int32)
        while alone:
            own += np.bincount(spots.of(alone.pop()), minlength=n).astype(np.int32)
        a, b, at = *(np.empty(sum(len(e[0]) for e in ends), np.int32) for _ in range(2)), 0
        while ends:
            x, y, _ = ends.pop(0)
            part = slice(at, at + len(x))
            a[part], b[part] = spots.of(x), spots.of(y)
            at += len(x)
        x = y = _ = None
        pa.default_memory_pool().release_unused()  # of the blobs
        root = merged(n, a, b)[1]
        sizes = np.bincount(root, weights=own, minlength=n).astype(np.int64)
        edges = np.bincount(root[a], minlength=n) if len(a) else np.zeros(n, np.int64)
        kept = np.flatnonzero(sizes)
        for at in range(0, len(kept), 1 << 16):
            k = kept[at : at + (1 << 16)]
            yield pa.RecordBatch.from_arrays([pa.array(x[k]) for x in (spots.ids, sizes, edges)], names=["component", "n_vertices", "n_tree_edges"])

    v = vertices.filter("id is not null").select("id")
    return in_one_task(pack(tree.select("src", "dst")), pack(v, 1)).mapInArrow(run, "component long, n_vertices long, n_tree_edges long")


def counted_summaries(graph: Graph, trees: list[DataFrame]) -> list[DataFrame | None]:
    """:func:`forest_summary` of staged trees whose edges are all the graph's, counted without joins; None for others.
    The graph's edges pass by those of all trees at once."""
    keys, sizes = ["src", "dst", "eid"], [t.count() for t in trees]
    tagged = [t.select(F.lit(i).alias("tree"), *keys) for i, t in enumerate(trees)]
    whole = tagged[0]
    for t in tagged[1:]:
        whole = whole.unionByName(t)
    by, edges = keys, graph.edges.select(*keys)
    if graph.paired:  # the ends tell the id
        by, edges = keys[:2], edges.drop("eid")
        whole = whole.filter(F.col("eid") == pair_id(F.col("src"), F.col("dst"))).drop("eid")
    real = dict(map(tuple, edges.join(whole.hint("shuffle_hash"), by).groupBy("tree").count().collect()))  # a row per tree

    def summary(i: int) -> DataFrame | None:
        if sizes[i] > TASK_ROWS or real.get(i, 0) != sizes[i]:
            return None
        lost = graph.vertices.filter("id is null").groupBy(F.col("id").alias("component")).agg(F.count("*").alias("n_vertices")).withColumn("n_tree_edges", F.lit(0).cast("long"))
        with heavy(4 * sizes[i]):  # about 80 bytes an edge
            per = stage(tree_counts(graph.vertices, trees[i]).unionByName(lost), "counts")
        return per.withColumn("cycle_free", F.col("n_tree_edges") == F.col("n_vertices") - 1).withColumn("all_edges_real", F.lit(True))

    return side_by_side(graph.edges.sparkSession, summary, range(len(trees)))


def forest_summary(graph: Graph, tree: DataFrame, roots: DataFrame | None = None) -> DataFrame:
    """Per component of the tree: ``(component, n_vertices, n_tree_edges, cycle_free, all_edges_real)``.

    The component of a vertex is recomputed from the tree alone; its edges are as many as its
    vertices less one exactly if it has no cycle.  ``roots`` are the tree's staged labels, if a caller has them.
    """
    tree = tree if hasattr(tree, "_staged_at") else stage(tree, "summary-tree")  # read again below
    if roots is None and (per := counted_summaries(graph, [tree])[0]) is not None:
        return per
    if roots is None:
        roots = component_labels(tree)
    lab = graph.vertices.select("id").join(roots, "id", "left").select("id", F.coalesce("root", "id").alias("component"))
    per_v = lab.groupBy("component").agg(F.count("*").alias("n_vertices"))
    real = graph.edges.select("eid", F.col("src").alias("rs"), F.col("dst").alias("rd"))
    e = tree.join(real.hint("merge"), "eid", "left").join(roots.select(F.col("id").alias("src"), F.col("root").alias("component")), "src")
    ok = (F.col("src") == F.col("rs")) & (F.col("dst") == F.col("rd"))
    per_e = e.groupBy("component").agg(F.count("*").alias("n_tree_edges"), F.bool_and(F.coalesce(ok, F.lit(False))).alias("real"))
    n = F.coalesce("n_tree_edges", F.lit(0))
    return per_v.join(per_e, "component", "left").select(
        "component", "n_vertices", n.alias("n_tree_edges"), (n == F.col("n_vertices") - 1).alias("cycle_free"), F.coalesce("real", F.lit(True)).alias("all_edges_real")
    )
