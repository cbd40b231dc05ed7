"""Reductions before a traversal: degree-two vertices, leaves, supervertices."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, functions as F

from spanforest.graph import Graph
from spanforest.session import stage


@dataclass
class Reduction:
    """A smaller graph whose edges keep their ids, and edges that belong to some tree in any case."""

    graph: Graph
    forced: DataFrame  # eid
    rounds: int


def dedupe_parallel(edges: DataFrame) -> DataFrame:
    """Loops out; of parallel edges that of the smallest id stays."""
    e = edges.filter("src <> dst").groupBy(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"))
    return e.agg(F.min("eid").alias("eid"))


def _hash(c: str):
    return F.xxhash64(F.col(c))


def eliminate_degree2(graph: Graph, max_rounds: int = 64) -> Reduction:
    """Contracts one edge of each degree-two vertex until few are left.

    In a round the absorbed vertices are those of locally smallest hash among degree-two neighbours,
    an independent set; each forces the edge to its smaller neighbour.  Edges keep their original ids.
    """
    edges = stage(graph.edges.select("src", "dst", "eid"), "edges")
    forced, r = None, 0
    while r < max_rounds:
        arcs = edges.unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "eid"))
        per = arcs.groupBy("src").agg(F.count("*").alias("deg"), F.min(F.struct("dst", "eid")).alias("lo"), F.max(F.struct("dst", "eid")).alias("hi"))
        two = stage(per.filter("deg = 2").select(F.col("src").alias("v"), "lo", "hi"), "two")
        h = two.select(F.col("v").alias("w"), F.struct(_hash("v").alias("h"), F.col("v").alias("v")).alias("hw"))
        me = F.struct(_hash("v").alias("h"), F.col("v").alias("v"))
        a = two.join(h.select(F.col("w").alias("wa"), F.col("hw").alias("ha")), F.col("lo.dst") == F.col("wa"), "left")
        a = a.join(h.select(F.col("w").alias("wb"), F.col("hw").alias("hb")), F.col("hi.dst") == F.col("wb"), "left")
        gone = stage(a.filter((F.col("ha").isNull() | (me < F.col("ha"))) & (F.col("hb").isNull() | (me < F.col("hb")))).select("v", F.col("lo.dst").alias("into"), F.col("lo.eid").alias("eid")), "gone")
        if not gone.limit(1).count():
            break
        r += 1
        forced = gone.select("eid") if forced is None else forced.unionByName(gone.select("eid"))
        m = gone.select("v", "into")
        e = edges.join(gone.select("eid"), "eid", "left_anti")
        e = e.join(m.select(F.col("v").alias("src"), F.col("into").alias("s2")), "src", "left").join(m.select(F.col("v").alias("dst"), F.col("into").alias("d2")), "dst", "left")
        edges = stage(dedupe_parallel(e.select(F.coalesce("s2", "src").alias("src"), F.coalesce("d2", "dst").alias("dst"), "eid")), "edges")
        graph = Graph(stage(graph.vertices.select("id").join(m.select(F.col("v").alias("id")), "id", "left_anti"), "vertices"), edges)
    forced = forced if forced is not None else edges.select("eid").limit(0)
    return Reduction(Graph(graph.vertices, edges), stage(forced, "forced"), r)


def peel_leaves(graph: Graph, max_rounds: int = 64) -> Reduction:
    """Takes off vertices of degree one with their edges, which every forest holds."""
    edges, vertices, forced, r = stage(graph.edges.select("src", "dst", "eid"), "edges"), graph.vertices.select("id"), None, 0
    while r < max_rounds:
        arcs = edges.unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "eid"))
        ends = arcs.groupBy("src").agg(F.count("*").alias("deg"), F.min("dst").alias("nb"), F.min("eid").alias("eid")).filter("deg = 1")
        ends = stage(ends.select(F.col("src").alias("v"), "nb", "eid"), "leaves")
        # of an edge between two leaves only the larger end goes
        back = ends.select(F.col("v").alias("nb"), F.lit(True).alias("pair"))
        gone = stage(ends.join(back, "nb", "left").filter("pair is null or v > nb").select("v", "eid"), "gone")
        if not gone.limit(1).count():
            break
        r += 1
        forced = gone.select("eid") if forced is None else forced.unionByName(gone.select("eid"))
        edges = stage(edges.join(gone.select("eid"), "eid", "left_anti"), "edges")
        vertices = stage(vertices.join(gone.select(F.col("v").alias("id")), "id", "left_anti"), "vertices")
    forced = forced if forced is not None else edges.select("eid").limit(0)
    return Reduction(Graph(vertices, edges), stage(forced, "forced"), r)


def expand_back(tree: DataFrame, reduction: Reduction, graph: Graph) -> DataFrame:
    """Tree edges of the original graph from those of the reduced one."""
    return graph.edges.join(tree.select("eid").unionByName(reduction.forced), "eid", "left_semi")


def contract(graph: Graph, supermap: DataFrame) -> Graph:
    """The graph on supervertices of ``supermap(id, super_id)``; other vertices stay; edges keep their ids."""
    a = supermap.select(F.col("id").alias("src"), F.col("super_id").alias("s"))
    b = supermap.select(F.col("id").alias("dst"), F.col("super_id").alias("d"))
    e = graph.edges.select("src", "dst", "eid").join(a, "src", "left").join(b, "dst", "left")
    edges = dedupe_parallel(e.select(F.coalesce("s", "src").alias("src"), F.coalesce("d", "dst").alias("dst"), "eid"))
    v = graph.vertices.select("id").join(supermap, "id", "left").select(F.coalesce("super_id", "id").alias("id")).distinct()
    return Graph(stage(v, "supervertices"), stage(edges, "superedges"))
