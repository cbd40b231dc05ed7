"""One entry for all methods, and the choice among them."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from spanforest.graph import Graph
from spanforest.operators import graft, merge, sequential
from spanforest.operators.contract import eliminate_degree2, expand_back
from spanforest.operators.traverse import bfs_forest, steal_forest
from spanforest.operators.treeops import edges_of
from spanforest.session import heavy, stage

METHODS = (
    "steal", "sv", "sv_locked", "hcs", "sequential_dfs", "sequential_bfs", "sequential_dfs_true", "mating", "hybrid", "star_only", "boruvka", "merge", "local", "degree2", "fast", "auto",
)


def spanning_tree_edges(graph: Graph, method: str = "auto", **options) -> DataFrame:
    """``(src, dst, eid)`` of a spanning forest by the named method."""
    if method == "auto":
        method = choose(graph)
    if method == "steal":
        return steal_forest(graph, **options).tree
    if method == "degree2":
        red = eliminate_degree2(graph)
        return expand_back(graft.fast_forest(red.graph).tree, red, graph)
    if method.startswith("sequential_"):
        with heavy(graph.m()):
            return stage(edges_of(sequential.sequential_forest(graph, method.removeprefix("sequential_"), **options)), "tree")
    if method == "boruvka":
        g = graph if "weight" in graph.edges.columns else Graph(graph.vertices, graph.edges.withColumn("weight", F.lit(0.0)))
        return graft.min_spanning_forest(g).tree
    run = {
        "fast": graft.fast_forest, "sv": graft.sv_forest, "hcs": graft.hcs_forest, "mating": graft.mating_forest, "hybrid": graft.hybrid_forest,
        "star_only": graft.star_forest, "merge": merge.partition_merge_forest, "local": merge.range_local_forest,
        "sv_locked": lambda g, **o: graft.sv_forest(g, locking=True, **o),
    }
    if method not in run:
        raise ValueError(f"unknown method {method}; known: {', '.join(METHODS)}")
    return run[method](graph, **options).tree


def choose(graph: Graph, sample_rounds: int = 6) -> str:
    """Dense graphs: block forests.  Many vertices of degree one or two: reduce first.  A ball that covers half
    of all vertices in a few rounds: traverse.  Otherwise contract by minimum neighbours, whose rounds are bounded."""
    n, m = graph.n(), graph.m()
    if m > 8 * n:
        return "merge"
    low = graph.degrees().agg(F.avg((F.col("degree").between(1, 2)).cast("double"))).first()[0] or 0.0
    if low > 0.3:
        return "degree2"
    ball = bfs_forest(graph, graph.edges.agg(F.min("src").alias("id")), max_rounds=sample_rounds + 1).count()
    return "steal" if ball > 0.5 * n else "hcs"
