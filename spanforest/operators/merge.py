"""Forests of edge blocks, merged until one block is left."""

from __future__ import annotations


from spanforest.graph import Graph, of_ids
from spanforest.operators.components import FINISH_EDGES
from spanforest.operators.graft import ForestResult, contract_loop, hcs_policy
from spanforest.operators.unionfind import local_forests
from spanforest.session import drop_stage, stage

def partition_merge_forest(graph: Graph, fanin: int = 8, finish_edges: int = FINISH_EDGES) -> ForestResult:
    """Block forests, merged ``fanin`` at a time while they shrink; contraction finishes.

    The first pass needs no shuffle and leaves each input split with fewer edges than vertices.  Merging
    stops when the edges fit ``finish_edges`` or no longer become fewer, since one task must
    never hold the forest of all vertices.
    """
    edges = stage(local_forests(graph.edges), "block-forest")
    parts, n = edges.rdd.getNumPartitions(), edges.count()
    rounds = 1
    while parts > 1 and n > finish_edges:
        parts = max(1, parts // fanin)
        nxt = stage(local_forests(edges.repartition(parts)), "block-forest")
        m = nxt.count()
        rounds += 1
        drop_stage(edges)
        edges, shrunk = nxt, m < 0.8 * n
        n = m
        if not shrunk:
            break
    result = contract_loop(Graph(graph.vertices, edges), hcs_policy(), finish_edges=FINISH_EDGES)
    tree = stage(of_ids(graph.edges, result.tree), "tree")
    return ForestResult(graph, tree, result.maps, rounds + result.rounds, result.log)


def range_local_forest(graph: Graph, parts: int = 8) -> ForestResult:
    """Partition-local trees on ranges of ids, then contraction over what crosses the ranges.

    Suits ids with locality: a task works off all edges inside its range without any exchange in between.
    """
    ranged = graph.edges.repartitionByRange(parts, "src", "dst")
    inner = local_forests(ranged.select("src", "dst", "eid"))
    result = contract_loop(Graph(graph.vertices, stage(inner, "range-forest")), hcs_policy(), finish_edges=FINISH_EDGES)
    tree = stage(of_ids(graph.edges, result.tree), "tree")
    return ForestResult(graph, tree, result.maps, result.rounds, result.log)
