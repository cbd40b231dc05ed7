"""The experiments: sweeps over workers, sizes, stub sizes and labellings, timed and repeated."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame, SparkSession

from spanforest.graph import Graph, prefix, relabel
from spanforest.operators import graft, traverse
from spanforest.operators.stub import deal_stub, stub_tree
from spanforest.plans import planner
from spanforest.session import side_by_side

#: One timed run: what ``metrics.figure_table``, ``variation``, ``speedup`` and ``slope`` read.
TIMES = "graph string, method string, workers int, n long, run int, seconds double, edges long"


def _timed(work: Callable[[], DataFrame]) -> tuple[float, int]:
    start = time.monotonic()
    edges = work().count()
    return time.monotonic() - start, edges


def repeat(name: str, graph: Graph, method: str, workers: int = 8, runs: int = 10) -> list[tuple]:
    """``runs`` timed runs of one method on one graph as rows of :data:`TIMES`."""
    options = {"workers": workers} if method == "steal" else {}
    n = graph.n()
    out = []
    for run in range(runs):
        seconds, edges = _timed(lambda: planner.spanning_tree_edges(graph, method, **options))
        out.append((name, "sequential" if method == "sequential_dfs" else method, workers, n, run, seconds, edges))
    return out


def sweep_workers(spark: SparkSession, name: str, graph: Graph, methods: Iterable[str], workers: Iterable[int] = (1, 2, 4, 8, 14), runs: int = 1) -> DataFrame:
    """Times by worker count at a fixed graph; methods without workers repeat as a flat line."""
    graph, workers = graph.staged(), list(workers)
    return spark.createDataFrame([r for m in methods for w in workers for r in repeat(name, graph, m, w, runs)], TIMES)


def sweep_sizes(spark: SparkSession, name: str, graph: Graph, methods: Iterable[str], sizes: Iterable[int], workers: int = 8, runs: int = 1) -> DataFrame:
    """Times by number of vertices: the graph cut to ids below each size."""
    graph, methods = graph.staged(), list(methods)
    rows = []
    for size in sizes:
        part = prefix(graph, size).staged()
        rows += [r for m in methods for r in repeat(name, part, m, workers, runs)]
    return spark.createDataFrame(rows, TIMES)


def stub_tradeoff(spark: SparkSession, graph: Graph, factors: Iterable[int] = (1, 10, 100), workers: int = 8, **options) -> DataFrame:
    """Per stub size: its share of the time, how evenly the traversal's vertices fall, and the tree's edges."""
    graph = graph.staged()

    def one(factor: int) -> tuple:
        start = time.monotonic()
        stub = deal_stub(stub_tree(graph, workers, factor), workers)
        size = stub.count()
        walk = time.monotonic() - start
        r = traverse.steal_forest(graph, workers, factor, stub=stub, **options)
        edges, whole = r.tree.count(), time.monotonic() - start
        per = [n for _, n in r.grown.groupBy("worker").count().collect()]  # a row per worker
        return factor, size, walk / whole, max(per) * workers / sum(per), len(r.log), r.fallback, edges

    # shares of times: all sizes run under the same load
    return spark.createDataFrame(side_by_side(spark, one, factors), "size_factor int, stub_vertices long, stub_share double, max_over_mean double, rounds int, fallback string, edges long")


def label_study(spark: SparkSession, graphs: dict[str, Graph], kinds: Iterable[str | None] = (None, "random")) -> DataFrame:
    """Rounds of both grafting methods and of the traversal for each graph under each labelling.

    The traversal walks edge by edge here (``local=False``): ranges of ids would make its rounds depend on labels."""
    kinds, made = list(kinds), []
    for name, graph in graphs.items():
        made += [(name, kind, (relabel(graph, kind) if kind else graph).staged()) for kind in kinds]

    def one(item: tuple) -> tuple | int:
        g, method = item
        if method != "steal":
            return {"sv": graft.sv_forest, "hcs": graft.hcs_forest}[method](g).rounds
        t = traverse.steal_forest(g, local=False)
        return len(t.log), t.tree.count()

    got = side_by_side(spark, one, [(g, method) for _, _, g in made for method in ("steal", "sv", "hcs")])
    rows = [(name, kind or "given", sv, hcs, *t) for (name, kind, _), (t, sv, hcs) in zip(made, zip(*[iter(got)] * 3))]
    return spark.createDataFrame(rows, "graph string, labels string, sv int, hcs int, traversal int, edges long")
