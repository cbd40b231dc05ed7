"""Graphs as two tables, and the relational operators on them."""

from __future__ import annotations

import functools
import threading
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window as W, functions as F

from spanforest.functions.portable import SEED, pair_id, u01
from spanforest.session import stage


_PACKING = threading.Lock()


@dataclass(frozen=True)
class Graph:
    """``vertices(id, ...)`` and simple undirected ``edges(src < dst, eid, ...)``; ``paired`` if all edge ids are made
    of both ends by ``pair_id``."""

    vertices: DataFrame
    edges: DataFrame
    paired: bool = False

    def arcs(self) -> DataFrame:
        """Both directions of each edge: the adjacency lists, as rows."""
        e = self.edges.select("src", "dst", "eid")
        return e.unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "eid"))

    @functools.cached_property
    def packed(self) -> DataFrame:
        """The edges as staged blobs for tasks that hold all of them, made once."""
        from spanforest.operators.packed import pack

        with _PACKING:
            return self.__dict__["packed"] if "packed" in self.__dict__ else self.__dict__.setdefault("packed", stage(pack(self.edges.select("src", "dst", "eid")), "packed"))

    def n(self) -> int:
        return self.vertices.count()

    def m(self) -> int:
        return self.edges.count()

    def degrees(self) -> DataFrame:
        """``(id, degree)`` with 0 for isolated vertices."""
        d = self.arcs().groupBy(F.col("src").alias("id")).agg(F.count("*").alias("degree"))
        return self.vertices.select("id").join(d, "id", "left").select("id", F.coalesce("degree", F.lit(0)).alias("degree"))

    def staged(self) -> Graph:
        if hasattr(self.vertices, "_staged_at") and hasattr(self.edges, "_staged_at"):
            return self
        held = lambda df, name: df if hasattr(df, "_staged_at") else stage(df, name)
        return Graph(held(self.vertices, "vertices"), held(self.edges, "edges"), self.paired)


def canonical_edges(df: DataFrame, a: str, b: str, eid: str | None = None, weight: str | None = None) -> DataFrame:
    """Simple edges from any pairs: ends ordered, loops and NULL ends out, repeats merged.

    Of parallel edges the smallest (weight, eid) stays.  Without an id column ids below 2^31 make one.
    """
    x, y = F.col(a).cast("long"), F.col(b).cast("long")
    rows = df.filter(x.isNotNull() & y.isNotNull() & (x != y)).select(
        F.least(x, y).alias("src"), F.greatest(x, y).alias("dst"),
        *([F.col(eid).cast("long").alias("eid")] if eid else []),
        *([F.col(weight).cast("double").alias("weight")] if weight else []),
    )
    if weight and eid:
        best = rows.groupBy("src", "dst").agg(F.min(F.struct("weight", "eid")).alias("s"))
        return best.select("src", "dst", "s.eid", "s.weight")
    extra = [F.min("eid").alias("eid")] if eid else []
    extra += [F.min("weight").alias("weight")] if weight else []
    out = rows.groupBy("src", "dst").agg(*extra) if extra else rows.distinct()
    return out if eid else out.withColumn("eid", pair_id(F.col("src"), F.col("dst")))


def dropped_counts(df: DataFrame, a: str, b: str) -> DataFrame:
    """How many rows :func:`canonical_edges` drops, by kind."""
    x, y = F.col(a).cast("long"), F.col(b).cast("long")
    good = x.isNotNull() & y.isNotNull() & (x != y)
    return df.agg(
        F.count_if(x.isNull() | y.isNull()).alias("null_ends"),
        F.count_if(x == y).alias("loops"),
        (F.count_if(good) - F.count_distinct(F.when(good, F.struct(F.least(x, y), F.greatest(x, y))))).alias("repeats"),
    )


def graph_of(edges: DataFrame, vertices: DataFrame | None = None) -> Graph:
    """A graph from canonical edges; without a vertex table its vertices are the ends of edges."""
    if vertices is None:
        vertices = edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
    return Graph(vertices, edges)


def adjacency(graph: Graph, cap: int = 1_000_000) -> DataFrame:
    """``(id, neighbours)`` sorted; refuses vertices of more than ``cap`` neighbours, which rows can hold."""
    n = F.size("neighbours")
    lists = graph.arcs().groupBy(F.col("src").alias("id")).agg(F.array_sort(F.collect_list("dst")).alias("neighbours"))
    return lists.withColumn("neighbours", F.when(n <= cap, F.col("neighbours")).otherwise(F.raise_error(F.lit("a vertex has too many neighbours for an array"))))


def of_ids(edges: DataFrame, eids: DataFrame) -> DataFrame:
    """The edges whose ids ``eids(eid)`` holds.  Sorted, not hashed: ids made of two neighbouring vertex ids fall on
    few places of Spark's hash tables of longs."""
    return edges.join(eids.select("eid").hint("merge"), "eid", "left_semi")


def tree_of(graph: Graph, eids: DataFrame) -> DataFrame:
    """``(src, dst, eid)`` of different edges of ``graph`` with the ids ``eids(eid)``: paired ids tell both ends."""
    if not graph.paired:
        return of_ids(graph.edges, eids)
    return eids.select(F.shiftright("eid", 32).alias("src"), F.col("eid").bitwiseAND(F.lit(0xFFFFFFFF)).alias("dst"), "eid")


def induced(graph: Graph, ids: DataFrame) -> Graph:
    a, b = ids.select(F.col("id").alias("src")), ids.select(F.col("id").alias("dst"))
    return Graph(graph.vertices.join(ids, "id", "left_semi"), graph.edges.join(a, "src", "left_semi").join(b, "dst", "left_semi"))


def keep_edges(edges: DataFrame, probability: float, tag: str, seed: int = SEED) -> DataFrame:
    """Each edge independently with the given probability."""
    return edges.filter(u01(tag, F.col("src"), F.col("dst"), seed=seed) < probability)


def live(edges: DataFrame, labels: DataFrame) -> DataFrame:
    """Edges whose ends have different roots in ``labels(id, d)``."""
    a = labels.select(F.col("id").alias("src"), F.col("d").alias("d_src"))
    b = labels.select(F.col("id").alias("dst"), F.col("d").alias("d_dst"))
    return edges.join(a, "src").join(b, "dst").filter("d_src <> d_dst")


def with_degree(graph: Graph, lo: int, hi: int) -> DataFrame:
    return graph.degrees().filter(F.col("degree").between(lo, hi))


def isolated(graph: Graph) -> DataFrame:
    return graph.vertices.select("id").join(graph.arcs().select(F.col("src").alias("id")), "id", "left_anti")


def prefix(graph: Graph, n: int) -> Graph:
    """The graph on ids below n, by range filters that reach the scan."""
    return Graph(graph.vertices.filter(F.col("id") < n), graph.edges.filter((F.col("src") < n) & (F.col("dst") < n)), graph.paired)


def is_sparse(graph: Graph, c: float = 1.0) -> DataFrame:
    """One row: n, m and whether m <= c n log2 n."""
    counts = graph.vertices.agg(F.count("*").alias("n")).crossJoin(graph.edges.agg(F.count("*").alias("m")))
    return counts.withColumn("sparse", F.col("m") <= c * F.col("n") * F.log2("n"))


def dense_ids(df: DataFrame, key: Column | str, name: str = "id") -> DataFrame:
    """Adds 0, 1, 2, ... in order of ``key`` without a global window: rows are range-partitioned and
    ranked inside partitions, whose offsets are a table with a row per partition."""
    key = F.col(key) if isinstance(key, str) else key
    parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    spread = stage(df.withColumn("_k", key).repartitionByRange(parts, "_k").withColumn("_part", F.spark_partition_id()), "ranked")
    sizes = {r[0]: r[1] for r in spread.groupBy("_part").count().collect()}  # a row per partition
    starts, at = [], 0
    for p in sorted(sizes):
        starts.append((p, at))
        at += sizes[p]
    offsets = df.sparkSession.createDataFrame(starts, "_part int, _start long")
    rank = F.row_number().over(W.partitionBy("_part").orderBy("_k")) - 1
    return spread.join(F.broadcast(offsets), "_part").withColumn(name, rank + F.col("_start")).drop("_k", "_part", "_start")


def relabel(graph: Graph, kind: str = "random", seed: int = SEED) -> Graph:
    """The same graph under other labels: ``random`` ranks ids by MD5, ``reverse`` mirrors them,
    ``bfs`` numbers by breadth-first depth from the smallest vertex."""
    v = graph.vertices.select("id")
    if kind == "random":
        ranked = dense_ids(v, F.md5(F.concat(F.lit(f"{seed}:label:"), F.col("id").cast("string"))), "new")
    elif kind == "reverse":
        ranked = dense_ids(v, -F.col("id"), "new")
    elif kind == "bfs":
        from spanforest.operators.traverse import bfs_depths

        ranked = dense_ids(bfs_depths(graph), F.struct("depth", "id"), "new").select("id", "new")
    else:
        raise ValueError(kind)
    names = stage(ranked, "labels")
    a = names.select(F.col("id").alias("src"), F.col("new").alias("a"))
    b = names.select(F.col("id").alias("dst"), F.col("new").alias("b"))
    edges = graph.edges.join(a, "src").join(b, "dst")
    return Graph(
        names.select(F.col("new").alias("id")),
        edges.select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst"), pair_id(F.least("a", "b"), F.greatest("a", "b")).alias("eid")),
        paired=True,
    )


def with_weight(graph: Graph, weight: Column) -> Graph:
    return Graph(graph.vertices, graph.edges.withColumn("weight", weight.cast("double")))
