"""Checks that a result is a spanning forest; each check is a row with what was expected and found."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, functions as F

from spanforest.graph import Graph
from spanforest.operators.components import component_labels
from spanforest.operators.treeops import depths
from spanforest.session import stage


def _row(df: DataFrame, name: str, expected, actual) -> DataFrame:
    """One check from a one-row table."""
    e, a = (x if not isinstance(x, (int, bool)) else F.lit(int(x)) for x in (expected, actual))
    return df.select(F.lit(name).alias("check"), e.cast("long").alias("expected"), a.cast("long").alias("actual")).withColumn("ok", F.col("expected") == F.col("actual"))


def validate_tree(graph: Graph, tree: DataFrame) -> DataFrame:
    """Edge-set checks: edges are real and unique, as many as vertices less components, and they connect what
    the graph connects.  The last two together exclude cycles."""
    g = stage(component_labels(graph.edges), "validate-g")
    t = stage(component_labels(tree), "validate-t")
    n = graph.vertices.agg(F.count("*").alias("n"))
    joined = lambda lab: lab.filter("id <> root").agg(F.count("*").alias("c"))  # noqa: E731  vertices less components
    unreal = tree.join(graph.edges.select("src", "dst", "eid"), ["src", "dst", "eid"], "left_anti").agg(F.count("*").alias("x"))
    repeats = tree.agg((F.count("*") - F.count_distinct("eid")).alias("x"))
    differ = g.select("id", F.col("root").alias("r1")).join(t.select("id", F.col("root").alias("r2")), "id", "full").filter(~F.col("r1").eqNullSafe(F.col("r2"))).agg(F.count("*").alias("x"))
    size = joined(g).crossJoin(tree.agg(F.count("*").alias("t"))).crossJoin(n)
    checks = [
        _row(unreal, "edges_are_real", 0, F.col("x")),
        _row(repeats, "edges_are_unique", 0, F.col("x")),
        _row(size, "edge_count", F.col("c"), F.col("t")),
        _row(differ, "same_components", 0, F.col("x")),
        _row(joined(t).crossJoin(tree.agg(F.count("*").alias("t"))), "acyclic", F.col("t"), F.col("c")),
    ]
    return reduce(DataFrame.unionByName, checks)


def validate_forest(graph: Graph, forest: DataFrame) -> DataFrame:
    """Parent-table checks: every vertex once, parents joined by real edges, no cycle, one root per component."""
    once = forest.groupBy("id").count().agg(F.count_if(F.col("count") > 1).alias("x"))
    missing = graph.vertices.select("id").join(forest.select("id"), "id", "left_anti").agg(F.count("*").alias("x"))
    pairs = forest.filter("parent is not null").select(F.least("id", "parent").alias("src"), F.greatest("id", "parent").alias("dst"), "eid")
    unreal = pairs.join(graph.edges.select("src", "dst", "eid"), ["src", "dst", "eid"], "left_anti").agg(F.count("*").alias("x"))
    spark = forest.sparkSession
    try:
        depths(forest)
        cyclic = 0
    except ValueError:
        cyclic = 1
    comps = graph.vertices.select("id").join(component_labels(graph.edges), "id", "left").agg(F.count_distinct(F.coalesce("root", "id")).alias("c"))
    roots = forest.filter("parent is null").agg(F.count("*").alias("r"))
    one = spark.range(1)
    checks = [
        _row(once, "one_row_per_vertex", 0, F.col("x")),
        _row(missing, "all_vertices", 0, F.col("x")),
        _row(unreal, "parents_are_neighbours", 0, F.col("x")),
        _row(one, "no_cycle", 0, cyclic),
        _row(comps.crossJoin(roots), "roots", F.col("c"), F.col("r")),
    ]
    return reduce(DataFrame.unionByName, checks)


def validate_clock(grown: DataFrame) -> DataFrame:
    """Traversal rows: a parent was coloured at an earlier (round, step)."""
    p = grown.select(F.col("id").alias("parent"), F.col("round").alias("pr"), F.col("step").alias("ps"))
    bad = grown.join(p, "parent").filter("not (pr < round or (pr = round and ps < step))").agg(F.count("*").alias("x"))
    return _row(bad, "rounds_fall", 0, F.col("x"))


def is_valid(checks: DataFrame) -> bool:
    return checks.agg(F.bool_and("ok")).first()[0]
