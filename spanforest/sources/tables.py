"""Readers and writers of graphs and forests."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from spanforest.graph import Graph, canonical_edges
from spanforest.schema import EDGE


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """Canonical edges of Parquet, ORC, JSON-lines or CSV files with columns src, dst, eid."""
    return canonical_edges(spark.read.format(fmt).schema(EDGE).load(path), "src", "dst", "eid")


def read_edge_list(spark: SparkSession, path: str, comment: str = "#") -> DataFrame:
    """Canonical edges of text lines ``a b`` separated by white space, commas or semicolons."""
    lines = spark.read.text(path).select(F.trim("value").alias("s")).filter(~F.col("s").startswith(comment) & (F.col("s") != ""))
    p = F.split("s", r"[\s,;]+")
    return canonical_edges(lines.select(F.try_to_number(F.get(p, 0), F.lit("999999999999999999")).cast("long").alias("a"), F.try_to_number(F.get(p, 1), F.lit("999999999999999999")).cast("long").alias("b")), "a", "b")


def read_adjacency(spark: SparkSession, path: str) -> DataFrame:
    """Canonical edges of lines ``v: a b c``."""
    p = spark.read.text(path).select(F.split("value", r"\s*:\s*").alias("p")).filter(F.size("p") == 2)
    arcs = p.select(F.get("p", 0).cast("long").alias("a"), F.explode(F.split(F.trim(F.get("p", 1)), r"\s+")).alias("b"))
    return canonical_edges(arcs.filter("b <> ''"), "a", "b")


def read_edges_jdbc(spark: SparkSession, url: str, relation: str, column: str, lo: int, hi: int, parts: int, **options) -> DataFrame:
    """Edges of a database relation, read in ``parts`` ranges of ``column``."""
    read = spark.read.format("jdbc").options(url=url, dbtable=relation, partitionColumn=column, lowerBound=lo, upperBound=hi, numPartitions=parts, **options)
    return canonical_edges(read.load(), "src", "dst")


def write_arcs(graph: Graph, name: str, buckets: int) -> None:
    """Both directions as a table bucketed and sorted by source: frontier joins then need no exchange of it."""
    graph.arcs().write.bucketBy(buckets, "src").sortBy("src").mode("overwrite").saveAsTable(name)


def write_forest(forest: DataFrame, path: str, mode: str = "overwrite") -> None:
    forest.write.mode(mode).partitionBy("worker").parquet(path)
