"""Measures of runs: accesses, barriers, races, balance, stealing, iterations, scaling."""

from __future__ import annotations

import statistics

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from spanforest.graph import Graph
from spanforest.schema import RUN_LOG


def run_log(spark: SparkSession, run_id: str, log: list[dict]) -> DataFrame:
    """The driver's log of rounds as a table; numbers only, a row per round."""
    rows = [(run_id, int(e["round"]), 0, {k: int(v) for k, v in e.items() if isinstance(v, (int, float)) and k != "round"}) for e in log]
    return spark.createDataFrame(rows, RUN_LOG)


def load_balance(grown: DataFrame, workers: int | None = None) -> DataFrame:
    """Vertices per worker: max, min, mean, deviation, max over mean, Gini coefficient."""
    per = grown.groupBy("worker").agg(F.count("*").alias("n"))
    if workers:
        per = grown.sparkSession.range(1, workers + 1).select(F.col("id").cast("int").alias("worker")).join(per, "worker", "left").select("worker", F.coalesce("n", F.lit(0)).alias("n"))
    arr = F.array_sort(F.collect_list("n"))  # a row per worker
    one = per.agg(F.max("n").alias("most"), F.min("n").alias("least"), F.avg("n").alias("mean"), F.stddev_pop("n").alias("deviation"), arr.alias("a"))
    weighted = F.aggregate(F.transform("a", lambda x, i: x * (2 * (i + 1) - F.size("a") - 1)), F.lit(0).cast("long"), lambda s, x: s + x)
    total = F.aggregate("a", F.lit(0).cast("long"), lambda s, x: s + x)
    return one.select("most", "least", "mean", "deviation", (F.col("most") / F.col("mean")).alias("max_over_mean"), (weighted / (F.size("a") * total)).alias("gini"))


def accesses(graph: Graph, grown: DataFrame) -> DataFrame:
    """Irregular accesses per worker: one per vertex and two per arc that its vertices scan."""
    return grown.select("id", "worker").join(graph.degrees(), "id").groupBy("worker").agg((F.count("*") + 2 * F.sum("degree")).alias("t_m"))


def barriers(log: list[dict]) -> int:
    return len(log)


def race_count(log: list[dict]) -> int:
    return sum(e.get("races", 0) for e in log)


def race_poisson(log: list[dict]) -> tuple[float, float]:
    """Mean and variance of races per round; close to each other if a Poisson process fits."""
    x = [e.get("races", 0) for e in log]
    return (statistics.fmean(x), statistics.pvariance(x)) if x else (0.0, 0.0)


def steals(log: list[dict]) -> dict[str, int]:
    return {k: sum(e.get(k, 0) for e in log) for k in ("steals", "moved", "failed", "idle")}


def slope(df: DataFrame, x: Column, y: Column) -> DataFrame:
    """Slope of log y over log x."""
    return df.agg(F.regr_slope(F.log(y), F.log(x)).alias("slope"))


def variation(df: DataFrame, *keys: str) -> DataFrame:
    """Mean, spread and variation coefficient of ``seconds`` per configuration."""
    s = F.col("seconds")
    return df.groupBy(*keys).agg(F.avg(s).alias("mean"), ((F.max(s) - F.min(s)) / F.avg(s)).alias("spread"), (F.stddev_samp(s) / F.avg(s)).alias("cv"), F.count("*").alias("runs"))


def figure_table(df: DataFrame) -> DataFrame:
    """Methods by worker counts, mean seconds."""
    return df.groupBy("graph", "method").pivot("workers").agg(F.avg("seconds"))


def speedup(df: DataFrame, base: str = "sequential") -> DataFrame:
    """Each method's mean time against the base method's on the same graph."""
    mean = df.groupBy("graph", "method", "workers").agg(F.avg("seconds").alias("t"))
    b = df.filter(F.col("method") == base).groupBy("graph").agg(F.avg("seconds").alias("t0"))
    return mean.join(b, "graph").withColumn("speedup", F.col("t0") / F.col("t"))


def shuffle_bytes(spark: SparkSession, before: int = 0) -> int:
    """Shuffle bytes written so far by all executors of the session, less ``before``."""
    held = spark._jsc.sc().statusStore().executorList(False)
    return sum(held.apply(i).totalShuffleWrite() for i in range(held.size())) - before
