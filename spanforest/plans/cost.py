"""The cost model: irregular accesses of the busiest worker, its work, and barriers."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession, functions as F

from spanforest.schema import COST

#: Inverse Ackermann of any number that can occur, and the published bounds
#: (name, machine model, time, work) as SQL over n and m.
ALPHA = 4.0
PRAM_BOUNDS = (
    ("L19", "priority CRCW", "log2(n)", "(m + n) * log2(n)"),
    ("L20", "priority CRCW", "log2(n)", "(m + n) * log2(n)"),
    ("L21", "arbitrary CRCW", "log2(n)", "(m + n) * 4.0D"),
    ("L22", "arbitrary CRCW", "log2(n)", "(m + n) * 4.0D"),
    ("L23", "CREW", "pow(log2(n), 2)", "pow(n, 2) * log2(n)"),
    ("L24", "CREW", "pow(log2(n), 2)", "pow(n, 2)"),
    ("L25", "CREW", "pow(log2(n), 2)", "(m + n * log2(n)) * log2(n)"),
    ("L26", "CREW", "pow(log2(n), 1.5D)", "(m + n) * pow(log2(n), 1.5D)"),
    ("L27", "EREW", "pow(log2(n), 2)", "pow(n, 2)"),
    ("L28", "EREW", "pow(log2(n), 2)", "(m + n) * log2(n)"),
    ("L29", "EREW", "pow(log2(n), 2)", "(m + n) * log2(n)"),
    ("L30", "EREW", "pow(log2(n), 1.5D)", "(m + n) * pow(log2(n), 1.5D)"),
    ("L31", "EREW", "log2(n) * log2(log2(n))", "(m + n) * log2(n) * log2(log2(n))"),
    ("L41a", "randomised CRCW", "log2(n)", "m + n"),
    ("L41b", "randomised EREW", "log2(n)", "m + n"),
)


def stub(p: int) -> tuple[float, float, float]:
    """(T_M, T_C, B) of the stub walk: proportional to p, taken as p."""
    return float(p), float(p), 1.0


def traversal(n: int, m: int, p: int) -> tuple[float, float, float]:
    return n / p + 2 * m / p, (n + m) / p, 1.0


def total(n: int, m: int, p: int) -> tuple[float, float, float]:
    """Stub and traversal; valid while n is much larger than p squared."""
    return tuple(a + b for a, b in zip(stub(p), traversal(n, m, p)))


def sv(n: int, m: int, p: int, iterations: float | None = None) -> tuple[float, float, float]:
    """Grafting with ``iterations`` rounds (the worst case, log2 n, by default; 1 under the best labels)."""
    lg = math.log2(n)
    k = lg if iterations is None else iterations
    return k * (n * lg / p + 4 * m / p + 2), k * (n * lg + m) / p, 4.0 * k


def ratio(n: int, m: int, p: int) -> float:
    """Irregular accesses of grafting in the worst case over those of the traversal step."""
    return sv(n, m, p)[0] / traversal(n, m, p)[0]


def large_enough(n: int, p: int) -> bool:
    return n > p * p


def triplets(spark: SparkSession, n: int, m: int, workers: tuple[int, ...]) -> DataFrame:
    rows = []
    for p in workers:
        for name, t in (("sequential", (n + 2.0 * m, float(n + m), 0.0)), ("traversal", traversal(n, m, p)), ("total", total(n, m, p)), ("sv_worst", sv(n, m, p)), ("sv_best", sv(n, m, p, 1))):
            rows.append((name, n, m, p, *map(float, t)))
    return spark.createDataFrame(rows, COST)


def pram_bounds(spark: SparkSession, n: int, m: int) -> DataFrame:
    """The catalogue of parallel bounds, evaluated at n and m."""
    base = spark.range(1).select(F.lit(float(n)).alias("n"), F.lit(float(m)).alias("m"))
    out = None
    for name, model, time, work in PRAM_BOUNDS:
        row = base.select(F.lit(name).alias("line"), F.lit(model).alias("model"), F.expr(time).alias("time"), F.expr(work).alias("work"))
        out = row if out is None else out.unionByName(row)
    return out
