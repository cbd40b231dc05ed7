"""Points within a radius of each other: links counted and classes named without a row per pair."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from spanforest.operators.components import component_labels
from spanforest.operators.unionfind import merged
from spanforest.session import stage

#: Points of a tile on average; a tile is at least two radii wide, so dense ones hold more (about 1 kB each in a task).
TILE_POINTS = 1 << 16
#: Candidate pairs that a task compares at once.
AT_ONCE = 1 << 20
_FOUND = "id long, n_links long, root long, own boolean, shared boolean"


def range_links(points: DataFrame, radius: float, tile_points: int = TILE_POINTS) -> DataFrame:
    """``(id, n_links, component_id)`` of ``points(id, x, y)``: how many others lie at distance ``radius`` or less,
    and the smallest id that such links reach.  Ids are distinct; a point without finite coordinates has no link.

    A task takes a tile and the points within a radius of it.  Tiles then share the classes of points near borders."""
    finite = lambda c: F.coalesce(F.abs(F.col(c)) < float("inf"), F.lit(False))
    pts = stage(points.select("id", F.col("x").cast("double").alias("x"), F.col("y").cast("double").alias("y")), "points")
    plain = pts.filter(finite("x") & finite("y"))
    odd = pts.filter(~(finite("x") & finite("y"))).select("id", F.lit(0).cast("long").alias("n_links"), F.col("id").alias("component_id"))
    n, x0, x1, y0, y1 = plain.agg(F.count("*"), F.min("x"), F.max("x"), F.min("y"), F.max("y")).first()
    if not n:
        return odd
    slack = max(radius * 1e-6, 1e-12 * max(map(abs, (x0, x1, y0, y1))))
    side = max(2 * radius + 4 * slack, math.sqrt(max(x1 - x0, radius) * max(y1 - y0, radius) * tile_points / n))
    reach = radius + 2 * slack
    tiles = lambda c, lo: F.sequence(*(F.floor((F.col(c) + d - lo) / side) for d in (-reach, reach)))
    dealt = plain.select("id", "x", "y", F.floor((F.col("x") - x0) / side).alias("ox"), F.floor((F.col("y") - y0) / side).alias("oy"), tiles("x", x0).alias("xs"), tiles("y", y0).alias("ys"))
    dealt = dealt.withColumn("shared", (F.size("xs") > 1) | (F.size("ys") > 1)).withColumn("tx", F.explode("xs")).withColumn("ty", F.explode("ys"))
    dealt = dealt.select("tx", "ty", "id", "x", "y", ((F.col("tx") == F.col("ox")) & (F.col("ty") == F.col("oy"))).alias("own"), "shared")

    def run(t: pa.Table) -> pa.Table:
        i, x, y, own = (t.column(c).to_numpy() for c in ("id", "x", "y", "own"))
        links, root = _tile(i, x, y, own, radius, slack)
        return pa.table({"id": i, "n_links": links, "root": root, "own": own, "shared": t.column("shared")})

    parts = int(max(8, min(4096, (x1 - x0) * (y1 - y0) / side**2 / 2)))
    found = stage(dealt.repartition(parts, "tx", "ty").groupBy("tx", "ty").applyInArrow(run, _FOUND), "found")
    labels = component_labels(found.filter("shared and id <> root"), "id", "root")
    own = found.filter("own").select("id", "n_links", "root")
    named = labels.filter("id <> root").select(F.col("id").alias("root"), F.col("root").alias("component_id"))
    named = stage(named.join(own.select("root").distinct(), "root", "left_semi"), "named")
    return own.join(named, "root", "left").select("id", "n_links", F.coalesce("component_id", "root").alias("component_id")).unionByName(odd)


def _tile(ids: np.ndarray, x: np.ndarray, y: np.ndarray, own: np.ndarray, radius: float, slack: float) -> tuple[np.ndarray, np.ndarray]:
    """Number of links of each own point, and the smallest id that links of own points reach in the tile.

    Points are sorted by rows of a fraction of the radius, then by x.  In each row near a point, an interval is
    surely within the radius and is only counted; the points around it are compared one by one."""
    n = len(ids)
    links, area = np.zeros(n, np.int64), max(float(np.ptp(x)), radius) * max(float(np.ptp(y)), radius)
    k = int(min(32, max(2, math.sqrt(n * math.pi * radius**2 / area / 8))))
    h, low = radius / k, y.min()
    row = np.floor((y - low) / h).astype(np.int64)
    turn = np.lexsort((x, row))
    ids, x, y, row = ids[turn], x[turn], y[turn], row[turn]
    left, wide = x[0] if n == 1 else x.min(), float(np.ptp(x)) + 4 * radius
    key = row * wide + (x - left)
    at = np.flatnonzero(own[turn])
    px, py, pr = x[at], y[at], row[at]
    bounds, starts, ends = [], np.zeros(n + 1, np.int64), np.zeros(n + 1, np.int64)
    for d in range(-k - 1, k + 2):
        under = low + (pr + d) * h
        close = np.maximum(np.maximum(under - py, py - under - h) - slack, 0)
        far = np.maximum(np.abs(py - under), np.abs(py - under - h)) + slack
        outer = np.sqrt(np.maximum(radius**2 - close**2, 0)) + slack
        inner = np.sqrt(np.maximum(radius**2 - far**2, 0)) - slack
        base = (pr + d) * wide + (px - left)
        o1, o2 = np.searchsorted(key, base - outer), np.searchsorted(key, base + outer, "right")
        o2 = np.where(close > radius, o1, o2)
        sure = (inner > 0) & (o1 < o2)
        i1 = np.where(sure, np.searchsorted(key, base - inner), o1)
        i2 = np.where(sure, np.searchsorted(key, base + inner, "right"), i1)
        i2 = np.maximum(i1, i2)
        some = i1 < i2
        starts += np.bincount(i1[some], minlength=n + 1)
        ends += np.bincount(i2[some] - 1, minlength=n + 1)
        links[at] += i2 - i1
        bounds.append([b.astype(np.int32) for b in (o1, i1, i2, o2)])
    # places inside one interval belong together: a class changes only where no interval goes on
    same = np.cumsum(starts - ends)[: n - 1] > 0
    run = np.r_[0, np.cumsum(~same)].astype(np.int32)
    pairs = []
    for _, i1, i2, _ in bounds:
        some = i1 < i2
        pairs.append(_changes(run[at[some]], run[i1[some]]))
    label = merged(int(run[-1]) + 1, *np.concatenate(pairs, 1))[1][run]
    pairs = []
    for o1, i1, i2, o2 in bounds:
        for lo, hi in ((o1, i1), (i2, o2)):
            sizes = (hi - lo).astype(np.int64)
            cuts = np.cumsum(sizes)
            begin = 0
            while begin < len(at):
                end = max(begin + 1, int(np.searchsorted(cuts, (cuts[begin - 1] if begin else 0) + AT_ONCE, "right")))
                s = sizes[begin:end]
                p = np.repeat(np.arange(begin, end), s)
                q = np.arange(len(p)) + np.repeat(lo[begin:end] - (np.cumsum(s) - s), s)
                dx, dy = px[p] - x[q], py[p] - y[q]
                near = np.sqrt(dx * dx + dy * dy) <= radius
                p, q = p[near], q[near]
                links[at[begin:end]] += np.bincount(p - begin, minlength=end - begin)
                pairs.append(_changes(label[at[p]], label[q]))
                begin = end
    label = merged(n, *np.concatenate(pairs, 1))[1][label] if pairs else label
    least = np.full(n, np.iinfo(np.int64).max)
    np.minimum.at(least, label, ids)
    out_links, out_root = np.empty(n, np.int64), np.empty(n, np.int64)
    out_links[turn], out_root[turn] = links - 1, least[label]  # a point is no link of its own
    return out_links, out_root


def _changes(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Pairs (a, b) that differ from each other and from the pair before."""
    new = a != b
    new[1:] &= (a[1:] != a[:-1]) | (b[1:] != b[:-1])
    return np.stack([a[new], b[new]]).astype(np.int32)
