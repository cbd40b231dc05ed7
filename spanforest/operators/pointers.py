"""Component labels by grafting in the full three-step form, on a table of pointers."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from spanforest.graph import Graph
from spanforest.session import stage


class CycleError(RuntimeError):
    """Pointers form a cycle."""


def star_flags(labels: DataFrame) -> DataFrame:
    """``(id, d, star)``: whether the vertex is in a tree of depth one or less.

    A vertex whose grandparent differs from its parent spoils its tree's root; the flags of roots then reach
    all vertices that point at them, and those two steps below.
    """
    up = labels.select(F.col("id").alias("d"), F.col("d").alias("g"))
    two = stage(labels.join(up, "d").select("id", "d", "g"), "grand")
    deep = two.filter("g <> d").select(F.explode(F.array("d", "g", "id")).alias("root")).distinct().withColumn("deep", F.lit(True))
    return two.join(deep, two.d == deep.root, "left").select("id", "d", F.col("deep").isNull().alias("star"))


def shortcut(labels: DataFrame, full: bool = False, max_jumps: int = 64) -> DataFrame:
    """Every pointer becomes its pointer's pointer, once or until nothing changes."""
    for _ in range(max_jumps if full else 1):
        up = labels.select(F.col("id").alias("d"), F.col("d").alias("g"))
        nxt = stage(labels.join(up, "d").select("id", F.col("g").alias("d"), (F.col("g") != F.col("d")).alias("moved")), "jump")
        labels = nxt.select("id", "d")
        if not full or not nxt.filter("moved").limit(1).count():
            break
    return labels


def _check(labels: DataFrame) -> None:
    up = labels.select(F.col("id").alias("d"), F.col("d").alias("g"))
    if labels.join(up, "d").filter("g = id and d <> id").limit(1).count():
        raise CycleError("two roots point at each other")


def sv_components(graph: Graph, stagnant_guard: bool = True, rule: str = "min", max_rounds: int = 64) -> tuple[DataFrame, int]:
    """``labels(id, d)`` with all trees stars, and the number of rounds.

    A round lets roots hook onto a neighbouring smaller label, then stars that did not move hook onto any
    other neighbouring tree, then shortens all pointers once.  ``rule`` picks the winner of concurrent
    hooks.  Without the guard stars that moved may hook too; a cycle of two is then detected.
    """
    pick = F.min if rule == "min" else F.max
    labels = stage(graph.vertices.select("id", F.col("id").alias("d")), "labels")
    arcs = stage(graph.arcs().select("src", "dst"), "arcs")
    for r in range(1, max_rounds + 1):
        def ends(lab: DataFrame) -> DataFrame:
            a = lab.select(F.col("id").alias("src"), F.col("d").alias("di"))
            b = lab.select(F.col("id").alias("dst"), F.col("d").alias("dj"))
            return arcs.join(a, "src").join(b, "dst")

        roots = labels.filter("id = d").select(F.col("id").alias("dj"))
        hook = stage(ends(labels).filter("di < dj").join(roots, "dj", "left_semi").groupBy(F.col("dj").alias("id")).agg(pick("di").alias("to")), "hook")
        n1 = hook.count()
        after = stage(labels.join(hook, "id", "left").select("id", F.coalesce("to", "d").alias("d")), "labels")
        flags = stage(star_flags(after), "flags")
        stars = flags.filter("star").select(F.col("id").alias("src"))
        moves = ends(after).join(stars, "src", "left_semi").filter("di <> dj")
        if stagnant_guard:
            busy = hook.select(F.col("id").alias("di")).unionByName(hook.select(F.col("to").alias("di"))).distinct()
            moves = moves.join(busy, "di", "left_anti")
        hook2 = stage(moves.groupBy(F.col("di").alias("id")).agg(pick("dj").alias("to2")), "hook2")
        n2 = hook2.count()
        after = stage(after.join(hook2, "id", "left").select("id", F.coalesce("to2", "d").alias("d")), "labels")
        if n2:
            _check(after)
        labels = shortcut(after)
        labels = stage(labels, "labels")
        still = labels.join(labels.select(F.col("id").alias("d"), F.col("d").alias("g")), "d").filter("g <> d").limit(1).count()
        if not n1 and not n2 and not still:
            return labels, r - 1
    raise RuntimeError("labels did not settle")


def hcs_components(graph: Graph) -> DataFrame:
    from spanforest.operators.graft import components

    return components(graph, "hcs")
