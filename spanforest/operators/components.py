"""Connected components of an edge table by hooking and contraction."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from spanforest.operators.unionfind import local_forests, min_labels, task_roots
from spanforest.session import drop_stage, stage

#: Pointers or edges, whatever the input's size, whose roots one task finds on arrays: about 60 bytes each while
#: they are found, 8 before it.
TASK_ROWS = 1 << 24


def jump_to_roots(hooks: DataFrame, max_jumps: int = 64, task_rows: int = TASK_ROWS) -> DataFrame:
    """Pointer doubling of staged ``hooks(id, parent)``, an id once, until every parent is a root.

    At most ``task_rows`` pointers are doubled on arrays in one task.  Of more, rows that turn out to point
    at a root are put aside and no longer look anything up, so a large tree's root is not a key of the later
    joins.  Needs at most log2(depth) staged rounds.
    """
    if hooks.count() <= task_rows:
        out = stage(task_roots(hooks), "stars")
        drop_stage(hooks)
        return out
    done: list[DataFrame] = []
    active, tables = hooks, [hooks]
    for _ in range(max_jumps):
        known = active
        for d in done:
            known = known.unionByName(d)
        up = known.select(F.col("id").alias("parent"), F.col("parent").alias("grand"))
        jumped = stage(
            active.join(up, "parent", "left").select(
                "id", F.coalesce("grand", "parent").alias("parent"), F.col("grand").isNotNull().alias("moved")
            ),
            "jump",
        )
        tables.append(jumped)
        done.append(jumped.filter("not moved").select("id", "parent"))
        active = jumped.filter("moved").select("id", "parent")
        if active.limit(1).count():
            continue
        out = done[0]
        for d in done[1:]:
            out = out.unionByName(d)
        if len(done) > 1:
            out = stage(out, "stars")
            for t in tables:
                drop_stage(t)
        else:
            drop_stage(hooks)
            out._staged_at = jumped._staged_at
        return out
    raise RuntimeError("parent pointers did not settle: they hold a cycle")


#: Edges that are few enough, whatever the input's size, for one task to finish with.
FINISH_EDGES = 16_000


def component_labels(edges: DataFrame, a: str = "src", b: str = "dst", max_rounds: int = 64, task_rows: int = TASK_ROWS) -> DataFrame:
    """``(id, root)`` for every vertex that ``edges`` names; root is the component's smallest id.

    Every input split first keeps a spanning forest of its edges.  Then each round every vertex with a
    smaller neighbour hooks onto its smallest one, hooks collapse to stars by pointer doubling, and the
    edge table is rewritten in root ids, without loops and repeats; a remainder of at most ``task_rows``
    is finished in one task, as is a staged table of so few edges, at once.  Only a partial minimum per vertex is shuffled, so a hub
    does not gather its neighbours.  Loops, repeats and NULL ends are allowed; an empty table gives an
    empty result.
    """
    x, y = F.col(a).cast("long"), F.col(b).cast("long")
    if hasattr(edges, "_staged_at") and edges.count() <= task_rows:
        return stage(min_labels(edges.select(x.alias("x"), y.alias("y")).filter("x <> y")), "labels")
    pairs = edges.select(F.least(x, y).alias("src"), F.greatest(x, y).alias("dst"), F.lit(0).cast("long").alias("eid"))
    pairs = local_forests(pairs.filter(x.isNotNull() & y.isNotNull() & (x != y)))
    live = stage(pairs.select(F.col("src").alias("x"), F.col("dst").alias("y")).distinct(), "live")
    labels = None
    for _ in range(max_rounds):
        n = live.count()
        if not n and labels is not None:
            return labels
        if n <= task_rows:
            stars = stage(min_labels(live), "stars")
            return _composed(labels, live, stars.select("id", F.col("root").alias("parent")))
        hooks = stage(live.groupBy(F.col("y").alias("id")).agg(F.min("x").alias("parent")), "hooks")
        stars = jump_to_roots(hooks, task_rows=task_rows)
        grown = _composed(labels, live, stars)
        mx = stars.select(F.col("id").alias("x"), F.col("parent").alias("px"))
        my = stars.select(F.col("id").alias("y"), F.col("parent").alias("py"))
        moved = live.join(mx, "x", "left").join(my, "y", "left").select(F.coalesce("px", "x").alias("p"), F.coalesce("py", "y").alias("q"))
        nxt = stage(moved.select(F.least("p", "q").alias("x"), F.greatest("p", "q").alias("y")).filter("x < y").distinct(), "live")
        for old in (live, labels, stars):
            drop_stage(old)
        live, labels = nxt, grown
    raise RuntimeError("contraction did not end")


def _composed(labels: DataFrame | None, live: DataFrame, stars: DataFrame) -> DataFrame:
    """Labels after a round that moved ``stars(id, parent)``."""
    if labels is None:
        ends = live.select(F.explode(F.array("x", "y")).alias("id")).distinct()
        return stage(ends.join(stars, "id", "left").select("id", F.coalesce("parent", "id").alias("root")), "labels")
    m = stars.select(F.col("id").alias("root"), "parent")
    return stage(labels.join(m, "root", "left").select("id", F.coalesce("parent", "root").alias("root")), "labels")
