"""Spanning forests by hooking and contraction: one loop, several hooking policies.

Live edges are kept in root ids, so a vertex table is never joined inside the loop.  A round
proposes, elects one edge per hooking root in a single aggregate, collapses the hooked roots to stars by
pointer doubling on the (small) hook table, and rewrites the live edges without loops and repeats.
"""

from __future__ import annotations

import functools
import math
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from spanforest.functions.portable import SEED, u01
from spanforest.graph import Graph, of_ids, tree_of
from spanforest.operators.components import FINISH_EDGES, jump_to_roots
from spanforest.operators.packed import in_one_task, pack, unpacked
from spanforest.operators.sequential import placed
from spanforest.operators.unionfind import Places, local_forests, min_labels, settled
from spanforest.session import drop_stage, heavy, stage

Policy = Callable[[DataFrame, int], DataFrame]


@dataclass
class ForestResult:
    """``tree(eid, src, dst)`` and a log of rounds; ``labels(id, root)``, composed of the rounds' ``maps(id, parent)``,
    and the parent form on demand."""

    graph: Graph
    tree: DataFrame
    maps: list[DataFrame]
    rounds: int
    log: list[dict] = field(default_factory=list)

    @functools.cached_property
    def labels(self) -> DataFrame:
        return compose_labels(self.graph.vertices, self.maps)

    def forest(self) -> DataFrame:
        from spanforest.operators.treeops import orient

        return orient(self.tree, self.graph.vertices)


def _both_ways(live: DataFrame) -> DataFrame:
    rest = [c for c in live.columns if c not in ("a", "b")]
    return live.select(F.col("a").alias("x"), F.col("b").alias("y"), *rest).unionByName(
        live.select(F.col("b").alias("x"), F.col("a").alias("y"), *rest)
    )


def sv_policy(election: str = "min", seed: int = SEED) -> Policy:
    """Roots hook onto a smaller neighbouring root; one proposal per root is elected.

    ``min`` elects the smallest target, ``hash`` a pseudo-random one, ``any`` whichever arrives, and
    ``priority`` that of the smallest writer (edge).
    """

    def propose(live: DataFrame, round_: int) -> DataFrame:
        p = live.select(F.greatest("a", "b").alias("id"), F.least("a", "b").alias("parent"), "eid")
        g = p.groupBy("id")
        if election == "min":
            return g.agg(F.min(F.struct("parent", "eid")).alias("s")).select("id", "s.parent", "s.eid")
        if election == "priority":
            return g.agg(F.min_by("parent", "eid").alias("parent"), F.min("eid").alias("eid")).select("id", "parent", "eid")
        if election == "hash":
            key = F.struct(u01("elect", F.lit(round_), F.col("eid"), seed=seed).alias("u"), "eid", "parent")
            return g.agg(F.min(key).alias("s")).select("id", "s.parent", "s.eid")
        if election == "any":
            return g.agg(F.any_value(F.struct("parent", "eid")).alias("s")).select("id", "s.parent", "s.eid")
        raise ValueError(election)

    propose.on_arrays = "sv" if election == "min" else None
    return propose


def break_pairs(choice: DataFrame) -> DataFrame:
    """Of two roots that chose each other the smaller stays a root; longer cycles cannot occur if choices
    follow one total order."""
    other = choice.select(F.col("id").alias("parent"), F.col("parent").alias("back"))
    held = choice.join(other, "parent", "left")
    return held.filter(~(F.coalesce(F.col("back") == F.col("id"), F.lit(False)) & (F.col("id") < F.col("parent")))).select("id", "parent", "eid")


def hcs_policy() -> Policy:
    """Every root chooses its smallest neighbouring root."""

    def propose(live: DataFrame, round_: int) -> DataFrame:
        best = _both_ways(live).groupBy("x").agg(F.min(F.struct("y", "eid")).alias("s"))
        return break_pairs(stage(best.select(F.col("x").alias("id"), F.col("s.y").alias("parent"), "s.eid"), "choices"))

    propose.on_arrays = "hcs"
    return propose


def star_policy() -> Policy:
    """Smaller-label hooking; roots that neither hooked nor were hooked onto then hook unconditionally."""

    def propose(live: DataFrame, round_: int) -> DataFrame:
        down = stage(sv_policy("min")(live, round_), "down")
        busy = down.select("id").unionByName(down.select(F.col("parent").alias("id"))).distinct()
        idle = _both_ways(live).join(busy.withColumnRenamed("id", "x"), "x", "left_anti")
        up = idle.groupBy("x").agg(F.min(F.struct("y", "eid")).alias("s")).select(F.col("x").alias("id"), F.col("s.y").alias("parent"), "s.eid")
        return down.unionByName(up)

    return propose


def mating_policy(seed: int = SEED) -> Policy:
    """Roots toss coins; tails hook onto a neighbouring head."""

    def propose(live: DataFrame, round_: int) -> DataFrame:
        head = lambda c: u01("coin", F.lit(round_), F.col(c), seed=seed) < 0.5
        able = _both_ways(live).filter(~head("x") & head("y"))
        return able.groupBy("x").agg(F.min(F.struct("y", "eid")).alias("s")).select(F.col("x").alias("id"), F.col("s.y").alias("parent"), "s.eid")

    return propose


def boruvka_policy() -> Policy:
    """Every root chooses its cheapest edge by (weight, eid)."""

    def propose(live: DataFrame, round_: int) -> DataFrame:
        best = _both_ways(live).groupBy("x").agg(F.min(F.struct("weight", "eid", "y")).alias("s"))
        return break_pairs(stage(best.select(F.col("x").alias("id"), F.col("s.y").alias("parent"), "s.eid"), "choices"))

    return propose


def hybrid_policy(plan: tuple[str, ...] = ("mating", "star", "sv"), seed: int = SEED) -> Policy:
    """One policy per round in the given order, the last one from then on."""
    by_name = {"mating": mating_policy(seed), "star": star_policy(), "sv": sv_policy(), "hcs": hcs_policy()}
    return lambda live, r: by_name[plan[min(r, len(plan)) - 1]](live, r)


def locked_policy(stripes: int = 64) -> Policy:
    """The lock variant: proposals of a root queue at its stripe, the first to come in edge order gets the
    lock, later ones are refused and counted.  Each stripe is worked off by one task in sequence."""

    def propose(live: DataFrame, round_: int) -> DataFrame:
        p = live.select(F.greatest("a", "b").alias("id"), F.least("a", "b").alias("parent"), "eid")

        def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            last, refused, held = None, 0, None
            for b in batches:
                out = []
                for i, parent, eid in b[["id", "parent", "eid"]].itertuples(index=False):
                    if i == last:
                        held[3] += 1
                        continue
                    if held:
                        out.append(held)
                    last, held = i, [i, parent, eid, 0]
                if out:
                    yield pd.DataFrame(out, columns=["id", "parent", "eid", "refused"])
            if held:
                yield pd.DataFrame([held], columns=["id", "parent", "eid", "refused"])

        striped = p.withColumn("stripe", F.pmod("id", F.lit(stripes))).repartition(stripes, "stripe").sortWithinPartitions("id", "eid")
        return striped.select("id", "parent", "eid").mapInPandas(run, "id long, parent long, eid long, refused long")

    return propose


def rounds_on_arrays(live: DataFrame, kind: str, round_: int, limit: int) -> DataFrame:
    """The remaining rounds of few ``live(a, b, eid)`` edges, or blobs of them, in one task: the same elections as in the distributed
    rounds, ``sv`` up to round ``limit`` and ``hcs`` from then on.  Rows ``(what, x, y)``: 0 with the id of a
    hook's edge and its round, 1 with an id and its last root, 2 with a round and its live edges."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ends = unpacked(batches).get(0, [])
        if not ends:
            return
        own = None if all(e[2] is None for e in ends) else np.concatenate([e[2] if e[2] is not None else (e[0].astype(np.int64) << 32) | e[1] for e in ends])
        spots = Places([x for e in ends for x in e[:2]])
        ids, key, at = spots.ids, np.empty(sum(len(e[0]) for e in ends), np.int64), 0
        while ends:
            x, y, _ = ends.pop(0)
            x, y = spots.of(x), spots.of(y)
            key[at : at + len(x)] = (np.minimum(x, y).astype(np.int64) << 32) | np.maximum(x, y)
            at += len(x)
        x = y = _ = None
        pa.default_memory_pool().release_unused()  # of the blocks
        if own is None:
            key.sort()
            if len(key) > 1 and (key[1:] == key[:-1]).any():
                key = np.unique(key)
        a, b, eid = (*_split(key), None) if own is None else _merged_pairs([key], [own])
        del key, own
        n = len(ids)
        label, r = np.arange(n, dtype=np.int32), round_
        out = lambda what, x, y: [pa.RecordBatch.from_arrays([pa.array(np.full(len(x[i : i + 65536]), what, np.int32)), pa.array(x[i : i + 65536]), pa.array(y[i : i + 65536])], names=["what", "x", "y"]) for i in range(0, len(x), 65536)]
        ids_of = lambda a, b: (ids[a] << 32) | ids[b]
        while len(a):
            r += 1
            yield from out(2, np.array([r]), np.array([len(a)]))
            # rows are in order of (a, b), so the first row of a place has its least neighbour, and a smaller place
            # comes before a larger one; of repeated places the last one written stays
            row = np.full(n, -1, np.int32)
            if kind != "sv" or r > limit:
                first = np.flatnonzero(np.r_[True, a[1:] != a[:-1]])
                row[a[first]] = first
            row[b[::-1]] = np.arange(len(b) - 1, -1, -1, dtype=np.int32)
            x = np.flatnonzero(row >= 0).astype(np.int32)
            one = row[x]
            del row
            y = a[one]
            y = np.where(y == x, b[one], y)
            e = ids_of(a[one], b[one]) if eid is None else eid[one]
            up = np.arange(n, dtype=np.int32)
            up[x] = y
            hooked = ~((up[y] == x) & (x < y))  # of two that chose each other the smaller stays a root
            up[x[~hooked]] = x[~hooked]
            yield from out(0, e[hooked], np.full(hooked.sum(), r))
            up = settled(up)
            label = up[label]
            keys, eids = [], []
            for at in range(0, len(a), 1 << 22):
                part = slice(at, at + (1 << 22))
                p, q = up[a[part]], up[b[part]]
                apart = p != q
                p, q = p[apart], q[apart]
                keys.append((np.minimum(p, q).astype(np.int64) << 32) | np.maximum(p, q))
                eids.append(ids_of(a[part][apart], b[part][apart]) if eid is None else eid[part][apart])
            del a, b, eid
            a, b, eid = _merged_pairs(keys, eids)
        yield from out(1, ids, ids[label])

    return in_one_task(live if "narrow" in live.columns else pack(live.select("a", "b", "eid"))).mapInArrow(run, "what int, x long, y long")


def _split(key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The halves of keys, made in parts."""
    a, b = np.empty(len(key), np.int32), np.empty(len(key), np.int32)
    for at in range(0, len(key), 1 << 22):
        part = slice(at, at + (1 << 22))
        a[part], b[part] = key[part] >> 32, key[part] & 0xFFFFFFFF
    return a, b


def _merged_pairs(keys: list[np.ndarray], eids: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Both places and the smallest edge id of each pair of places, in order; ``keys`` hold both, and are emptied."""
    key = np.concatenate(keys) if keys else np.array([], np.int64)
    keys.clear()
    turn = np.argsort(key)
    key = key[turn]
    eid = np.concatenate(eids) if eids else key
    eids.clear()
    eid = eid[turn]
    del turn
    first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]]) if len(key) else np.array([], np.int64)
    return *_split(key[first]), np.minimum.reduceat(eid, first) if len(key) else eid


#: Live edges, whatever the input's size, whose remaining rounds one task runs: about 24 bytes each where edge ids are
#: made of both ends, as they are before the first round; else about 60, so fewer of them.
TASK_LIVE, TASK_LATER = 1 << 26, 1 << 23


def contract_loop(
    graph: Graph,
    policy: Policy,
    shrink: bool = True,
    shrink_every: int = 1,
    max_rounds: int | None = None,
    then: Policy | None = None,
    weighted: bool = False,
    finish_edges: int = 0,
    task_live: int = TASK_LIVE,
) -> ForestResult:
    """Runs ``policy`` until no live edge is left.

    ``shrink`` merges parallel live edges every ``shrink_every`` rounds, so that edges inside and
    between grown trees stop costing.  After ``max_rounds`` (twice log2 n and two) the policy ``then``
    takes over: min-neighbour hooking, whose rounds are bounded by log2 n.  Once at most ``finish_edges``
    live edges are left, one task finishes them; 0 keeps to the policy to the end.  The rounds of at most
    ``task_live`` live edges run in one task, if the policy has a form on arrays.
    """
    extra = ["weight"] if weighted else []
    live = graph.edges.select(F.col("src").alias("a"), F.col("dst").alias("b"), "eid", *extra)
    live = live if hasattr(graph.edges, "_staged_at") else stage(live, "live")
    n_live = live.count()
    limit = max_rounds or 2 * max(1, math.ceil(math.log2(max(2, n_live)))) + 2
    hooks_of: list[DataFrame] = []
    maps: list[DataFrame] = []
    log: list[dict] = []
    r = 0
    while n_live:
        if n_live <= finish_edges:
            few = live.select(F.col("a").alias("src"), F.col("b").alias("dst"), "eid", *extra)
            hooks_of.append(stage(local_forests(few.coalesce(1)).select("eid"), "finish"))
            stars = stage(min_labels(live.select(F.col("a").alias("x"), F.col("b").alias("y"))), "stars")
            maps.append(stars.select("id", F.col("root").alias("parent")))
            break
        if n_live <= (task_live if graph.paired and not maps else min(task_live, TASK_LATER)) and shrink and shrink_every == 1 and not weighted and getattr(policy, "on_arrays", None):
            with heavy(n_live):
                rows = stage(rounds_on_arrays(live if maps else graph.packed, policy.on_arrays, r, limit), "last-rounds")
            hooks_of.append(rows.filter("what = 0").select(F.col("x").alias("eid")))
            maps.append(rows.filter("what = 1").select(F.col("x").alias("id"), F.col("y").alias("parent")))
            hooked = {x.y: x["count"] for x in rows.filter("what = 0").groupBy("y").count().collect()}  # a row per round
            log += [{"round": x.x, "live": x.y, "hooks": hooked.get(x.x, 0)} for x in sorted(rows.filter("what = 2").collect(), key=lambda x: x.x)]
            r = log[-1]["round"]
            break
        r += 1
        if r > 4 * limit:
            raise RuntimeError("contraction did not end")
        chosen = policy if r <= limit else (then or hcs_policy())
        hooks = stage(chosen(live, r), "hooks")
        n_hooks = hooks.count()
        entry = {"round": r, "live": n_live, "hooks": n_hooks}
        if "refused" in hooks.columns:
            entry["refused"] = hooks.agg(F.sum("refused")).first()[0] or 0
        if n_hooks:
            hooks_of.append(hooks.select("eid"))
            # without an election the last writer's pointer survives
            pointers = hooks.groupBy("id").agg(F.max_by("parent", "worker").alias("parent")) if "worker" in hooks.columns else hooks.select("id", "parent")
            stars = jump_to_roots(stage(pointers, "jump"))
            maps.append(stars)
            ma = stars.select(F.col("id").alias("a"), F.col("parent").alias("ra"))
            mb = stars.select(F.col("id").alias("b"), F.col("parent").alias("rb"))
            moved = live.join(ma, "a", "left").join(mb, "b", "left").select(
                F.coalesce("ra", "a").alias("p"), F.coalesce("rb", "b").alias("q"), "eid", *extra
            ).filter("p <> q").select(F.least("p", "q").alias("a"), F.greatest("p", "q").alias("b"), "eid", *extra)
            if shrink and r % shrink_every == 0:
                best = moved.groupBy("a", "b").agg(F.min(F.struct(*extra, "eid")).alias("s"))
                moved = best.select("a", "b", "s.eid", *[f"s.{c}" for c in extra])
            nxt = stage(moved, "live")
            drop_stage(live)
            live, n_live = nxt, nxt.count()
        log.append(entry)
    spark = graph.edges.sparkSession
    eids = hooks_of[0] if hooks_of else spark.createDataFrame([], "eid long")
    for h in hooks_of[1:]:
        eids = eids.unionByName(h)
    tree = stage(tree_of(graph, eids), "tree")
    return ForestResult(graph, tree, maps, r, log)


def compose_labels(vertices: DataFrame, maps: list[DataFrame]) -> DataFrame:
    """``(id, root)`` after all rounds; roots that no map names keep themselves."""
    out = vertices.select("id", F.col("id").alias("root"))
    for i, m in enumerate(maps):
        out = out.join(m.select(F.col("id").alias("root"), "parent"), "root", "left").select("id", F.coalesce("parent", "root").alias("root"))
        if i % 4 == 3:
            out = stage(out, "labels")
    return stage(out, "labels")


def sv_forest(graph: Graph, election: str = "min", shrink: bool = True, shrink_every: int = 1, locking: bool = False, stripes: int = 64, task_live: int = TASK_LIVE) -> ForestResult:
    """Graft-and-shortcut with an election (or locks): trees are stars before each graft."""
    policy = locked_policy(stripes) if locking else sv_policy(election)
    return contract_loop(graph, policy, shrink, shrink_every, task_live=task_live)


def hcs_forest(graph: Graph, task_live: int = TASK_LIVE) -> ForestResult:
    return contract_loop(graph, hcs_policy(), task_live=task_live)


def mating_forest(graph: Graph, seed: int = SEED) -> ForestResult:
    # a round hooks a quarter of the roots on average, so more rounds are allowed
    return contract_loop(graph, mating_policy(seed), max_rounds=64)


def star_forest(graph: Graph) -> ForestResult:
    return contract_loop(graph, star_policy())


def hybrid_forest(graph: Graph, plan: tuple[str, ...] = ("mating", "star", "sv"), seed: int = SEED) -> ForestResult:
    return contract_loop(graph, hybrid_policy(plan, seed))


def min_spanning_forest(graph: Graph) -> ForestResult:
    """Cheapest-edge contraction; ``graph.edges`` has ``weight``, ties go by eid."""
    return contract_loop(graph, boruvka_policy(), weighted=True)


def unguarded_policy(workers: int = 8) -> Policy:
    """No election: each worker hooks a root once, by its own edges, and records that edge, without seeing what the
    other workers do in the round.  One pointer survives, all recorded edges stay."""

    def propose(live: DataFrame, round_: int) -> DataFrame:
        p = live.select(F.pmod(F.xxhash64("eid"), F.lit(workers)).alias("worker"), F.greatest("a", "b").alias("id"), F.least("a", "b").alias("parent"), "eid")
        return p.groupBy("worker", "id").agg(F.min(F.struct("parent", "eid")).alias("s")).select("id", "s.parent", "s.eid", "worker")

    return propose


def unguarded_forest(graph: Graph, workers: int = 8) -> ForestResult:
    """Grafting without the election, run to its end: a tree that several workers graft in one round closes
    cycles, so ``tree`` is no forest.  Shows why the election is needed, and tests the validator."""
    return contract_loop(graph, unguarded_policy(workers))


def fast_forest(graph: Graph) -> ForestResult:
    """Forests of the input splits, then min-neighbour contraction, then one task for a bounded remainder."""
    inner = local_forests(graph.edges.select("src", "dst", "eid"))
    r = contract_loop(Graph(graph.vertices, stage(inner, "split-forest"), graph.paired), hcs_policy(), finish_edges=FINISH_EDGES)
    return ForestResult(graph, r.tree if graph.paired else stage(of_ids(graph.edges, r.tree), "tree"), r.maps, r.rounds, r.log)


def components(graph: Graph, method: str = "fast") -> DataFrame:
    """``(id, component)`` with the smallest id of each component, from any method's root column."""
    r = {"fast": fast_forest, "hcs": hcs_forest, "sv": sv_forest, "mating": mating_forest, "star": star_forest, "hybrid": hybrid_forest}[method](graph)
    low = stage(r.labels.groupBy("root").agg(F.min("id").alias("component")), "smallest")
    return r.labels.join(low, "root").select("id", "component")
