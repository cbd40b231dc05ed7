"""The colouring traversal: stub tree, multi-worker expansion, stealing, detection, fallback.

Workers are logical: a round expands all their stacks in one join.  Where ids have locality, a worker that enters
a part of the graph inside one range of ids takes all of it without any exchange, so rounds count the borders
between ranges that a path crosses, not its length.  A vertex's parent was visited earlier by the clock (round,
step), which so strictly falls along parent pointers, and the result has no cycle.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window as W, functions as F

from spanforest.functions.portable import SEED, u01
from spanforest.graph import Graph, tree_of
from spanforest.operators.contract import contract
from spanforest.operators.graft import fast_forest, hcs_forest, min_spanning_forest, sv_forest
from spanforest.operators.merge import range_local_forest
from spanforest.operators.packed import in_one_task, pack, unpacked
from spanforest.operators.sequential import TaskGraph
from spanforest.operators.stealing import IdleDetector, apply_steal, steal_plan
from spanforest.operators.stub import deal_stub, stub_tree, walk_from
from spanforest.operators.unionfind import local_forests, partition_trees
from spanforest.session import drop_stage, heavy, stage

#: Edges with an uncoloured end that are few enough, whatever the input's size, for one task to run the
#: remaining rounds of all workers on: about 16 bytes each while the arrays are built, 8 after it.  Where edge ids are
#: not made of both ends, about 60 and 30 bytes, so fewer of them.
TASK_EDGES, TASK_OTHERS = 1 << 26, 1 << 23
#: Vertices that are sent to all tasks at once: 8 MB.
SENT_IDS = 1 << 20
#: Popped vertices that a round in a task takes one by one instead of by array operations.
SMALL_ROUND = 48
#: Vertices of one range of ids, which one task holds.
RANGE_VERTICES = 250_000
_GROWN = "id long, parent long, eid long, worker int, round int, step long"


@dataclass
class TraversalResult:
    """``grown(id, parent, eid, worker, round, step)`` of the traversal itself, all ``tree`` edges, and the log."""

    graph: Graph
    grown: DataFrame
    tree: DataFrame
    log: Sequence[dict] = field(default_factory=list)
    fallback: str | None = None


def resolve_race(proposals: DataFrame, rule: str = "min", round_: int = 0) -> DataFrame:
    """One parent for each proposed vertex, and ``workers``: how many different workers proposed one.

    ``proposals(dst, src, eid, worker)``; any single proposer is a legal parent.
    """
    s = F.struct("src", "eid", "worker")
    if rule == "min":
        best = F.min(s)
    elif rule == "max":
        best = F.max(s)
    elif rule == "hash":
        best = F.min_by(s, F.struct(u01("race", F.lit(round_), F.col("src"), F.col("dst")), "src"))
    elif rule == "any":
        best = F.any_value(s)
    else:
        raise ValueError(rule)
    won = proposals.groupBy("dst").agg(best.alias("s"), F.min("worker").alias("lo"), F.max("worker").alias("hi"))
    return won.select(F.col("dst").alias("id"), F.col("s.src").alias("parent"), F.col("s.eid").alias("eid"), F.col("s.worker").alias("worker"), (F.col("lo") != F.col("hi")).alias("raced"))


def expand(stack: DataFrame, arcs: DataFrame, seen: list[DataFrame], rule: str = "min", round_: int = 0) -> DataFrame:
    """Newly coloured vertices: neighbours of popped ones, one parent each, less those visited.

    The aggregate runs before the anti joins, so they probe one row per vertex.
    """
    hits = stack.select(F.col("id").alias("src"), "worker").join(arcs, "src").select("dst", "src", "eid", "worker")
    new = resolve_race(hits, rule, round_)
    for s in seen:
        new = new.join(s.select("id"), "id", "left_anti")
    return new


def pop(stack: DataFrame, quantum: int | None, order: str = "lifo") -> DataFrame:
    """Marks the rows that each worker pops: its ``quantum`` newest (or oldest), or all."""
    if quantum is None:
        return stack.withColumn("popped", F.lit(True))
    key = [F.desc("seq"), F.desc("id")] if order == "lifo" else [F.asc("seq"), F.asc("id")]
    return stack.withColumn("popped", F.row_number().over(W.partitionBy("worker").orderBy(*key)) <= quantum)


# --- ranges of ids ------------------------------------------------------------------------------------------
@dataclass
class RangeTrees:
    """Trees inside ranges of ids: ``supermap(id, super_id)`` and ``inner(src, dst, eid)``, their edges."""

    supermap: DataFrame
    inner: DataFrame
    cuts: list[int]

    def part(self, column: str) -> Column:
        return range_of(F.col(column), self.cuts)


def range_of(value: Column, cuts: list[int]) -> Column:
    """Number of the range that ``value`` lies in: a search by halves in sorted ``cuts``."""

    def node(lo: int, hi: int) -> Column:
        if lo == hi:
            return F.lit(lo)
        mid = (lo + hi) // 2
        return F.when(value < cuts[mid], node(lo, mid)).otherwise(node(mid + 1, hi))

    return node(0, len(cuts))


def range_trees(graph: Graph, ranges: int, least_share: float = 0.5) -> RangeTrees | None:
    """Spanning trees inside ``ranges`` equal shares of the ids, or None if fewer than ``least_share`` of the
    edges stay inside one.  Each input split keeps a forest of its edges before they are shuffled."""
    at = [i / ranges for i in range(1, ranges)]
    cuts = sorted(set(graph.vertices.agg(F.percentile_approx("id", F.array(*map(F.lit, at)), 10_000)).first()[0] or [])) if at else []
    if not cuts:
        return None
    own = graph.edges.select("src", "dst", "eid").filter(range_of(F.col("src"), cuts) == range_of(F.col("dst"), cuts))
    if own.count() < least_share * graph.m():
        return None
    inside = local_forests(own).withColumn("part", range_of(F.col("src"), cuts)).repartition(ranges, "part")
    rows = stage(partition_trees(inside.select("src", "dst", "eid")), "range-trees")
    supermap = rows.filter("eid is null").select(F.col("src").alias("id"), F.col("dst").alias("super_id"))
    return RangeTrees(supermap, rows.filter("eid is not null"), cuts)


def unfold(graph: Graph, trees: RangeTrees, grown: DataFrame, ranges: int) -> DataFrame:
    """Rows of all vertices from ``grown`` rows of supervertices: each tree inside a range is walked from the
    vertex at which the traversal entered it, by one task per range."""
    lab = trees.supermap.select(F.col("id").alias("src"), F.col("super_id").alias("s"))
    ends = graph.edges.select("eid", "src", "dst")
    known = grown.filter("eid is not null").join(ends, "eid").join(lab, "src", "left")
    first = F.coalesce("s", "src") == F.col("id")
    step = F.shiftleft(F.col("step"), 32)
    entered = known.select(F.when(first, F.col("src")).otherwise(F.col("dst")).alias("id"), F.when(first, F.col("dst")).otherwise(F.col("src")).alias("parent"), "eid", "worker", "round", step.alias("step"))
    begun = grown.filter("eid is null").select("id", "parent", "eid", "worker", "round", step.alias("step"))
    own = lambda d, c: d.withColumn("part", trees.part(c))
    edge = trees.inner.select(F.col("src").alias("id"), F.col("dst").alias("parent"), "eid", F.lit(None).cast("int").alias("worker"), F.lit(None).cast("int").alias("round"), F.lit(None).cast("long").alias("step"))
    rows = own(entered.unionByName(begun), "id").unionByName(own(edge, "id")).repartition(ranges, "part")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        near: dict[int, list[tuple[int, int]]] = {}
        entries = []
        for b in batches:
            for i, p, e, w, r, s in zip(*(c.to_pylist() for c in b.columns[:6])):
                if w is None:
                    near.setdefault(i, []).append((p, e))
                    near.setdefault(p, []).append((i, e))
                else:
                    entries.append((i, p, e, w, r, s))
        out, todo = [], []
        for entry in entries:
            todo.append(entry)
            while todo:
                v, p, e, w, r, s = todo.pop()
                out.append((v, p, e, w, r, s))
                todo += [(x, v, via, w, r, s + 1) for x, via in near.pop(v, ()) if x in near]
            if len(out) >= 50_000:
                yield _rows(out)
                out = []
        if out:
            yield _rows(out)

    return rows.mapInArrow(run, _GROWN)


def _rows(out: list[tuple]) -> pa.RecordBatch:
    kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int64())
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out), kinds)], names=["id", "parent", "eid", "worker", "round", "step"])


# --- the rounds ---------------------------------------------------------------------------------------------
def _claimed(g: TaskGraph, seen: np.ndarray, at: np.ndarray, who: np.ndarray, rule: str) -> tuple[np.ndarray, ...]:
    """Places that one round colours from the popped ``at``, their parents and workers, and whether workers raced."""
    sizes = g.begin[at + 1] - g.begin[at]
    arc = np.repeat(g.begin[at] - np.r_[0, np.cumsum(sizes)[:-1]], sizes) + np.arange(sizes.sum())
    src, w, dst = np.repeat(at, sizes), np.repeat(who, sizes), g.heads[arc]
    free = ~seen[dst]
    src, w, dst = src[free], w[free], dst[free]
    turn = np.lexsort((-src if rule == "max" else src, dst))
    dst, src, w = dst[turn], src[turn], w[turn]
    new, one = np.unique(dst, return_index=True)
    raced = np.minimum.reduceat(w, one) != np.maximum.reduceat(w, one) if len(new) else np.array([], bool)
    seen[new] = True
    return new, src[one], w[one], raced


def _claimed_few(begin, heads, seen, at: list[int], who: list[int], rule: str) -> tuple[list, ...]:
    """:func:`_claimed` one by one, on lists and views of the arrays: less work where a round has few vertices."""
    best: dict[int, list] = {}
    for v, w in zip(at, who):
        for x in heads[begin[v] : begin[v + 1]]:
            if seen[x]:
                continue
            if (old := best.get(x)) is None:
                best[x] = [v, w, False, w]
                continue
            old[2] = old[2] or old[3] != w
            if (v > old[0]) if rule == "max" else (v < old[0]):
                old[0], old[1] = v, w
    new = sorted(best)
    for x in new:
        seen[x] = True
    got = [best[x] for x in new]
    return new, [x[0] for x in got], [x[1] for x in got], [x[2] for x in got]


def _corridors(begin, heads, seen, at: list[int], limit: int) -> list[list[int]]:
    """Rounds in which every front goes on to one vertex alone, taken at once: for each of ``at`` its next vertices, as
    many of each, which are marked in ``seen``.  Fronts follow vertices of two neighbours until one of them ends,
    branches or meets a coloured vertex; what the others took beyond that is given back."""
    first = []
    for v in at:
        free = [x for x in heads[begin[v] : begin[v + 1]] if not seen[x]]
        if len(free) != 1:
            return []
        first.append(free[0])
    if len(set(first)) < len(first):
        return []
    paths = []
    for x in first:
        seen[x] = True
    for v, x in zip(at, first):
        path = [x]
        while len(path) < limit:
            i = begin[x]
            if begin[x + 1] - i != 2:
                break
            y = heads[i]
            if y == v:
                y = heads[i + 1]
            if seen[y]:
                break
            seen[y] = True
            path.append(y)
            v, x = x, y
        limit = len(path)  # a later front needs no more
        paths.append(path)
    for path in paths:
        for x in path[limit:]:
            seen[x] = False
        del path[limit:]
    return paths


def _popped(at: np.ndarray, who: np.ndarray, seq: np.ndarray, quantum: int, order: str) -> np.ndarray:
    """:func:`pop` on arrays: which rows each worker pops."""
    sign = -1 if order == "lifo" else 1
    turn = np.lexsort((sign * at, sign * seq, who))
    out = np.empty(len(at), bool)
    sizes = np.unique(who, return_counts=True)[1]
    out[turn] = np.arange(len(at)) - np.repeat(np.cumsum(sizes) - sizes, sizes) < quantum
    return out


def _stolen(moves: list, at: np.ndarray, who: np.ndarray, seq: np.ndarray, side: str) -> np.ndarray:
    """:func:`apply_steal` on arrays, by rank in each victim's stack: the workers after it."""
    out = who.copy()
    for thief, victim, first, n in moves:
        own = np.flatnonzero(who == victim)
        own = own[np.lexsort((at[own], seq[own] if side == "bottom" else -seq[own]))]
        out[own[first : first + n]] = thief
    return out


_IN_TASK = {"id": pa.int64(), "parent": pa.int64(), "eid": pa.int64(), "worker": pa.int32(), "round": pa.int32(), "step": pa.int64(), "raced": pa.bool_(), "steals": pa.int64(), "moved": pa.int64()}


def rounds_in_task(
    live: DataFrame, stack: DataFrame | None, round_: int, workers: int, plan_of, rule: str = "min", walk: Callable | None = None, root: int | None = None,
    quantum: int | None = None, order: str = "lifo", side: str = "bottom", serial: int = 0,
) -> DataFrame:
    """The remaining rounds of all workers on few ``live(src, dst, eid)`` edges, or blobs of them, in one task: the same pops, races
    and steals as the distributed rounds, on arrays.  Adds ``raced``, and ``steals`` and ``moved`` of the round.

    Without a ``stack`` the task begins with the stub: ``walk(root, neighbours of)`` gives its vertices, which
    are dealt in turn and come out as round 0.  The root is the least id of an edge unless one is named, which
    need not have an edge.  With a ``quantum`` a round that colours nothing leaves a row without an id."""
    parts = [live if "narrow" in live.columns else pack(live.select("src", "dst", "eid"))]
    if stack is not None:
        parts.append(pack(stack.select("id", "seq", F.col("worker").cast("long")), 1))

    begins = stack is None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = unpacked(batches)
        begun = held.pop(1, []) + [[np.array([], np.int64)] * 3]
        ends = held.pop(0, [])
        start, seq, who = (np.concatenate(x).astype(np.int64, copy=False) for x in zip(*begun))
        if not ends and not len(start):
            return
        turn = np.lexsort((start, seq))
        start, seq, who = start[turn], seq[turn], who[turn]
        g = TaskGraph(ends, np.concatenate([start, np.array([] if root is None else [root], np.int64)]))
        ids, seen = g.ids, np.zeros(len(g.ids), bool)
        if begins:
            stub = walk(int(ids[0]) if root is None else root, g.near)
            start, who, seq = np.array([x[0] for x in stub]), np.arange(len(stub)) % workers + 1, np.arange(len(stub))
            zero = [0] * len(stub)
            columns = (start, [x[1] for x in stub], [x[3] for x in stub], who, zero, seq, [False] * len(stub), zero, zero)
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, _IN_TASK.values())], names=list(_IN_TASK))
        at, who = np.searchsorted(ids, start), who.astype(np.int32)
        seen[at] = True
        begin, heads, flags = memoryview(g.begin), memoryview(g.heads), memoryview(seen)
        few: list[list] = [[] for _ in range(7)]
        r, out, next_seq = round_, [], serial or len(start) + 1

        def rows_of(parts: list[tuple]) -> pa.RecordBatch:
            v, p, w, rounds, raced, steals, moved = (np.concatenate(c) for c in zip(*parts))
            none = v < 0
            columns = ids[v], ids[p], g.via(v, p) if len(g.heads) else p, w, rounds, np.zeros(len(v), np.int64), raced, steals, moved
            masks = [none] * 4 + [None] * 5
            return pa.RecordBatch.from_arrays([pa.array(c, k, mask=x) for c, k, x in zip(columns, _IN_TASK.values(), masks)], names=list(_IN_TASK))

        def gathered() -> list[tuple]:
            kinds = (np.int64, np.int64, np.int32, np.int32, bool, np.int64, np.int64)
            parts = out + ([tuple(np.array(c, k) for c, k in zip(few, kinds))] if few[0] else [])
            out.clear()
            for c in few:
                c.clear()
            return parts

        size, pause, wait, reach = 0, 0, 0, 64
        while len(at):
            r += 1
            if quantum is None and r > wait and len(at) <= workers and len(set(map(int, who))) == len(at):
                # stacks of one vertex each, from which nothing can be stolen
                at = np.asarray(at).tolist()
                if paths := _corridors(begin, heads, flags, at, reach):
                    k = len(paths[0])
                    v = np.array(paths, np.int64).T
                    p = np.concatenate([np.array([at], np.int64), v[:-1]])
                    n, none = v.size, np.zeros(v.size, np.int64)
                    if few[0]:
                        out[:] = gathered()
                    out.append((v.ravel(), p.ravel(), np.tile(np.asarray(who, np.int32), k), np.repeat(np.arange(r, r + k), len(at)), none.astype(bool), none, none))
                    r += k - 1
                    turn = np.argsort(v[-1])
                    at, who = v[-1][turn].tolist(), np.asarray(who)[turn].tolist()
                    pause, reach = (0, min(4 * k, 1 << 16)) if k >= 16 else (2 * pause + 1, 64)
                else:
                    n, pause, reach, k = 0, 2 * pause + 1, 64, 0
                wait = r + min(pause, 1024)
                size += n
                if size >= 50_000:
                    yield rows_of(gathered())
                    size = 0
                if k:
                    continue
            small = quantum is None and len(at) <= SMALL_ROUND
            if small:
                at, who = (x if isinstance(x, list) else x.tolist() for x in (at, who))
                loads: dict[int, int] = {}
                for w in who:
                    loads[w] = loads.get(w, 0) + 1
            else:
                at, who = np.asarray(at, np.int64), np.asarray(who, np.int32)
                loads = {int(w): int(c) for w, c in zip(*np.unique(who, return_counts=True))}
            moves = plan_of(loads, r - 1)
            moved = sum(x[3] for x in moves)
            if small:
                for thief, victim, _, n in moves:
                    for i in [i for i, w in enumerate(who) if w == victim][:n]:
                        who[i] = thief
                at, parents, who, raced = _claimed_few(begin, heads, flags, at, who, rule)
                n = len(at)
                for column, values in zip(few, (at, parents, who, [r] * n, raced, [len(moves)] * n, [moved] * n)):
                    column += values
            else:
                rest = None
                if quantum is None:
                    for thief, victim, _, n in moves:
                        who[np.flatnonzero(who == victim)[:n]] = thief  # the shares of earlier thieves have left the stack
                else:
                    who = _stolen(moves, at, who, seq, side)
                    own = _popped(at, who, seq, quantum, order)
                    rest = at[~own], who[~own], seq[~own]
                    at, who = at[own], who[own]
                at, parents, who, raced = _claimed(g, seen, at, who, rule)
                n = len(at)
                if few[0]:
                    out[:] = gathered()
                if n:
                    out.append((at, parents, who, *(np.full(n, r),), raced, np.full(n, len(moves)), np.full(n, moved)))
                elif quantum is not None:
                    out.append((np.array([-1]), np.array([0]), np.array([0]), np.array([r]), np.array([False]), np.array([len(moves)]), np.array([moved])))
                if rest is not None:
                    fresh = next_seq + ids[at] % (1 << 20)
                    next_seq += 1 << 20
                    at, who, seq = (np.concatenate(x) for x in zip(rest, (at, who, fresh)))
            size += n
            if size >= 50_000:
                yield rows_of(gathered())
                size = 0
        if parts := gathered():
            yield rows_of(parts)

    return in_one_task(*parts).mapInArrow(run, _GROWN + ", raced boolean, steals long, moved long")


class RoundLog(Sequence):
    """The log of distributed rounds, then of those in a task: their number is known, their rows are read when asked for."""

    def __init__(self, first: list[dict], rows: DataFrame, after: int, last: int, workers: int) -> None:
        self.first, self.rows, self.after, self.last, self.workers = first, rows, after, max(after, last), workers
        self._columns = None

    def __len__(self) -> int:
        return len(self.first) + self.last - self.after

    def __getitem__(self, i):
        if isinstance(i, slice):
            return [self[k] for k in range(*i.indices(len(self)))]
        i = range(len(self))[i] - len(self.first)
        if i < 0:
            return self.first[i]
        if self._columns is None:
            busy = F.size(F.collect_set("worker"))  # workers at most
            per = self.rows.filter(F.col("round") > self.after).groupBy("round").agg(
                F.count("id").cast("int").alias("coloured"), F.count_if("raced").cast("int").alias("races"), F.max("steals").cast("int").alias("steals"), F.max("moved").cast("int").alias("moved"), busy.alias("busy")
            )
            self._columns = {k: v.to_numpy() for k, v in zip(("round", "coloured", "races", "steals", "moved", "busy"), per.toArrow().sort_by("round").columns)}  # a row per round
        row = {k: int(v[i]) for k, v in self._columns.items()}
        return {**{k: row[k] for k in ("round", "coloured", "races", "steals", "moved")}, "failed": 0, "idle": self.workers - row["busy"], "loads": {}}


def _union(parts: list[DataFrame]) -> DataFrame:
    whole = parts[0]
    for p in parts[1:]:
        whole = whole.unionByName(p)
    return whole


def steal_forest(
    graph: Graph, workers: int = 8, size_factor: int = 10, seed: int = SEED, steal: bool = True, idle_threshold: int | None = None,
    patience: int = 2, fallback: str = "sv", quantum: int | None = None, order: str = "lifo", rule: str = "min", max_rounds: int | None = None,
    share: float = 0.5, victim: str = "random", attempts: int | None = None, side: str | None = None, stub: DataFrame | None = None, root: int | None = None,
    on_disconnected: str = "forest", local: bool = True, ranges: int | None = None, task_edges: int = TASK_EDGES, buckets: int | None = None,
) -> TraversalResult:
    """Stub walk, dealing, traversal with stealing until all stacks are empty; components that the stub does
    not reach are then spanned by contraction, unless ``on_disconnected`` is ``error``.

    With no ``quantum`` each round takes whole stacks, and only the last two levels can hold a visited
    neighbour.  With ``local`` workers take trees inside ranges of ids as a whole where most edges stay inside
    one (see :func:`range_trees`).  Once at most ``task_edges`` edges have an uncoloured end, one task runs the
    remaining rounds.  With ``buckets`` the arcs become a bucketed table, which no round shuffles again.

    Only when as many workers as ``idle_threshold`` idle, or after ``max_rounds`` (neither is set by default),
    the traversal is halted, its trees become one supervertex, and ``fallback`` (sv, hcs, fast, mst or
    local) finishes; its reason is in the result.
    """
    if on_disconnected not in ("forest", "error"):
        raise ValueError(on_disconnected)
    graph = graph.staged()
    n, m = graph.n(), graph.m()
    if not graph.paired:
        task_edges = min(task_edges, TASK_OTHERS)
    ranges = ranges or max(workers, -(-n // RANGE_VERTICES))
    trees = None
    if local and stub is None and quantum is None and m > task_edges:
        trees = range_trees(graph, ranges)
    if trees is None:
        grown, reached, log, why = _traverse(graph, n, m, workers, size_factor, seed, steal, idle_threshold, patience, quantum, order, rule, max_rounds, share, victim, attempts, side, stub, root, task_edges, buckets)
    else:
        if root is None:
            root = graph.edges.agg(F.min("src")).first()[0]
        found = trees.supermap.filter(F.col("id") == root).first()
        small = contract(graph, trees.supermap)
        over, _, log, why = _traverse(small, small.n(), small.m(), workers, size_factor, seed, steal, idle_threshold, patience, quantum, order, rule, max_rounds, share, victim, attempts, side, None, found.super_id if found else root, task_edges, buckets)
        grown = stage(unfold(graph, trees, over, ranges), "grown")
        reached = grown.count()
    eids = grown.filter("eid is not null").select("eid")
    if why:
        eids = eids.unionByName(fallback_edges(graph, grown, fallback))
    elif reached < n:
        # no edge leads from a finished traversal to what it did not reach
        lost = stage(graph.vertices.select("id").join(grown.select("id"), "id", "left_anti").toDF("src"), "lost")
        lost = F.broadcast(lost) if n - reached <= SENT_IDS else lost
        rest = Graph(graph.vertices, stage(graph.edges.join(lost, "src", "left_semi").select("src", "dst", "eid"), "unreached"), graph.paired)
        if rest.edges.limit(1).count():
            eids = eids.unionByName(fast_forest(rest).tree.select("eid"))
    tree = stage(tree_of(graph, eids), "tree")
    if on_disconnected == "error" and tree.count() != n - 1:
        raise ValueError("the graph is not connected")
    return TraversalResult(graph, grown, tree, log, why)


def _arcs_of(graph: Graph, buckets: int | None) -> tuple[DataFrame, str | None]:
    if buckets is None:
        return stage(graph.arcs(), "arcs"), None
    import uuid

    from spanforest.sources.tables import write_arcs

    name = f"arcs_{uuid.uuid4().hex}"
    write_arcs(graph, name, buckets)
    return graph.edges.sparkSession.table(name), name


def _task_log(first: list[dict], rows: DataFrame, after: int, workers: int) -> tuple[RoundLog, int]:
    """The log that goes on with rounds in a task after round ``after``, and the vertices that those colour."""
    n, last = rows.agg(F.count("id"), F.max("round")).first()
    return RoundLog(first, rows, after, after if last is None else last, workers), n


def _traverse(graph, n, m, workers, size_factor, seed, steal, idle_threshold, patience, quantum, order, rule, max_rounds, share, victim, attempts, side, stub, root, task_edges, buckets):
    """``(id, parent, eid, worker, round, step)`` of the vertices that the stacks reach, their number, the log, and
    why it halted."""
    in_task = (quantum is None or side != "any") and idle_threshold is None and max_rounds is None and rule in ("min", "max")
    own = {"quantum": quantum, "order": order, "side": side or "bottom"}
    plan_of = lambda loads, r: steal_plan(loads, workers, r, seed, share, victim, attempts)[0] if steal and len(loads) < workers else []
    if in_task and stub is None and 0 < m <= task_edges:
        walk = lambda first, near: walk_from(first, near, size_factor * workers, seed=seed)
        with heavy(m):
            whole = stage(rounds_in_task(graph.packed, None, 0, workers, plan_of, rule, walk, root, serial=size_factor * workers + 1, **own), "all-rounds")
        log, reached = _task_log([], whole, 0, workers)
        return whole.filter("id is not null").drop("raced", "steals", "moved"), reached, log, None
    arcs = table = None
    if stub is None:
        arcs, table = _arcs_of(graph, buckets)
        stub = deal_stub(stub_tree(graph, workers, size_factor, seed=seed, root=root, arcs=arcs, n_arcs=2 * m), workers)
    seeds = stage(stub.select("id", F.col("parent").cast("long").alias("parent"), F.col("eid").cast("long").alias("eid"), F.col("worker").cast("int").alias("worker"), F.lit(0).alias("round"), F.col("pos").cast("long").alias("step")), "seeds")
    parts, held, log, why = [seeds], [seeds], [], None
    stack = seeds.select("worker", "id", F.col("step").alias("seq"))
    detector = IdleDetector(idle_threshold, patience) if idle_threshold else None
    loads = {row.worker: row["count"] for row in seeds.groupBy("worker").count().collect()}  # a row per worker
    r, serial, reached, tried = 0, size_factor * workers + 1, sum(loads.values()), None
    while loads:
        moved, failed = [], 0
        if steal and len(loads) < workers:
            moved, failed = steal_plan(loads, workers, r, seed, share, victim, attempts)
        idle = workers - len(loads) - len(moved)
        if detector and (why := detector.observe(idle)):
            break
        if max_rounds is not None and r >= max_rounds:
            why = f"{max_rounds} rounds"
            break
        # the edges that still matter are counted again once the uncoloured vertices have become half as many
        if in_task and n - reached <= task_edges and (m <= task_edges or tried is None or n - reached <= tried / 2):
            tried = n - reached
            done = _union(parts).select("id")
            whole = m <= task_edges and reached <= workers * size_factor
            live = graph.packed if whole else graph.edges.join(done.withColumnRenamed("id", "src"), "src", "left_anti").select("src", "dst", "eid").unionByName(
                graph.edges.join(done.withColumnRenamed("id", "dst"), "dst", "left_anti").join(done.withColumnRenamed("id", "src"), "src", "left_semi").select("src", "dst", "eid")
            )
            few = m <= task_edges or live.limit(task_edges + 1).count() <= task_edges
            if few:
                with heavy(min(m, task_edges)):
                    last = stage(rounds_in_task(live, stack, r, workers, plan_of, rule, serial=serial, **own), "last-rounds")
                parts.append(last.filter("id is not null").drop("raced", "steals", "moved"))
                log, n_last = _task_log(log, last, r, workers)
                reached += n_last
                break
        if arcs is None:
            arcs, table = _arcs_of(graph, buckets)
        if moved:
            stack = apply_steal(stack, moved, side or ("any" if quantum is None else "bottom"), loads, r)
        r += 1
        marked = pop(stack, quantum, order)
        seen = parts[-2:] if quantum is None else parts if len(parts) <= 4 else [_union(parts)]
        new = stage(expand(marked.filter("popped"), arcs, seen, rule, r).withColumn("round", F.lit(r)).withColumn("step", F.lit(0).cast("long")), f"round-{r}")
        seq = F.lit(serial).cast("long") + F.col("id") % (1 << 20)
        serial += 1 << 20
        held.append(new)
        parts.append(new.drop("raced"))
        fresh = new.select("worker", "id", seq.alias("seq"))
        if quantum is None:
            per = new.groupBy("worker").agg(F.count("*").alias("n"), F.count_if("raced").alias("races")).collect()  # a row per worker
            stack, loads = fresh, {x.worker: x.n for x in per}
            coloured, races = sum(loads.values()), sum(x.races for x in per)
        else:
            stack = stage(marked.filter("not popped").drop("popped").unionByName(fresh), "stack")
            loads = {row.worker: row["count"] for row in stack.groupBy("worker").count().collect()}  # a row per worker
            coloured, races = new.agg(F.count("*"), F.count_if("raced")).first()
        reached += coloured
        log.append({"round": r, "coloured": coloured, "races": races, "steals": len(moved), "moved": sum(x[3] for x in moved), "failed": failed, "idle": idle, "loads": loads})
    grown = stage(_union([p.select("id", "parent", "eid", "worker", "round", "step") for p in parts]), "grown")
    for p in held:
        drop_stage(p)
    if table:
        graph.edges.sparkSession.sql(f"DROP TABLE {table}")
    else:
        drop_stage(arcs)  # None if a task had all rounds
    return grown, reached, log, why


def fallback_edges(graph: Graph, grown: DataFrame, method: str = "fast") -> DataFrame:
    """Edges that join the grown tree and all else: the tree becomes one supervertex, another method runs."""
    root = grown.agg(F.min("id")).first()[0]
    small = contract(graph, grown.select("id", F.lit(root).cast("long").alias("super_id")))
    if method == "sv":
        return sv_forest(small).tree.select("eid")
    if method == "mst":
        return min_spanning_forest(Graph(small.vertices, small.edges.withColumn("weight", F.lit(1.0)))).tree.select("eid")
    if method == "local":
        return range_local_forest(small).tree.select("eid")
    if method == "hcs":
        return hcs_forest(small).tree.select("eid")
    return fast_forest(small).tree.select("eid")


def bfs_forest(graph: Graph, roots: DataFrame | None = None, max_rounds: int = 100_000) -> DataFrame:
    """``(id, parent, eid, depth)`` by levels from ``roots(id)`` (default: the smallest vertex); ties of
    parents go to the smallest."""
    arcs = stage(graph.arcs(), "arcs")
    if roots is None:
        roots = graph.vertices.agg(F.min("id").alias("id"))
    level = stage(roots.select("id", F.lit(None).cast("long").alias("parent"), F.lit(None).cast("long").alias("eid"), F.lit(0).alias("depth")), "level")
    parts = [level]
    for d in range(1, max_rounds):
        new = expand(level.select("id", F.lit(1).alias("worker")), arcs, parts[-2:])
        level = stage(new.select("id", "parent", "eid", F.lit(d).alias("depth")), "level")
        if not level.limit(1).count():
            break
        parts.append(level)
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def bfs_depths(graph: Graph) -> DataFrame:
    """``(id, depth)`` of all vertices: each component from its smallest vertex."""
    from spanforest.operators.graft import components

    return bfs_forest(graph, components(graph).filter("id = component").select("id")).select("id", "depth")
