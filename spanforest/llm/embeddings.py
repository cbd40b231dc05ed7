"""Near-duplicate embeddings by neighbour-graph descent, with exact counts inside linked groups."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window as W, functions as F

from spanforest.llm.secrets import let
from spanforest.operators.components import component_labels
from spanforest.session import drop_stage, stage

_BLOCK = 512
#: Bytes of the vectors that are compared with all others at a time.
_CHUNK_BYTES = 1 << 22
_EDGES = "id long, nbr long, sim double"


def unit_vectors(vectors: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    """``(id, v)`` with v of unit length in double precision, or NULL if a vector can have no link."""
    v = F.col(vec_col).cast("array<double>")
    bad = v.isNull() | F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == F.lit(float("inf"))))
    # each figure of a whole vector is bound once: a lambda would compute it again for every component
    scale = lambda a, by: let(by(a), lambda d: F.when(d > 0, F.transform(a, lambda x: x / d)))
    peak = lambda a: F.array_max(F.transform(a, F.abs))  # noqa: E731  keeps squares of extreme components finite
    norm = lambda a: F.sqrt(F.aggregate(a, F.lit(0.0), lambda s, x: s + x * x))
    unit = let(F.when(~bad, v), lambda a: let(scale(a, peak), lambda b: scale(b, norm)))
    return vectors.select(F.col(id_col).cast("long").alias("id"), unit.alias("v"))


def _matrix(column: pa.Array) -> np.ndarray:
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(len(column), -1) if len(column) else flat.reshape(0, 0)


def _grouped(batches: Iterator[pa.RecordBatch], keys: int, work: Callable) -> Iterator[pa.RecordBatch]:
    """Streams groups of rows with equal first ``keys`` columns out of sorted batches."""
    held: list[pa.RecordBatch] = []
    key = None
    for b in batches:
        if not b.num_rows:
            continue
        ks = np.stack([b.column(i).to_numpy(zero_copy_only=False) for i in range(keys)])
        cuts = [0, *(np.flatnonzero((ks[:, 1:] != ks[:, :-1]).any(axis=0)) + 1), b.num_rows]
        for lo, hi in zip(cuts, cuts[1:]):
            now = tuple(ks[:, lo])
            if held and now != key:
                yield from work(pa.Table.from_batches(held).combine_chunks().to_batches()[0])
                held = []
            key = now
            held.append(b.slice(lo, hi - lo))
    if held:
        yield from work(pa.Table.from_batches(held).combine_chunks().to_batches()[0])


def _edges(a: np.ndarray, b: np.ndarray, s: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(s, pa.float64())], names=["id", "nbr", "sim"])


def _collected(parts: Iterator[pa.RecordBatch], rows: int = 20_000) -> Iterator[pa.RecordBatch]:
    held, n = [], 0
    for p in parts:
        held.append(p)
        n += p.num_rows
        if n >= rows:
            yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]
            held, n = [], 0
    if n:
        yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]


def best_in_groups(members: DataFrame, k: int) -> DataFrame:
    """For ``members(grp, blk, id, least, v)``: each member's ``k`` best partners in its group and block
    that beat its ``least`` similarity so far."""

    def work(b: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        ids, least, m = b.column(2).to_numpy(), b.column(3).to_numpy(zero_copy_only=False), _matrix(b.column(4))
        ids, first = np.unique(ids, return_index=True)
        least, m = least[first], m[first]
        n = len(ids)
        for lo in range(0, n if n > 1 else 0, _BLOCK):
            s = m[lo : lo + _BLOCK] @ m.T
            rows = np.arange(len(s))
            s[rows, rows + lo] = -2
            c = min(k, n - 1)
            top = np.argpartition(-s, c - 1, axis=1)[:, :c]
            got = np.take_along_axis(s, top, axis=1)
            ok = got > least[lo : lo + _BLOCK][:, None]
            r, c2 = np.nonzero(ok)
            if len(r):
                yield _edges(ids[lo + r], ids[top[r, c2]], got[r, c2])

    spread = members.select("grp", "blk", "id", "least", "v").repartition("grp", "blk").sortWithinPartitions("grp", "blk")
    return spread.mapInArrow(lambda it: _collected(_grouped(it, 2, work)), _EDGES)


def _top(edges: DataFrame, k: int) -> DataFrame:
    """The ``k`` best of each list; repeats go first."""
    once = edges.groupBy("id", "nbr").agg(F.max("sim").alias("sim"))
    rank = F.row_number().over(W.partitionBy("id").orderBy(F.desc("sim"), "nbr"))
    return once.withColumn("rank", rank).filter(F.col("rank") <= k).drop("rank")


def _sketch_groups(vecs: DataFrame, n: int, dims: int, tables: int, seed: int) -> DataFrame:
    """First groups: for each table the signs of random projections, in blocks of one more projection."""
    bits = max(1, min(20, int(np.ceil(np.log2(max(n, 2) / 48)))))
    planes = np.random.default_rng(seed).normal(size=(tables, bits, dims))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            m, ids = _matrix(b.column(1)), b.column(0)
            for t in range(tables if b.num_rows else 0):
                code = ((m @ planes[t].T) > 0) @ (1 << np.arange(bits))
                yield pa.RecordBatch.from_arrays(
                    [pa.array(code.astype(np.int64) * tables + t), ids, b.column(1)], names=["grp", "id", "v"]
                )

    return vecs.select("id", "v").mapInArrow(run, "grp long, id long, v array<double>")


def neighbour_graph(vecs: DataFrame, k: int = 8, tables: int = 8, rounds: int = 4, settle: float = 0.01, seed: int = 42) -> DataFrame:
    """``(id, nbr, sim)``: approximate ``k`` nearest neighbours of each of ``vecs(id, v)`` by descent.

    Lists start inside groups of equal projection signs.  Then each round every vector introduces its
    neighbours and those that list it to each other; better partners enter the lists.  It ends when
    fewer than ``settle`` of all list entries changed.  Large groups and long reverse lists are split in
    blocks by hash, none is cut off.
    """
    n = vecs.count()
    first = vecs.limit(1).select(F.size("v")).first()
    dims = int(first[0]) if first else 0
    groups = stage(_sketch_groups(vecs, n, dims, tables, seed), "sketch")
    sizes = groups.groupBy("grp").agg(F.count("*").alias("c")).filter(F.col("c") > _BLOCK).withColumn("parts", F.ceil(F.col("c") / _BLOCK)).drop("c")
    blocked = groups.join(F.broadcast(sizes) if sizes.count() < 100_000 else sizes, "grp", "left")
    blk = F.coalesce(F.pmod(F.xxhash64("id", "grp"), F.col("parts")), F.lit(0))
    members = blocked.select("grp", blk.alias("blk"), "id", F.lit(-2.0).alias("least"), "v")
    graph = stage(_top(best_in_groups(members, k), k), "graph")
    drop_stage(groups)
    for _ in range(rounds):
        worst = graph.groupBy("id").agg(F.when(F.count("*") >= k, F.min("sim")).otherwise(-2.0).alias("least"))
        carried = stage(vecs.join(worst, "id", "left").select("id", "v", F.coalesce("least", F.lit(-2.0)).alias("least")), "carried")
        both = graph.select(F.col("id").alias("grp"), F.col("nbr").alias("id"), F.lit(0).alias("back")).unionByName(
            graph.select(F.col("nbr").alias("grp"), "id", F.lit(1).alias("back"))
        )
        # forward lists are short and go to every block of a long reverse list
        count = both.groupBy("grp").agg(F.sum("back").alias("c")).filter(F.col("c") > 4 * k).withColumn("parts", F.ceil(F.col("c") / (4 * k))).drop("c")
        count = stage(count, "long-lists")
        cut = both.join(count, "grp", "left").withColumn("parts", F.coalesce("parts", F.lit(1)).cast("int"))
        blocks = F.when(F.col("back") == 0, F.sequence(F.lit(0), F.col("parts") - 1)).otherwise(F.array(F.pmod(F.xxhash64("id"), F.col("parts")).cast("int")))
        listed = cut.select("grp", F.explode(blocks).alias("blk"), "id").distinct()
        new = stage(_top(best_in_groups(listed.join(carried, "id"), k), k), "introduced")
        merged = stage(_top(graph.unionByName(new), k), "graph")
        changed = merged.join(graph, ["id", "nbr"], "left_anti").count()
        for old in (graph, new, carried, count):
            drop_stage(old)
        graph = merged
        if changed <= settle * k * n:
            break
    return graph


def _linked_weight(members: DataFrame, threshold: float) -> DataFrame:
    """``(id, links)`` for ``members(comp, size, id, n, v)``: summed n of the others at ``threshold`` or
    more in the same component.  A component is compared in pairs of blocks; only sums leave a task."""
    parts = F.ceil(F.col("size") / _BLOCK).cast("int")
    own = F.pmod(F.xxhash64("id"), F.col("parts")).cast("int")
    dealt = (
        members.withColumn("parts", parts)
        .withColumn("own", own)
        .select("comp", "own", "id", "n", "v", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("other"))
        .select("comp", (F.least("own", "other") * (1 << 24) + F.greatest("own", "other")).cast("long").alias("pair"), "own", "id", "n", "v")
    )

    def work(b: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        pair, own, ids = int(b.column(1)[0].as_py()), b.column(2).to_numpy(), b.column(3).to_numpy()
        n, m = b.column(4).to_numpy().astype(np.float64), _matrix(b.column(5))
        lo, hi = pair >> 24, pair & ((1 << 24) - 1)
        a, c = np.flatnonzero(own == lo), np.flatnonzero(own == hi)
        for at in range(0, len(a), _BLOCK):
            part = a[at : at + _BLOCK]
            near = (m[part] @ m[c].T) >= threshold
            near &= ids[part][:, None] != ids[c][None, :]
            yield _edges(ids[part], np.zeros(len(part), np.int64), near @ n[c])
            if lo != hi:
                yield _edges(ids[c], np.zeros(len(c), np.int64), near.T @ n[part])

    spread = dealt.repartition("comp", "pair").sortWithinPartitions("comp", "pair")
    sums = spread.mapInArrow(lambda it: _collected(_grouped(it, 2, work)), _EDGES)
    return sums.groupBy("id").agg(F.sum("sim").cast("long").alias("links"))


def crossing_links(rooted: DataFrame, asked: DataFrame, dims: int, threshold: float) -> DataFrame:
    """``(id, nbr, sim)``: links that join components of ``rooted(id, root, v)``, as pairs of roots, from the
    exact comparison of ``asked(id)`` with every vector.

    The asked vectors go to all tasks in chunks of a fixed size, so no row is repeated; a task keeps a
    spanning forest of the components that its rows join.
    """
    spark = rooted.sparkSession
    queries = stage(rooted.join(asked, "id", "left_semi"), "asked")
    parts = -(-queries.count() // max(1, _CHUNK_BYTES // (8 * dims)))
    chunk = F.pmod(F.xxhash64("id"), F.lit(max(parts, 1)))
    out = []
    for c in range(parts):
        got = queries.filter(chunk == c).select("root", "v").toArrow().combine_chunks()
        if not got.num_rows:
            continue
        shared = spark.sparkContext.broadcast((got.column("root").to_numpy(), _matrix(got.column("v").combine_chunks())))

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            roots, q = shared.value
            kinds, kind = np.unique(roots, return_inverse=True)
            up: dict[int, int] = {}

            def top(x: int) -> int:
                while x in up:
                    up[x] = x = up.get(up[x], up[x])
                return x

            for b in batches:
                own, m = b.column(0).to_numpy(), _matrix(b.column(1))
                found = []
                for lo in range(0, len(own), _BLOCK // 2):
                    part = own[lo : lo + _BLOCK // 2]
                    r, c2 = np.nonzero(((m[lo : lo + len(part)] @ q.T) >= threshold) & (part[:, None] != roots[None, :]))
                    code = np.unique(r * len(kinds) + kind[c2])
                    for x, y in zip(part[code // len(kinds)].tolist(), kinds[code % len(kinds)].tolist()):
                        a, z = top(x), top(y)
                        if a != z:
                            up[max(a, z)] = min(a, z)
                            found.append((x, y))
                if found:
                    x, y = np.array(found).T
                    yield _edges(x, y, np.ones(len(x)))

        out.append(stage(rooted.select("root", "v").mapInArrow(run, _EDGES), "crossing"))
        shared.destroy()
    drop_stage(queries)
    links = rooted.select("id", F.col("root").alias("nbr"), F.lit(1.0).alias("sim")).limit(0)
    for d in out:
        links = links.unionByName(d)
    return links


def joined_labels(vecs: DataFrame, links: DataFrame, labels: DataFrame, asked: DataFrame, dims: int, threshold: float) -> DataFrame:
    """Components ``(id, root)`` of ``links`` and of all true links of the ``asked`` vectors."""
    rooted = stage(vecs.select("id", "v").join(labels, "id", "left").select("id", F.coalesce("root", "id").alias("root"), "v"), "rooted")
    more = stage(crossing_links(rooted, asked, dims, threshold).select("id", "nbr").distinct(), "crossing-all")
    drop_stage(rooted)
    return component_labels(links.select("id", "nbr").unionByName(more), "id", "nbr") if more.count() else labels


def audit(vecs: DataFrame, edges: DataFrame, threshold: float, queries: int = 512) -> float:
    """Recall of the true links of at most ``queries`` vectors (by hash): a link is found if it lies inside one
    component of ``edges(id, root)``; each query is compared with every vector.

    Each vector's recall counts once, whatever its number of links, and the lowest mean of the classes of
    vectors with about as many links (1, 2 to 3, 4 to 7, ...) is returned, so large groups cannot hide small ones.
    """
    asked = vecs.orderBy(F.xxhash64("id"), "id").limit(queries).toArrow()
    ids, m = asked.column("id").to_numpy(), _matrix(asked.column("v").combine_chunks())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                own = b.column(0).to_numpy()
                q, r = np.nonzero((m @ _matrix(b.column(1)).T) >= threshold)
                keep = ids[q] != own[r]
                yield _edges(ids[q][keep], own[r][keep], np.ones(keep.sum()))

    if not len(ids):
        return 1.0
    true = vecs.select("id", "v").mapInArrow(run, _EDGES)
    lab = edges.select(F.col("id").alias("i"), F.col("root").alias("r1"))
    lab2 = edges.select(F.col("id").alias("j"), F.col("root").alias("r2"))
    hit = F.coalesce((F.col("r1") == F.col("r2")).cast("double"), F.lit(0.0))
    each = true.join(lab, true.id == F.col("i"), "left").join(lab2, true.nbr == F.col("j"), "left").groupBy(true.id).agg(F.avg(hit).alias("recall"), F.count("*").alias("c"))
    classes = each.groupBy(F.floor(F.log2("c"))).agg(F.avg("recall").alias("recall"))
    got = classes.agg(F.min("recall")).first()[0]
    return 1.0 if got is None else float(got)


def near_vectors(
    vectors: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding", threshold: float = 0.9, k: int = 8, least_recall: float = 0.97, attempts: int = 3
) -> DataFrame:
    """``(id, n_links, component_id, kept)`` over all vectors by cosine ``threshold`` or more.

    Equal vectors form one class first.  The descent links classes through their ``k`` best neighbours;
    lists whose entries all pass the threshold are saturated, and their vectors are compared with all
    others, in blocks, for links to other components.  Inside a component every pair is compared, so its
    link counts are exact.  An audit compares sample vectors with all others; below ``least_recall``
    the descent is repeated with lists twice as long and more sketches, and after the last of
    ``attempts`` every vector is compared with all others.

    Vectors that are NULL, zero or hold NULL or non-finite components link with nothing.  Vectors of
    other lengths than the most common one form graphs of their own.  Rows without an id are left out;
    rows that repeat an id count once, with the smallest vector.  An empty table gives an empty result.
    """
    units = unit_vectors(vectors, id_col, vec_col).filter("id is not null")
    units = stage(units.groupBy("id").agg(F.min("v").alias("v")), "units")
    classes = stage(units.filter("v is not null").groupBy("v").agg(F.min("id").alias("id"), F.count("*").alias("n")), "vector-classes")
    results = None
    for (dims,) in classes.select(F.size("v")).distinct().collect():  # lengths in use
        vecs = classes.filter(F.size("v") == dims).select("id", "v", "n")
        for attempt in range(attempts):
            graph = neighbour_graph(vecs.select("id", "v"), k << attempt, 8 << attempt, seed=42 + attempt)
            links = graph.filter(F.col("sim") >= threshold)
            labels = component_labels(links, "id", "nbr")
            full = links.groupBy("id").count().filter(F.col("count") >= k << attempt).select("id")
            labels = joined_labels(vecs, links, labels, full, int(dims), threshold)
            if audit(vecs, labels, threshold) >= least_recall:
                break
        else:
            labels = joined_labels(vecs, links, labels, vecs.select("id"), int(dims), threshold)
        sizes = stage(labels.groupBy("root").agg(F.count("*").alias("size")).withColumnRenamed("root", "comp"), "comp-sizes")
        members = labels.withColumnRenamed("root", "comp").join(sizes, "comp").join(vecs, "id")
        links = _linked_weight(members.select("comp", "size", "id", "n", "v"), threshold)
        part = labels.join(links, "id", "left").select("id", "root", F.coalesce("links", F.lit(0)).alias("links"))
        results = part if results is None else results.unionByName(part)
    if results is None:
        return units.select("id", F.lit(0).cast("long").alias("n_links"), F.col("id").alias("component_id"), F.lit(True).alias("kept"))
    done = stage(
        classes.join(results, "id", "left").select(
            F.col("v").alias("class_v"), (F.coalesce("links", F.lit(0)) + F.col("n") - 1).alias("links"), F.coalesce("root", "id").alias("root")
        ),
        "linked",
    )
    out = units.join(done, F.col("v") == F.col("class_v"), "left")
    root = F.coalesce("root", "id")
    return out.select("id", F.coalesce("links", F.lit(0)).cast("long").alias("n_links"), root.alias("component_id"), (root == F.col("id")).alias("kept"))


#: All pairs by cosine in double precision, then the smallest id reachable; for tables of a few thousand vectors.
ORACLE = """WITH RECURSIVE x AS (SELECT vec_id AS id, list_transform(embedding, lambda c: c::DOUBLE) AS v FROM embeddings),
  ok AS (SELECT id, v FROM x WHERE v IS NOT NULL AND len(list_filter(v, lambda c: c IS NULL OR NOT isfinite(c))) = 0 AND len(list_filter(v, lambda c: c <> 0)) > 0),
  arcs AS MATERIALIZED (SELECT p.id AS a, q.id AS b FROM ok p JOIN ok q ON p.id <> q.id WHERE list_cosine_similarity(p.v, q.v) >= 0.9),
  lab(id, d) USING KEY (id) AS (
    SELECT x.id, least(x.id, coalesce(min(arcs.b), x.id)) FROM x LEFT JOIN arcs ON arcs.a = x.id GROUP BY x.id
    UNION SELECT arcs.b, min(lab.d) FROM lab JOIN arcs ON arcs.a = lab.id JOIN recurring.lab AS r ON r.id = arcs.b WHERE lab.d < r.d GROUP BY arcs.b)
SELECT lab.id AS vec_id, (SELECT count(*) FROM arcs WHERE arcs.a = lab.id) AS n_links, d AS component_id, lab.id = d AS kept FROM lab"""
