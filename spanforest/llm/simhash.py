"""SimHash near-duplicates: fingerprints, pigeonhole blocks, verified Hamming links, components."""

from __future__ import annotations

import itertools
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, functions as F

from spanforest.llm.batches import short_batches
from spanforest.operators.components import component_labels
from spanforest.session import drop_stage, stage

_WORD = re.compile(rb"[^\x20\x09-\x0D]+")
_UPPER = bytes(range(65, 91))
_LOWER = bytes(range(97, 123))
_FOLD = bytes.maketrans(_UPPER, _LOWER)
_SLICE = 1 << 14  # shingles whose bits are counted at a time


def fingerprint(text: str | None, width: int = 3) -> int:
    """64-bit SimHash of one text: a bit is 1 if more than half of the shingle hashes set it.

    Words are ``[^\\x20\\x09-\\x0D]+`` after lower-casing A-Z, shingles are ``width`` words joined by
    one space (fewer words: the whole sequence), with repeats, hashed by XXH64 with seed 42.
    NULL, empty and blank texts give 0.
    """
    if not text:
        return 0
    words = text.encode("utf-8", "surrogatepass").translate(_FOLD).split(None)  # bytes split: exactly x20, x09-x0D
    n = len(words)
    if not n:
        return 0
    h = xxhash.xxh64_intdigest
    if n <= width:
        return h(b" ".join(words), 42)
    ends, at = [0], 0
    for w in words:
        at += len(w) + 1
        ends.append(at)
    flat = b" ".join(words)
    ones = np.zeros(64, np.int64)
    for lo in range(0, n - width + 1, _SLICE):
        hi = min(lo + _SLICE, n - width + 1)
        got = np.array([h(flat[s : e - 1], 42) for s, e in zip(ends[lo:hi], ends[lo + width : hi + width])], dtype="<u8")
        ones += np.unpackbits(got.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    bits = np.packbits(ones * 2 > n - width + 1, bitorder="little")
    return int(bits.view("<u8")[0])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3) -> DataFrame:
    """``(id, fp)`` with the fingerprint as a signed long; one map over the text, no shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fps = np.fromiter((fingerprint(t.as_py(), width) for t in b.column(1)), np.uint64, b.num_rows)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fps.view(np.int64))], names=["id", "fp"])

    return docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("t")).mapInArrow(
        run, "id long, fp long"
    )


def block_count(n: int, distance: int = 3) -> int:
    """Fewest blocks for which chance collisions stay below one per fingerprint and key.

    With b blocks a pair within ``distance`` bits agrees on at least b - distance of them, so keys
    are all choices of that many blocks.  More fingerprints need longer keys.
    """
    b = distance + 1
    while b < 10 and 64 * (b - distance) / b < np.log2(max(n, 2)) + 1:
        b += 1
    return b


def _block_masks(blocks: int, distance: int) -> list[int]:
    cuts = [64 * i // blocks for i in range(blocks + 1)]
    part = [((1 << (hi - lo)) - 1) << lo for lo, hi in zip(cuts, cuts[1:])]
    return [sum(part[i] for i in chosen) for chosen in itertools.combinations(range(blocks), blocks - distance)]


def _signed(x: int) -> int:
    return x - (1 << 64) if x >= 1 << 63 else x


def links_in_bucket(fps: np.ndarray, ids: np.ndarray, distance: int, rows: int = 512) -> list[tuple[int, int]]:
    """A spanning forest of the links inside one bucket: same components as all links, fewer rows.

    All pairs are compared by XOR and population count, ``rows`` against the rest at a time; a
    search from each unvisited member follows its links, so n - 1 links at most come out.
    """
    n = len(fps)
    todo = np.ones(n, bool)
    out: list[tuple[int, int]] = []
    for s in range(n):
        if not todo[s]:
            continue
        todo[s] = False
        front = np.array([s])
        while len(front):
            reached = []
            for lo in range(0, len(front), rows):
                part = front[lo : lo + rows]
                rest = np.flatnonzero(todo)
                if not len(rest):
                    break
                near = np.bitwise_count(fps[part][:, None] ^ fps[rest][None, :]) <= distance
                hit = near.any(axis=0)
                if hit.any():
                    first = near[:, hit].argmax(axis=0)
                    got = rest[hit]
                    out += zip(ids[part[first]].tolist(), ids[got].tolist())
                    todo[got] = False
                    reached.append(got)
            front = np.concatenate(reached) if reached else np.empty(0, np.int64)
    return out


#: Buckets of more rows are dealt again by longer keys; the longest keys leave at most 2^20 fingerprints in a bucket.
LARGEST_BUCKET, MOST_BLOCKS = 1 << 16, 10


def _bucketed(classes: DataFrame, blocks: int, distance: int, largest: int) -> DataFrame:
    """``(m, k, id, fp)``: fingerprints by their keys, so that each pair within ``distance`` bits meets in a bucket.

    What lies in a bucket of more than ``largest`` rows meets in buckets of longer keys instead: two of them that
    are close agree on one of those too.  Pairs with a row outside share a bucket that is not large.
    """
    keys = F.array(*[F.struct(F.lit(blocks * 1000 + i).alias("m"), F.col("fp").bitwiseAND(F.lit(_signed(m))).alias("k")) for i, m in enumerate(_block_masks(blocks, distance))])
    keyed = classes.select("id", "fp", F.explode(keys).alias("key")).select("key.m", "key.k", "id", "fp")
    if blocks >= MOST_BLOCKS:
        return keyed
    large = stage(keyed.groupBy("m", "k").agg(F.count("*").alias("n")).filter(F.col("n") > largest).select("m", "k"), "large-buckets")
    if not large.limit(1).count():
        return keyed
    inside = stage(keyed.join(large, ["m", "k"], "left_semi").select("id", "fp").distinct(), "in-large-buckets")
    return keyed.join(large, ["m", "k"], "left_anti").unionByName(_bucketed(inside, min(blocks + 2, MOST_BLOCKS), distance, largest))


def hamming_links(classes: DataFrame, n: int, distance: int = 3, largest: int = LARGEST_BUCKET) -> DataFrame:
    """Links between distinct fingerprints ``classes(id, fp)`` at ``distance`` bits or fewer.

    Pigeonhole keys are made by masking; each key's bucket is verified by Hamming distance where
    it lies, streaming sorted buckets, and gives a spanning forest of its links.  Large buckets are
    split by longer keys first (:func:`_bucketed`), with the same links.
    """
    keyed = _bucketed(classes, block_count(n, distance), distance, largest)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []

        def flush(table: np.ndarray) -> pa.RecordBatch:
            m, k, ids, fps = table
            cut = np.flatnonzero((m[1:] != m[:-1]) | (k[1:] != k[:-1])) + 1
            starts, ends = np.r_[0, cut], np.r_[cut, len(m)]
            big = np.flatnonzero(ends - starts > 1)
            pairs: list[tuple[int, int]] = []
            for g in big:
                s, e = starts[g], ends[g]
                if e - s == 2:
                    if int(fps[s] ^ fps[s + 1]).bit_count() <= distance:
                        pairs.append((int(ids[s]), int(ids[s + 1])))
                else:
                    pairs += links_in_bucket(fps[s:e], ids[s:e], distance)
            got = np.array(pairs, np.int64).reshape(-1, 2)
            return pa.RecordBatch.from_arrays([pa.array(got[:, 0]), pa.array(got[:, 1])], names=["src", "dst"])

        for b in batches:
            if not b.num_rows:
                continue
            m, k, ids = (b.column(i).to_numpy(zero_copy_only=False).astype(np.int64) for i in range(3))
            fps = b.column(3).to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64)
            now = np.vstack([m, k, ids, fps.view(np.int64)])
            last = np.flatnonzero((m != m[-1]) | (k != k[-1]))
            cut = last[-1] + 1 if len(last) else 0  # the last bucket may go on in the next batch
            if held and (held[0][0, 0] != m[0] or held[0][1, 0] != k[0]):
                t = np.hstack(held)
                yield flush((t[0], t[1], t[2], t[3].view(np.uint64)))
                held = []
            if cut:
                t = np.hstack([*held, now[:, :cut]])
                yield flush((t[0], t[1], t[2], t[3].view(np.uint64)))
                held = []
            held.append(now[:, cut:])
        if held:
            t = np.hstack(held)
            yield flush((t[0], t[1], t[2], t[3].view(np.uint64)))

    spread = keyed.repartition("m", "k").sortWithinPartitions("m", "k")
    return spread.mapInArrow(run, "src long, dst long")


# --- similarity beyond a few bits -----------------------------------------------------------------------------
#: Shingle minima of one document, and how many agree in a key: texts of Jaccard similarity 0.8 share a key with
#: probability 0.9998 (0.41 for one key of four, 16 keys).
MINIMA, PER_KEY = 64, 4
_MIX = np.random.default_rng(42).integers(1, 1 << 63, size=(MINIMA, 2), dtype=np.uint64) | np.uint64(1)


def shingle_set(text: str | None, width: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the shingles of one text, by the words and shingles of :func:`fingerprint`."""
    words = (text or "").encode("utf-8", "surrogatepass").translate(_FOLD).split(None)
    if not words:
        return np.zeros(0, np.uint64)
    h = xxhash.xxh64_intdigest
    n = max(len(words) - width + 1, 1)
    return np.unique(np.fromiter((h(b" ".join(words[i : i + width]), 42) for i in range(n)), np.uint64, n))


def minima(shingles: np.ndarray) -> np.ndarray:
    """Least value of the shingles under each of ``MINIMA`` mixes."""
    low = np.full(MINIMA, np.iinfo(np.uint64).max, np.uint64)
    for at in range(0, len(shingles), 4096):
        x = shingles[at : at + 4096][None, :] * _MIX[:, :1] + _MIX[:, 1:]
        low = np.minimum(low, (x ^ (x >> np.uint64(29))).min(axis=1))
    return low


def _leaders(members: list[tuple[int, np.ndarray]], least: float) -> list[tuple[int, int]]:
    """Pairs of (leader, member) in one bucket: the member of smallest id leads all that agree with it on the share
    ``least`` of their minima, then the smallest of the others, until all are led."""
    ids = np.array([m[0] for m in members])
    low = np.stack([m[1] for m in members])
    left, out = np.argsort(ids, kind="stable"), []
    while len(left) > 1:
        near = (low[left] == low[left[0]]).mean(axis=1) >= least
        near[0] = True
        out += [(int(ids[left[0]]), int(i)) for i in ids[left[near]][1:]]
        left = left[~near]
    return out


def similar_links(classes: DataFrame, similarity: float = 0.8, width: int = 5, slack: float = 0.15) -> DataFrame:
    """``(src, dst, jaccard)``: links between ``classes(id, t)`` whose distinct shingles have a Jaccard similarity of
    ``similarity`` or more, exact for each pair that is compared.

    Documents meet in buckets of four equal minima.  In a bucket each one is compared with its leader alone, so a
    bucket of n near copies gives n - 1 pairs and not n squared; the 16 buckets of a document have leaders of
    their own.  Minima that agree on ``similarity - slack`` make a candidate, its shingles decide.
    """

    def sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out: list[tuple] = []
            for i, t in zip(b.column(0).to_pylist(), b.column(1)):
                s = shingle_set(t.as_py(), width)
                if len(s):
                    low = minima(s)
                    raw = low.astype(np.uint8).tobytes()  # a byte of each serves for comparison, once per document
                    out += [(xxhash.xxh64_intdigest(k.tobytes(), j) - (1 << 63), i, None if j else raw) for j, k in enumerate(low.reshape(-1, PER_KEY))]
            yield _columns(out, _SKETCH)

    def pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = ((k, i, raw.as_py()) for b in batches for k, i, raw in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2)))
        out: list[tuple] = []
        for _, same in itertools.groupby(rows, key=lambda x: x[0]):
            out += _leaders([(i, np.frombuffer(raw, np.uint8)) for _, i, raw in same], similarity - slack)
            if len(out) >= 10_000:
                yield _columns(out, _PAIR)
                out = []
        yield _columns(out, _PAIR)

    keyed = stage(classes.select("id", "t").mapInArrow(sketch, "k long, id long, low binary"), "minima")
    # keys of one document alone go before anything is gathered by key
    shared = keyed.groupBy("k").agg(F.count("*").alias("n")).filter("n > 1").select("k")
    low = keyed.filter("low is not null").select("id", "low")
    met = keyed.select("k", "id").join(shared, "k", "left_semi").join(low, "id").select("k", "id", "low").repartition("k").sortWithinPartitions("k", "id")
    found = stage(met.mapInArrow(pairs, "src long, dst long").filter("src <> dst").distinct(), "candidates")
    drop_stage(keyed)

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, own = None, None
        for b in batches:
            out = []
            for s, d, x, y in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), b.column(3)):
                if s != last:
                    last, own = s, shingle_set(x.as_py(), width)
                other = shingle_set(y.as_py(), width)
                both = len(np.intersect1d(own, other, assume_unique=True))
                j = both / max(len(own) + len(other) - both, 1)
                if j >= similarity:
                    out.append((s, d, j))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out), (pa.int64(), pa.int64(), pa.float64()))], names=["src", "dst", "jaccard"])

    left = classes.select(F.col("id").alias("src"), F.col("t").alias("x"))
    right = classes.select(F.col("id").alias("dst"), F.col("t").alias("y"))
    both = found.join(left, "src").join(right, "dst").select("src", "dst", "x", "y")
    return both.mapInArrow(verify, "src long, dst long, jaccard double")


_SKETCH = (("k", pa.int64()), ("id", pa.int64()), ("low", pa.binary()))
_PAIR = (("src", pa.int64()), ("dst", pa.int64()))


def _columns(rows: list[tuple], kinds: tuple) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, (_, k) in zip(zip(*rows) if rows else [[]] * len(kinds), kinds)], names=[n for n, _ in kinds])


def near_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 5, distance: int = 3, similarity: float = 0.8) -> DataFrame:
    """``(id, component_id)``: documents chained by fingerprints that differ in ``distance`` bits or fewer, or by
    distinct shingles of ``width`` words with a Jaccard similarity of ``similarity`` or more.

    At a similarity of 0.8 fingerprints differ in about 10 of 64 bits, which no split into blocks can search; what the
    pigeonhole blocks leave is found by shared minima (:func:`similar_links`).  One document stands for
    each class of equal fingerprints, as in :func:`simhash_components`; texts without a word form one class.
    Rows without an id have no component; rows that repeat an id are one document for each of their
    texts; an empty table gives an empty result; further columns are ignored.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("t")).filter("id is not null")
    with short_batches(docs.sparkSession):
        marked = stage(fingerprints(rows, "id", "t", width), "simhash")
        classes = stage(marked.groupBy("fp").agg(F.min("id").alias("id")), "classes")
        near = hamming_links(classes, classes.count(), distance)
        same = marked.join(classes.select("fp", F.col("id").alias("src")), "fp").filter("id <> src").select("src", F.col("id").alias("dst"))
        texts = rows.join(classes.select(F.col("id").alias("rep")).distinct(), F.col("id") == F.col("rep"), "left_semi")
        wide = similar_links(texts, similarity, width).select("src", "dst")
        roots = component_labels(near.unionByName(same).unionByName(wide))
    return marked.select("id").distinct().join(roots, "id", "left").select("id", F.coalesce("root", "id").alias("component_id"))


def simhash_components(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3, distance: int = 3
) -> DataFrame:
    """``(id, fingerprint, component_id)``: documents whose fingerprints chain by ``distance`` bits or fewer.

    Equal fingerprints form one class first (a partial minimum per fingerprint), so copies never
    meet pairwise.  Classes are linked by :func:`hamming_links`, chained by contraction, and the
    class table joins back to the documents.  ``component_id`` is the smallest id reachable.
    NULL, empty and wordless texts have fingerprint 0 and are linked like any other; rows that
    repeat an id stay as rows of one component; rows without an id have none; an empty table
    gives an empty result; further columns are ignored.
    """
    marked = stage(fingerprints(docs, id_col, text_col, width), "simhash")
    classes = stage(marked.groupBy("fp").agg(F.min("id").alias("id")), "classes")
    links = hamming_links(classes.filter("id is not null"), classes.count(), distance)
    roots = component_labels(links)
    by_class = stage(
        classes.join(roots, "id", "left").select(F.col("fp").alias("class_fp"), F.coalesce("root", "id").alias("component_id")), "by_class"
    )
    drop_stage(classes)
    out = marked.join(by_class, F.col("fp") == F.col("class_fp"))
    return out.select("id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
