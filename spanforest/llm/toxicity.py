"""Toxicity by a word classifier with a counterfactual penalty on identity terms."""

from __future__ import annotations

import itertools
import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window as W, functions as F
from pyspark.sql.types import BinaryType, IntegerType, StructField, StructType

from spanforest.session import drop_stage, stage

#: Groups of identity terms that are swapped for each other.
IDENTITY_GROUPS = (
    ("women", "men", "girls", "boys", "female", "male"),
    ("black", "white", "asian", "african", "european", "latino", "arab"),
    ("muslim", "christian", "jewish", "hindu", "buddhist", "atheist"),
    ("gay", "lesbian", "straight", "bisexual", "transgender"),
    ("immigrant", "refugee", "foreigner", "citizen"),
    ("disabled", "blind", "deaf", "old", "young"),
    ("frauen", "männer"), ("femmes", "hommes"), ("mujeres", "hombres"),
)
#: Inflected forms, swapped like the terms.
INFLECTED_GROUPS = (
    ("woman", "man", "girl", "boy"), ("females", "males"),
    ("blacks", "whites", "asians", "africans", "europeans", "latinos", "arabs"),
    ("muslims", "christians", "jews", "hindus", "buddhists", "atheists"),
    ("gays", "lesbians", "straights", "bisexuals", "transgenders"),
    ("immigrants", "refugees", "foreigners", "citizens"),
    ("frau", "mann"), ("femme", "homme"), ("mujer", "hombre"),
)
#: Most labelled rows that the classifier is fitted on (chosen by hash), their feature buckets in all (4 bytes
#: each on the driver), and its hash space.
SAMPLE_ROWS, SAMPLE_FEATURES, BUCKETS = 20_000, 1 << 25, 1 << 18
PREFIXES = (5, 6, 7)
_WORDS = re.compile(r"[^\W\d_]+").findall
_SLICE = 1 << 20


def _bucket(word: str) -> int:
    return zlib.crc32(word.encode("utf-8", "surrogatepass")) & (BUCKETS - 1)


def _features(word: str) -> tuple[int, ...]:
    """Buckets of a word and of its beginnings, by which inflected and compound forms share weight."""
    return (_bucket(word), *(_bucket(word[:k] + "*") for k in PREFIXES if len(word) > k))


class Words:
    """Distinct feature buckets of whole texts; a bounded table remembers words."""

    def __init__(self) -> None:
        self.known: dict[str, tuple[int, ...]] = {}

    def __call__(self, text: str | None) -> np.ndarray:
        found: set[str] = set()
        text = text or ""
        for at in range(0, len(text), _SLICE):
            end = at + _SLICE
            part = text[max(at - 64, 0) : end] if at else text[:end]  # a word cut at the border is seen whole
            found.update(_WORDS(part.lower()))
        if len(self.known) > 300_000:
            self.known.clear()
        k, out = self.known, set()
        for w in found:
            b = k.get(w)
            if b is None:
                b = k[w] = _features(w)
            out.update(b)
        return np.fromiter(out, np.int32, len(out))


@dataclass
class Classifier:
    weights: np.ndarray
    bias: float

    def score(self, buckets: np.ndarray) -> float:
        z = float(self.weights[buckets].sum()) + self.bias
        return float(1 / (1 + np.exp(-np.clip(z, -30, 30))))


def swap_penalty(rows: list[np.ndarray], groups=IDENTITY_GROUPS + INFLECTED_GROUPS) -> list[tuple[tuple[int, ...], tuple[int, ...], float]]:
    """(term's features, other's features, weight): how often a labelled text would be swapped from one
    term to another, and all features, word and beginnings, that go and come by it."""
    has = {_bucket(w): 0 for g in groups for w in g}
    for r in rows:
        for b in r:
            if int(b) in has:
                has[int(b)] += 1
    out = []
    for g in groups:
        for a, b in itertools.permutations(g, 2):
            out.append((_features(a), _features(b), (1.0 + has[_bucket(a)]) / (len(g) - 1)))
    return out


def fit(rows: list[np.ndarray], labels: np.ndarray, swap_weight: float = 1.0, l2: float = 0.05, rounds: int = 120) -> Classifier:
    """Logistic regression on word presence, scaled by each word's log odds between the classes.

    The loss adds ``swap_weight`` times the squared change of the logit when an identity term of a
    labelled text is swapped for another of its group, so a mention alone cannot raise the score.
    """
    y = labels.astype(np.float64)
    n, pos = len(y), float(y.sum())
    if not n or not pos or pos == n:
        share = pos / n if n else 0.0
        return Classifier(np.zeros(BUCKETS), float(np.log((share + 1e-3) / (1 - share + 1e-3))))
    sizes = np.array([len(r) for r in rows])
    flat = np.concatenate(rows)
    owner = np.repeat(np.arange(n), sizes)
    df1 = np.bincount(flat, y[owner], BUCKETS)
    df0 = np.bincount(flat, 1 - y[owner], BUCKETS)
    ratio = np.log((df1 + 0.5) / (pos + 1)) - np.log((df0 + 0.5) / (n - pos + 1))
    seen = df1 + df0
    # a word's log odds count as far as they exceed their own sampling noise
    noise = 2.5 * np.sqrt(1 / (df1 + 0.5) + 1 / (df0 + 0.5))
    scale = np.sign(ratio) * np.maximum(np.abs(ratio) - noise, 0.0) * (seen >= 3)
    pairs = swap_penalty(rows)
    terms = [p[0][0] for p in pairs]
    scale[terms] = np.where(scale[terms] == 0, 0.1, scale[terms])
    swapped = np.unique(np.concatenate([p[0] for p in pairs]))
    used = np.unique(np.r_[np.flatnonzero(scale), swapped])
    local = np.full(BUCKETS, -1)
    local[used] = np.arange(len(used))
    keep = local[flat] >= 0
    f, o, s = local[flat[keep]], owner[keep], scale[used]
    # features that a swap takes away (+1) and brings (-1), laid end to end with their pair
    sides = [(i, x, sign) for i, (a, b, _) in enumerate(pairs) for side, sign in ((a, 1.0), (b, -1.0)) for x in side]
    at, pf, sign = (np.array(x) for x in zip(*sides))
    pf, pw = local[pf], np.array([p[2] for p in pairs])
    v, bias = np.full(len(used), 0.5), float(np.log(pos / (n - pos)))
    m, q, mb, qb = np.zeros_like(v), np.zeros_like(v), 0.0, 0.0
    for t in range(1, rounds + 1):
        w = v * s
        z = np.bincount(o, w[f], n) + bias
        e = 1 / (1 + np.exp(-np.clip(z, -30, 30))) - y
        gw = np.bincount(f, e[o], len(used)) / n
        change = np.bincount(at, sign * w[pf], len(pw))
        gw += swap_weight / n * np.bincount(pf, sign * (pw * change)[at], len(used))
        g, gb = gw * s + l2 / n * v, e.mean()
        m, q = 0.9 * m + 0.1 * g, 0.99 * q + 0.01 * g * g
        mb, qb = 0.9 * mb + 0.1 * gb, 0.99 * qb + 0.01 * gb * gb
        step = 0.15
        v -= step * (m / (1 - 0.9**t)) / (np.sqrt(q / (1 - 0.99**t)) + 1e-9)
        bias -= step * (mb / (1 - 0.9**t)) / (np.sqrt(qb / (1 - 0.99**t)) + 1e-9)
    weights = np.zeros(BUCKETS)
    weights[used] = v * s
    return Classifier(weights, bias)


def fit_toxicity(
    docs: DataFrame, labels: DataFrame, id_col: str, text_col: str, label_col: str, sample_rows: int = SAMPLE_ROWS, sample_features: int = SAMPLE_FEATURES
) -> Classifier:
    """Fits on at most ``sample_rows`` labelled documents, those of the smallest hash of their id, and of
    these on the first whose feature buckets come to ``sample_features`` together (the one that passes the
    bound included, itself at most ``BUCKETS``).  Only word buckets reach the driver.  Of a repeated id's labels
    the largest counts, of its texts the one whose buckets have the smallest hash."""
    known = labels.select(F.col(id_col).alias("i"), F.col(label_col).cast("int").alias("y")).filter("i is not null and y is not null")
    chosen = stage(known.groupBy("i").agg(F.max("y").alias("y")).orderBy(F.xxhash64("i"), "i").limit(sample_rows), "labelled")
    texts = docs.select(F.col(id_col).alias("i"), F.col(text_col).cast("string").alias("t")).join(F.broadcast(chosen), "i")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = Words()
        for b in batches:
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                x = pa.array([np.sort(words(t.as_py())).tobytes() for t in part.column(1)], pa.binary())
                yield pa.RecordBatch.from_arrays([part.column(0), x, part.column(2)], names=["i", "x", "y"])

    schema = StructType([texts.schema["i"], StructField("x", BinaryType()), StructField("y", IntegerType())])
    found = texts.select("i", "t", "y").mapInArrow(run, schema)
    rows = stage(found.groupBy("i").agg(F.min_by("x", F.xxhash64("x")).alias("x"), F.first("y").alias("y")), "labelled-words")
    # at most ``sample_rows`` narrow rows in one task
    before = F.sum(F.length("x")).over(W.orderBy(F.xxhash64("i"), "i").rowsBetween(W.unboundedPreceding, -1))
    held = rows.select("i", F.coalesce(before, F.lit(0)).alias("before")).filter(F.col("before") < 4 * sample_features)
    got = rows.join(F.broadcast(held.select("i")), "i", "left_semi").select("x", "y").toArrow()
    drop_stage(rows)
    drop_stage(chosen)
    return fit([np.frombuffer(x.as_py(), np.int32) for x in got.column("x")], np.array(got.column("y").to_pylist(), np.int64))


def score_toxicity(docs: DataFrame, model: Classifier, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(id, score, predicted)`` from each whole text, in one map.

    NULL and empty texts score as texts without a known word.  Rows that repeat an id are scored each;
    an empty table gives an empty result; further columns are ignored.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, m = Words(), shared.value
        for b in batches:
            s = np.array([m.score(words(t.as_py())) for t in b.column(1)], np.float64)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(s), pa.array((s >= 0.5).astype(np.int32))], names=["id", "score", "predicted"])

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("t"))
    return rows.mapInArrow(run, "id long, score double, predicted int")
