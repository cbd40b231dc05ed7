"""Language identification by interpolated Kneser-Ney character models in sorted hash arrays."""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from spanforest.llm.batches import give_back, short_batches
from spanforest.session import drop_stage, stage

#: Longest gram; 16 bits a symbol, so a gram's packed symbols are its own collision-free 64-bit hash.
ORDER = 4
#: (language, gram) counts up to which languages share one table; more are fitted and scored in turn.
MODEL_ROWS = 4_000_000
#: Share of documents in a known language that the calibrated rejection may refuse.
REJECT_SHARE = 1e-6
#: One in so many training documents calibrates the rejection and is not counted, in languages of
#: at least ``CALIBRATED_FROM`` training documents; languages of fewer are counted whole and never rejected.
CALIBRATION_FOLD, CALIBRATED_FROM = 16, 160
_SLICE = 1 << 20
#: Symbols scored at a time, and grams that a counting task holds before it merges them.
_BATCH = 1 << 18
_MERGE = 1 << 19


@lru_cache(maxsize=1)
def _letters() -> np.ndarray:
    """Symbol of each code point: letters of the first plane are themselves, later ones share the
    private-use range, everything else is 0, the boundary."""
    low = np.fromiter((c if chr(c).isalpha() else 0 for c in range(0x10000)), np.uint16, 0x10000)
    high = np.fromiter((0xE000 + c % 0x1900 if chr(c).isalpha() else 0 for c in range(0x10000, 0x110000)), np.uint16, 0x100000)
    return np.concatenate([low, high])


def symbols(text: str) -> np.ndarray:
    """Lower-cased letters, with one 0 for each run of anything else; no 0 at either end."""
    codes = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    s = _letters()[codes]
    if not len(s):
        return s
    keep = s != 0
    keep[1:] |= s[:-1] != 0
    s = s[keep]
    return s[:-1] if len(s) and s[-1] == 0 else s


def _pieces(text: str) -> Iterator[str]:
    for at in range(0, len(text), _SLICE):
        yield text[at : at + _SLICE]


def _grams(parts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Packed grams of documents laid end to end, each behind ORDER - 1 boundaries and before one,
    and where each document's grams begin."""
    pad, end = np.zeros(ORDER - 1, np.uint16), np.zeros(1, np.uint16)
    flat = np.concatenate([x for p in parts for x in (pad, p, end)]).astype(np.uint64)
    g = flat.copy()
    for k in range(1, ORDER):
        g[k:] |= flat[:-k] << np.uint64(16 * k)
    sizes = np.array([len(p) + ORDER for p in parts])
    starts = np.cumsum(sizes) - sizes
    inside = np.ones(len(flat), bool)
    for k in range(ORDER - 1):
        inside[starts + k] = False
    return g[inside], starts - np.arange(len(parts)) * (ORDER - 1)


def _batched(texts: Iterator[tuple[int, str]]) -> Iterator[tuple[np.ndarray, list[np.ndarray]]]:
    """Groups (document, text) into runs of about a batch of symbols; a long text gives several parts,
    whose sums its document gathers."""
    owners, parts, size = [], [], 0
    for i, t in texts:
        for piece in _pieces(t):
            s = symbols(piece)
            if len(s):
                owners.append(i)
                parts.append(s)
                size += len(s)
            if size >= _BATCH:
                yield np.array(owners), parts
                owners, parts, size = [], [], 0
    if parts:
        yield np.array(owners), parts


def gram_counts(docs: DataFrame, text_col: str, lang_col: str) -> DataFrame:
    """``(lang, gram, n)`` over all texts with a language; each task merges its own counts first."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, list] = {}
        least: dict[str, int] = {}

        def merged(lang: str) -> tuple[np.ndarray, np.ndarray]:
            g = np.concatenate([x[0] for x in held[lang]])
            n = np.concatenate([x[1] for x in held[lang]])
            u, inv = np.unique(g, return_inverse=True)
            return u, np.bincount(inv, n, len(u)).astype(np.int64)

        for b in batches:
            langs = np.array(b.column(1).to_pylist(), object)
            for lang in set(langs):
                rows = np.flatnonzero(langs == lang)
                for _, parts in _batched((i, b.column(0)[int(i)].as_py()) for i in rows):
                    g, _ = _grams(parts)
                    held.setdefault(lang, []).append(np.unique(g, return_counts=True))
                if lang in held and sum(len(x[0]) for x in held[lang]) > max(_MERGE, 2 * least.get(lang, 0)):
                    held[lang] = [merged(lang)]
                    least[lang] = len(held[lang][0][0])
        for lang in held:
            u, n = merged(lang)
            for at in range(0, len(u), 1 << 16):
                part = slice(at, at + (1 << 16))
                yield pa.RecordBatch.from_arrays(
                    [pa.array([lang] * len(u[part])), pa.array(u[part].view(np.int64)), pa.array(n[part])], names=["lang", "gram", "n"]
                )

    known = docs.filter(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull())
    rows = known.select(F.col(text_col).alias("t"), F.col(lang_col).cast("string").alias("l"))
    return rows.mapInArrow(run, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))


@dataclass
class KneserNey:
    """All languages' models: for each order a sorted array of gram hashes with one column of log
    probabilities per language, and one of context hashes with log back-off weights."""

    langs: list[str]
    order: int
    keys: dict[int, np.ndarray] = field(default_factory=dict)
    logp: dict[int, np.ndarray] = field(default_factory=dict)
    contexts: dict[int, np.ndarray] = field(default_factory=dict)
    weight: dict[int, np.ndarray] = field(default_factory=dict)
    unseen: np.ndarray | None = None

    @staticmethod
    def mask(n: int) -> np.uint64:
        return np.uint64((1 << (16 * n)) - 1)

    @classmethod
    def fit(cls, langs: list[str], counts: list[tuple[np.ndarray, np.ndarray]], order: int, alphabet: int | None = None) -> KneserNey:
        """counts: for each language its distinct grams of the highest order with their numbers;
        alphabet: the number of symbols of all languages, if these are not all.  Lower orders count the distinct grams that continue to the left, as Kneser and Ney define."""
        out = cls(langs, order)
        tables = []
        for grams, n in counts:
            per = {order: (grams, n.astype(np.float64))}
            for k in range(order - 1, 0, -1):
                u, c = np.unique(per[k + 1][0] & cls.mask(k), return_counts=True)
                per[k] = (u, c.astype(np.float64))
            tables.append(per)
        alphabet = alphabet or len(np.unique(np.concatenate([t[1][0] for t in tables])))
        out.unseen = np.full(len(langs), -np.log(alphabet + 1.0), np.float32)
        for k in range(1, order + 1):
            keys = np.unique(np.concatenate([t[k][0] for t in tables]))
            ctx = np.unique(keys >> np.uint64(16))
            logp = np.zeros((len(keys), len(langs)), np.float32)
            back = np.zeros((len(ctx), len(langs)), np.float32)
            own = np.searchsorted(ctx, keys >> np.uint64(16))
            lower = out._score(k - 1, keys)
            for i, t in enumerate(tables):
                g, c = t[k]
                ones, twos = (c == 1).sum(), (c == 2).sum()
                d = min(max(ones / max(ones + 2 * twos, 1), 0.1), 0.95)
                at = np.searchsorted(ctx, g >> np.uint64(16))
                total, kinds = np.bincount(at, c, len(ctx)), np.bincount(at, minlength=len(ctx))
                lam = np.where(total > 0, d * kinds / np.maximum(total, 1), 1.0)
                seen = np.zeros(len(keys))
                seen[np.searchsorted(keys, g)] = np.maximum(c - d, 0)
                seen /= np.maximum(total[own], 1)
                logp[:, i] = np.log(seen + lam[own] * np.exp(lower[:, i].astype(np.float64)))
                back[:, i] = np.log(lam)
            out.keys[k], out.logp[k], out.contexts[k], out.weight[k] = keys, logp, ctx, back
        return out

    def _score(self, k: int, grams: np.ndarray) -> np.ndarray:
        """Log probability of each gram's last symbol after those before it, a column per language."""
        if k == 0:
            return np.repeat(self.unseen[None, :], len(grams), axis=0)
        g = grams & self.mask(k)
        at = np.minimum(np.searchsorted(self.keys[k], g), len(self.keys[k]) - 1)
        out = self.logp[k][at]
        miss = np.flatnonzero(self.keys[k][at] != g)
        if len(miss):
            ctx = g[miss] >> np.uint64(16)
            c = np.minimum(np.searchsorted(self.contexts[k], ctx), len(self.contexts[k]) - 1)
            w = np.where((self.contexts[k][c] == ctx)[:, None], self.weight[k][c], 0.0)
            out[miss] = w + self._score(k - 1, g[miss])
        return out

    def cross_entropy(self, texts: Iterable[str | None], rows: int) -> tuple[np.ndarray, np.ndarray]:
        """Nats per symbol in each language, and the number of scored symbols (0: no letter)."""
        total, n = np.zeros((rows, len(self.langs))), np.zeros(rows, np.int64)
        for owners, parts in _batched((i, t) for i, t in enumerate(texts) if t):
            g, starts = _grams(parts)
            u, inv = np.unique(g, return_inverse=True)
            lp = self._score(self.order, u)
            for i in range(len(self.langs)):
                np.add.at(total[:, i], owners, -np.add.reduceat(lp[:, i].astype(np.float64)[inv], starts))
            np.add.at(n, owners, np.diff(np.r_[starts, len(g)]))
        return total / np.maximum(n, 1)[:, None], n


def fit_models(train: DataFrame, text_col: str, lang_col: str, model_rows: int = MODEL_ROWS) -> Iterator[KneserNey]:
    """Counts all training texts and builds the models of all languages, in groups by name of at most
    ``model_rows`` counts (one language at least).  The order is the same at every size, and as a language's
    figures depend on the others by the common alphabet alone, the grouping has no effect on them."""
    counts = stage(gram_counts(train, text_col, lang_col), "grams")
    sizes = {r.lang: r.n for r in counts.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    alphabet = counts.select(F.col("gram").bitwiseAND(F.lit((1 << 16) - 1))).distinct().count()
    groups: list[list[str]] = []
    room = 0
    for x in sorted(sizes):
        if not groups or sizes[x] > room:
            groups.append([])
            room = model_rows
        groups[-1].append(x)
        room -= sizes[x]
    for langs in groups:
        table = counts.filter(F.col("lang").isin(langs)).toArrow()
        lang = np.array(table.column("lang").to_pylist(), object)
        gram = table.column("gram").to_numpy().view(np.uint64)
        n = table.column("n").to_numpy()
        del table
        per = []
        for x in langs:
            rows = np.flatnonzero(lang == x)
            rows = rows[np.argsort(gram[rows])]
            per.append((gram[rows], n[rows]))
        yield KneserNey.fit(langs, per, ORDER, alphabet)
    drop_stage(counts)


def _better(first: DataFrame, second: DataFrame) -> DataFrame:
    """Joins the results of two groups of languages; rows that repeat id and text have equal results."""
    one = second.dropDuplicates(["id", "h"]).select(F.col("id").alias("i2"), F.col("h").alias("h2"), F.col("lang").alias("l2"), F.col("low").alias("e2"), F.col("total").alias("t2"))
    both = first.join(one, F.col("id").eqNullSafe(F.col("i2")) & (F.col("h") == F.col("h2")))
    symbols = F.least("n_symbols", F.lit(20))
    low = F.least("low", "e2")
    lang = F.when(F.col("e2") < F.col("low"), F.col("l2")).otherwise(F.col("lang"))  # ties: the first by name
    total = F.col("total") * F.exp((low - F.col("low")) * symbols) + F.col("t2") * F.exp((low - F.col("e2")) * symbols)
    return both.select("id", "h", "truth", lang.alias("lang"), low.alias("low"), total.alias("total"), "n_symbols")


def calibration_split(train: DataFrame, text_col: str, lang_col: str) -> tuple[DataFrame, DataFrame]:
    """Training documents to count, and those that calibrate the rejection instead."""
    lang = F.col(lang_col).cast("string")
    sizes = train.filter(lang.isNotNull() & F.col(text_col).isNotNull()).groupBy(lang.alias("l")).agg(F.count("*").alias("n"))
    large = [r.l for r in sizes.filter(F.col("n") >= CALIBRATED_FROM).collect()]  # languages
    held = F.coalesce(lang.isin(large) & (F.pmod(F.xxhash64(F.lit("calibrate"), F.col(text_col)), F.lit(CALIBRATION_FOLD)) == 0), F.lit(False))
    return train.filter(~held), train.filter(held)


def rejection_limit(distances: DataFrame, share: float) -> float | None:
    """The distance that ``share`` of documents exceed, from ``distances(z)`` of known ones.

    Beyond their 90th percentile distances are taken to fall off exponentially by their mean excess, so the
    limit goes past the largest one seen and means the same for few documents as for many.
    """
    high = distances.agg(F.percentile_approx("z", 0.9, 10_000)).first()[0]
    if high is None:
        return None
    excess = distances.filter(F.col("z") > high).agg(F.avg(F.col("z") - high)).first()[0] or 1.0
    return float(high + excess * np.log(0.1 / share))


def predict_languages(
    docs: DataFrame,
    train: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    lang_col: str = "lang",
    reject_share: float = REJECT_SHARE,
    model_rows: int = MODEL_ROWS,
) -> DataFrame:
    """``(id, lang_pred, score, cross_entropy, n_symbols, rejected)`` for each row of ``docs``.

    The language of lowest cross-entropy per symbol wins (ties: the first by name); ``score`` is its share
    of the likelihood over at most 20 symbols.  A text that is NULL or has no letter is ``und`` with
    score 0, and rejected.  Rejection is calibrated on a part of ``train`` that the models are not counted
    from: the spread of cross-entropies of its correctly predicted documents is modelled per language as
    a + b / n symbols, and a document is rejected beyond as many deviations as ``reject_share`` of them are
    expected to exceed.  Counts and spreads cover all training documents.  Without any training text all
    rows are ``und``.  Rows that repeat an id repeat the result; an empty table gives an empty result.
    """
    spark = docs.sparkSession
    counted, held = calibration_split(train, text_col, lang_col)
    take = lambda d, truth: d.select(
        F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("t"), F.xxhash64(F.col(text_col).cast("string")).alias("h"), truth.cast("string").alias("truth")
    )
    rows = take(docs, F.lit(None))
    texts = rows.unionByName(take(held, F.col(lang_col)))
    # low: the lowest cross-entropy so far, its language, and the likelihoods' sum relative to it; truth: of rows that calibrate
    schema = "id long, h long, truth string, lang string, low double, total double, n_symbols long"
    best: DataFrame | None = None
    with short_batches(spark):
        for model in fit_models(counted, text_col, lang_col, model_rows):
            shared = spark.sparkContext.broadcast(model)

            def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
                m: KneserNey = shared.value
                names = np.array(m.langs, object)
                for b in batches:
                    ce, n = m.cross_entropy((t.as_py() for t in b.column(1)), b.num_rows)
                    best = ce.argmin(axis=1)
                    low = ce[np.arange(len(best)), best] if len(best) else np.zeros(0)
                    total = np.exp(-(ce - low[:, None]) * np.minimum(n, 20)[:, None]).sum(axis=1)
                    yield pa.RecordBatch.from_arrays(
                        [b.column(0), b.column(2), b.column(3), pa.array(names[best] if len(best) else [], pa.string()), pa.array(low), pa.array(total), pa.array(n)],
                        names=["id", "h", "truth", "lang", "low", "total", "n_symbols"],
                    )
                give_back()

            found = stage(texts.mapInArrow(run, schema), "languages")
            shared.destroy()
            if best is not None:
                found, old = stage(_better(best, found), "languages"), (best, found)
                for x in old:
                    drop_stage(x)
            best = found
    if best is None:
        return rows.select("id", F.lit("und").alias("lang_pred"), F.lit(0.0).alias("score"), F.lit(None).cast("double").alias("cross_entropy"), F.lit(0).cast("long").alias("n_symbols"), F.lit(True).alias("rejected"))
    none = F.col("n_symbols") == 0
    scored = best.select(
        "id",
        "truth",
        F.when(none, "und").otherwise(F.col("lang")).alias("lang_pred"),
        F.when(none, 0.0).otherwise(1 / F.col("total")).alias("score"),
        F.when(~none, F.col("low")).alias("cross_entropy"),
        "n_symbols",
    )
    good = scored.filter("lang_pred = truth")
    good = good.select("lang_pred", F.col("cross_entropy").alias("e"), F.col("n_symbols").cast("double").alias("n"))
    mean = good.groupBy("lang_pred").agg((F.sum(F.col("e") * F.col("n")) / F.sum("n")).alias("mu"))
    r = F.pow(F.col("e") - F.col("mu"), 2)
    moments = (
        good.join(F.broadcast(mean), "lang_pred")  # one row per language of the model
        .groupBy("lang_pred", "mu")
        .agg(F.count("*").alias("c"), F.sum(1 / F.col("n")).alias("x"), F.sum(1 / F.col("n") / F.col("n")).alias("xx"), F.sum(r).alias("y"), F.sum(r / F.col("n")).alias("xy"))
        .collect()
    )
    fits = []
    for q in moments:
        det = q.c * q.xx - q.x * q.x
        # documents of one length tell nothing of others: all their spread then counts as that of short texts
        b = max((q.c * q.xy - q.x * q.y) / det, 0.0) if det > 1e-9 * q.c * q.xx else q.y / q.x
        a = max((q.y - b * q.x) / q.c, 1e-6)
        fits.append((q.lang_pred, float(q.mu), float(a), float(max(b, 1e-6))))
    fit = F.broadcast(spark.createDataFrame(fits, "lang_pred string, mu double, a double, b double"))
    far = lambda e, n: (F.col(e) - F.col("mu")) / F.sqrt(F.col("a") + F.col("b") / F.col(n))
    limit = rejection_limit(good.join(fit, "lang_pred").select(far("e", "n").alias("z")), reject_share)
    beyond = far("cross_entropy", "n_symbols") > limit if limit is not None else F.lit(False)
    return scored.filter("truth is null").join(fit, "lang_pred", "left").select(
        "id", "lang_pred", "score", "cross_entropy", "n_symbols", ((F.col("lang_pred") == "und") | F.coalesce(beyond, F.lit(False))).alias("rejected")
    )
