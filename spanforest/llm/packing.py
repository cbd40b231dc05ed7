"""Harmonic packing of tokenised documents into fixed-length training sequences."""

from __future__ import annotations

import json
import re
import unicodedata
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, Window as W, functions as F

from spanforest.llm.batches import give_back, short_batches
from spanforest.session import drop_stage, stage

#: Pieces of one bucket; buckets are packed independently of each other.
BUCKET_PIECES = 20_000
#: Smallest piece that is cut off on purpose, and the step of the classes below it.
SMALLEST_CUT, TAIL_STEP = 64, 4
_SLICE = 1 << 20
_CACHE = 200_000
_PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, salt long"


def _latin(kinds: str) -> str:
    """Escaped first 256 code points whose category begins with one of ``kinds``."""
    return "".join(f"\\x{c:02x}" for c in range(256) if unicodedata.category(chr(c))[0] in kinds)


class WordEncoder:
    """Token ids of whole texts by a word-level BPE of the ``tokenizers`` library, word by word.

    The tokenizer's own pattern splits normalised text into words that it encodes independently,
    so each distinct word is encoded once and kept; new words of some texts go to the library in one
    call and come apart again at the end-of-word pieces.  With ``added_tokens`` the literal strings of
    added tokens are found first, as the loaded tokenizer does; else they are ordinary text.
    """

    def __init__(self, path: str, added_tokens: bool = False) -> None:
        from tokenizers import Tokenizer

        spec = json.load(open(path, encoding="utf-8"))
        kinds = [n["type"] for n in spec["normalizer"]["normalizers"]]
        suffix = spec["model"]["end_of_word_suffix"]
        if kinds != ["NFC", "Replace", "Lowercase"] or not suffix:
            raise ValueError("the tokenizer is not of the word-end kind that this encoder knows")
        pattern = spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"]
        self.words = regex.compile(pattern.replace(r"[^\s", r"[^\p{White_Space}")).findall
        # the same classes among the first 256 code points, for Python's own and faster matcher
        latin = pattern.replace(r"\s", r"\t-\r \x85\xa0").replace(r"\p{L}", _latin("L")).replace(r"\p{N}", _latin("N"))
        self.latin_words = re.compile(latin).findall
        self.plain = Tokenizer.from_str(json.dumps({**spec, "normalizer": None, "added_tokens": []}))
        vocab = spec["model"]["vocab"]
        self.ends = np.zeros(max(vocab.values()) + 1, bool)
        self.ends[[i for w, i in vocab.items() if w.endswith(suffix)]] = True
        self.known: dict[str, bytes] = {}
        added = spec["added_tokens"] if added_tokens else []
        if any(a[k] for a in added for k in ("single_word", "lstrip", "rstrip", "normalized")):
            raise ValueError("an added token is not matched as a literal string of the raw text")
        self.added = {a["content"]: np.array([a["id"]], dtype="<u4").tobytes() for a in added}
        # at one place the longest string wins
        self.cut = re.compile("(" + "|".join(re.escape(x) for x in sorted(self.added, key=len, reverse=True)) + ")").split if added else None

    def _ids(self, text: str) -> np.ndarray:
        return np.array(self.plain.encode_batch_fast([text], add_special_tokens=False)[0].ids, dtype="<u4")

    def _learn(self, new: list[str]) -> None:
        ids = self._ids(" ".join(new))
        cuts = np.flatnonzero(self.ends[ids]) + 1
        if len(cuts) != len(new):  # a word without an end piece: one by one
            self.known.update((w, self._ids(w).tobytes()) for w in new)
            return
        raw, at = ids.tobytes(), 0
        for w, c in zip(new, (cuts * 4).tolist()):
            self.known[w] = raw[at:c]
            at = c

    def _split(self, text: str) -> list[str]:
        if not text.isascii():
            text = unicodedata.normalize("NFC", text).replace("Σ", "σ")  # the library has no final sigma
        text = text.lower()
        try:
            text.encode("latin-1")
        except UnicodeEncodeError:
            return self.words(text)
        return self.latin_words(text)

    def encode_some(self, texts: list[str]) -> list[bytes]:
        """Little-endian unsigned 32-bit ids of texts that together fit memory several times."""
        if self.cut and any(x in t for t in texts for x in self.added):
            parts = [self.cut(t) for t in texts]  # stretches of text with an added token between each two
            words = iter(self._encode_words([x for p in parts for x in p[::2]]))
            return [b"".join(self.added[x] if i % 2 else next(words) for i, x in enumerate(p)) for p in parts]
        return self._encode_words(texts)

    def _encode_words(self, texts: list[str]) -> list[bytes]:
        split = [self._split(t) for t in texts]
        used = set().union(*split)
        if len(self.known) > _CACHE:  # what these texts use stays, so common words are not encoded again
            self.known = {w: self.known[w] for w in used if w in self.known}
        known = self.known
        new = used.difference(known)
        if new:
            self._learn(list(new))
        return [b"".join([known[w] for w in words]) for words in split]

    def encode(self, text: str) -> bytes:
        """Ids of one text; a long one goes in slices cut at white space."""
        if len(text) <= _SLICE:
            return self.encode_some([text])[0]
        out, at = [], 0
        while at < len(text):
            end = min(at + _SLICE, len(text))
            while end < len(text) and text[end] not in " \n\t\r":
                end += 1
            out.append(self.encode_some([text[at:end]])[0])
            at = end
        return b"".join(out)

    def encode_all(self, texts: Iterator[str]) -> Iterator[bytes]:
        """Ids of each text in turn, a slice's worth of short texts at a time."""
        held, size = [], 0
        for t in texts:
            if len(t) > _SLICE:
                yield from self.encode_some(held)
                held, size = [], 0
                yield self.encode(t)
                continue
            held.append(t)
            size += len(t)
            if size >= _SLICE:
                yield from self.encode_some(held)
                held, size = [], 0
        yield from self.encode_some(held)


@lru_cache(maxsize=2)
def encoder_of(path: str, added_tokens: bool = False) -> WordEncoder:
    """One encoder per tokenizer and worker process: its words stay known from task to task."""
    return WordEncoder(path, added_tokens)


def cut_lengths(n: int, size: int) -> list[int]:
    """Piece lengths of a document of n tokens: whole sequences, then powers of two down to
    ``SMALLEST_CUT``, then what is left.  All but the last divide ``size``."""
    out = [size] * (n // size)
    rest, cut = n % size, size
    while cut > SMALLEST_CUT:
        cut //= 2
        if rest >= cut:
            out.append(cut)
            rest -= cut
    return [*out, rest] if rest else out


def document_pieces(docs: DataFrame, tokenizer_path: str, id_col: str, text_col: str, size: int, end_id: int, added_tokens: bool = False) -> DataFrame:
    """One row per piece of each document, with the checksum of its ids.  One map, no shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        give_back()
        encoder, salt = encoder_of(tokenizer_path, added_tokens), 0
        last = np.array([end_id], dtype="<u4").tobytes()
        for b in batches:
            rows: list[tuple] = []
            for i, ids in zip(b.column(0).to_pylist(), encoder.encode_all(t.as_py() or "" for t in b.column(1))):
                raw = memoryview(ids + last)
                n, at = len(raw) // 4, 0
                for m in cut_lengths(n, size):
                    rows.append((i, at, m, zlib.crc32(raw[at * 4 : (at + m) * 4]), n, salt))
                    at += m
                    salt += 1
            cols = list(zip(*rows)) or [[]] * 6
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], names=["doc_id", "start", "length", "ids_crc32", "doc_tokens", "salt"])
        give_back()

    return docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("t")).mapInArrow(run, _PIECES)


def pack(
    docs: DataFrame,
    tokenizer_path: str,
    id_col: str = "doc_id",
    text_col: str = "text",
    size: int = 2048,
    end_id: int = 1,
    bucket_pieces: int = BUCKET_PIECES,
    added_tokens: bool = False,
) -> DataFrame:
    """Pieces of all documents with ``sequence_id`` and ``offset`` in sequences of ``size`` tokens.

    A piece whose class width is w shares its sequence with size // w pieces of that class: powers of
    two from ``size`` down to 64 fill theirs exactly, remainders below 64 go by their length rounded up
    to a multiple of 4.  Buckets of about ``bucket_pieces`` pieces fill their bins independently;
    the unfilled bins of all buckets are packed again in fewer buckets, until one is left.  Its last
    bins are split into power-of-two sequences (cut pieces) or filled in order (remainders).

    With ``added_tokens`` the strings of added tokens inside a text give their own ids.  NULL text is
    empty and gives the end id alone.  Rows that repeat an id are documents of their own.
    An empty table gives an empty result.  Further columns are ignored.
    """
    if size & (size - 1) or size < 2 * SMALLEST_CUT:
        raise ValueError("size must be a power of two, 128 or more")
    # a bucket leaves fewer pieces than each class takes, so buckets of twice as many always become fewer
    classes = [w for w in (2**i for i in range(int(np.log2(size)))) if w >= SMALLEST_CUT] + list(range(TAIL_STEP, SMALLEST_CUT + 1, TAIL_STEP))
    bucket_pieces = max(bucket_pieces, 2 * sum(size // w for w in classes))
    with short_batches(docs.sparkSession, 250):
        left = stage(document_pieces(docs, tokenizer_path, id_col, text_col, size, end_id, added_tokens), "pieces")
    width = F.when(F.col("length") >= SMALLEST_CUT, F.col("length")).otherwise(F.ceil(F.col("length") / TAIL_STEP) * TAIL_STEP)
    base = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "salt"]
    done: list[DataFrame] = []
    n, level = left.count(), 0
    while True:
        buckets = max(1, -(-n // bucket_pieces))
        key = F.pmod(F.xxhash64("doc_id", "start", "salt", F.lit(level)), F.lit(buckets))
        w = W.partitionBy("bucket", "width")
        ranked = (
            left.select(*base, width.cast("int").alias("width"), key.alias("bucket"))
            .withColumn("rank", F.row_number().over(w.orderBy("doc_id", "start", "salt", "ids_crc32")) - 1)
            .withColumn("n", F.count("*").over(w))
            .withColumn("per", (F.lit(size) / F.col("width")).cast("long"))
            .withColumn("bin", F.floor(F.col("rank") / F.col("per")))
            .withColumn("full", (F.col("bin") + 1) * F.col("per") <= F.col("n"))
        )
        ranked = stage(ranked, f"bins-{level}")
        done.append(_placed(ranked.filter("full"), level, base))
        left = ranked.filter(~F.col("full")).select(*base)
        if buckets == 1:
            break
        n, level = left.count(), level + 1
    rest = ranked.filter(~F.col("full"))
    # m < per pieces of a power-of-two class: the binary digits of m give sequences without padding
    m, r = F.col("n") % F.col("per"), F.col("rank") % F.col("per")
    digit = F.lit(0)
    before = F.lit(0).cast("long")
    for b in reversed(range(int(np.log2(size)))):
        here = F.shiftrightunsigned(m, b) * (1 << b)
        inside = (r < here) & (r >= here - (1 << b)) & (F.shiftrightunsigned(m, b) % 2 == 1)
        digit = F.when(inside, F.lit(b)).otherwise(digit)
    cut = rest.filter(F.col("length") >= SMALLEST_CUT).withColumn("bin", digit)
    tails = rest.filter(F.col("length") < SMALLEST_CUT)  # at most size / TAIL_STEP pieces of each class
    run = F.sum("length").over(W.orderBy("width", "rank").rowsBetween(W.unboundedPreceding, 0))
    tails = tails.withColumn("bin", F.floor((run - 1) / (size - SMALLEST_CUT + 1))).withColumn("width", F.lit(0))
    done.append(_placed(cut, level + 1, base))
    done.append(_placed(tails, level + 1, base))
    out = done[0]
    for d in done[1:]:
        out = out.unionByName(d)
    return out


def _placed(rows: DataFrame, level: int, base: list[str]) -> DataFrame:
    """Numbers the sequences and sums the offsets inside each."""
    code = ((F.lit(level).cast("long") * 4096 + F.col("width")) * (1 << 25) + F.col("bucket")) * (1 << 20) + F.col("bin")
    w = W.partitionBy("bucket", "width", "bin").orderBy("rank").rowsBetween(W.unboundedPreceding, 0)
    return rows.withColumn("sequence_id", code).withColumn("offset", F.sum("length").over(w) - F.col("length")).select(
        *[c for c in base if c != "salt"], "sequence_id", "offset"
    )
