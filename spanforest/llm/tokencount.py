"""Token counts of a unigram tokenizer: Viterbi that carries scores and counts, never pieces."""

from __future__ import annotations

import re
from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

#: Fixed values of the tokenizer library: penalty of an unknown character, mark of a space.
UNKNOWN_PENALTY, SPACE = 10.0, "▁"
_CACHE = 300_000
_SLICE = 1 << 20


def unigram_vocabulary(path: str) -> list[tuple[str, float]]:
    """Normal pieces and scores of a sentencepiece model; control, byte and unknown pieces are left out."""
    import sentencepiece

    m = sentencepiece.SentencePieceProcessor(model_file=path)
    return [
        (m.id_to_piece(i), m.get_score(i))
        for i in range(m.get_piece_size())
        if not (m.is_control(i) or m.is_unknown(i) or m.is_byte(i) or m.is_unused(i))
    ]


class UnigramCounter:
    """Number of tokens of the best segmentation, as the ``tokenizers`` library finds it.

    Spaces become ``▁`` and one goes before the text.  Of equal scores the segmentation whose last piece
    begins first wins; a character without a piece of its own may be unknown, at the lowest score
    less a penalty, and unknown neighbours are one token.  If no piece holds ``▁`` after another character,
    texts come apart before each run of ``▁`` without changing the best path, and words are remembered.
    """

    def __init__(self, vocabulary: list[tuple[str, float]]) -> None:
        self.unknown = min(s for _, s in vocabulary) - UNKNOWN_PENALTY
        self.single = {p for p, _ in vocabulary if len(p) == 1}
        self.longest = max(len(p) for p, _ in vocabulary)
        self.trie = ahocorasick.Automaton()
        for p, s in vocabulary:
            self.trie.add_word(p, (len(p), s))
        self.trie.make_automaton()
        inner = any(SPACE in p.lstrip(SPACE) for p, _ in vocabulary)
        self.words = (lambda t: [t]) if inner else re.compile(f"{SPACE}+[^{SPACE}]*|[^{SPACE}]+").findall
        self.known: dict[str, int] = {}

    def segment(self, s: str) -> tuple[int, bool, bool]:
        """Tokens of ``s``, and whether its first and its last token are unknown.

        A piece reaches back its own length at most, so only as many positions are kept, in a ring: memory
        does not grow with the text.
        """
        ring = self.longest + 1
        best, count, unk = [0.0] * ring, [0] * ring, [False] * ring
        begins = [False] * ring  # whether the path so far began with an unknown token
        found = self.trie.iter(s)
        nxt = next(found, None)
        single, here = self.single, 0
        for e in range(len(s)):
            top, at, size = None, -1, ring
            while nxt is not None and nxt[0] == e:
                m, score = nxt[1]
                c = best[(e + 1 - m) % ring] + score
                if top is None or c > top or (c == top and m > size):
                    top, at, size = c, e + 1 - m, m
                nxt = next(found, None)
            is_unk = False
            if s[e] not in single:
                c = best[e % ring] + self.unknown
                if top is None or c > top:
                    top, at, is_unk = c, e, True
            here, back = (e + 1) % ring, at % ring
            joined = is_unk and at > 0 and unk[back]
            count[here] = (count[back] if at else 0) + (0 if joined else 1)
            begins[here] = begins[back] if at else is_unk
            best[here], unk[here] = top, is_unk
        return count[here] if s else 0, begins[here], unk[here]

    def count(self, text: str | None) -> int:
        """Whole texts; long ones go in slices cut before a space, as words do."""
        if not text:
            return 0
        known, total = self.known, 0
        for part in self._slices(text):
            for w in self.words(SPACE + part.replace(" ", SPACE) if part is text else part.replace(" ", SPACE)):
                c = known.get(w)
                if c is None:
                    if len(known) > _CACHE:
                        known.clear()
                    c = self.segment(w)[0]
                    if len(w) <= 64:
                        known[w] = c
                total += c
        return total

    def _slices(self, text: str) -> Iterator[str]:
        if len(text) <= _SLICE:
            yield text
            return
        text, at = SPACE + text, 0
        while at < len(text):
            end = min(at + _SLICE, len(text))
            while end < len(text) and not (text[end] in (" ", SPACE) and text[end - 1] not in (" ", SPACE)):
                end += 1
            yield text[at:end]
            at = end


def token_counts(docs: DataFrame, vocabulary: list[tuple[str, float]], id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(id, n_tokens)`` of each whole text, in one map.

    NULL and empty texts have no token.  Rows that repeat an id are counted each; an empty table gives an
    empty result; further columns are ignored.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = UnigramCounter(vocabulary)
        for b in batches:
            n = np.fromiter((counter.count(t.as_py()) for t in b.column(1)), np.int64, b.num_rows)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n)], names=["id", "n_tokens"])

    return docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("t")).mapInArrow(
        run, "id long, n_tokens long"
    )
