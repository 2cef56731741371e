"""Token counts of a unigram tokenizer without tokenizing: best score and number of pieces only.

Aho-Corasick enumerates all vocabulary matches of a stretch of text; dynamic programming over their ends keeps the
best score and its piece count. Ties go to the piece that starts first, as the tokenizer decides them: it visits
starts from left to right and only a better score replaces what an end has. Texts split, without changing any
result, before each blank mark that follows another character when no piece crosses such a place, so equal
stretches of a batch are solved once.
"""

from __future__ import annotations

import re
from collections import Counter
from dataclasses import dataclass

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import pick, slices

#: The mark that stands for a blank, and what an unknown character scores below the worst piece.
BLANK_MARK, UNKNOWN_PENALTY = "▁", 10.0


@dataclass(frozen=True)
class UnigramVocabulary:
    """Pieces with scores. ``byte_fallback``: an unknown character counts a token for each UTF-8 byte, else each run of them counts one."""

    pieces: tuple[tuple[str, float], ...]
    byte_fallback: bool = True
    add_prefix: bool = True

    @property
    def unknown_score(self) -> float:
        return min((s for _, s in self.pieces), default=0.0) - UNKNOWN_PENALTY

    @property
    def separable(self) -> bool:
        """No piece has a blank mark after another character, so the best path never crosses such a place."""
        known = {p for p, _ in self.pieces}
        return BLANK_MARK in known and not any(BLANK_MARK in p.lstrip(BLANK_MARK) for p in known)


def load_vocabulary(path: str) -> UnigramVocabulary:
    """Pieces and scores of a model file, read on the driver; the vocabulary then travels with the plan (its size is the file's)."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    plain = [i for i in range(model.get_piece_size()) if not (model.is_byte(i) or model.is_control(i) or model.is_unknown(i) or model.is_unused(i))]
    return UnigramVocabulary(tuple((model.id_to_piece(i), model.get_score(i)) for i in plain), any(model.is_byte(i) for i in range(model.get_piece_size())))


class PieceCounter:
    """Solver for one vocabulary; remembers short stretches."""

    def __init__(self, vocabulary: UnigramVocabulary, memory: int = 500_000):
        self.vocabulary, self.memory = vocabulary, memory
        self.unknown = vocabulary.unknown_score
        self.machine = ahocorasick.Automaton()
        for piece, score in vocabulary.pieces:
            if piece:
                self.machine.add_word(piece, (len(piece), score))
        if len(self.machine):
            self.machine.make_automaton()
        self.known: dict[str, tuple[float, int]] = {}
        self.stretch = re.compile(f"{BLANK_MARK}*[^{BLANK_MARK}]*") if vocabulary.separable else None

    def _path(self, text: str) -> tuple[float, int]:
        n = len(text)
        ends: list[list[tuple[int, float]]] = [[] for _ in range(n + 1)]
        if len(self.machine):
            for last, (length, score) in self.machine.iter(text):
                ends[last + 1].append((last + 1 - length, score))
        best, count, after_unknown = [0.0] + [float("-inf")] * n, [0] * (n + 1), [False] * (n + 1)
        fallback = self.vocabulary.byte_fallback
        for e in range(1, n + 1):
            single = False
            for start, score in sorted(ends[e]):
                single |= start == e - 1
                if best[start] + score > best[e]:
                    best[e], count[e], after_unknown[e] = best[start] + score, count[start] + 1, False
            if not single and best[e - 1] + self.unknown > best[e]:
                best[e] = best[e - 1] + self.unknown
                new = len(text[e - 1].encode()) if fallback else 0 if after_unknown[e - 1] else 1
                count[e], after_unknown[e] = count[e - 1] + new, True
        return best[n], count[n]

    def solve(self, text: str) -> tuple[float, int]:
        """Best score and number of tokens of one text; an empty text has none."""
        if not text:
            return 0.0, 0
        text = (" " + text if self.vocabulary.add_prefix else text).replace(" ", BLANK_MARK)
        if self.stretch is None:
            return self._path(text)
        total, pieces = 0.0, 0
        for part, times in Counter(self.stretch.findall(text)).items():
            got = self.known.get(part)
            if got is None:
                got = self._path(part)
                if len(part) <= 64:
                    if len(self.known) >= self.memory:
                        self.known.clear()
                    self.known[part] = got
            total += got[0] * times
            pieces += got[1] * times
        return total, pieces


def token_counts(docs: DataFrame, vocabulary: UnigramVocabulary) -> DataFrame:
    """One row for each row of ``docs`` (doc_id, text): n_tokens and best_score. Null and empty texts have no tokens, score 0."""
    shared = docs.sparkSession.sparkContext.broadcast((vocabulary.pieces, vocabulary.byte_fallback, vocabulary.add_prefix))

    def run(batches):
        solver = PieceCounter(UnigramVocabulary(*shared.value))
        for batch in slices(batches):
            found = [solver.solve(t or "") for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([c for _, c in found], pa.int64()), pa.array([s for s, _ in found], pa.float64())], names=["doc_id", "n_tokens", "best_score"])

    return pick(docs, "doc_id", "text").selectExpr("cast(doc_id as long) doc_id", "text").mapInArrow(run, "doc_id long, n_tokens long, best_score double")
