"""Quality rules on repetition inside a document, by word-level suffix arrays.

An LCP interval of the suffix array holds the occurrences of a repeated string. Every word position is given the length of
its deepest interval, which the LCPs with both neighbours tell without listing the intervals: nested ones can be
quadratic in number of spans. The spans so found have the union of the spans of all maximal repeats
(``repeated_spans`` lists those); the covered share of the words and the longest repeat are limited.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import IS_BLANK, IS_START, byte_class, byte_totals, pick, slices, text_bytes
from .suffix import WordIds, covered, lcp_intervals, repeat_lengths, suffix_array


@dataclass(frozen=True)
class RepetitionRules:
    """Limits of the verdict: repeats count from ``min_repeat_words`` words on."""

    min_repeat_words: int = 10
    max_covered_share: float = 0.30
    max_repeat_words: int = 200
    min_words: int = 50
    max_short_repeat_percent: int = 50
    short_words: int = 3


SCHEMA = (
    "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, "
    "base_failed boolean, kept boolean, n_covered_words long, longest_repeat long"
)
_SYMBOLS = byte_class(b"#*$%&|<>")
#: Words that one suffix array takes at most, unless a single document has more.
CHUNK_WORDS = 400_000


def _measure(ids: list, texts: list[bytes], words: list[list[bytes]], rules: RepetitionRules) -> pa.RecordBatch:
    sizes = np.fromiter((len(w) for w in words), np.int64, len(words))
    n, bounds = int(sizes.sum()), np.cumsum(sizes)
    numbers = WordIds()
    symbols = np.fromiter((numbers[w] for ws in words for w in ws), np.int64, n)
    doc = np.repeat(np.arange(len(words)), sizes)
    length = repeat_lengths(symbols + doc * max(1, len(numbers)), bounds[doc] if n else doc)
    totals = byte_totals(texts, np.stack([IS_START, IS_BLANK, _SYMBOLS]))

    def per_doc(mask: np.ndarray) -> np.ndarray:
        return np.bincount(doc[mask], minlength=len(words)).astype(np.int64)

    short = np.flatnonzero(length >= rules.short_words)
    long = np.flatnonzero(length >= rules.min_repeat_words)
    n_repeat = per_doc(covered(short, np.full(len(short), rules.short_words), n))
    n_covered = per_doc(covered(long, length[long], n))
    longest = np.zeros(len(words), np.int64)
    np.maximum.at(longest, doc, length)
    dup = []
    for t in texts:
        lines = [x for x in t.split(b"\n") if x.strip()]
        dup.append(len(lines) - len(set(lines)))
    failed = (sizes < rules.min_words) | (100 * n_repeat > rules.max_short_repeat_percent * sizes)
    kept = ~failed & (n_covered <= rules.max_covered_share * sizes) & (longest <= rules.max_repeat_words)
    return pa.RecordBatch.from_arrays(
        [pa.array(ids, pa.int64()), *map(pa.array, (sizes, totals[:, 0] - totals[:, 1], totals[:, 2], np.array(dup, np.int64), n_repeat, failed, kept, n_covered, longest))],
        names=[x.split()[0] for x in SCHEMA.split(", ")],
    )


def repetition_report(docs: DataFrame, rules: RepetitionRules = RepetitionRules()) -> DataFrame:
    """One row for each row of ``docs`` (doc_id, text): word counts, repetition measures and the verdict.

    Words are runs without ASCII blanks. A null or empty text has no words: it fails the base rules and is
    not kept. Repeated rows get a row each, a null doc_id stays null, an empty table gives no rows, columns
    other than doc_id and text are ignored. Very long texts get a suffix array of their own.
    """

    def run(batches):
        for batch in slices(batches):
            ids, texts = batch.column(0).to_pylist(), [t or b"" for t in text_bytes(batch.column(1))]
            start, words, total = 0, [], 0
            for i, t in enumerate(texts):
                words.append(t.split())
                total += len(words[-1])
                if total >= CHUNK_WORDS:
                    yield _measure(ids[start : i + 1], texts[start : i + 1], words, rules)
                    start, words, total = i + 1, [], 0
            if words:
                yield _measure(ids[start:], texts[start:], words, rules)

    return pick(docs, "doc_id", "text").selectExpr("cast(doc_id as long) doc_id", "text").mapInArrow(run, SCHEMA)


def repeated_spans(text: str | None, least: int = 10) -> list[tuple[int, int, int]]:
    """Maximal repeats of one text as (start word, length, occurrences), one for each occurrence, in order.

    A repeat is maximal if neither side can be extended at all its occurrences.
    """
    words = (text or "").encode().split()
    numbers = WordIds()
    symbols = np.fromiter((numbers[w] for w in words), np.int64, len(words))
    sa, lcp = suffix_array(symbols, np.full(len(words), len(words)))
    out = []
    for first, last, length in lcp_intervals(lcp, least):
        at = sa[first : last + 1]
        before = {int(symbols[i - 1]) if i else -1 for i in at}
        if len(before) > 1 or -1 in before:
            out += [(int(i), length, len(at)) for i in at]
    return sorted(out)


def keep_unrepetitive(docs: DataFrame, rules: RepetitionRules = RepetitionRules()) -> DataFrame:
    """The rows of ``docs``, all columns, that pass the rules; measured in place, so nothing is shuffled or joined.

    Null, empty and short texts do not pass; repeated rows pass or fail together; doc_id is not looked at.
    """
    schema = docs.schema
    at_text = schema.fieldNames().index("text")

    def run(batches):
        for batch in slices(batches):
            texts = [t or b"" for t in text_bytes(batch.column(at_text))]
            start, words, total = 0, [], 0
            for i, t in enumerate(texts):
                words.append(t.split())
                total += len(words[-1])
                if total >= CHUNK_WORDS or i + 1 == len(texts):
                    found = _measure([0] * len(words), texts[start : i + 1], words, rules)
                    yield batch.slice(start, len(words)).filter(found.column("kept"))
                    start, words, total = i + 1, [], 0

    return docs.mapInArrow(run, schema)
