"""Quality classifier: quadratic discriminant analysis with shrunken class covariances.

Document statistics are taken from bytes and words, transformed, and summed into per-class moments by the
executors; the driver inverts two small matrices. Scores are posterior probabilities from the difference of the
two Mahalanobis log densities, with Cholesky factors that are computed once and travel with the plan.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import IS_BLANK, IS_START, byte_class, byte_totals, durable, pick, slices, text_bytes

FEATURES = (
    "log_words", "mean_word", "symbols", "upper", "digits", "sentence_marks", "exclaims", "bars", "lines", "distinct_words",
    "repeated_lines", "short_words", "longest_word", "non_ascii", "capitalised", "other_marks",
)
_CLASSES = np.stack(
    [
        IS_START, IS_BLANK, byte_class(b"#*$%&<>"), byte_class(bytes(range(65, 91))), byte_class(b"0123456789"), byte_class(b".,;:?"),
        byte_class(b"!"), byte_class(b"|"), byte_class(b"\n"), byte_class(bytes(range(194, 245))), byte_class(b"-_/\\()[]{}\"'=+~^`@"),
    ]
)


@dataclass(frozen=True)
class ClassifierRule:
    """``folds`` and ``held_out``: rows whose crc32(doc_id) leaves that remainder never teach. ``max_labels`` bounds the labelled rows used, by hash order."""

    folds: int = 5
    held_out: int = 0
    threshold: float = 0.3
    shrinkage: float = 0.1
    ridge: float = 1e-3
    max_labels: int = 5_000_000


def features_of(texts: list[bytes]) -> np.ndarray:
    """len(texts) x len(FEATURES) transformed statistics; a text without words gives the values of an empty one."""
    totals = byte_totals(texts, _CLASSES).astype(float)
    n = len(texts)
    words, distinct, dup, short, longest, capital = (np.zeros(n) for _ in range(6))
    for i, t in enumerate(texts):
        ws = t.split()
        lines = [x for x in t.split(b"\n") if x.strip()]
        if ws:
            sizes = np.fromiter(map(len, ws), np.int64, len(ws))
            words[i], distinct[i] = len(ws), len(set(ws))
            short[i], longest[i] = (sizes <= 3).sum(), sizes.max()
            capital[i] = sum(map(bytes.istitle, ws))
            dup[i] = 1 - len(set(lines)) / len(lines)
    chars = totals[:, 0] - totals[:, 1]
    per_word, per_char = np.maximum(words, 1), np.maximum(chars, 1)
    share = lambda x: np.sqrt(np.clip(x, 0, None))  # noqa: E731  square roots level the variance of small shares
    columns = [
        np.log1p(words), chars / per_word, share(totals[:, 2] / per_word), share(totals[:, 3] / per_char), share(totals[:, 4] / per_char), share(totals[:, 5] / per_word),
        share(totals[:, 6] / per_word), share(totals[:, 7] / per_word), np.log1p(totals[:, 8]) - np.log1p(words) / 2, distinct / per_word,
        share(dup), share(short / per_word), np.log1p(longest), share(totals[:, 9] / per_char), share(capital / per_word), share(totals[:, 10] / per_char),
    ]
    return np.stack(columns, axis=1)


def document_features(docs: DataFrame) -> DataFrame:
    """(doc_id, features array<double>) for each row of ``docs`` (doc_id, text); null texts count as empty."""

    def run(batches):
        for batch in slices(batches):
            texts = [t or b"" for t in text_bytes(batch.column(1))]
            x = features_of(texts) if texts else np.zeros((0, len(FEATURES)))
            flat = pa.array(x.ravel())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(pa.array(np.arange(len(texts) + 1, dtype=np.int32) * len(FEATURES)), flat)], names=["doc_id", "features"])

    return pick(docs, "doc_id", "text").selectExpr("cast(doc_id as long) doc_id", "text").mapInArrow(run, "doc_id long, features array<double>")


@dataclass(frozen=True)
class Discriminant:
    """For each class: log prior less half the log determinant, mean, and the inverse of the Cholesky factor."""

    centre: np.ndarray
    scale: np.ndarray
    constants: tuple[float, float]
    means: tuple[np.ndarray, np.ndarray]
    whiteners: tuple[np.ndarray, np.ndarray]

    def score(self, x: np.ndarray) -> np.ndarray:
        z = np.clip((x - self.centre) / self.scale, -8, 8)
        logs = [c - 0.5 * (((z - m) @ w.T) ** 2).sum(axis=1) for c, m, w in zip(self.constants, self.means, self.whiteners, strict=True)]
        return 1 / (1 + np.exp(np.clip(logs[0] - logs[1], -700, 700)))


def fit(labelled: DataFrame, rule: ClassifierRule = ClassifierRule()) -> Discriminant:
    """From (label 0/1, features) rows. Each task sends one pair of small moment matrices, summed before the driver sees them."""
    d = len(FEATURES)

    def moments(batches):
        total = np.zeros((2, d + 1, d + 1))
        for batch in batches:
            y = batch.column(0).to_numpy(zero_copy_only=False)
            x = batch.column(1).flatten().to_numpy().reshape(-1, d)
            x = np.concatenate([np.ones((len(x), 1)), x], axis=1)
            for c in (0, 1):
                total[c] += x[y == c].T @ x[y == c]
        at = [(c, i, j) for c in (0, 1) for i in range(d + 1) for j in range(i + 1)]
        yield pa.RecordBatch.from_arrays([pa.array(v) for v in (*map(list, zip(*at, strict=True)), [total[k] for k in at])], names=["c", "i", "j", "v"])

    sums = labelled.select("label", "features").mapInArrow(moments, "c long, i long, j long, v double").groupBy("c", "i", "j").agg(F.sum("v")).collect()  # 2 * (d+1) * (d+2) / 2 rows
    total = np.zeros((2, d + 1, d + 1))
    for c, i, j, v in sums:
        total[c, i, j] = total[c, j, i] = v
    counts = total[:, 0, 0]
    n = counts.sum()
    everything = total.sum(axis=0)
    centre = everything[0, 1:] / max(n, 1)
    scale = np.sqrt(np.maximum(np.diag(everything)[1:] / max(n, 1) - centre**2, 1e-12))
    means, covs = [], []
    for c in (0, 1):
        mean = total[c, 0, 1:] / counts[c] if counts[c] else centre
        cov = total[c, 1:, 1:] / counts[c] - np.outer(mean, mean) if counts[c] else np.diag(scale**2)
        means.append((mean - centre) / scale)
        covs.append(cov / np.outer(scale, scale))
    pooled = (counts[0] * covs[0] + counts[1] * covs[1]) / max(n, 1) if n else np.eye(d)
    constants, whiteners = [], []
    for c in (0, 1):
        a = rule.shrinkage + d / (d + counts[c] + 1)  # the fewer rows, the closer to the pooled matrix
        a = min(1.0, a)
        cov = (1 - a) * covs[c] + a * (0.9 * pooled + 0.1 * np.eye(d)) + rule.ridge * np.eye(d)
        factor = np.linalg.cholesky(cov)
        whiteners.append(np.linalg.inv(factor))
        constants.append(math.log((counts[c] + 1) / (n + 2)) - np.log(np.diag(factor)).sum())
    return Discriminant(centre, scale, tuple(constants), tuple(means), tuple(whiteners))


def quality_scores(docs: DataFrame, labels: DataFrame, rule: ClassifierRule = ClassifierRule(), target: str = "quality") -> DataFrame:
    """One row for each row of ``docs``: doc_id, held_out, score (posterior of label 1), predicted.

    Only labels of rows that are not held out teach; of a doc_id labelled twice the larger label counts, null
    labels and ids are no labels. Without any label all scores are equal. Null doc_ids are held in and scored.
    """
    held = F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(rule.folds)) == rule.held_out, F.lit(False))
    rows = durable(document_features(docs))
    known = pick(labels, "doc_id", target).select(F.col("doc_id").cast("long").alias("doc_id"), F.col(target).cast("int").alias("label")).filter(F.col("doc_id").isNotNull() & F.col("label").isin(0, 1) & ~held)
    known = known.groupBy("doc_id").agg(F.max("label").alias("label"))
    n = known.count()
    if n > rule.max_labels:
        share = rule.max_labels / n
        known = known.filter(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) < int(share * (1 << 30)))
    model = fit(rows.join(known, "doc_id"), rule)

    def run(batches):
        for batch in batches:
            x = batch.column(2).flatten().to_numpy().reshape(-1, len(FEATURES))
            s = model.score(x)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(s), pa.array((s >= rule.threshold).astype(np.int32))], names=["doc_id", "held_out", "score", "predicted"])

    return rows.select("doc_id", held.alias("held_out"), "features").mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")
