"""Quality classifier: regularised quadratic discriminant over document statistics.

Statistics are counts and shares of the whole text (sizes, character classes,
repetition of words and lines, stop-word share), transformed so that each class is
roughly normal.  A class's covariance is shrunk towards the pooled one and that
towards its mean variance, which keeps it invertible; Cholesky factors are kept
with the model, so a score is two triangular products.  The score is the
probability of label 1 by the difference of both log densities.

Trained on the statistics of at most ``sample`` labelled rows; every text is scored.

Defined results: null is the empty text; empty texts have statistics and a score
like any other; with one class in the sample every score is that class; without
labels every score is 0.5; repeated rows score alike; an id that repeats with several
texts or labels teaches once (the text with the least hash, the larger label); a text of
any length counts whole; only id, text and the label are read.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tracerules.llm.linear import bounded_sample, sigmoid, taught
from tracerules.llm.words import LOWER, NOT_BLANK, Chunk, chunks, spans, word_hashes

_KINDS = {
    "upper": [range(65, 91)],
    "lower": [range(97, 123)],
    "digit": [range(48, 58)],
    "blank": [range(9, 14), range(32, 33)],
    "stop": [(33,), (46,), (63,)],
    "other_sign": [range(34, 46), range(47, 48), range(58, 63), range(64, 65), range(91, 97), range(123, 127)],
    "newline": [(10,)],
    "pipe": [(124,)],
}
KIND_NAMES = tuple(_KINDS)
_MEMBER = np.zeros((len(_KINDS), 256), np.int64)
for _k, _ranges in enumerate(_KINDS.values()):
    for _r in _ranges:
        _MEMBER[_k, list(_r)] = 1
NAMES = ("log_words", "log_word_bytes", *(f"root_{k}" for k in KIND_NAMES), "root_beyond_ascii", "distinct_words", "top_word", "repeat_next", "repeat_second", "distinct_lines", "log_line_words", "sign_ended", "short_words", "long_words")


@dataclass(frozen=True)
class QualityConfig:
    sample: int = 8000
    #: Share of the pooled covariance in a class's own, and of the mean variance in that.
    to_pooled: float = 0.1
    to_mean: float = 0.01
    threshold: float = 0.7


def _by_doc(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    sums = np.concatenate([[0.0], np.cumsum(values, dtype=float)])
    return sums[bounds[1:]] - sums[bounds[:-1]]


def _distinct(hashes: np.ndarray, cut: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct values of each document and the count of the most common one."""
    n = len(cut) - 1
    doc = np.repeat(np.arange(n), np.diff(cut))
    order = np.lexsort((hashes, doc))
    d, h = doc[order], hashes[order]
    new = np.ones(len(h), bool)
    new[1:] = (d[1:] != d[:-1]) | (h[1:] != h[:-1])
    at = np.flatnonzero(new)
    runs = np.diff(np.append(at, len(h)))
    top = np.zeros(n)
    np.maximum.at(top, d[at], runs)
    return np.bincount(d[at], minlength=n).astype(float), top


def statistics(chunk: Chunk) -> np.ndarray:
    """Transformed statistics, a row for each document, columns as ``NAMES``."""
    data = chunk.data
    lowered = LOWER[data]
    starts, ends, cut = spans(Chunk(chunk.first, lowered, chunk.offsets), NOT_BLANK)
    n_bytes = np.maximum(1.0, np.diff(chunk.offsets).astype(float))
    words = np.diff(cut).astype(float)
    some = np.maximum(1.0, words)
    size = (ends - starts).astype(float)
    hashes = word_hashes(lowered, starts, ends)
    columns = [np.log1p(words), np.log1p(_by_doc(size, cut) / some)]
    columns += [np.sqrt(_by_doc(member[data], chunk.offsets) / n_bytes) for member in _MEMBER]
    columns.append(np.sqrt(_by_doc(data >= 128, chunk.offsets) / n_bytes))
    distinct, top = _distinct(hashes, cut)
    columns += [np.where(words > 0, distinct / some, 1.0), np.sqrt(top / some)]
    doc = np.repeat(np.arange(chunk.size), np.diff(cut))
    for gap in (1, 2):
        same = np.zeros(len(hashes))
        if len(hashes) > gap:
            same[gap:] = (hashes[gap:] == hashes[:-gap]) & (doc[gap:] == doc[:-gap])
        columns.append(np.sqrt(_by_doc(same, cut) / some))
    line = np.ones(256, bool)
    line[10] = False
    l_starts, l_ends, l_cut = spans(Chunk(chunk.first, lowered, chunk.offsets), line)
    lines = np.diff(l_cut).astype(float)
    columns.append(np.where(lines > 0, _distinct(word_hashes(lowered, l_starts, l_ends), l_cut)[0] / np.maximum(1.0, lines), 1.0))
    columns.append(np.log1p(words / np.maximum(1.0, lines)))
    sign = _MEMBER[KIND_NAMES.index("other_sign")] + _MEMBER[KIND_NAMES.index("stop")]
    last = sign[data[ends - 1]] if len(ends) else np.zeros(0)
    columns += [np.sqrt(_by_doc(last, cut) / some), _by_doc(size <= 3, cut) / some, _by_doc(size >= 10, cut) / some]
    return np.stack(columns, axis=1)


@dataclass
class ClassDensity:
    mean: np.ndarray
    #: Inverse of the Cholesky factor of the covariance, and half the log determinant.
    inverse: np.ndarray
    half_log_det: float
    log_prior: float

    def log_density(self, x: np.ndarray) -> np.ndarray:
        z = (x - self.mean) @ self.inverse.T
        return self.log_prior - self.half_log_det - 0.5 * (z * z).sum(axis=1)


@dataclass
class QualityModel:
    centre: np.ndarray
    spread: np.ndarray
    classes: list[ClassDensity | None]

    def scores(self, x: np.ndarray) -> np.ndarray:
        low, high = self.classes
        if low is None or high is None:
            return np.full(len(x), 0.5 if low is high else float(low is None))
        z = (x - self.centre) / self.spread
        return sigmoid(high.log_density(z) - low.log_density(z))


def fit_arrays(x: np.ndarray, y: np.ndarray, config: QualityConfig = QualityConfig()) -> QualityModel:
    centre = x.mean(axis=0) if len(x) else np.zeros(len(NAMES))
    spread = np.maximum(x.std(axis=0), 1e-3) if len(x) else np.ones(len(NAMES))
    z = (x - centre) / spread
    parts = [z[y == k] for k in (0, 1)]
    means = [p.mean(axis=0) if len(p) else None for p in parts]
    scatter = [(p - m).T @ (p - m) if m is not None else 0.0 for p, m in zip(parts, means, strict=True)]
    pooled = sum(scatter) / max(1, len(z))
    classes: list[ClassDensity | None] = []
    for p, m, s in zip(parts, means, scatter, strict=True):
        if m is None:
            classes.append(None)
            continue
        cov = (1 - config.to_pooled) * s / len(p) + config.to_pooled * pooled
        cov = (1 - config.to_mean) * cov + config.to_mean * max(1e-6, np.trace(cov) / len(cov)) * np.eye(len(cov))
        factor = np.linalg.cholesky(cov)
        classes.append(ClassDensity(m, np.linalg.inv(factor), float(np.log(np.diag(factor)).sum()), float(np.log(len(p) / len(z)))))
    return QualityModel(centre, spread, classes)


def _statistic_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for chunk in chunks(batch.column("text")):
            rows = [r.astype("<f8").tobytes() for r in statistics(chunk)]
            yield pa.RecordBatch.from_arrays([batch.column("label").slice(chunk.first, chunk.size), pa.array(rows, pa.binary())], ["label", "row"])


def fit(docs: DataFrame, labels: DataFrame, config: QualityConfig = QualityConfig(), use: Column | None = None, label_col: str = "quality", id_col: str = "doc_id", text_col: str = "text") -> QualityModel:
    """``use``: which label rows may teach (all by default); labels other than 0 and 1 never do."""
    known = labels.where(F.col(id_col).isNotNull() & F.col(label_col).isin(0, 1) & (use if use is not None else F.lit(True)))
    known = known.groupBy(F.col(id_col).cast("long").alias("__id")).agg(F.max(F.col(label_col).cast("int")).alias("label"))
    chosen = bounded_sample(known, "__id", config.sample)
    rows = taught(docs, chosen, id_col, text_col)
    got = rows.select("label", "text").mapInArrow(_statistic_rows, "label int, row binary").toArrow().sort_by([("row", "ascending"), ("label", "ascending")])
    x = np.frombuffer(b"".join(got.column("row").to_pylist()), "<f8").reshape(-1, len(NAMES))
    return fit_arrays(x, got.column("label").to_numpy(), config)


def _scorer(model: QualityModel):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk in chunks(batch.column("text")):
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(chunk.first, chunk.size), pa.array(model.scores(statistics(chunk)))], ["doc_id", "score"])

    return run


def score(docs: DataFrame, model: QualityModel, threshold: float = 0.7, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, score and predicted of every document; no shuffle."""
    own = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    return own.mapInArrow(_scorer(model), "doc_id long, score double").withColumn("predicted", (F.col("score") >= threshold).cast("int"))
