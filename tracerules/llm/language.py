"""Language identification in two steps: family, then the language within it.

Texts are seen as shares of hashed character n-grams within words.  Linear
support vector machines tell one family from the rest; within the chosen family
one machine for each pair of its languages votes, and summed margins break ties.
All machines are linear in the shares, so a text's margins are sums over its
words, and each distinct word of a batch is expanded to n-grams once.

Trained on about ``sample`` rows with a label, as many of each language, those with the
least hashed ids (one text each, where ids repeat); every whole text is predicted.

Defined results: texts without a letter (null and empty ones too) are ``und`` with
score 0; one learned language is predicted for all others; without any label all
are ``und``; repeated rows are predicted alike; languages outside the family table
make a family of their own; only id, text and, in training, the label are read.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from itertools import combinations

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tracerules.llm.linear import linear_svm, sigmoid
from tracerules.llm.toxicity import LETTERS
from tracerules.llm.words import LOWER, Chunk, chunks, mix, spans, unique_words

#: Families of language codes.
FAMILIES = {
    "germanic": ("da", "de", "en", "is", "nl", "no", "sv"),
    "romance": ("ca", "es", "fr", "gl", "it", "pt", "ro"),
    "slavic": ("be", "bg", "cs", "hr", "pl", "ru", "sk", "sl", "sr", "uk"),
}
_LETTER = regex.compile(r"\p{L}")
_SALT = np.uint64(0x9E3779B97F4A7C15)


@dataclass(frozen=True)
class LanguageConfig:
    #: Rows that teach, about, dealt evenly to the languages; the least a language gets; the languages that are learned, most common first.
    sample: int = 3000
    least: int = 20
    languages: int = 200
    bits: int = 13
    sizes: tuple[int, ...] = (1, 2, 3)
    l2: float = 1e-5
    scale: float = 40.0


def family_of(lang: str) -> str:
    return next((f for f, own in FAMILIES.items() if lang in own), f"only {lang}")


def word_ngrams(words: list[bytes], config: LanguageConfig) -> tuple[np.ndarray, np.ndarray]:
    """Hashed n-grams of ``<word>`` for every word: features in word order, and their bounds."""
    padded = [f"<{w.decode(errors='replace').lower()}>" for w in words]
    codes = np.frombuffer("".join(padded).encode("utf-32-le"), np.uint32).astype(np.uint64)
    sizes = np.array([len(p) for p in padded], np.int64)
    owner = np.repeat(np.arange(len(words)), sizes)
    left = np.repeat(np.cumsum(sizes), sizes) - np.arange(len(codes))
    rolled, owners, features = np.zeros(len(codes), np.uint64), [], []
    for n in range(1, max(config.sizes) + 1):
        m = max(0, len(codes) - n + 1)
        rolled[:m] = mix(rolled[:m] + _SALT * (codes[n - 1 : n - 1 + m] + np.uint64(n)))
        if n in config.sizes:
            ok = left[:m] >= n
            owners.append(owner[:m][ok])
            features.append((rolled[:m][ok] >> np.uint64(64 - config.bits)).astype(np.int64))
    own, feature = np.concatenate(owners), np.concatenate(features)
    order = np.argsort(own, kind="stable")
    return feature[order], np.searchsorted(own[order], np.arange(len(words) + 1))


def _chunk_words(chunk: Chunk) -> tuple[np.ndarray, list[bytes], np.ndarray]:
    data = LOWER[chunk.data]
    starts, ends, cut = spans(Chunk(chunk.first, data, chunk.offsets), LETTERS)
    codes, words = unique_words(data, starts, ends)
    return codes, words, cut


def _share_rows(config: LanguageConfig):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk in chunks(batch.column("text")):
                codes, words, cut = _chunk_words(chunk)
                feature, first = word_ngrams(words, config) if words else (np.zeros(0, np.int64), np.zeros(1, np.int64))
                rows = []
                for i in range(chunk.size):
                    own, n = np.unique(codes[cut[i] : cut[i + 1]], return_counts=True)
                    width = first[own + 1] - first[own] if len(own) else np.zeros(0, np.int64)
                    at = np.repeat(first[own], width) + np.arange(width.sum()) - np.repeat(np.cumsum(width) - width, width) if len(own) else np.zeros(0, np.int64)
                    got = np.bincount(feature[at], np.repeat(n, width), 1 << config.bits) if len(at) else np.zeros(1 << config.bits)
                    rows.append((got * (config.scale / max(1.0, got.sum()))).astype("<f4").tobytes())
                yield pa.RecordBatch.from_arrays([batch.column("lang").slice(chunk.first, chunk.size), pa.array(rows, pa.binary())], ["lang", "shares"])

    return run


@dataclass
class LanguageModel:
    config: LanguageConfig
    families: dict[str, list[str]]
    #: Weights of each family against the rest, and of each pair of languages in a family (first one positive).
    family_weights: np.ndarray
    pairs: list[tuple[str, str, str]]
    pair_weights: np.ndarray

    def predict(self, codes: np.ndarray, words: list[bytes], cut: np.ndarray) -> tuple[list[str], np.ndarray]:
        n = len(cut) - 1
        machines = np.vstack([self.family_weights, self.pair_weights])
        margins = np.repeat(machines[:, -1:], n, axis=1)
        if words:
            feature, first = word_ngrams(words, self.config)
            width = np.diff(first).astype(float)
            doc = np.repeat(np.arange(n), np.diff(cut))
            total = np.maximum(1.0, np.bincount(doc, width[codes], n))
            for k, w in enumerate(machines):
                sums = np.concatenate([[0.0], np.cumsum(w[feature])])
                by_word = sums[first[1:]] - sums[first[:-1]]
                margins[k] += self.config.scale * np.bincount(doc, by_word[codes], n) / total
        names = list(self.families)
        f = len(names)
        # Two families share one machine's question: each has its own margin, the larger wins.
        family = np.argmax(margins[:f], axis=0) if f else np.zeros(n, int)
        ordered = np.sort(margins[:f], axis=0) if f > 1 else None
        trust = sigmoid(3 * (ordered[-1] - ordered[-2]) / 2) if f > 1 else np.ones(n)
        langs, score = [""] * n, np.array(trust)
        for j, name in enumerate(names):
            rows, own = np.flatnonzero(family == j), self.families[name]
            votes, sums, least = (np.zeros((len(own), len(rows))) for _ in range(3))
            least += np.inf
            for k, (fam, a, b) in enumerate(self.pairs):
                if fam != name:
                    continue
                m = margins[f + k][rows]
                for lang, s in ((a, m), (b, -m)):
                    i = own.index(lang)
                    votes[i] += s > 0
                    sums[i] += s
                    least[i] = np.minimum(least[i], s)
            win = np.argmax(votes + 0.4 * np.tanh(sums), axis=0)
            for r, i in zip(rows, win, strict=True):
                langs[r] = own[i]
            if len(own) > 1:
                score[rows] *= sigmoid(3 * least[win, np.arange(len(rows))])
        return langs, score


def fit(docs: DataFrame, config: LanguageConfig = LanguageConfig(), use: Column | None = None, text_col: str = "text", lang_col: str = "lang", id_col: str = "doc_id") -> LanguageModel:
    """``use``: which rows may teach; those with a null label never do."""
    rows = docs.where(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull() & (use if use is not None else F.lit(True)))
    rows = rows.select(F.col(lang_col).cast("string").alias("lang"), F.xxhash64(id_col).alias("h"), F.col(text_col).alias("text"))
    common = rows.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "lang").limit(config.languages).select("lang")
    names = [r["lang"] for r in common.collect()]
    # Every language gets its share of the sample, however rare it is.
    share = max(config.least, config.sample // max(1, len(names)))
    ranked = rows.select("lang", "h").withColumn("r", F.dense_rank().over(Window.partitionBy("lang").orderBy("h"))).where(F.col("r") <= share)
    upto = ranked.where(F.col("lang").isin(names)).groupBy("lang").agg(F.max("h").alias("upto"))
    texts = rows.join(F.broadcast(upto), "lang").where(F.col("h") <= F.col("upto")).groupBy("lang", "h").agg(F.min_by("text", F.xxhash64("text")).alias("text"))
    got = texts.select("lang", "text").mapInArrow(_share_rows(config), "lang string, shares binary").toArrow().sort_by([("lang", "ascending"), ("shares", "ascending")])
    lang = np.array(got.column("lang").to_pylist(), dtype=object)
    width = 1 << config.bits
    x = np.frombuffer(b"".join(got.column("shares").to_pylist()), "<f4").reshape(-1, width)
    families: dict[str, list[str]] = {}
    for name in sorted(set(lang)):
        families.setdefault(family_of(name), []).append(name)
    names = sorted(families)
    of = np.array([family_of(v) for v in lang], dtype=object)
    if len(names) == 2:
        one = linear_svm(x, of == names[0], config.l2)
        top = [one, -one]
    else:
        top = [linear_svm(x, of == f, config.l2) for f in names] if len(names) > 1 else [np.zeros(width + 1)] * len(names)
    pairs, weights = [], []
    for f in names:
        for a, b in combinations(families[f], 2):
            rows_ = np.isin(lang.astype(str), [a, b])
            pairs.append((f, a, b))
            weights.append(linear_svm(x[rows_], lang[rows_] == a, config.l2))
    return LanguageModel(config, {f: families[f] for f in names}, np.array(top).reshape(-1, width + 1), pairs, np.array(weights).reshape(-1, width + 1))


def _predictor(model: LanguageModel):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk in chunks(batch.column("text")):
                codes, words, cut = _chunk_words(chunk)
                if model.families:
                    langs, score = model.predict(codes, words, cut)
                else:
                    langs, score = ["und"] * chunk.size, np.zeros(chunk.size)
                letter = np.array([bool(_LETTER.search(w.decode(errors="replace"))) for w in words], bool)
                some = np.bincount(np.repeat(np.arange(chunk.size), np.diff(cut)), letter[codes], chunk.size) > 0 if words else np.zeros(chunk.size, bool)
                langs = [v if s else "und" for v, s in zip(langs, some, strict=True)]
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(chunk.first, chunk.size), pa.array(langs, pa.string()), pa.array(np.where(some, score, 0.0))], ["doc_id", "lang_pred", "score"])

    return run


def predict(docs: DataFrame, model: LanguageModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, lang_pred and score (0 to 1) of every document; no shuffle."""
    own = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    return own.mapInArrow(_predictor(model), "doc_id long, lang_pred string, score double")
