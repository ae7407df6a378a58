"""Toxicity by a classifier chain.

The categories are predicted one after the other; the model of a category is
linear over the words of the text and the probabilities of the categories before
it.  While training, those probabilities come from models that have not seen the
row (out-of-fold), so a later model learns how far to trust an earlier one.

Trained on at most ``sample`` labelled rows (those with the least hashed ids) and
a vocabulary of at most ``vocabulary`` words, chosen by how far their share differs
between rows with and without any category; scoring covers every whole text.

Defined results: texts without any feature of the vocabulary (null, empty and
wordless ones too) get the chain's bias-only probabilities and are never called
toxic; a category with one class only in the
sample gets that class's share for all; no labels at all give probability 0;
repeated rows are scored alike; an id that repeats with several texts or labels
teaches once (the text with the least hash, the larger labels); a text of any length
counts whole; only id, text and the label columns are read.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracerules.llm.linear import bounded_sample, logistic, sigmoid, taught
from tracerules.llm.words import LOWER, Chunk, chunks, mix, spans, tidy, word_hashes
from tracerules.sources.scratch import Scratch

#: Letters and everything beyond ASCII.
LETTERS = np.zeros(256, dtype=bool)
LETTERS[65:91] = LETTERS[97:123] = LETTERS[128:] = True


@dataclass(frozen=True)
class ChainConfig:
    #: Label columns in the order of the chain.
    categories: tuple[str, ...] = ("low_quality", "toxic")
    sample: int = 5000
    vocabulary: int = 1024
    #: Standard errors by which a word's share must differ to be in the vocabulary.
    z: float = 4.0
    folds: int = 4
    l2: float = 3e-5
    steps: int = 200
    seed: int = 5


@dataclass
class ChainModel:
    categories: tuple[str, ...]
    vocabulary: np.ndarray
    weights: list[np.ndarray] = field(default_factory=list)

    def probabilities(self, hit_doc: np.ndarray, hit_word: np.ndarray, n: int) -> np.ndarray:
        """Rows: documents, columns: categories; hits are distinct (document, vocabulary word) pairs."""
        out = np.zeros((n, len(self.categories)))
        v = len(self.vocabulary)
        for k, w in enumerate(self.weights):
            z = np.bincount(hit_doc, w[hit_word], n) if len(hit_doc) else np.zeros(n)
            out[:, k] = sigmoid(z + out[:, :k] @ w[v : v + k] + w[-1])
        return out


#: Leading bytes of words that count as features beside the words, for inflected and compound forms.
PREFIXES = (4, 5, 6)


def document_words(chunk: Chunk) -> tuple[np.ndarray, np.ndarray]:
    """Features of every word (A-Z lower-cased), word by word, and where each document's words begin.

    A word has ``1 + len(PREFIXES)`` features: its own hash and those of its leading bytes."""
    data = LOWER[chunk.data]
    starts, ends, cut = spans(Chunk(chunk.first, data, chunk.offsets), LETTERS)
    found = [word_hashes(data, starts, ends)]
    found += [mix(word_hashes(data, starts, np.minimum(ends, starts + n)) + np.uint64(n)) for n in PREFIXES]
    return np.stack(found, axis=1), cut


def _distinct_words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """labels and distinct features of every text."""
    for batch in batches:
        for chunk in chunks(batch.column("text")):
            words, cut = document_words(chunk)
            own = [np.unique(words[cut[i] : cut[i + 1]]) for i in range(chunk.size)]
            bounds = np.concatenate([[0], np.cumsum([len(x) for x in own])]).astype(np.int32)
            values = pa.ListArray.from_arrays(pa.array(bounds), pa.array(np.concatenate(own).view(np.int64)))
            yield pa.RecordBatch.from_arrays([batch.column("labels").slice(chunk.first, chunk.size), values], ["labels", "words"])


def _hits(vocabulary: np.ndarray):
    """labels, mark (a sum that tells texts apart) and numbers of the vocabulary's features in every text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _distinct_words(batches):
            words = batch.column("words").flatten().to_numpy(zero_copy_only=False).view(np.uint64)
            bounds = np.append(0, np.cumsum(batch.column("words").value_lengths().to_numpy(zero_copy_only=False)))
            total = np.append(np.uint64(0), np.cumsum(mix(words), dtype=np.uint64))
            at, hit = _places(vocabulary, words)
            ends = np.append(0, np.cumsum(hit))[bounds].astype(np.int32)
            values = pa.ListArray.from_arrays(pa.array(ends), pa.array(at[hit].astype(np.int32)))
            marks = (total[bounds[1:]] - total[bounds[:-1]]).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column("labels"), pa.array(marks), values], ["labels", "mark", "hits"])

    return run


def _places(vocabulary: np.ndarray, words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each word's number in the sorted vocabulary, and whether it is there."""
    at = np.searchsorted(vocabulary, words)
    return at, np.append(vocabulary, np.uint64(0))[at] == words if len(vocabulary) else np.zeros(len(words), bool)


def fit(docs: DataFrame, labels: DataFrame, config: ChainConfig = ChainConfig(), id_col: str = "doc_id", text_col: str = "text") -> ChainModel:
    """``labels``: ``id_col`` and the categories as 0, 1 or null; rows with a null category are left out.

    Features are counted where the texts are; the driver gets the vocabulary and its hits alone."""
    known = labels.select(F.col(id_col).cast("long").alias("__id"), F.array(*[F.col(c).cast("int") for c in config.categories]).alias("labels"))
    known = known.where("__id is not null and not exists(labels, x -> x is null)").groupBy("__id").agg(F.max("labels").alias("labels"))
    # The sample is bounded, so it may be broadcast; no text is shuffled.
    chosen = bounded_sample(known, "__id", config.sample)
    rows = Scratch(docs.sparkSession, "taught").save(taught(docs, chosen, id_col, text_col).select("labels", "text"), "rows")
    sums = rows.agg(F.count(F.lit(1)).alias("n"), *[F.sum(F.col("labels")[k]).alias(f"k{k}") for k in range(len(config.categories))]).first()
    if not sums["n"]:
        return ChainModel(config.categories, np.zeros(0, np.uint64), [np.array([0.0] * k + [-35.0]) for k in range(len(config.categories))])
    vocabulary = _common_vocabulary(rows, [sums[f"k{k}"] / sums["n"] for k in range(len(config.categories))], config)
    got = rows.mapInArrow(_hits(vocabulary), "labels array<int>, mark long, hits array<int>").toArrow()
    y = np.array(got.column("labels").to_pylist(), float).reshape(-1, len(config.categories))
    lists = got.column("hits").combine_chunks()
    doc = np.repeat(np.arange(len(y)), lists.value_lengths().to_numpy(zero_copy_only=False))
    x = np.zeros((len(y), len(vocabulary)), np.float32)
    x[doc, lists.flatten().to_numpy(zero_copy_only=False)] = 1.0
    return fit_matrix(x, got.column("mark").to_numpy().view(np.uint64), y, vocabulary, config)


def _common_vocabulary(rows: DataFrame, shares: list[float], config: ChainConfig) -> np.ndarray:
    """The same choice as ``_vocabulary``, by an aggregation over the features."""
    words = rows.mapInArrow(_distinct_words, "labels array<int>, words array<long>").select("labels", F.explode("words").alias("word"))
    counts = words.groupBy("word").agg(F.count(F.lit(1)).alias("total"), *[F.sum(F.col("labels")[k]).alias(f"k{k}") for k in range(len(shares))])
    z = [(F.col(f"k{k}") - F.col("total") * F.lit(s)) / F.sqrt(F.col("total") * F.lit(s) * F.lit(1 - s) + F.lit(1e-9)) for k, s in enumerate(shares)]
    best = counts.where("total >= 3").select("word", (F.greatest(F.lit(0.0), *z)).alias("z")).where(F.col("z") >= config.z)
    found = [r["word"] for r in best.orderBy(F.desc("z"), "word").limit(config.vocabulary).collect()]
    return np.sort(np.array(found, np.int64).view(np.uint64))


def fit_rows(words: np.ndarray, doc: np.ndarray, y: np.ndarray, config: ChainConfig) -> ChainModel:
    """Chain from distinct (word hash, row) pairs and one row of labels each, all in memory."""
    mark = np.zeros(len(y), np.uint64)
    np.add.at(mark, doc, mix(words))
    vocabulary = _vocabulary(words, doc, y, config)
    at, hit = _places(vocabulary, words)
    x = np.zeros((len(y), len(vocabulary)), np.float32)
    x[doc[hit], at[hit]] = 1.0
    return fit_matrix(x, mark, y, vocabulary, config)


def fit_matrix(x: np.ndarray, mark: np.ndarray, y: np.ndarray, vocabulary: np.ndarray, config: ChainConfig) -> ChainModel:
    """Chain from a row of features and labels for each text; the order of rows plays no part."""
    order = np.lexsort((mark, *y.T))
    x, y, mark = x[order], y[order], mark[order]
    fold = (mix(mark + np.uint64(config.seed)) % np.uint64(config.folds)).astype(int)
    model, earlier = ChainModel(config.categories, vocabulary), np.zeros((len(y), 0), np.float32)
    for k in range(len(config.categories)):
        own = np.hstack([x, earlier])
        model.weights.append(_weights(own, y[:, k], config))
        unseen = np.zeros((len(y), 1), np.float32)
        for f in range(config.folds):
            out = fold == f
            w = _weights(own[~out], y[~out, k], config)
            unseen[out, 0] = sigmoid(own[out] @ w[:-1] + w[-1])
        earlier = np.hstack([earlier, unseen])
    tidy()
    return model


def _weights(x: np.ndarray, y: np.ndarray, config: ChainConfig) -> np.ndarray:
    share = y.mean() if len(y) else 0.0
    if share in (0.0, 1.0):
        return np.append(np.zeros(x.shape[1]), 35.0 if share else -35.0)
    return logistic(x, y, config.l2, config.steps)


def _vocabulary(words: np.ndarray, doc: np.ndarray, y: np.ndarray, config: ChainConfig) -> np.ndarray:
    """Features that a category's rows have more often, by at least ``z`` standard errors, than all rows; most different first, as sorted hashes."""
    names, back, total = np.unique(words, return_inverse=True, return_counts=True)
    z = np.zeros(len(names))
    for k in range(y.shape[1]):
        share = y[:, k].mean()
        with_k = np.bincount(back, y[doc, k], len(names))
        z = np.maximum(z, (with_k - total * share) / np.sqrt(total * share * (1 - share) + 1e-9))
    often = np.flatnonzero((total >= 3) & (z >= config.z))
    best = often[np.lexsort((names[often], -z[often]))][: config.vocabulary]
    return np.sort(names[best])


def _scorer(model: ChainModel):
    v = model.vocabulary

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk in chunks(batch.column("text")):
                words, cut = document_words(chunk)
                if len(v):
                    at = np.minimum(np.searchsorted(v, words), len(v) - 1)
                    word, which = np.nonzero(v[at] == words)
                    pair = np.unique((np.searchsorted(cut, word, side="right") - 1) * len(v) + at[word, which])
                else:
                    pair = np.zeros(0, np.int64)
                p = model.probabilities(pair // max(1, len(v)), pair % max(1, len(v)), chunk.size)
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(chunk.first, chunk.size), pa.array(np.diff(cut)), pa.array(np.bincount(pair // max(1, len(v)), minlength=chunk.size)), *[pa.array(c) for c in p.T]], ["doc_id", "n_words", "n_features", *[f"p_{c}" for c in model.categories]])

    return run


def score(docs: DataFrame, model: ChainModel, threshold: float = 0.5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_words, n_features (of the vocabulary), a probability of each category, and toxic.

    Toxic is a text with any feature of the vocabulary whose last category's probability reaches the threshold."""
    own = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    schema = "doc_id long, n_words long, n_features long, " + ", ".join(f"p_{c} double" for c in model.categories)
    return own.mapInArrow(_scorer(model), schema).withColumn("toxic", (F.col("n_features") > 0) & (F.col(f"p_{model.categories[-1]}") >= threshold))


def clean_documents(docs: DataFrame, model: ChainModel, threshold: float = 0.5, text_col: str = "text") -> DataFrame:
    """Rows of ``docs`` that are not toxic, with all their columns; no shuffle."""
    scored = _scorer(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            one = pa.RecordBatch.from_arrays([pa.nulls(batch.num_rows, pa.int64()), batch.column(text_col)], ["doc_id", "text"])
            keep = [(n == 0) | (p < threshold) for b in scored(iter([one])) for n, p in zip(b.column("n_features").to_numpy(), b.column(f"p_{model.categories[-1]}").to_numpy(), strict=True)]
            yield batch.filter(pa.array(keep, pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def chain_labels(labels: DataFrame) -> DataFrame:
    """The two label columns of the given tables as categories."""
    return labels.select("doc_id", (1 - F.col("quality")).alias("low_quality"), "toxic")
