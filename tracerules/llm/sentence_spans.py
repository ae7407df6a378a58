"""Removal of passages that repeat, by sliding spans of sentences.

A text is cut in sentences (a word that ends in . ! or ?, or the end of a line,
ends one); a sentence beyond ``part_words`` words is cut in parts of so many, so
that prose without stops is covered too.  With ``window`` the words themselves say
where: of every ``window`` consecutive words of a sentence the one with the least
hash begins a part, so that no part has more words than that and a passage is cut
alike wherever it stands, but for ``window - 1`` words at either end of it.  With
windows of 8 a first part begins within the first 15 words of a passage and a last
one ends within the last 16, and two parts hold 16 words at most, so that 46 words
in common always share a run of three.  Every run of ``run`` consecutive
sentences with at least ``min_words`` words is hashed and posted once for each
document.  With ``grow`` a run that holds fewer words takes further sentences in
until it holds them: the shortest run from each sentence on and the shortest one
up to each sentence are posted, so that ``run`` sentences or more with
``min_words`` words or more always lie under posted runs from their first to their
last; such a run is known by its words alone, wherever its sentences end.

Runs are shuffled once, by hash; there they are sorted by hash and doc_id, so that each
run's first holder is known when the others pass, and sentences under any run that is
not the first of its kind are removed: the first is the one in the least doc_id, and
there the earliest.  Texts are joined with what is to be removed only at the end.

Runs that a large part of the documents hold would all meet in one task.  A sample of
the documents names them, at most ``MOST_COMMON``; they are not shuffled but saved, their
first holders come from an aggregation that is combined before its shuffle, and these few
go with the tasks that look the saved runs up, each once.  What a task finds in a document
leaves it as one row, however many runs that is.  What the sample says bears on the way alone, never on the result.

Defined results: null and empty texts have no sentences; texts with fewer
sentences than a run are left alone; a text of any length is cut whole.  Rows that
share a doc_id are one holder, whatever their texts: what only they hold stays in
each of them, and each row loses only what repeats in its own text or is first held
by a lesser id.  Rows with a null id are one such holder after all ids.  Rows that
share id and text are treated alike; an empty table gives an empty result; only id
and text are read.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tracerules.llm.words import NOT_BLANK, Chunk, chunks, mix, spans, word_hashes
from tracerules.sources.scratch import Scratch

_STOP = np.zeros(256, bool)
_STOP[[33, 46, 63]] = True
_SALT = np.uint64(0x9E3779B97F4A7C15)
#: One of so many documents is in the sample that names common runs.
SAMPLED = 64
#: A run is common if more than one of so many sampled documents hold it, and no fewer than ``LEAST_SEEN``.
COMMON_PARTS, LEAST_SEEN, MOST_COMMON = 500, 8, 1000
#: Odd, so that it has an inverse: hashes of words are summed times its powers.
_BASE = 0xD1342543DE82EF95
_UNBASE = pow(_BASE, -1, 1 << 64)


@dataclass(frozen=True)
class SpanConfig:
    run: int = 3
    min_words: int = 12
    part_words: int = 16
    #: Short runs grow to ``min_words`` instead of being left out.
    grow: bool = False
    #: If not 0, sentences are cut by the hashes of their words instead of every ``part_words``.
    window: int = 0

    @property
    def step(self) -> int:
        """More than the sentences of any run, as each holds a word."""
        return max(self.run, self.min_words) + 1


#: What the query removes.
PASSAGES = SpanConfig(grow=True, window=8)


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[:1] = 1
    return np.multiply.accumulate(out)


def _least(words: np.ndarray, first: np.ndarray, window: int) -> np.ndarray:
    """Numbers of the words with the least hash of some window within one sentence; among equals the earliest is least."""
    n = len(words) - window + 1
    if n <= 0:
        return np.zeros(0, np.int64)
    low = np.uint64(0xFFFFFFFF)
    key = (mix(words + _SALT) & ~low) | np.arange(len(words), dtype=np.uint64)
    least = key[:n].copy()
    for k in range(1, window):
        np.minimum(least, key[k : k + n], out=least)
    return (least[first[:n] == first[window - 1 :]] & low).astype(np.int64)


def sentences(chunk: Chunk, config: SpanConfig) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """First byte, number of words and hash of every sentence, and where each document's sentences begin."""
    starts, ends, cut = spans(chunk, NOT_BLANK)
    n = len(starts)
    if not n:
        none = np.zeros(0, np.int64)
        return none, none, none.astype(np.uint64), np.zeros(chunk.size + 1, np.int64)
    lines = np.cumsum(chunk.data == 10)
    new = np.ones(n, bool)
    new[1:] = _STOP[chunk.data[ends[:-1] - 1]] | (lines[starts[1:]] != lines[starts[:-1]])
    new[cut[:-1][cut[:-1] < n]] = True
    at = np.arange(n)
    first = np.maximum.accumulate(np.where(new, at, 0))
    words = word_hashes(chunk.data, starts, ends)
    if config.window:
        new[_least(words, first, config.window)] = True
    else:
        new |= (at - first) % config.part_words == 0
    begin = np.flatnonzero(new)
    first = np.maximum.accumulate(np.where(new, at, 0))
    words = words * _powers(_BASE, n) if config.grow else mix(words + _SALT * (at - first).astype(np.uint64))
    return starts[begin], np.diff(np.append(begin, n)), np.add.reduceat(words, begin), np.searchsorted(begin, cut)


def runs(chunk: Chunk, config: SpanConfig) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Document, first sentence (counted within it), number of sentences and hash of every run."""
    _, words, hashes, cut = sentences(chunk, config)
    doc = np.repeat(np.arange(chunk.size), np.diff(cut))
    if config.grow:
        return _grown_runs(words, hashes, cut, doc, config)
    n = len(hashes) - config.run + 1
    if n <= 0:
        none = np.zeros(0, np.int64)
        return none, none, none, none.astype(np.uint64)
    rolled, total = hashes[:n].copy(), words[:n].copy()
    for k in range(1, config.run):
        rolled = mix(rolled * np.uint64(3) + hashes[k : k + n])
        total += words[k : k + n]
    ok = (doc[:n] == doc[config.run - 1 :]) & (total >= config.min_words)
    at = np.flatnonzero(ok)
    return doc[at], at - cut[doc[at]], np.full(len(at), config.run), rolled[at]


def _grown_runs(words: np.ndarray, hashes: np.ndarray, cut: np.ndarray, doc: np.ndarray, config: SpanConfig) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """The shortest run from each sentence on, and the shortest up to each sentence where that is another."""
    n = len(hashes)
    word = np.append(0, np.cumsum(words))
    at = np.arange(n)
    to = np.maximum(at + config.run, np.searchsorted(word, word[:-1] + config.min_words))
    since = np.minimum(at + 1 - config.run, np.searchsorted(word, word[1:] - config.min_words, side="right") - 1)
    on = to <= cut[doc + 1]
    up = since >= cut[doc]
    up[up] = to[since[up]] != at[up] + 1
    first, last = np.append(at[on], since[up]), np.append(to[on], at[up] + 1)
    summed = np.append(np.uint64(0), np.cumsum(hashes, dtype=np.uint64))
    # Words count from the run's first on, wherever in the chunk that is.
    total = (summed[last] - summed[first]) * _powers(_UNBASE, int(word[-1]) + 1)[word[first]]
    return doc[first], first - cut[doc[first]], last - first, mix(total + _SALT * (word[last] - word[first]).astype(np.uint64))


def _poster(config: SpanConfig, common: np.ndarray, wanted: bool):
    """Runs of every text: the common ones (hashes in a sorted array), or all others."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, keys = batch.column("doc_id"), batch.column("key")
            for chunk in chunks(batch.column("text")):
                doc, place, size, hashes = runs(chunk, config)
                if len(common):
                    at = np.minimum(np.searchsorted(common, hashes), len(common) - 1)
                    mine = np.flatnonzero((common[at] == hashes) == wanted)
                    if wanted:
                        # A document's runs stay together, so that few are looked up in two batches.
                        mine = mine[np.argsort(doc[mine], kind="stable")]
                    doc, place, size, hashes = doc[mine], place[mine], size[mine], hashes[mine]
                order = np.lexsort((place, hashes, doc))
                again = np.zeros(len(doc), bool)
                a, b = order[1:], order[:-1]
                again[a] = (doc[a] == doc[b]) & (hashes[a] == hashes[b])
                at = pa.array(doc + chunk.first)
                # One number for the place, the size and whether the text has the run before.
                span = 2 * (place * config.step + size) + again
                yield pa.RecordBatch.from_arrays([ids.take(at), keys.take(at), pa.array(span), pa.array(hashes.view(np.int64))], ["doc_id", "key", "span", "hash"])

    return run


POSTED = "doc_id long, key long, span long, hash long"


def _rows(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """doc_id, text and a key that tells rows of one doc_id apart by their texts."""
    own = docs.select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), F.coalesce(F.col(f"`{text_col}`"), F.lit("")).alias("text"))
    return own.withColumn("key", F.xxhash64("text"))


def common_runs(rows: DataFrame, config: SpanConfig) -> np.ndarray:
    """Hashes of runs that a sample finds in a large part of its documents, sorted; most common first where there are too many."""
    sample = rows.where(F.pmod(F.xxhash64("key", "doc_id"), F.lit(SAMPLED)) == 0)
    n = sample.count()
    posted = sample.mapInArrow(_poster(config, np.zeros(0, np.uint64), False), POSTED)
    often = posted.groupBy("hash").agg(F.count(F.lit(1)).alias("held")).where((F.col("held") >= LEAST_SEEN) & (F.col("held") * COMMON_PARTS > n))
    found = [r["hash"] for r in often.orderBy(F.desc("held"), "hash").limit(MOST_COMMON).collect()]
    return np.sort(np.array(found, np.int64).view(np.uint64))


def repeated_runs(docs: DataFrame, config: SpanConfig, id_col: str, text_col: str) -> DataFrame:
    """Every run that is not the first of its kind, by document and key.

    A row is one run, with span (first sentence times ``step``, plus their number) and first_id, or all
    common runs a task finds in a document, with spans and first_ids; again: one is also earlier in its own text."""
    rows = _rows(docs, id_col, text_col)
    common = common_runs(rows, config)
    posted = rows.mapInArrow(_poster(config, common, False), POSTED)
    # Null ids come last; the frame grows row by row, so it needs no more than its first row.
    held = posted.withColumn("first_id", F.first("doc_id").over(Window.partitionBy("hash").orderBy(F.asc_nulls_last("doc_id")).rowsBetween(Window.unboundedPreceding, Window.currentRow)))
    again = F.col("span") % 2 == 1
    later = F.col("first_id").isNotNull() & (F.col("doc_id").isNull() | (F.col("first_id") < F.col("doc_id")))
    none = F.lit(None).cast("array<long>")
    found = held.where(again | later).select("doc_id", "key", F.shiftright("span", 1).alias("span"), "first_id", none.alias("spans"), none.alias("first_ids"), again.alias("again"))
    if len(common):
        crowd = Scratch(docs.sparkSession, "spans").save(rows.mapInArrow(_poster(config, common, True), POSTED), "common")
        # Least ids pass over nulls; a row a common run comes to the driver.
        first = crowd.groupBy("hash").agg(F.min("doc_id").alias("first_id")).where(F.col("first_id").isNotNull()).collect()
        found = found.unionByName(crowd.mapInArrow(_later({r["hash"]: r["first_id"] for r in first}), FOUND), allowMissingColumns=True)
    return found


FOUND = "doc_id long, key long, spans array<long>, first_ids array<long>, again boolean"


def _lists(group: np.ndarray, values: np.ndarray, n: int) -> pa.ListArray:
    """Distinct values of each of ``n`` groups."""
    order = np.lexsort((values, group))
    group, values = group[order], values[order]
    new = np.ones(len(group), bool)
    new[1:] = (group[1:] != group[:-1]) | (values[1:] != values[:-1])
    ends = np.cumsum(np.bincount(group[new], minlength=n))
    return pa.ListArray.from_arrays(pa.array(np.append(0, ends), pa.int32()), pa.array(values[new]))


def _later(first: dict[int, int]):
    """Runs of each document that another holds first, or that come again in it, by the first holder of every run."""
    known = np.array(sorted(first), np.int64)
    holder = np.array([first[h] for h in known.tolist()], np.int64)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            hashes = batch.column("hash").to_numpy()
            span = batch.column("span").to_numpy()
            at = np.searchsorted(known, hashes)
            held = at < len(known)
            held[held] = known[at[held]] == hashes[held]
            # A run that only rows without an id hold has no first holder.
            first_id = np.zeros(len(hashes), np.int64)
            first_id[held] = holder[at[held]]
            none = batch.column("doc_id").is_null().to_numpy(zero_copy_only=False)
            own = batch.column("doc_id").fill_null(0).to_numpy()
            key = batch.column("key").to_numpy()
            again = span % 2 == 1
            take = np.flatnonzero(again | held & (none | (first_id < own)))
            take = take[np.lexsort((key[take], own[take], none[take]))]
            a, b = take[1:], take[:-1]
            new = np.append(True, (none[a] != none[b]) | (own[a] != own[b]) | (key[a] != key[b]))[: len(take)]
            group, row = np.cumsum(new) - 1, pa.array(take[new])
            n, some = len(row), held[take]
            spans, first_ids = _lists(group, span[take] >> 1, n), _lists(group[some], first_id[take[some]], n)
            repeats = np.bincount(group, again[take], n) > 0
            part = [batch.column("doc_id").take(row), batch.column("key").take(row), spans, first_ids, pa.array(repeats)]
            yield pa.RecordBatch.from_arrays(part, ["doc_id", "key", "spans", "first_ids", "again"])

    return run


def _cutter(config: SpanConfig):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            covered = batch.column("spans").to_pylist()
            for chunk in chunks(batch.column("text")):
                begin, _, _, cut = sentences(chunk, config)
                texts, gone, count = [], [], []
                for i in range(chunk.size):
                    lo, hi = int(chunk.offsets[i]), int(chunk.offsets[i + 1])
                    raw = chunk.data[lo:hi].tobytes()
                    at = begin[cut[i] : cut[i + 1]] - lo
                    hit = sorted({p // config.step + k for p in covered[chunk.first + i] or () for k in range(p % config.step)})
                    if hit:
                        # Bytes before the first sentence stay; a removed sentence takes the blanks after it along.
                        ends = np.append(at[1:], len(raw))
                        keep = np.ones(len(at), bool)
                        keep[hit] = False
                        raw = raw[: at[0]] + b"".join(raw[a:b] for a, b, k in zip(at, ends, keep, strict=True) if k)
                    texts.append(raw.decode())
                    gone.append(hit)
                    count.append(len(at))
                part = batch.slice(chunk.first, chunk.size)
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(texts, pa.string()), pa.array(count, pa.int64()), pa.array(gone, pa.list_(pa.int32())), part.column("first_ids")], ["doc_id", "text", "n_sentences", "removed", "first_ids"])

    return run


def without_repeats(docs: DataFrame, config: SpanConfig = SpanConfig(), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, text (what is left), n_sentences (before), removed (their numbers) and first_ids (who holds them first)."""
    found = repeated_runs(docs, config, id_col, text_col)
    # A document that repeats itself is among the holders.
    none = F.array().cast("array<long>")
    own_id = F.when(F.max("again"), F.array(F.col("doc_id"))).otherwise(none)
    both = lambda one, many: F.array_union(F.collect_set(one), F.flatten(F.collect_set(many)))
    holders = F.sort_array(F.array_union(both("first_id", "first_ids"), own_id)).alias("first_ids")
    by_row = found.groupBy("doc_id", "key").agg(both("span", "spans").alias("spans"), holders)
    own = _rows(docs, id_col, text_col).alias("own")
    match = (F.col("own.key") == F.col("by.key")) & F.col("own.doc_id").eqNullSafe(F.col("by.doc_id"))
    joined = own.join(by_row.alias("by"), match, "left").select("own.doc_id", "own.text", "spans", F.coalesce("first_ids", none).alias("first_ids"))
    return joined.mapInArrow(_cutter(config), "doc_id long, text string, n_sentences long, removed array<int>, first_ids array<long>")
