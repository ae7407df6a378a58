"""Benchmark decontamination with one Aho-Corasick automaton.

Test texts (questions and answers alike) are normalised to words; every window
of ``window`` consecutive words of an item, or the whole of a shorter item, is a
pattern.  Document texts are normalised the same way and scanned once; a match
covers whole words, and word numbers map back to offsets of the original text.

The patterns travel with the tasks and an automaton takes some forty bytes for each
of theirs, so their size is checked: beyond ``MAX_PATTERN_BYTES`` the windows are cut in
parts of that size, of which the driver holds one at a time, and each part has its own
automaton and scan.  The first scan tells every row's hits, the others the hits of rows
that have any, which are added to all rows of the same id and text; a row's result
doesn't depend on the number of parts.  Every further part costs one more scan.

Defined results: null or empty texts have no words and no hits; null or wordless
items give no window; equal windows of several items count for all of them; hits
that overlap count each word once; an empty benchmark hits nothing; a text of any
length is scanned whole; rows are judged one by one, whether or not they share an id
or have none.  Only id and text are read; other columns may have any name.
"""

from __future__ import annotations

import hashlib
import re
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tracerules.llm.words import ALNUM, LOWER, chunks

MAX_PATTERN_BYTES = 8 << 20
#: Lower-cased word bytes, and a blank for every other byte.
NORMAL = np.where(ALNUM, LOWER, np.uint8(32)).astype(np.uint8)
WORDS = re.compile(r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+")


@dataclass(frozen=True)
class WindowConfig:
    window: int = 13
    #: A document is contaminated when ``per * n_hit >= n_words`` and anything is hit.
    per: int = 20


def normal_words(text: str | None) -> list[bytes]:
    return (text or "").encode().translate(NORMAL.tobytes()).split()


def windows(items: DataFrame, config: WindowConfig, id_col: str, text_col: str) -> Iterator[dict[bytes, list[str]]]:
    """Windows with the ids of their items, in parts of bounded size.

    The test sets are read through an iterator, one partition at a time."""
    part: dict[bytes, list[str]] = defaultdict(list)
    size = 0
    for row in items.select(F.col(f"`{id_col}`").cast("string").alias("i"), F.col(f"`{text_col}`").alias("t")).toLocalIterator():
        words = normal_words(row["t"])
        for k in range(max(1, len(words) - config.window + 1) if words else 0):
            key = b" " + b" ".join(words[k : k + config.window]) + b" "
            if key not in part:
                size += len(key)
            if row["i"] not in part[key]:
                part[key].append(row["i"])
        if size >= MAX_PATTERN_BYTES:
            yield dict(part)
            part, size = defaultdict(list), 0
    if part:
        yield dict(part)


class Scanner:
    """Finds windows in texts; built once per worker and pattern set."""

    built: dict[str, Scanner] = {}

    def __init__(self, patterns: dict[bytes, list[str]]) -> None:
        self.machine = ahocorasick.Automaton()
        for key, items in patterns.items():
            self.machine.add_word(key.decode("latin-1"), (len(key), key.count(b" ") - 1, items))
        if patterns:
            self.machine.make_automaton()

    @classmethod
    def of(cls, name: str, patterns: dict[bytes, list[str]]) -> Scanner:
        if name not in cls.built:
            cls.built.clear()
            cls.built[name] = cls(patterns)
        return cls.built[name]

    def scan(self, raw: bytes) -> tuple[int, list[tuple[int, int]], set[str]]:
        """Number of words, hit word intervals (united, half open) and items."""
        words = raw.translate(NORMAL.tobytes()).split()
        if not len(self.machine):
            return len(words), [], set()
        # Bytes stand one to one for characters, so offsets are byte offsets.
        line = (b" " + b" ".join(words) + b" ").decode("latin-1")
        found, items = [], set()
        for end, (length, count, owners) in self.machine.iter(line):
            found.append((end + 1 - length, count))
            items.update(owners)
        if not found:
            return len(words), [], items
        begins = np.cumsum([0] + [len(w) + 1 for w in words])
        hit: list[list[int]] = []
        for at, count in sorted((int(np.searchsorted(begins, at)), count) for at, count in found):
            if hit and at <= hit[-1][1]:
                hit[-1][1] = max(hit[-1][1], at + count)
            else:
                hit.append([at, at + count])
        return len(words), [(a, b) for a, b in hit], items


def original_offsets(text: str, hit: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Character offsets in the unchanged text of hit word intervals."""
    at = [m.span() for m in WORDS.finditer(text)]
    return [(at[a][0], at[b - 1][1]) for a, b in hit]


SPANS = "array<struct<first_word:long,end_word:long,start:long,end:long>>"
FOUND = f"n_words long, spans {SPANS}, items array<string>"


SPAN_TYPE = pa.list_(pa.struct([(x, pa.int64()) for x in ("first_word", "end_word", "start", "end")]))


class Part:
    """One automaton's windows, broadcast, and a name that a worker knows its scanner by."""

    def __init__(self, docs: DataFrame, patterns: dict[bytes, list[str]]) -> None:
        self.name = hashlib.sha256(b"\0".join(k + repr(v).encode() for k, v in sorted(patterns.items()))).hexdigest()
        self.patterns = docs.sparkSession.sparkContext.broadcast(patterns)


def _parts(docs: DataFrame, items: DataFrame, config: WindowConfig, item_col: str, item_text_col: str) -> list[Part]:
    return [Part(docs, p) for p in windows(items, config, item_col, item_text_col)] or [Part(docs, {})]


def _scan_part(part: Part, hits_only: bool = False):
    name, patterns = part.name, part.patterns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scanner = None
        for batch in batches:
            scanner = scanner or Scanner.of(name, patterns.value)
            counts, hits, owners = [], [], []
            for chunk in chunks(batch.column("text")):
                body = chunk.data.tobytes()
                for i in range(chunk.size):
                    raw = body[chunk.offsets[i] : chunk.offsets[i + 1]]
                    n, hit, items = scanner.scan(raw)
                    where = original_offsets(raw.decode(), hit) if hit else []
                    counts.append(n)
                    hits.append([{"first_word": a, "end_word": b, "start": s, "end": e} for (a, b), (s, e) in zip(hit, where, strict=True)])
                    owners.append(sorted(items))
            names = [c for c in batch.schema.names if c != "text"]
            found = [pa.array(counts, pa.int64()), pa.array(hits, SPAN_TYPE), pa.array(owners, pa.list_(pa.string()))]
            out = pa.RecordBatch.from_arrays([*(batch.column(c) for c in names), *found], [*names, "n_words", "spans", "items"])
            yield out.filter(pa.array([bool(h) for h in hits], pa.bool_())) if hits_only else out

    return run


def _united(spans_col: str):
    """Number of words in the union of (possibly overlapping) spans."""
    start = F.struct(F.lit(0).cast("long").alias("n"), F.lit(0).cast("long").alias("to"))

    def add(s, x):
        return F.struct((s["n"] + F.greatest(F.lit(0).cast("long"), x["end_word"] - F.greatest(x["first_word"], s["to"]))).alias("n"), F.greatest(s["to"], x["end_word"]).alias("to"))

    return F.aggregate(F.array_sort(spans_col), start, add)["n"]


def contamination(docs: DataFrame, items: DataFrame, config: WindowConfig = WindowConfig(), id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text") -> DataFrame:
    """doc_id, n_words, n_hit, spans (word numbers and original character offsets), items (sorted ids), contaminated."""
    parts = _parts(docs, items, config, item_col, item_text_col)
    own = docs.select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), F.col(f"`{text_col}`").alias("text"))
    return _judged(_found(own, parts), config).select("doc_id", "n_words", "spans", "items", "n_hit", "contaminated")


#: With the id, what tells rows apart whose results differ.
KEYS = ("key_a", "key_b")


def _key(text: Column) -> list[Column]:
    return [F.xxhash64(text).alias("key_a"), F.hash(text).alias("key_b")]


def _found(own: DataFrame, parts: list[Part]) -> DataFrame:
    """doc_id, n_words, spans and items of every row (and its keys, if there are several parts)."""
    if len(parts) == 1:
        return own.mapInArrow(_scan_part(parts[0]), f"doc_id long, {FOUND}")
    schema = f"doc_id long, key_a long, key_b int, {FOUND}"
    keyed = own.select("doc_id", *_key(F.col("text")), "text")
    every = keyed.mapInArrow(_scan_part(parts[0]), schema)
    more = None
    for p in parts[1:]:
        scan = keyed.mapInArrow(_scan_part(p, hits_only=True), schema)
        more = scan if more is None else more.unionByName(scan)
    # Rows of one id and text have equal hits, so sets of them are those of one row.
    others = more.groupBy("doc_id", *KEYS).agg(F.flatten(F.collect_set("spans")).alias("more_spans"), F.flatten(F.collect_set("items")).alias("more_items"))
    match = [F.col(f"a.{k}") == F.col(f"b.{k}") for k in KEYS] + [F.col("a.doc_id").eqNullSafe(F.col("b.doc_id"))]
    both = every.alias("a").join(others.alias("b"), match, "left")
    joined = lambda x, y: F.concat(x, F.coalesce(y, F.array().cast(dict(every.dtypes)[x])))
    return both.select("a.doc_id", *[f"a.{k}" for k in KEYS], "n_words", joined("spans", F.col("more_spans")).alias("spans"), F.array_sort(F.array_distinct(joined("items", F.col("more_items")))).alias("items"))


def _judged(found: DataFrame, config: WindowConfig) -> DataFrame:
    n_hit = _united("spans")
    return found.withColumn("n_hit", n_hit).withColumn("contaminated", (F.col("n_hit") > 0) & (config.per * F.col("n_hit") >= F.col("n_words")))


def clean_documents(docs: DataFrame, items: DataFrame, config: WindowConfig = WindowConfig(), text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text") -> DataFrame:
    """Rows of ``docs`` that are not contaminated, with all their columns."""
    parts = _parts(docs, items, config, item_col, item_text_col)
    if len(parts) == 1:
        return docs.mapInArrow(_filter_part(parts[0], config, text_col), docs.schema)
    # The text alone decides; a row travels as one column, so no name can clash.
    text = F.col(f"`{text_col}`")
    own = docs.select(F.lit(None).cast("long").alias("doc_id"), text.alias("text"))
    bad = _judged(_found(own, parts), config).where("contaminated").select(*KEYS)
    held = docs.select(F.struct("*").alias("row"), *_key(text))
    return held.join(bad, list(KEYS), "left_anti").select("row.*")


def _filter_part(part: Part, config: WindowConfig, text_col: str):
    scan = _scan_part(part)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            one = pa.RecordBatch.from_arrays([batch.column(text_col)], ["text"])
            found = next(scan(iter([one])))
            keep = []
            for n, spans in zip(found.column("n_words").to_pylist(), found.column("spans").to_pylist(), strict=True):
                hit = sum(s["end_word"] - s["first_word"] for s in spans)
                keep.append(not (hit and config.per * hit >= n))
            yield batch.filter(pa.array(keep, pa.bool_()))

    return run
