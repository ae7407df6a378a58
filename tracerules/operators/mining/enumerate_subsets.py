"""All subsets of at most ``max_len`` items of every transaction, counted: the yardstick."""

from __future__ import annotations

from collections.abc import Iterator
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracerules.operators.mining.vertical import as_frame

#: Subsets that are made at once.
BLOCK = 4_000_000
#: Counters of one length that a task holds in a table; where there may be more, equal subsets of a block are sorted together.
TABLE = 1 << 23


def _places(size: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Subsets of ``k`` places of ``size``: the row of the first ``k - 1`` among the subsets one shorter, and the last place."""
    last = np.arange(size)
    before = np.zeros(size, np.int64)
    for _ in range(1, k):
        room = size - 1 - last
        before = np.repeat(np.arange(len(last)), room)
        last = np.arange(len(before)) - np.repeat(np.cumsum(room) - room, room) + last[before] + 1
    return before, last


def _counter(n_items: int, max_len: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # A subset's code is its place among all of its length: the sum of binom(j-th item, j).
        binom = np.array([[comb(i, j) for i in range(n_items)] for j in range(max_len + 1)], np.int64)
        tables = {k: np.zeros(comb(n_items, k), np.int64) for k in range(1, max_len + 1) if comb(n_items, k) <= TABLE}
        for batch in batches:
            lists = batch.column("items")
            sizes = lists.value_lengths().fill_null(0).to_numpy(zero_copy_only=False)
            flat, start = lists.flatten().to_numpy(zero_copy_only=False), np.cumsum(sizes) - sizes
            for size in np.unique(sizes[sizes > 0]).tolist():
                rows = np.flatnonzero(sizes == size)
                places = [_places(size, k) for k in range(1, min(max_len, size) + 1)]
                step = max(1, BLOCK // max(len(last) for _, last in places))
                for lo in range(0, len(rows), step):
                    items = flat[start[rows[lo : lo + step]] + np.arange(size)[:, None]]
                    code = np.zeros((1, items.shape[1]), np.int64)
                    for k, (before, last) in enumerate(places, 1):
                        code = code[before] + binom[k][items][last]
                        if k in tables:
                            tables[k] += np.bincount(code.ravel(), minlength=len(tables[k]))
                        else:
                            yield from _rows(k, *np.unique(code, return_counts=True))
        for k, total in tables.items():
            some = np.flatnonzero(total)
            yield from _rows(k, some, total[some])

    return run


def _rows(k: int, code: np.ndarray, cnt: np.ndarray) -> Iterator[pa.RecordBatch]:
    for lo in range(0, len(code), 100_000):
        own = code[lo : lo + 100_000]
        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(own), k, np.int32)), pa.array(own), pa.array(cnt[lo : lo + 100_000])], ["k", "code", "cnt"])


def _itemset(k: int, code: int, n_items: int) -> tuple[int, ...]:
    """The subset of a code: its largest item first."""
    out, top = [], n_items
    for j in range(k, 0, -1):
        top = next(i for i in range(top - 1, -1, -1) if comb(i, j) <= code)
        code -= comb(top, j)
        out.append(top)
    return tuple(out[::-1])


def mine(tx: DataFrame, n_items: int, n: int, least: int, max_len: int) -> DataFrame:
    sets = tx.select("items").mapInArrow(_counter(n_items, max_len), "k int, code long, cnt long")
    often = sets.groupBy("k", "code").agg(F.sum("cnt").alias("cnt")).where(F.col("cnt") >= least)
    return as_frame(tx, [(_itemset(r["k"], r["code"], n_items), r["cnt"]) for r in often.collect()])
