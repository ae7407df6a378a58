"""Level-wise mining over vertical bitmaps: no transaction is shuffled.

A batch of transactions becomes one bit row for each item; a candidate's count in
it is the number of ones in the AND of its items' rows.  Only (candidate, count)
pairs leave a task, summed before they do.  Levels and candidates depend on the
item lattice, not on the number of jobs.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Candidates counted in one pass; more make more passes.
PASS = 500_000
#: Candidates whose rows are ANDed at once.
SLICE = 2048


def _counter(candidates: np.ndarray, n_items: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(len(candidates), np.int64)
        for batch in batches:
            lists = batch.column("items")
            rows = np.repeat(np.arange(len(lists)), lists.value_lengths().fill_null(0).to_numpy(zero_copy_only=False))
            has = np.zeros((n_items, -(-len(lists) // 64) * 64), bool)
            has[lists.flatten().to_numpy(zero_copy_only=False), rows] = True
            bits = np.packbits(has, axis=1).view(np.uint64)
            for lo in range(0, len(candidates), SLICE):
                own = candidates[lo : lo + SLICE]
                both = bits[own[:, 0]]
                for c in range(1, own.shape[1]):
                    both = both & bits[own[:, c]]
                total[lo : lo + SLICE] += np.bitwise_count(both).sum(axis=1, dtype=np.int64)
        some = np.flatnonzero(total)
        for lo in range(0, len(some), 100_000):
            part = some[lo : lo + 100_000]
            yield pa.RecordBatch.from_arrays([pa.array(part), pa.array(total[part])], ["candidate", "cnt"])

    return run


def count(tx: DataFrame, n_items: int, candidates: list[tuple[int, ...]], least: int = 1) -> list[tuple[tuple[int, ...], int]]:
    """Counts of candidates of one size, those at least ``least``."""
    out = []
    for lo in range(0, len(candidates), PASS):
        own = np.array(candidates[lo : lo + PASS], np.int32)
        sums = tx.select("items").mapInArrow(_counter(own, n_items), "candidate long, cnt long").groupBy("candidate").agg(F.sum("cnt").alias("cnt")).where(F.col("cnt") >= least)
        out += [(candidates[lo + r["candidate"]], r["cnt"]) for r in sums.collect()]
    return out


def joined(level: list[tuple[int, ...]]) -> list[tuple[int, ...]]:
    """Itemsets one item longer all of whose subsets are in the level."""
    have, by = set(level), {}
    for s in sorted(level):
        by.setdefault(s[:-1], []).append(s[-1])
    longer = [(*head, a, b) for head, tails in by.items() for i, a in enumerate(tails) for b in tails[i + 1 :]]
    return [c for c in longer if all(c[:j] + c[j + 1 :] in have for j in range(len(c)))]


def as_frame(tx: DataFrame, found: list[tuple[tuple[int, ...], int]]) -> DataFrame:
    table = pa.table({"itemset": pa.array([list(s) for s, _ in found], pa.list_(pa.int32())), "k": pa.array([len(s) for s, _ in found], pa.int32()), "cnt": pa.array([c for _, c in found], pa.int64())})
    return tx.sparkSession.createDataFrame(table) if found else tx.sparkSession.createDataFrame([], "itemset array<int>, k int, cnt long")


def mine(tx: DataFrame, n_items: int, n: int, least: int, max_len: int) -> DataFrame:
    found = level = count(tx, n_items, [(i,) for i in range(n_items)], least)
    for _ in range(1, max_len):
        level = count(tx, n_items, joined([s for s, _ in level]), least)
        if not level:
            break
        found = found + level
    return as_frame(tx, found)
