"""Level-wise candidate generation and counting against transactions: the classic baseline."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracerules.operators.mining.vertical import as_frame, joined

#: Candidates tested against a transaction in one pass.
PASS = 500_000
#: Transactions that are tested at once: their words stay in the processor's cache.
ROWS = 8192


def _masks(rows: np.ndarray, items: np.ndarray, n: int, n_items: int) -> np.ndarray:
    """Itemsets as 64-bit words: one row a word, one column an itemset."""
    has = np.zeros((n, max(1, -(-n_items // 64)) * 64), bool)
    has[rows, items] = True
    return np.ascontiguousarray(np.packbits(has, axis=1, bitorder="little").view(np.uint64).T)


def _tester(candidates: np.ndarray, n_items: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n, k = candidates.shape
        words = [_masks(np.repeat(np.arange(len(c)), k), c.ravel(), len(c), n_items) for c in np.array_split(candidates, -(-n // ROWS))]
        # The words that a candidate has items in.
        tests = [[(w, m[w, c]) for w in np.flatnonzero(m[:, c])] for m in words for c in range(m.shape[1])]
        total = np.zeros(n, np.int64)
        for batch in batches:
            for lo in range(0, batch.num_rows, ROWS):
                lists = batch.column("items").slice(lo, ROWS)
                rows = np.repeat(np.arange(len(lists)), lists.value_lengths().fill_null(0).to_numpy(zero_copy_only=False))
                masks = _masks(rows, lists.flatten().to_numpy(zero_copy_only=False), len(lists), n_items)
                for c, own in enumerate(tests):
                    (w, m), *more = own
                    held = (masks[w] & m) == m
                    for w, m in more:
                        held &= (masks[w] & m) == m
                    total[c] += np.count_nonzero(held)
        some = np.flatnonzero(total)
        for lo in range(0, len(some), 100_000):
            part = some[lo : lo + 100_000]
            yield pa.RecordBatch.from_arrays([pa.array(part), pa.array(total[part])], ["i", "cnt"])

    return run


def _count(tx: DataFrame, n_items: int, candidates: list[tuple[int, ...]], least: int) -> list[tuple[tuple[int, ...], int]]:
    """Every candidate is tested against every transaction: this is what the tree and the bitmaps save."""
    out = []
    for lo in range(0, len(candidates), PASS):
        own = candidates[lo : lo + PASS]
        sums = tx.select("items").mapInArrow(_tester(np.array(own, np.int64), n_items), "i long, cnt long").groupBy("i").agg(F.sum("cnt").alias("cnt"))
        out += [(own[r["i"]], r["cnt"]) for r in sums.where(F.col("cnt") >= least).collect()]
    return out


def mine(tx: DataFrame, n_items: int, n: int, least: int, max_len: int) -> DataFrame:
    single = tx.select(F.explode("items").alias("i")).groupBy("i").agg(F.count(F.lit(1)).alias("cnt")).where(F.col("cnt") >= least)
    found = level = [((r["i"],), r["cnt"]) for r in single.collect()]
    for _ in range(1, max_len):
        candidates = joined([s for s, _ in level])
        level = _count(tx, n_items, candidates, least) if candidates else []
        if not level:
            break
        found = found + level
    return as_frame(tx, found)
