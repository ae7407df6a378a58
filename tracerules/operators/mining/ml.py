"""The library's FP-growth on conditional databases, cut to the length cap afterwards (it has none).

Spark estimates the size of the library's trees again and again while they grow, which
takes nearly all of its time on whole transactions.  So every transaction is given as
one short list for each of its items: the item and those before it (by falling count)
with which it is frequent.  Lists of different items share no code, so the library finds
each itemset by its last item, as it would by itself; its trees are far smaller, and a
fit has the lists of some items only.  A task gives its common lists first: then a
tree is small for most of the additions, and its estimates are cheap.
"""

from __future__ import annotations

from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel, inheritable_thread_target
from pyspark.ml.fpm import FPGrowth
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracerules.operators.mining.vertical import as_frame, count, joined

#: Lists of one fit, about.
LISTS = 1 << 18
#: Transactions whose lists a task puts in order at once.
MOST = 1 << 20
#: Fits at a time: while one's tree is mined in a single task, others fill the cores.
AT_ONCE = 4


def _conditional(heads: list[int], before: list[np.ndarray], rank: np.ndarray, n_ranks: int):
    """The lists of some items; a code is an item's rank times the number of ranks, plus that of the other item."""

    def parts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.ListArray]:
        lists, rows = [], 0
        for part in (batch.column("items").slice(lo, MOST) for batch in batches for lo in range(0, batch.num_rows, MOST)):
            if rows + len(part) > MOST:
                yield pa.concat_arrays(lists)
                lists, rows = [], 0
            lists.append(part)
            rows += len(part)
        if rows:
            yield pa.concat_arrays(lists)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in parts(batches):
            row = np.repeat(np.arange(len(part)), part.value_lengths().fill_null(0).to_numpy(zero_copy_only=False))
            ranks = rank[part.flatten().to_numpy(zero_copy_only=False)]
            has = np.zeros((n_ranks, len(part)), bool)
            has[ranks[ranks >= 0], row[ranks >= 0]] = True
            codes, sizes, counts = [], [], []
            for x in heads:
                mine = np.flatnonzero(has[x])
                if not len(mine):
                    continue
                own = np.append(before[x], x)
                bits = np.packbits(has[own][:, mine], axis=0).T
                kinds, n = np.unique(np.ascontiguousarray(bits).view(f"V{bits.shape[1]}").ravel(), return_counts=True)
                held = np.unpackbits(kinds.view(np.uint8).reshape(len(kinds), -1), axis=1, count=len(own))
                codes.append(x * n_ranks + own[np.nonzero(held)[1]])
                sizes.append(held.sum(axis=1, dtype=np.int64))
                counts.append(n)
            if codes:
                yield from _lists(*map(np.concatenate, (codes, sizes, counts)))

    return run


def _lists(codes: np.ndarray, sizes: np.ndarray, counts: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Every list as often as it occurs, the common ones first."""
    start = np.cumsum(sizes) - sizes
    order = np.argsort(-counts, kind="stable")
    which = np.repeat(order, counts[order])
    for lo in range(0, len(which), 50_000):
        own = which[lo : lo + 50_000]
        offsets = np.append(0, np.cumsum(sizes[own]))
        at = np.repeat(start[own] - offsets[:-1], sizes[own]) + np.arange(offsets[-1])
        yield pa.RecordBatch.from_arrays([pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(codes[at], pa.int64()))], ["items"])


def mine(tx: DataFrame, n_items: int, n: int, least: int, max_len: int) -> DataFrame:
    single = count(tx, n_items, [(i,) for i in range(n_items)], max(1, least))
    order = [s[0] for s, _ in sorted(single, key=lambda r: (-r[1], r[0]))]
    rank = np.full(n_items, -1, np.int64)
    rank[order] = np.arange(len(order))
    # The library would drop rare pairs itself, but lists without them are more often equal.
    before: list[list[int]] = [[] for _ in order]
    for (a, b), _ in count(tx, n_items, joined([s for s, _ in single]), max(1, least)) if len(single) > 1 else []:
        a, b = sorted((int(rank[a]), int(rank[b])))
        before[b].append(a)
    above = [np.array(sorted(x), np.int64) for x in before]
    fits = max(1, min(len(order), -(-sum(c for _, c in single) // LISTS)))
    # Transactions with the same common items meet in a task, where their lists are more often equal.
    near = tx.select(F.array_sort("items").alias("items"))
    if fits > 1:
        place = F.create_map(*[F.lit(x) for i in range(n_items) if rank[i] >= 0 for x in (i, int(rank[i]))])
        near = near.repartitionByRange(F.array_sort(F.array_compact(F.transform("items", lambda i: place[i])))).persist(StorageLevel.MEMORY_AND_DISK)

    def fit(heads: list[int]) -> list[tuple[tuple[int, ...], int]]:
        lists = near.mapInArrow(_conditional(heads, above, rank, len(order)), "items array<long>").persist(StorageLevel.MEMORY_AND_DISK)
        try:
            # The library takes a share and rounds up in floating point; half a count below is safe.
            model = FPGrowth(itemsCol="items", minSupport=max(0.0, (least - 0.5) / max(1, lists.count())), numPartitions=1).fit(lists)
            sets = model.freqItemsets.where(F.size("items") <= max_len).collect()
        finally:
            lists.unpersist()
        # Every list has its item's own code, so an itemset's count stands with it.
        own = [([divmod(x, len(order)) for x in r["items"]], r["freq"]) for r in sets]
        return [(tuple(sorted(order[b] for _, b in s)), c) for s, c in own if any(a == b for a, b in s)]

    try:
        with ThreadPoolExecutor(AT_ONCE) as pool:
            shares = [list(range(k, len(order), fits)) for k in range(fits)] if order else []
            found = [x for own in pool.map(inheritable_thread_target(tx.sparkSession)(fit), shares) for x in own]
    finally:
        if fits > 1:
            near.unpersist()
    return as_frame(tx, found)
