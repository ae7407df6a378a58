"""Length-capped FP-growth on prefix trees, grown by one item a round.

Items of a transaction are ordered by falling count, so a batch of transactions
becomes one tree of shared prefixes.  The paths from a suffix's nodes up to the root
are its conditional base; an item's weight in it is the count of the suffix with that
item before.  A round walks the bases of all frequent suffixes of one length in every
batch's tree: only (suffix, item, count) sums leave a task, no transaction is
shuffled, and what a task holds depends on its batch, not on the number of jobs.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracerules.operators.mining.vertical import as_frame

#: Transactions of one tree at most.
MOST = 1 << 17
#: Counters (suffixes times items) of one pass; more make more passes.
PASS = 4_000_000


class PrefixTree:
    """Nodes of an item are numbered in a row, from ``first[item]`` on; ``parent`` of a node, -1 at the top."""

    def __init__(self, ranks: np.ndarray, offsets: np.ndarray, weight: np.ndarray, n_items: int) -> None:
        """From lists of rising ranks in one array, each with a weight."""
        size = np.diff(offsets)
        rows, at, depth = np.flatnonzero(size), np.full(len(size), -1, np.int64), 0
        items, parents, weights, made = [], [], [], 0
        while len(rows):
            key, own = np.unique((at[rows] + 1) * n_items + ranks[offsets[rows] + depth], return_inverse=True)
            items.append(key % n_items)
            parents.append(key // n_items - 1)
            weights.append(np.bincount(own, weights=weight[rows]).astype(np.int64))
            at[rows] = made + own
            made += len(key)
            depth += 1
            rows = rows[size[rows] > depth]
        item, parent, weight = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (items, parents, weights))
        order = np.argsort(item, kind="stable")
        number = np.empty(made + 1, np.int64)
        number[order], number[-1] = np.arange(made), -1
        self.item, self.parent, self.weight = item[order], number[parent[order]], weight[order]
        self.first = np.searchsorted(self.item, np.arange(n_items + 1))

    def nodes(self, item: int) -> tuple[np.ndarray, np.ndarray]:
        lo, hi = self.first[item], self.first[item + 1]
        return np.arange(lo, hi), self.weight[lo:hi]

    def base(self, nodes: np.ndarray, weight: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Every node above the given ones, with the weight of the one it was reached from."""
        above, weights = [], []
        while len(nodes):
            nodes = self.parent[nodes]
            live = nodes >= 0
            nodes, weight = nodes[live], weight[live]
            above.append(nodes)
            weights.append(weight)
        return np.concatenate(above or [nodes]), np.concatenate(weights or [weight])

    def only(self, item: int, nodes: np.ndarray, weight: np.ndarray, items: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The item's nodes of a base, each once with its summed weight."""
        own = items == item
        total = np.bincount(nodes[own] - self.first[item], weights=weight[own]).astype(np.int64)
        have = np.flatnonzero(total)
        return have + self.first[item], total[have]


def _trie(suffixes: list[tuple[int, ...]]) -> dict:
    """Suffixes by their items, one level an item; at the last stands the suffix's number."""
    out: dict = {}
    for k, s in enumerate(suffixes):
        at = out
        for x in s[:-1]:
            at = at.setdefault(x, {})
        at[s[-1]] = k
    return out


def _walk(tree: PrefixTree, below: dict, nodes: np.ndarray, weight: np.ndarray, total: np.ndarray) -> None:
    items = tree.item[nodes]
    for x, then in below.items():
        base = tree.base(*tree.only(x, nodes, weight, items))
        if isinstance(then, dict):
            _walk(tree, then, *base, total)
        else:
            total[then] += np.bincount(tree.item[base[0]], weights=base[1], minlength=total.shape[1]).astype(np.int64)


def _grower(suffixes: list[tuple[int, ...]], rank: np.ndarray, n_ranks: int):
    below = _trie(suffixes)

    def trees(batches: Iterator[pa.RecordBatch]) -> Iterator[PrefixTree]:
        lists, weights, rows = [], [], 0
        for part in (batch.slice(lo, MOST) for batch in batches for lo in range(0, batch.num_rows, MOST)):
            if rows + part.num_rows > MOST:
                yield tree(lists, weights)
                lists, weights, rows = [], [], 0
            lists.append(part.column("items"))
            weights.append(part.column("w").to_numpy(zero_copy_only=False))
            rows += part.num_rows
        if rows:
            yield tree(lists, weights)

    def tree(lists: list[pa.ListArray], weights: list[np.ndarray]) -> PrefixTree:
        both = pa.concat_arrays(lists)
        row = np.repeat(np.arange(len(both)), both.value_lengths().fill_null(0).to_numpy(zero_copy_only=False))
        ranks = rank[both.flatten().to_numpy(zero_copy_only=False)]
        row, ranks = row[ranks >= 0], ranks[ranks >= 0]
        ranks = ranks[np.argsort(row * n_ranks + ranks, kind="stable")]
        offsets = np.append(0, np.cumsum(np.bincount(row, minlength=len(both))))
        return PrefixTree(ranks, offsets, np.concatenate(weights), n_ranks)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((len(suffixes), n_ranks), np.int64)
        for own in trees(batches):
            for x, then in below.items():
                base = own.base(*own.nodes(x))
                if isinstance(then, dict):
                    _walk(own, then, *base, total)
                else:
                    total[then] += np.bincount(own.item[base[0]], weights=base[1], minlength=n_ranks).astype(np.int64)
        suffix, item = np.nonzero(total)
        for lo in range(0, len(suffix), 100_000):
            s, x = suffix[lo : lo + 100_000], item[lo : lo + 100_000]
            yield pa.RecordBatch.from_arrays([pa.array(s), pa.array(x), pa.array(total[s, x])], ["suffix", "item", "cnt"])

    return run


def mine(tx: DataFrame, n_items: int, n: int, least: int, max_len: int) -> DataFrame:
    weight = F.col("weight").cast("long") if "weight" in tx.columns else F.lit(1).cast("long")
    base = tx.select("items", weight.alias("w"))
    single = base.select(F.explode("items").alias("i"), "w").groupBy("i").agg(F.sum("w").alias("c")).where(F.col("c") >= least).collect()
    order = [r["i"] for r in sorted(single, key=lambda r: (-r["c"], r["i"]))]
    rank = np.full(max([n_items - 1, *order]) + 1, -1, np.int64)
    rank[order] = np.arange(len(order))
    # A suffix holds falling ranks: it grows towards the root.
    level = [(int(rank[r["i"]]),) for r in single]
    found = [((r["i"],), r["c"]) for r in single]
    for _ in range(1, max_len):
        grown, step = [], max(1, PASS // max(1, len(order)))
        for lo in range(0, len(level), step):
            own = level[lo : lo + step]
            sums = base.mapInArrow(_grower(own, rank, len(order)), "suffix long, item long, cnt long").groupBy("suffix", "item").agg(F.sum("cnt").alias("cnt")).where(F.col("cnt") >= least)
            grown += [((*own[r["suffix"]], r["item"]), r["cnt"]) for r in sums.collect()]
        found += [(tuple(sorted(order[x] for x in s)), c) for s, c in grown]
        level = [s for s, _ in grown]
        if not level:
            break
    return as_frame(tx, found)
