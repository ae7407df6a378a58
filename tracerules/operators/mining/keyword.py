"""Only what a keyword's rules need: itemsets with the keyword, and the counts of their parts without it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracerules.operators.held import held
from tracerules.operators.mining.vertical import as_frame, count, joined


def mine(tx: DataFrame, n_items: int, n: int, least: int, max_len: int, keyword: int) -> DataFrame:
    """Itemsets holding the keyword are mined on its own jobs alone; their keyword-free parts are counted on all."""
    own = held(tx.where(F.array_contains("items", keyword)))
    level = [s for s, _ in count(own, n_items, [(i,) for i in range(n_items) if i != keyword], least)]
    have = own.count()
    found = [((keyword,), have)] if have >= least else []
    for k in range(1, max_len):
        got = count(own, n_items, level, least) if level else []
        found += [(tuple(sorted((*s, keyword))), c) for s, c in got]
        level = joined([s for s, _ in got])
    for k in range(1, max_len):
        parts = [tuple(x for x in s if x != keyword) for s, _ in found if len(s) == k + 1]
        found += count(tx, n_items, parts) if parts else []
    return as_frame(tx, found)
