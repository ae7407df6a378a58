"""A quick look: itemsets of a hashed sample of the jobs, with their counts on all of them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tracerules.operators.mining.vertical import as_frame, count, joined


def sampled(job: Column, sixteenths: int) -> Column:
    """True for so many sixteenths of the jobs, by the first digit of the hash of the job's name."""
    digit = F.substring(F.md5(job.cast("string").cast("binary")), 1, 1)
    return F.conv(digit, 16, 10).cast("int") < sixteenths


def mine(tx: DataFrame, n_items: int, least: float, max_len: int, sixteenths: int = 1) -> DataFrame:
    """(itemset, k, cnt on all jobs, preview on the sample): itemsets held by at least a share ``least`` of the sample.

    The sample's share of an itemset strays from the true one, so ``least`` should be below the
    support that is asked for; the counts returned are those of all jobs, in one scan a length."""
    own = tx.where(sampled(F.col("tid"), sixteenths))
    floor = max(1, -(-int(round(least * 10_000)) * own.count() // 10_000))
    found = level = count(own, n_items, [(i,) for i in range(n_items)], floor)
    exact = count(tx, n_items, [s for s, _ in level])
    for _ in range(1, max_len):
        level = count(own, n_items, joined([s for s, _ in level]), floor)
        if not level:
            break
        found = found + level
        exact = exact + count(tx, n_items, [s for s, _ in level])
    preview = as_frame(tx, found).select("itemset", F.col("cnt").alias("preview"))
    return as_frame(tx, exact).join(preview, "itemset").select("itemset", "k", "cnt", "preview")
