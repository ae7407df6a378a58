"""Frequent itemsets: one result, several ways.

Every miner takes tx(tid, items[, weight]), the number of items and a least
count, and returns itemsets(itemset: sorted array<int>, k, cnt).
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracerules.operators.encode import Encoded
from tracerules.operators.mining import apriori, enumerate_subsets, fptree, keyword, ml, vertical
from tracerules.spec import DEFAULT, Config

METHODS = {
    "vertical": vertical.mine,
    "fptree": fptree.mine,
    "fpgrowth_ml": ml.mine,
    "apriori": apriori.mine,
    "enumerate": enumerate_subsets.mine,
}


def mine(enc: Encoded, config: Config = DEFAULT, method: str | None = None) -> DataFrame:
    return METHODS[method or config.method](enc.tx, len(enc.names), enc.n, config.min_count(enc.n), config.max_len)


def mine_for_keyword(enc: Encoded, item: str, config: Config = DEFAULT) -> DataFrame:
    return keyword.mine(enc.tx, len(enc.names), enc.n, config.min_count(enc.n), config.max_len, enc.id_of(item))


def named(itemsets: DataFrame, names: list[str]) -> DataFrame:
    """Itemsets as sorted item names: (itemset: array<string>, k, cnt)."""
    table = F.array(*map(F.lit, names)) if names else F.array().cast("array<string>")
    return itemsets.select(F.array_sort(F.transform("itemset", lambda i: F.element_at(table, i + 1))).alias("itemset"), "k", "cnt")


def support_sweep(itemsets: DataFrame, n: int, percents: list[int]) -> DataFrame:
    """Number of itemsets at each least support; ``itemsets`` mined at the lowest one."""
    spark = itemsets.sparkSession
    levels = spark.createDataFrame([(p,) for p in percents], "percent int")
    hit = F.broadcast(levels).join(itemsets.select("cnt"), F.col("cnt") * 100 >= F.col("percent") * F.lit(n), "left")
    return hit.groupBy("percent").agg(F.count("cnt").alias("n_itemsets"))
