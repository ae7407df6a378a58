"""Connected components of an edge table, without collecting any of it.

Alternating large-star and small-star steps (a published scheme for map-reduce
systems): every step rewires neighbours to the smallest one around, so the
number of rows never exceeds the number of edges, and a logarithmic number of
rounds is typical.  Each step's table is written, which cuts lineage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracerules.sources.scratch import Scratch


def _large(edges: DataFrame) -> DataFrame:
    """Link each node's larger neighbours to the smallest node around it."""
    both = edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
    return both.where("b > a").join(least, "a").select(F.col("m").alias("a"), "b")


def _small(edges: DataFrame) -> DataFrame:
    """Link each node and its smaller neighbours to the smallest of them."""
    up = edges.select(F.greatest("a", "b").alias("n"), F.least("a", "b").alias("low"))
    least = up.groupBy("n").agg(F.min("low").alias("m"))
    rest = up.join(least, "n").where("low <> m").select(F.col("m").alias("a"), F.col("low").alias("b"))
    return rest.unionByName(least.select(F.col("m").alias("a"), F.col("n").alias("b"))).distinct()


def components(edges: DataFrame, work: Scratch, name: str) -> DataFrame:
    """(node, root) of every node of ``edges(a, b)`` that is not a root; a root is its component's smallest node."""

    def sums(e: DataFrame) -> tuple:
        r = e.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        return tuple(r)

    now, last, step = edges.where("a <> b").select("a", "b"), None, 0
    seen = sums(now)
    while seen[0] and seen != last:
        last = seen
        now = work.save(_small(_large(now)), f"{name}-{step}")
        seen = sums(now)
        if step:
            work.drop(f"{name}-{step - 1}")
        step += 1
    # A fixpoint is a set of stars.
    return now.groupBy(F.col("b").alias("node")).agg(F.min("a").alias("root"))
