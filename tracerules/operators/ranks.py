"""Global order without a single task."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tracerules.operators.held import held


def ordered_sum(df: DataFrame, order: list[str | Column], weight: Column, out: str) -> DataFrame:
    """Adds the sum of ``weight`` over all rows before this one in the global order of ``order``.

    Rows are range-partitioned by the order; only one total for each partition
    visits the driver.  ``order`` should be unique.
    """
    ranged = held(df.withColumn("__w", weight).repartitionByRange(*order).withColumn("__p", F.spark_partition_id()))
    totals = sorted((r["__p"], r["s"]) for r in ranged.groupBy("__p").agg(F.sum("__w").alias("s")).collect())
    before, at = [], 0
    for p, s in totals:
        before.append((p, at))
        at += s
    if not before:
        return df.withColumn(out, F.lit(None).cast("long"))
    base = F.create_map(*[F.lit(x) for pair in before for x in pair])[F.col("__p")]
    inside = Window.partitionBy("__p").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    return ranged.withColumn(out, (base + F.coalesce(F.sum("__w").over(inside), F.lit(0))).cast("long")).drop("__w", "__p")


def row_numbers(df: DataFrame, order: list[str | Column], out: str = "row_number") -> DataFrame:
    """1, 2, ... in the global order."""
    return ordered_sum(df, order, F.lit(1).cast("long"), out).withColumn(out, F.col(out) + 1)
