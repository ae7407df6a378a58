"""Grouping of categories: families, rare values, activity classes."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tracerules.operators.held import held
from tracerules.operators.ranks import row_numbers
from tracerules.spec import Activity, Category


def family(value: Column, families: Mapping[str, str]) -> Column:
    """The value's family, or the value itself."""
    table = F.create_map(*[F.lit(x) for pair in sorted(families.items()) for x in pair])
    return F.coalesce(table[value], value)


def common_values(df: DataFrame, col: str, min_share: float) -> DataFrame:
    """Values held by at least ``min_share`` of the rows that have one: at most 1/min_share rows."""
    counts = df.where(F.col(col).isNotNull()).groupBy(F.col(col).alias("value")).agg(F.count(F.lit(1)).alias("n"))
    total = counts.agg(F.sum("n").alias("all"))
    return counts.join(F.broadcast(total)).where(F.col("n") >= F.lit(min_share) * F.col("all")).select("value", "n")


def category_item(f: Category, common: list[str] | None = None) -> Column:
    x = F.col(f.name).cast("string")
    if f.families:
        x = family(x, dict(f.families))
    if common is not None:
        x = F.when(x.isNull() | x.isin(common), x).otherwise(F.lit(f.other))
    if f.missing is not None:
        x = F.coalesce(x, F.lit(f.missing))
    return F.concat(F.lit(f"{f.name} = "), x)


def activity_classes(df: DataFrame, f: Activity) -> DataFrame:
    """(value, class) of the values that have one.

    Values are ordered by jobs, ties by value ascending.  The first class takes
    values while the jobs of those before are below ``top`` of all jobs; the second,
    from the other end, while the jobs through the value are at most ``bottom``.
    Only counts of counts are summed in order (as many rows as there are different
    counts, at most the root of twice the jobs); values are ranked in the two
    boundary groups alone, by a distributed row number.
    """
    counts = held(df.where(F.col(f.name).isNotNull()).groupBy(F.col(f.name).alias("value")).agg(F.count(F.lit(1)).alias("n")))
    groups = counts.groupBy("n").agg(F.count(F.lit(1)).alias("values")).withColumn("jobs", F.col("n") * F.col("values"))
    down = Window.orderBy(F.col("n").desc()).rowsBetween(Window.unboundedPreceding, -1)
    up = Window.orderBy(F.col("n")).rowsBetween(Window.unboundedPreceding, -1)
    summed = groups.withColumn("above", F.coalesce(F.sum("jobs").over(down), F.lit(0))).withColumn("below", F.coalesce(F.sum("jobs").over(up), F.lit(0)))
    total = counts.agg(F.sum("n")).first()[0] or 0
    room_top, room_bottom = f.top * total, (f.bottom or 0.0) * total
    first = F.greatest(F.lit(0), F.ceil((F.lit(room_top) - F.col("above")) / F.col("n")))
    last = F.greatest(F.lit(0), F.floor((F.lit(room_bottom) - F.col("below")) / F.col("n"))) if f.bottom else F.lit(0)
    quota = summed.select("n", F.least(first, F.col("values")).cast("long").alias("first"), F.least(last, F.col("values")).cast("long").alias("last"), "values")
    # As many rows as different counts: small by arithmetic, whatever the data.
    joined = held(counts.join(F.broadcast(quota), "n"))
    out = []
    for label, take in ((f.labels[0], "first"), (f.labels[1], "last")):
        whole = joined.where(F.col(take) == F.col("values")).select("value")
        part = joined.where((F.col(take) > 0) & (F.col(take) < F.col("values")))
        # One group of equal counts at most is cut on each side, so ranks within it start at 1.
        picked = row_numbers(part, ["n", "value"], "__r").where(F.col("__r") <= F.col(take)).select("value")
        out.append(whole.unionByName(picked).withColumn("class", F.lit(label)).withColumn("__order", F.lit(len(out))))
    return out[0].unionByName(out[1]).groupBy("value").agg(F.min_by("class", "__order").alias("class"))
