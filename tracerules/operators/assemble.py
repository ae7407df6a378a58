"""One record a job from logs of several levels and from series."""

from __future__ import annotations

from collections.abc import Iterable, Mapping

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

DAY_US = 86_400_000_000


def micros(ts: str) -> Column:
    """Microseconds since 1970 of a timestamp without zone, whatever the session's zone."""
    return F.expr(f"timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01 00:00:00', cast({ts} as timestamp_ntz))")


def day_number(ts: str) -> Column:
    return F.floor(micros(ts) / F.lit(DAY_US)).cast("long")


def cents(x: str | Column) -> Column:
    """A two-decimal amount as a whole number, so that sums don't depend on their order."""
    return F.round((F.col(x) if isinstance(x, str) else x) * 100).cast("long")


def summarise_series(df: DataFrame, key: list[str], metrics: Mapping[str, Column], aggs: Iterable[str] = ("mean", "var", "min", "max")) -> DataFrame:
    """Mean, variance, least and largest value of whole-number metrics for each job, in one aggregation.

    Variance is (n * sum of squares - square of the sum) / n^2 on whole numbers."""
    out = [F.count(F.lit(1)).alias("n")]
    for name, x in metrics.items():
        out += [F.sum(x).alias(f"{name}_s"), F.sum(x * x).alias(f"{name}_ss"), F.min(x).alias(f"{name}_min"), F.max(x).alias(f"{name}_max")]
    rows = df.groupBy(*key).agg(*out)
    columns = [*key, "n"]
    d = lambda c: F.col(c).cast("double")
    for name in metrics:
        made = {
            "mean": d(f"{name}_s") / d("n"),
            "var": (F.col("n") * F.col(f"{name}_ss") - F.col(f"{name}_s") * F.col(f"{name}_s")).cast("double") / (d("n") * d("n")),
            "min": F.col(f"{name}_min"),
            "max": F.col(f"{name}_max"),
            "sum": F.col(f"{name}_s"),
        }
        columns += [made[a].alias(f"{name}_{a}") for a in aggs]
    return rows.select(*columns)


def resample(df: DataFrame, key: list[str], window: Column, metric: Column, name: str) -> DataFrame:
    """Averages within fixed windows, then their least and largest value for each job: a spike shorter than a window is smoothed away."""
    per = df.groupBy(*key, window.alias("__w")).agg((F.sum(metric).cast("double") / F.count(F.lit(1)).cast("double")).alias("__m"))
    return per.groupBy(*key).agg(F.min("__m").alias(f"{name}_min"), F.max("__m").alias(f"{name}_max"), F.count(F.lit(1)).alias("n_windows"))


def merge_levels(jobs: DataFrame, summary: DataFrame, on: str, how: str = "left", dims: Iterable[tuple[DataFrame, str]] = ()) -> DataFrame:
    """Scheduler log with the series summary by job key, and side tables by theirs.

    Summary and jobs are joined on the key the summary is already partitioned by;
    Spark broadcasts a side table only where its measured size is small."""
    out = jobs.join(summary, on, how)
    for table, column in dims:
        out = out.join(table, column, "left")
    return out


def interval_join(samples: DataFrame, jobs: DataFrame, node: str, at: str, start: str, end: str, width: int) -> DataFrame:
    """Samples with the jobs that ran on their node at their time (start <= at <= end).

    Intervals are cut at multiples of ``width``, so the join is an equi-join on node
    and bucket with a range test on top; a sample is in one bucket, so no pair comes twice."""
    bucket = F.floor(F.col(at) / F.lit(width)).cast("long")
    buckets = F.sequence(F.floor(F.col(start) / F.lit(width)).cast("long"), F.floor(F.col(end) / F.lit(width)).cast("long"))
    left = samples.withColumn("__b", bucket)
    right = jobs.withColumn("__b", F.explode(buckets))
    return left.join(right, [node, "__b"]).where((F.col(at) >= F.col(start)) & (F.col(at) <= F.col(end))).drop("__b")


def _carried(buckets: DataFrame, key: str, value: Column, out: str) -> DataFrame:
    """``value`` over the buckets of a key before each: a row a bucket, so no key's rows meet in one task."""
    before = Window.partitionBy(key).orderBy("__b").rowsBetween(Window.unboundedPreceding, -1)
    return buckets.select(F.col(key).alias("__k"), F.col("__b").alias("__c"), value.over(before).alias(out))


def _with_carried(rows: DataFrame, carried: DataFrame, key: str) -> DataFrame:
    return rows.join(carried, F.col(key).eqNullSafe(F.col("__k")) & (F.col("__b") == F.col("__c")), "left").drop("__k", "__c")


def asof_join(left: DataFrame, right: DataFrame, key: str, left_at: str, right_at: str, value: str, out: str, width: int = DAY_US) -> DataFrame:
    """The last value on the right at or before each row on the left, without pairs.

    Both sides are sorted together within a key's stretch of ``width``; what no earlier row
    of the stretch tells is carried over from the stretches before, of which each is one
    row.  So a key with a third of all rows is many tasks' work."""
    none = F.lit(None)
    kinds = dict(left.dtypes)
    rows = left.withColumn("__v", none.cast(dict(right.dtypes)[value])).withColumn("__t", F.col(left_at)).withColumn("__side", F.lit(1))
    base = right.select(*[(F.col(key) if c == key else none.cast(kinds[c])).alias(c) for c in left.columns], F.col(value).alias("__v"), F.col(right_at).alias("__t"), F.lit(0).alias("__side"))
    both = rows.unionByName(base).withColumn("__b", F.floor(F.col("__t") / F.lit(width)).cast("long"))
    run = Window.partitionBy(key, "__b").orderBy("__t", "__side").rowsBetween(Window.unboundedPreceding, 0)
    inside = both.withColumn("__in", F.last("__v", ignorenulls=True).over(run)).where("__side = 1")
    last = both.groupBy(key, "__b").agg(F.max_by("__v", F.when(F.col("__v").isNotNull(), F.col("__t"))).alias("__last"))
    joined = _with_carried(inside, _carried(last, key, F.last("__last", ignorenulls=True), "__before"), key)
    return joined.withColumn(out, F.coalesce("__in", "__before")).drop("__v", "__t", "__side", "__b", "__in", "__before")


def sessions(df: DataFrame, key: str, at: str, gap: int, width: int = DAY_US) -> DataFrame:
    """Adds ``session``: rows of a key stay together while at most ``gap`` lies between neighbours.

    Rows are sorted within a key's stretch of ``width``; the time of the row before a stretch
    and the number of sessions begun before it are carried over from the stretches before."""
    rows = df.withColumn("__b", F.floor(F.col(at) / F.lit(width)).cast("long"))
    order = Window.partitionBy(key, "__b").orderBy(at)
    top = rows.groupBy(key, "__b").agg(F.max(at).alias("__top"))
    known = _with_carried(rows, _carried(top, key, F.max("__top"), "__seen"), key)
    before = F.coalesce(F.lag(at).over(order), F.col("__seen"))
    marked = known.withColumn("__new", F.coalesce((F.col(at) - before > gap).cast("long"), F.lit(0).cast("long")))
    begun = marked.groupBy(key, "__b").agg(F.sum("__new").alias("__n"))
    counted = _with_carried(marked, _carried(begun, key, F.sum("__n"), "__begun"), key)
    inside = F.sum("__new").over(order.rangeBetween(Window.unboundedPreceding, 0))
    return counted.withColumn("session", F.coalesce("__begun", F.lit(0)) + inside).drop("__b", "__seen", "__new", "__begun")
