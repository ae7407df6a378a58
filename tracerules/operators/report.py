"""Tables and descriptive statistics."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def box_stats(df: DataFrame, by: str, value: str) -> DataFrame:
    """Least, quartiles, largest, and the ends of whiskers of at most 1.5 quartile distances."""
    q = df.groupBy(by).agg(F.count(F.lit(1)).alias("n"), F.min(value).alias("least"), F.percentile(value, F.array(F.lit(0.25), F.lit(0.5), F.lit(0.75))).alias("q"), F.max(value).alias("largest"))
    q = q.select(by, "n", "least", F.col("q")[0].alias("q1"), F.col("q")[1].alias("median"), F.col("q")[2].alias("q3"), "largest")
    reach = (F.col("q3") - F.col("q1")) * 1.5
    inside = df.join(q, by).where((F.col(value) >= F.col("q1") - reach - 1e-9) & (F.col(value) <= F.col("q3") + reach + 1e-9))
    return q.join(inside.groupBy(by).agg(F.min(value).alias("whisker_low"), F.max(value).alias("whisker_high")), by)


def prune_effect(rules: DataFrame, kept: DataFrame, width: float = 0.5) -> DataFrame:
    """Rules before and after pruning by lift bucket and role."""
    marked = rules.join(kept.select("rule_id", F.lit(1).alias("stays")), "rule_id", "left")
    bucket = F.floor(F.col("lift") / F.lit(width)).cast("long")
    return marked.groupBy("role", bucket.alias("lift_bucket")).agg(F.count(F.lit(1)).alias("n_before"), F.count("stays").alias("n_after"))


def prune_points(rules: DataFrame, kept: DataFrame) -> DataFrame:
    """Every rule with its measures and whether it stays: the points of a picture of support against lift."""
    marked = rules.join(kept.select("rule_id", F.lit(True).alias("stays")), "rule_id", "left")
    return marked.select("rule_id", "role", "support", "confidence", "lift", F.coalesce("stays", F.lit(False)).alias("kept"))


def ecdf(df: DataFrame, value: Column, points: list[float]) -> DataFrame:
    """Share of rows at or below each point, in one aggregation: no sort of all values."""
    counts = df.agg(*[F.count(F.when(value <= F.lit(p), 1)).alias(f"c{k}") for k, p in enumerate(points)], F.count(value).alias("n"))
    rows = F.array(*[F.struct(F.lit(p).alias("point"), (F.col(f"c{k}").cast("double") / F.col("n").cast("double")).alias("share")) for k, p in enumerate(points)])
    return counts.select(F.inline(rows))


def status_shares(df: DataFrame, status: str) -> DataFrame:
    """Count and share of each value."""
    counts = df.groupBy(F.col(status).alias("status")).agg(F.count(F.lit(1)).alias("n"))
    return counts.join(F.broadcast(counts.agg(F.sum("n").alias("all_rows")))).select("status", "n", (F.col("n").cast("double") / F.col("all_rows").cast("double")).alias("share"))


def overview(jobs: DataFrame, name: str, user: str) -> DataFrame:
    """Jobs and users of a trace."""
    return jobs.agg(F.lit(name).alias("trace"), F.count(F.lit(1)).alias("jobs"), F.count_distinct(F.col(f"`{user}`")).alias("users"))


def common_causes(rule_sets: list[tuple[str, DataFrame]]) -> DataFrame:
    """Features in cause antecedents with the number of traces and rules that have them."""
    out = None
    for name, rules in rule_sets:
        items = rules.where("role = 'C'").select(F.lit(name).alias("trace"), F.explode("antecedent").alias("item"))
        out = items if out is None else out.unionByName(items)
    return out.withColumn("feature", F.split("item", " = ")[0]).groupBy("feature").agg(F.count_distinct("trace").alias("n_traces"), F.count(F.lit(1)).alias("n_rules"))


def opposite_rules(one: DataFrame, other: DataFrame) -> DataFrame:
    """Features whose value in single-item cause rules differs between two rule sets."""
    single = lambda r, n: r.where((F.col("role") == "C") & (F.size("antecedent") == 1)).select(F.split(F.col("antecedent")[0], " = ")[0].alias("feature"), F.split(F.col("antecedent")[0], " = ")[1].alias(n)).distinct()
    return single(one, "first_value").join(single(other, "second_value"), "feature").where(F.col("first_value") != F.col("second_value"))
