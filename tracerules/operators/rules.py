"""Rules, their measures, and the keyword's view of them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tracerules.spec import DEFAULT, Config

SEP = "|"


def exact(*parts: Column) -> Column:
    """Product of counts without overflow or rounding."""
    out = parts[0].cast("decimal(38,0)")
    for p in parts[1:]:
        out = (out * p.cast("decimal(19,0)")).cast("decimal(38,0)")
    return out


def key(items: Column) -> Column:
    return F.array_join(items, SEP)


def split(itemsets: DataFrame) -> DataFrame:
    """Every two-way split of every itemset: 2^k - 2 rows of (itemset, antecedent, consequent, n_xy)."""
    masks = F.sequence(F.lit(1), F.call_function("shiftleft", F.lit(1), F.col("k")) - 2)
    side = lambda bit: F.filter("itemset", lambda x, i: F.call_function("shiftright", F.col("m"), i).bitwiseAND(1) == bit)
    rows = itemsets.where("k > 1").select("itemset", F.col("cnt").alias("n_xy"), F.explode(masks).alias("m"))
    return rows.select("itemset", side(1).alias("antecedent"), side(0).alias("consequent"), "n_xy")


def measures(n_xy: Column, n_x: Column, n_y: Column, n: Column) -> list[Column]:
    """Support, confidence and lift as quotients of whole numbers."""
    d = lambda c: c.cast("double")
    return [(d(n_xy) / d(n)).alias("support"), (d(n_xy) / d(n_x)).alias("confidence"), (d(n) * d(n_xy) / (d(n_x) * d(n_y))).alias("lift")]


def generate_rules(itemsets: DataFrame, n: int, config: Config = DEFAULT, keyword: str | None = None) -> DataFrame:
    """All rules at or above the least lift, from itemsets by name.

    With a keyword, itemsets without it are not split at all.  Counts of both sides
    come from the itemsets themselves: every part of a frequent itemset is one.
    """
    source = itemsets if keyword is None else itemsets.where(F.array_contains("itemset", keyword))
    parts = itemsets.select(key(F.col("itemset")).alias("side"), F.col("cnt").alias("c"))
    rows = split(source).withColumn("x", key(F.col("antecedent"))).withColumn("y", key(F.col("consequent")))
    rows = rows.join(parts.select(F.col("side").alias("x"), F.col("c").alias("n_x")), "x").join(parts.select(F.col("side").alias("y"), F.col("c").alias("n_y")), "y")
    total = F.lit(n).cast("long")
    (ln, ld), (cn, cd) = config.min_lift, config.min_confidence
    rows = rows.where(exact(total, F.col("n_xy"), F.lit(ld)) >= exact(F.col("n_x"), F.col("n_y"), F.lit(ln)))
    rows = rows.where(exact(F.col("n_xy"), F.lit(cd)) >= exact(F.col("n_x"), F.lit(cn)))
    rows = rows.select(F.concat("x", F.lit(" => "), "y").alias("rule_id"), "antecedent", "consequent", "n_xy", "n_x", "n_y", total.alias("n"), *measures(F.col("n_xy"), F.col("n_x"), F.col("n_y"), total))
    return rows if keyword is None else focus(rows, keyword)


def focus(rules: DataFrame, keyword: str) -> DataFrame:
    """Rules about the keyword with their role: C (it is a consequence) or A (it characterises)."""
    role = F.when(F.array_contains("consequent", keyword), "C").when(F.array_contains("antecedent", keyword), "A")
    return rules.withColumn("role", role).where(F.col("role").isNotNull())


def implied_marginals(rules: DataFrame) -> DataFrame:
    """Shares of both sides by what is printed of a rule alone: support, confidence and lift."""
    return rules.withColumn("support_x", F.col("support") / F.col("confidence")).withColumn("support_y", F.col("confidence") / F.col("lift"))


def keyword_lift(rules: DataFrame, keyword: str, n_keyword: int) -> DataFrame:
    """For cause rules of one consequent item: how much likelier the antecedent makes the keyword; a diagnostic, never a filter."""
    return rules.withColumn("lift_keyword", F.when(F.col("consequent") == F.array(F.lit(keyword)), F.col("confidence") * F.col("n") / F.lit(float(n_keyword))))


def ranked(rules: DataFrame, by: str, top: int) -> DataFrame:
    """First rules by a measure; by confidence alone it is the baseline that common consequents mislead."""
    return rules.orderBy(F.round(by, 9).desc(), F.col("n_xy").desc(), "rule_id").limit(top)


def rule_table(rules: DataFrame, top: int | None = None) -> DataFrame:
    """C1, C2, ... and A1, A2, ... by falling lift, then support, then name."""
    order = Window.partitionBy("role").orderBy(F.round("lift", 9).desc(), F.col("n_xy").desc(), "rule_id")
    rows = rules.withColumn("r", F.row_number().over(order))
    rows = rows if top is None else rows.where(F.col("r") <= top)
    return rows.withColumn("label", F.concat("role", F.col("r").cast("string"))).drop("r")
