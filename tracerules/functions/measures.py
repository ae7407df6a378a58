"""Functions for the SQL surface, and its views."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from tracerules.plans.context import Mined


def register_functions(spark: SparkSession) -> None:
    """``rule_lift``, ``rule_confidence``, ``rule_support`` as SQL functions and ``split_rules`` as a table function.

    The measures are SQL bodies, so they stay inside generated code."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION rule_support(n BIGINT, n_xy BIGINT) RETURNS DOUBLE RETURN CAST(n_xy AS DOUBLE) / CAST(n AS DOUBLE)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION rule_confidence(n_xy BIGINT, n_x BIGINT) RETURNS DOUBLE RETURN CAST(n_xy AS DOUBLE) / CAST(n_x AS DOUBLE)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION rule_lift(n BIGINT, n_xy BIGINT, n_x BIGINT, n_y BIGINT) RETURNS DOUBLE RETURN CAST(n AS DOUBLE) * CAST(n_xy AS DOUBLE) / (CAST(n_x AS DOUBLE) * CAST(n_y AS DOUBLE))")
    spark.udtf.register("split_rules", SplitRules)


@udtf(returnType="antecedent string, consequent string")
class SplitRules:
    """All two-way splits of an itemset written with bars."""

    def eval(self, itemset: str):
        items = (itemset or "").split("|")
        for m in range(1, (1 << len(items)) - 1):
            yield "|".join(x for i, x in enumerate(items) if m >> i & 1), "|".join(x for i, x in enumerate(items) if not m >> i & 1)


def create_views(m: Mined, keyword: str | None = None) -> None:
    """Views ``tx``, ``itemsets`` and ``rules`` of a mined trace."""
    m.enc.tx.createOrReplaceTempView("tx")
    m.itemsets.createOrReplaceTempView("itemsets")
    m.rules(keyword).createOrReplaceTempView("rules")
