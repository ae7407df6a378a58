"""Pruning of nested rules about a keyword by four conditions.

A pair is a short and a long rule that share one side, the short one's other side
being a proper part of the long one's.  Pairs come from an equi-join on the parts
of the long side (at most 14), never from comparing all rules.  All four tests
are on counts: rules that share a side have that side's count in common, so both
lifts are compared as n_xy over the count of the nested side.
"""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tracerules.operators.components import components
from tracerules.operators.held import held
from tracerules.operators.ranks import row_numbers
from tracerules.operators.rules import exact, key
from tracerules.sources.scratch import Scratch
from tracerules.spec import DEFAULT, Config


def proper_parts(items: Column) -> Column:
    """All non-empty proper subsets of a sorted array, as keys."""
    masks = F.sequence(F.lit(1), F.call_function("shiftleft", F.lit(1), F.size(items)) - 2)
    part = lambda m: key(F.filter(items, lambda x, i: F.call_function("shiftright", m, i).bitwiseAND(1) == 1))
    return F.transform(F.when(F.size(items) > 1, masks).otherwise(F.array().cast("array<int>")), part)


def nested_pairs(rules: DataFrame) -> DataFrame:
    """(side, role, counts of both rules): one row for each pair of a short and a long rule."""
    base = rules.select("rule_id", "role", key(F.col("antecedent")).alias("x"), key(F.col("consequent")).alias("y"), F.col("antecedent"), F.col("consequent"), "n_xy", "n_x", "n_y")
    size = F.size("antecedent") + F.size("consequent")
    out = []
    for side, nested, same, count in (("antecedent", "x", "y", "n_x"), ("consequent", "y", "x", "n_y")):
        long = base.select(F.col("rule_id").alias("long_id"), F.col(same).alias("same"), "role", F.col("n_xy").alias("long_xy"), F.col(count).alias("long_n"), size.alias("long_size"), F.explode(proper_parts(F.col(side))).alias("part"))
        short = base.select(F.col("rule_id").alias("short_id"), F.col(same).alias("same"), F.col(nested).alias("part"), F.col("role").alias("short_role"), F.col("n_xy").alias("short_xy"), F.col(count).alias("short_n"), size.alias("short_size"))
        pairs = long.join(short, ["same", "part"]).where("role = short_role")
        out.append(pairs.select(F.lit(side).alias("side"), "role", "short_id", "long_id", "short_xy", "short_n", "short_size", "long_xy", "long_n", "long_size"))
    return out[0].unionByName(out[1])


def judged(pairs: DataFrame, config: Config = DEFAULT, conditions: Iterable[int] = (1, 2, 3, 4)) -> DataFrame:
    """(rule_id, condition, outcome, witness_id): what each pair drops.

    Nested antecedents: condition 1 for cause rules, 4 for characteristic ones;
    nested consequents: 3 and 2.
    """
    (ln, ld), (sn, sd) = config.c_lift, config.c_supp
    short, long = exact(F.col("short_xy"), F.col("long_n")), exact(F.col("long_xy"), F.col("short_n"))
    short_holds = short * ln >= long * ld
    long_holds = long * ln >= short * ld
    enough = F.col("long_xy") * sn >= F.col("short_xy") * sd
    condition = F.when(F.col("side") == "antecedent", F.when(F.col("role") == "C", 1).otherwise(4)).otherwise(F.when(F.col("role") == "C", 3).otherwise(2))
    rows = pairs.withColumn("condition", condition).where(F.col("condition").isin(*conditions, 0))
    outcome = (
        F.when((F.col("condition") != 2) & short_holds, "drop_long")
        .when((F.col("condition") == 1) & enough, "drop_short")
        .when((F.col("condition") == 2) & ~long_holds, "drop_long")
        .when((F.col("condition") == 2) & enough, "drop_short")
    )
    rows = rows.withColumn("outcome", outcome).where(F.col("outcome").isNotNull())
    gone = F.when(F.col("outcome") == "drop_long", F.col("long_id")).otherwise(F.col("short_id"))
    witness = F.when(F.col("outcome") == "drop_long", F.col("short_id")).otherwise(F.col("long_id"))
    return rows.select(gone.alias("rule_id"), "condition", "outcome", witness.alias("witness_id"), (F.col("long_size") - F.col("short_size")).alias("gap"), "short_size")


def prune(rules: DataFrame, config: Config = DEFAULT, conditions: Iterable[int] = (1, 2, 3, 4), mode: str = "simultaneous", rescue: bool = False) -> DataFrame:
    """Rules that stay.

    simultaneous: every pair is judged on the unpruned set, so order plays no part
    and a chain of ever stronger rules may vanish as a whole; ``rescue`` then keeps
    the strongest rule of each group of rules, tied by verdicts, that is wholly dropped.  stepwise: pairs are judged pass
    by pass, by length gap and then by the short rule's length, and a rule dropped
    in an earlier pass is no longer a witness.
    """
    conditions = tuple(conditions)
    if not conditions:
        return rules
    rules = held(rules)
    verdicts = judged(nested_pairs(rules), config, conditions)
    if mode == "simultaneous":
        kept = rules.join(verdicts.select("rule_id").distinct(), "rule_id", "left_anti")
        return kept.unionByName(rescued(rules, held(verdicts))) if rescue else kept
    if mode != "stepwise":
        raise ValueError(mode)
    # Every pass reads the one before it twice, so each is written; the tables hold rule ids alone.
    work = Scratch(rules.sparkSession, "stepwise")
    verdicts = work.save(verdicts.select("rule_id", "witness_id", "gap", "short_size"), "verdicts")
    alive = work.save(rules.select("rule_id"), "alive0")
    for gap in range(1, config.max_len - 1):
        for size in range(2, config.max_len):
            if size + gap <= config.max_len:
                now = verdicts.where((F.col("gap") == gap) & (F.col("short_size") == size))
                now = now.join(alive, "rule_id").join(alive.select(F.col("rule_id").alias("witness_id")), "witness_id")
                alive = work.save(alive.join(now.select("rule_id").distinct(), "rule_id", "left_anti"), f"alive{gap}{size}")
    return rules.join(alive, "rule_id")


def rescued(rules: DataFrame, verdicts: DataFrame) -> DataFrame:
    """Of each group of rules that verdicts tie together and of which none stays, the rule with the highest lift.

    Ties go by support and then by the rule's text."""
    work = Scratch(rules.sparkSession, "rescue")
    number = work.save(row_numbers(rules.select("rule_id"), ["rule_id"], "node"), "number")
    to = lambda name, node: number.select(F.col("rule_id").alias(name), F.col("node").alias(node))
    ties = verdicts.select("rule_id", "witness_id").join(to("rule_id", "a"), "rule_id").join(to("witness_id", "b"), "witness_id")
    edges = work.save(ties.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "edges")
    # The least node of a component is its root and has no row of its own.
    found = components(edges, work, "group")
    found = found.unionByName(found.select(F.col("root").alias("node"), "root").distinct())
    root = found.join(number, "node").select("rule_id", "root")
    gone = verdicts.select("rule_id").distinct().withColumn("gone", F.lit(1))
    grouped = rules.join(root, "rule_id").join(gone, "rule_id", "left")
    dead = grouped.groupBy("root").agg(F.count(F.lit(1)).alias("n"), F.count("gone").alias("n_gone")).where("n = n_gone").select("root")
    best = Window.partitionBy("root").orderBy(F.round("lift", 9).desc(), F.col("n_xy").desc(), "rule_id")
    return grouped.join(dead, "root").withColumn("__r", F.row_number().over(best)).where("__r = 1").select(*rules.columns)


def explain_pruning(rules: DataFrame, config: Config = DEFAULT) -> DataFrame:
    """Every reason for every dropped rule: condition, outcome and witness."""
    return judged(nested_pairs(rules), config).select("rule_id", "condition", "outcome", "witness_id")


def ablation(rules: DataFrame, config: Config = DEFAULT, slacks: Iterable[tuple[int, int]] = ((1, 1), (5, 4), (3, 2), (2, 1))) -> DataFrame:
    """Number of rules kept by each condition alone, by all, and by none, over a grid of both slacks on one table of pairs."""
    rules = held(rules)
    pairs = held(nested_pairs(rules))
    n = rules.count()
    out = None
    for lift in slacks:
        for supp in slacks:
            own = Config(**{**config.__dict__, "c_lift": lift, "c_supp": supp})
            v = judged(pairs, own)
            row = v.agg(*[F.lit(n) - F.count_distinct(F.when(F.col("condition") == c, F.col("rule_id"))) for c in (1, 2, 3, 4)], F.lit(n) - F.count_distinct("rule_id"))
            row = row.toDF("kept_1", "kept_2", "kept_3", "kept_4", "kept_all").select(F.lit(lift[0] / lift[1]).alias("c_lift"), F.lit(supp[0] / supp[1]).alias("c_supp"), F.lit(n).cast("long").alias("n_rules"), "*")
            out = row if out is None else out.unionByName(row)
    return out
