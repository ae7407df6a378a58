"""Queries of every step for every trace, each with the SQL that tells the same."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracerules.operators import mining
from tracerules.operators.encode import edges_of
from tracerules.operators.prune import nested_pairs
from tracerules.plans import oracle
from tracerules.plans.context import mined
from tracerules.plans.traces import TRACES
from tracerules.spec import DEFAULT, Activity, Config, Numeric, Trace

QUERIES: dict = {}
ORACLES: dict = {}
RULE_COLUMNS = ["rule_id", "role", "n_xy", "n_x", "n_y", "n", "support", "confidence", "lift"]
RULE_SQL = "x || ' => ' || y AS rule_id, role, n_xy, n_x, n_y, n, support, confidence, lift"
SET_SQL = "SELECT array_to_string(itemset, '|') AS itemset, k, cnt FROM itemsets"


def sql(trace: Trace, last: str, keyword: str | None = None, config: Config = DEFAULT, conditions: tuple[int, ...] = (1, 2, 3, 4)) -> str:
    return oracle.query(oracle.steps(trace, config, keyword, conditions), last)


def flat(itemsets: DataFrame) -> DataFrame:
    return itemsets.select(F.array_join("itemset", "|").alias("itemset"), "k", F.col("cnt").cast("long").alias("cnt"))


def register(name: str, plan, text: str | None = None) -> None:
    QUERIES[name] = plan
    if text is not None:
        ORACLES[name] = text


def _for(trace: Trace) -> None:
    t, key = trace.name, trace.keywords[0]
    numeric = tuple(f for f in trace.features if isinstance(f, Numeric))
    register(f"assemble_{t}", lambda s, d: mined(s, d, trace).jobs, sql(trace, "SELECT * FROM jobs"))

    def edges(s, d):
        found = edges_of(mined(s, d, trace).jobs, numeric, {})
        rows = [(f, k + 1, round(e, 4)) for f, own in sorted(found.items()) for k, e in enumerate(own)]
        return s.createDataFrame(rows, "feature string, k int, edge double")

    union = " UNION ALL ".join(f"SELECT '{f.name}' AS feature, {k} AS k, round(\"e_{f.name}\"[{k}], 4) AS edge FROM e WHERE \"e_{f.name}\" IS NOT NULL" for f in numeric for k in range(1, f.bins))
    register(f"edges_freq_{t}", edges, sql(trace, union))
    def items(s, d):
        enc = mined(s, d, trace).enc
        names = F.array(*map(F.lit, enc.names))
        rows = enc.tx.select(F.col("tid").cast("string").alias("job_id"), F.explode("items").alias("i"))
        found = rows.select("job_id", F.element_at(names, F.col("i") + 1).alias("item"))
        # A row a job, so that whole tables compare in reasonable time.
        return found.groupBy("job_id").agg(F.count(F.lit(1)).alias("n"), F.array_join(F.sort_array(F.collect_list("item")), "|").alias("items"))

    own_items = "SELECT CAST(job_id AS VARCHAR) AS job_id, item FROM items JOIN dict USING (item) WHERE NOT dropped"
    register(f"items_long_{t}", items, sql(trace, f"SELECT job_id, count(*) AS n, string_agg(item, '|' ORDER BY item) AS items FROM ({own_items}) GROUP BY job_id"))
    register(f"dictionary_{t}", lambda s, d: mined(s, d, trace).enc.dictionary.withColumn("item_id", F.coalesce("item_id", F.lit(-1)).cast("long")), sql(trace, "SELECT coalesce(item_id, -1) AS item_id, item, feature, n, share, dropped, reason FROM dict"))
    for method in ("fpgrowth_ml", "fptree", "apriori", "vertical"):
        register(f"itemsets_{method}_{t}", lambda s, d, m=method: flat(mining.named(mining.mine((x := mined(s, d, trace)).enc, x.config, m), x.enc.names)), sql(trace, SET_SQL))
    percents = [5, 8, 10, 15, 20, 30]
    register(f"support_sweep_{t}", lambda s, d: mining.support_sweep(mined(s, d, trace).itemsets, mined(s, d, trace).enc.n, percents), sql(trace, f"SELECT CAST(p AS INTEGER) AS percent, count(cnt) AS n_itemsets FROM (SELECT unnest({percents}) AS p) LEFT JOIN (SELECT cnt, n FROM itemsets, total) ON cnt * 100 >= p * n GROUP BY p"))
    for role, word in (("C", "cause"), ("A", "characteristic")):
        register(f"rules_{word}_{t}", lambda s, d, r=role: mined(s, d, trace).rules(key).where(F.col("role") == r).select(RULE_COLUMNS), sql(trace, f"SELECT {RULE_SQL} FROM rules WHERE role = '{role}'", key))
    pair_columns = ["side", "role", "short_id", "long_id"]
    register(f"nested_pairs_{t}", lambda s, d: nested_pairs(mined(s, d, trace).rules(key)).select(pair_columns), sql(trace, f"SELECT {', '.join(pair_columns)} FROM pairs", key))
    for c in (1, 2, 3, 4):
        register(f"prune_c{c}_{t}", lambda s, d, c=c: mined(s, d, trace).kept(key, conditions=(c,)).select(RULE_COLUMNS), sql(trace, f"SELECT {RULE_SQL} FROM kept", key, conditions=(c,)))
    register(f"prune_all_{t}", lambda s, d: mined(s, d, trace).kept(key).select(RULE_COLUMNS), sql(trace, f"SELECT {RULE_SQL} FROM kept", key))
    steps = [*oracle.steps(trace, DEFAULT, key), *oracle.stepwise(DEFAULT)]
    register(f"prune_stepwise_{t}", lambda s, d: mined(s, d, trace).kept(key, mode="stepwise").select(RULE_COLUMNS), oracle.query(steps, f"SELECT {RULE_SQL} FROM rules WHERE x || ' => ' || y IN (SELECT rule_id FROM live)"))
    rescued = oracle.query([*oracle.steps(trace, DEFAULT, key), *oracle.rescue()], f"SELECT {RULE_SQL} FROM rules WHERE x || ' => ' || y IN (SELECT rule_id FROM stays)")
    register(f"prune_rescue_{t}", lambda s, d: mined(s, d, trace).kept(key, rescue=True).select(RULE_COLUMNS), rescued)
    for f in trace.features:
        if isinstance(f, Activity):
            from tracerules.operators.groups import activity_classes

            register(f"activity_{f.name}_{t}", lambda s, d, f=f: activity_classes(mined(s, d, trace).jobs, f).select(F.col("value").cast("string").alias("value"), "class"), sql(trace, f"SELECT CAST(value AS VARCHAR) AS value, class FROM \"act_{f.name}\" WHERE class IS NOT NULL"))


for _trace in TRACES.values():
    _for(_trace)
