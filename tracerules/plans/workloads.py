"""The experiment workloads on the stand-in traces, reports and ablations."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import functions as F

from tracerules.operators import mining, prune, report, rules
from tracerules.operators.assemble import micros
from tracerules.operators.bins import bin_number, exact_edges, freq_edges, ntile_bins, ranked_edges, std_values, width_edges
from tracerules.operators.encode import KeywordLost, collapse, masks, one_hot
from tracerules.plans.context import mined
from tracerules.plans.trace_queries import ORACLES as _O
from tracerules.plans.trace_queries import QUERIES as _Q
from tracerules.plans.trace_queries import RULE_COLUMNS, RULE_SQL, SET_SQL, flat, register, sql
from tracerules.plans.traces import DOC, DOCL, EVT, EVTW, ORD, ORD_CLASS, ORD_MULTI, TRACES
from tracerules.sources.tables import table
from tracerules.spec import DEFAULT, Category, Numeric

QUERIES, ORACLES = _Q, _O

# Rule tables of the workloads: kept rules with labels C1.. and A1..
TABLE_SQL = """SELECT role || CAST(r AS VARCHAR) AS label, rule_id, n_xy, n_x, n_y, support, confidence, lift FROM (
  SELECT *, x || ' => ' || y AS rule_id, row_number() OVER (PARTITION BY role ORDER BY round(lift, 9) DESC, n_xy DESC, x || ' => ' || y) AS r FROM kept)"""
TABLE_COLUMNS = ["label", "rule_id", "n_xy", "n_x", "n_y", "support", "confidence", "lift"]


def _workload(name, trace, keyword, config=DEFAULT):
    register(name, lambda s, d: rules.rule_table(mined(s, d, trace, config).kept(keyword)).select(TABLE_COLUMNS), sql(trace, TABLE_SQL, keyword, config))


_workload("w1_ord_idle_rules", ORD, "return_share = 0%")
_workload("w2_evt_idle_rules", EVT, "active_share = 0%")
_workload("w3_evtw_resampled_idle", EVTW, "active_mean = Bin1")
_workload("w4_ord_failure_rules", ORD, "status = F")
_workload("w5_evt_failure_rules", EVT, "status = Failed")
_workload("w6_docl_failure_rules", DOCL, "quality = q0")
_workload("w6_evtw_attempts", EVTW, "errors = many")
_workload("w7_ord_class_vs_wait", ORD_CLASS, "urgency = Urgent")
_workload("w8_docl_family", DOCL, "lang = de")
_workload("w9_evt_killed", EVT, "status = Open")
_workload("w10_ord_multi_long", ORD_MULTI, "suppliers = many")

# W11: itemsets by least support over all traces, mined once at the lowest.
LEVELS = [2, 3, 5, 8, 10, 15, 20, 30]
LOWEST = replace(DEFAULT, min_support=(LEVELS[0], 100))


def w11(s, d):
    out = None
    for t in TRACES.values():
        m = mined(s, d, t, LOWEST)
        own = mining.support_sweep(m.itemsets, m.enc.n, LEVELS).select(F.lit(t.name).alias("trace"), "percent", "n_itemsets")
        out = own if out is None else out.unionByName(own)
    return out


def _sweep(t):
    counted = f"SELECT p, count(cnt) AS n_itemsets FROM (SELECT unnest({LEVELS}) AS p) LEFT JOIN (SELECT cnt, n FROM itemsets, total) ON cnt * 100 >= p * n GROUP BY p"
    return f"SELECT '{t.name}' AS trace, CAST(p AS INTEGER) AS percent, n_itemsets FROM ({sql(t, counted, None, LOWEST)})"


register("w11_support_sweep", w11, " UNION ALL ".join(_sweep(t) for t in TRACES.values()))

# W12: spread of confidence and lift by trace.
IDLE = ((ORD, "return_share = 0%"), (EVT, "active_share = 0%"), (EVTW, "active_mean = Bin1"), (DOCL, "quality = q0"))
ROUNDED = ["least", "q1", "median", "q3", "largest", "whisker_low", "whisker_high"]


def w12(s, d):
    out = None
    for t, k in IDLE:
        for m in ("confidence", "lift"):
            own = mined(s, d, t).rules(k).select(F.lit(f"{t.name} {m}").alias("what"), F.col(m).alias("v"))
            out = own if out is None else out.unionByName(own)
    return report.box_stats(out, "what", "v").select("what", "n", *[F.round(c, 5).alias(c) for c in ROUNDED])


_ALL = " UNION ALL ".join(f"SELECT '{t.name} {m}' AS what, {m} AS v FROM ({sql(t, 'SELECT confidence, lift FROM rules', k)})" for t, k in IDLE for m in ("confidence", "lift"))
register("w12_box_stats", w12, f"""WITH v AS MATERIALIZED ({_ALL}), q AS (
  SELECT what, count(*) AS n, min(v) AS least, quantile_cont(v, 0.25) AS q1, quantile_cont(v, 0.5) AS median, quantile_cont(v, 0.75) AS q3, max(v) AS largest FROM v GROUP BY what)
SELECT q.what, n, round(least, 5) AS least, round(q1, 5) AS q1, round(median, 5) AS median, round(q3, 5) AS q3, round(largest, 5) AS largest, round(min(v), 5) AS whisker_low, round(max(v), 5) AS whisker_high
FROM q JOIN v ON v.what = q.what AND v >= q1 - (q3 - q1) * 1.5 - 1e-9 AND v <= q3 + (q3 - q1) * 1.5 + 1e-9 GROUP BY ALL""")

# W13: rules before and after pruning.
EFFECT_SQL = "SELECT role, CAST(floor(lift / 0.5) AS BIGINT) AS lift_bucket, count(*) AS n_before, count(*) FILTER (WHERE x || ' => ' || y NOT IN (SELECT rule_id FROM verdicts)) AS n_after FROM rules GROUP BY ALL"
for _t, _k in IDLE[:3]:
    register(f"w13_prune_effect_{_t.name}", lambda s, d, t=_t, k=_k: report.prune_effect(mined(s, d, t).rules(k), mined(s, d, t).kept(k)), sql(_t, EFFECT_SQL, _k))


# The points of the picture: every rule with its support and lift, and whether pruning keeps it.
POINT_SQL = """SELECT x || ' => ' || y AS rule_id, role, support, confidence, lift,
  x || ' => ' || y NOT IN (SELECT rule_id FROM verdicts) AS kept FROM rules"""
for _t, _k in IDLE:
    register(f"prune_points_{_t.name}", lambda s, d, t=_t, k=_k: report.prune_points(mined(s, d, t).rules(k), mined(s, d, t).kept(k)), sql(_t, POINT_SQL, _k))

# W14, W15, W16: distribution of the idle metric, status shares, overview.
POINTS = [0.0, 0.1, 0.25, 0.5, 0.75, 0.9, 1.0]
for _name, _t, _c in (("return_share", ORD, "return_share"), ("active_share", EVT, "active_share"), ("active_mean", EVTW, "active_mean")):
    register(f"w14_ecdf_{_name}", lambda s, d, t=_t, c=_c: report.ecdf(mined(s, d, t).jobs, F.col(c), POINTS), sql(_t, f"SELECT CAST(p AS DOUBLE) AS point, CAST(count(*) FILTER (WHERE {_c} <= p) AS DOUBLE) / count({_c}) AS share FROM jobs, (SELECT unnest({POINTS}) AS p) GROUP BY p"))
for _name, _t, _c in (("ord", ORD, "status"), ("evt", EVT, "status"), ("docl", DOCL, "quality")):
    register(f"w15_status_shares_{_name}", lambda s, d, t=_t, c=_c: report.status_shares(mined(s, d, t).jobs, c), sql(_t, f"SELECT {_c} AS status, count(*) AS n, CAST(count(*) AS DOUBLE) / (SELECT count(*) FROM jobs) AS share FROM jobs GROUP BY {_c}"))


DAYS = 86_400_000_000


def w16(s, d):
    """Jobs of every trace, its users, machines (suppliers of an order's lines; the other tables name none) and days."""
    period = lambda name, c: table(s, d, name).agg((F.max(F.floor(micros(c) / DAYS)) - F.min(F.floor(micros(c) / DAYS))).cast("long").alias("days"))
    none = s.range(1).select(F.lit(0).cast("long").alias("days"))
    machines = table(s, d, "lineitem").agg(F.count_distinct("l_suppkey").alias("devices"))
    nothing = s.range(1).select(F.lit(0).cast("long").alias("devices"))
    about = ((ORD, "user", period("orders", "o_orderdate"), machines), (EVT, "user", period("events", "ts"), nothing), (EVTW, "user", period("events", "ts"), nothing), (DOC, "source", none, nothing), (DOCL, "source", none, nothing))
    out = None
    for t, user, days, devices in about:
        # Each side is one row.
        own = report.overview(mined(s, d, t).jobs, t.name, user).join(F.broadcast(devices)).join(F.broadcast(days))
        out = own if out is None else out.unionByName(own)
    return out


def _overview(t, user, days="CAST(0 AS BIGINT)", devices="CAST(0 AS BIGINT)"):
    own = sql(t, f'SELECT count(*) AS jobs, count(DISTINCT "{user}") AS users FROM jobs')
    return f"SELECT '{t.name}' AS trace, jobs, users, {devices} AS devices, {days} AS days FROM ({own})"


_period = lambda name, c: f"(SELECT max(epoch_us({c}) // {DAYS}) - min(epoch_us({c}) // {DAYS}) FROM {name})"
register(
    "w16_overview",
    w16,
    " UNION ALL ".join(
        (
            _overview(ORD, "user", _period("orders", "o_orderdate"), "(SELECT count(DISTINCT l_suppkey) FROM lineitem)"),
            _overview(EVT, "user", _period("events", "ts")),
            _overview(EVTW, "user", _period("events", "ts")),
            _overview(DOC, "source"),
            _overview(DOCL, "source"),
        )
    ),
)


# W17: all miners give one result.
def w17(s, d):
    out = None
    for t in (ORD, EVT):
        m = mined(s, d, t)
        for method in ("vertical", "fptree", "fpgrowth_ml", "apriori", "enumerate"):
            own = mining.mine(m.enc, m.config, method).groupBy("k").agg(F.count(F.lit(1)).alias("n_itemsets"), F.sum("cnt").cast("long").alias("total")).select(F.lit(t.name).alias("trace"), F.lit(method).alias("method"), F.col("k").cast("int").alias("k"), "n_itemsets", "total")
            out = own if out is None else out.unionByName(own)
    return out


_BY_K = {t.name: sql(t, "SELECT k, count(*) AS n_itemsets, CAST(sum(cnt) AS BIGINT) AS total FROM itemsets GROUP BY k") for t in (ORD, EVT)}
register(
    "w17_miner_equivalence",
    w17,
    " UNION ALL ".join(f"SELECT '{t}' AS trace, '{m}' AS method, CAST(k AS INTEGER) AS k, n_itemsets, total FROM ({_BY_K[t]})" for t in _BY_K for m in ("vertical", "fptree", "fpgrowth_ml", "apriori", "enumerate")),
)


# W18: kinds and numbers of bins against rules.
def _rebinned(trace, bins, method):
    return trace.but(features=tuple(replace(f, bins=bins, method=method) if isinstance(f, Numeric) else f for f in trace.features))


GRID = [(2, "freq"), (4, "freq"), (8, "freq"), (4, "width")]


def _binning(trace, keyword):
    def plan(s, d):
        out = None
        for bins, method in GRID:
            m = mined(s, d, _rebinned(trace, bins, method))
            how = (F.lit(bins).alias("bins"), F.lit(method).alias("method"), F.lit(len(m.enc.names)).cast("long").alias("n_items"))
            own = m.rules(keyword).agg(*how, F.count(F.lit(1)).alias("n_rules"), F.round(F.max("lift"), 7).alias("largest_lift"))
            out = own if out is None else out.unionByName(own)
        return out

    counts = "SELECT (SELECT count(*) FROM dict WHERE NOT dropped) AS n_items, count(*) AS n_rules, round(max(lift), 7) AS largest_lift FROM rules"
    text = " UNION ALL ".join(f"SELECT {b} AS bins, '{m}' AS method, n_items, n_rules, largest_lift FROM ({sql(_rebinned(trace, b, m), counts, keyword)})" for b, m in GRID)
    return plan, text


register("w18_binning_ablation", *_binning(EVT, "status = Failed"))
register("w18_binning_ablation_ord", *_binning(ORD, "return_share = 0%"))


def _bin_sizes(name, column):
    """Rows in each bin of a long-tailed column, by both kinds of edges."""
    freq, width = Numeric(column), Numeric(column, method="width")

    def plan(s, d):
        rows = table(s, d, name).select(F.col(column).cast("double").alias(column))
        cuts = {"freq": exact_edges(rows, [freq])[column], "width": width_edges(rows, [width]).first()["edges"]}
        out = None
        for method, edges in cuts.items():
            own = rows.groupBy(bin_number(F.col(column), edges).alias("bin")).agg(F.count(F.lit(1)).alias("n")).select(F.lit(method).alias("method"), "bin", "n")
            out = own if out is None else out.unionByName(own)
        return out

    def sizes(method, edges):
        number = " + ".join(["1", *[f"CASE WHEN x >= e[{k}] THEN 1 ELSE 0 END" for k in (1, 2, 3)]])
        rows = f"SELECT CAST({column} AS DOUBLE) AS x FROM {name}"
        return f"SELECT '{method}' AS method, CAST({number} AS INTEGER) AS bin, count(*) AS n FROM ({rows}), (SELECT {edges} AS e FROM ({rows})) GROUP BY ALL"

    at = ", ".join(f"min(x) + (max(x) - min(x)) * {k}.0 / 4.0" for k in (1, 2, 3))
    return plan, sizes("freq", "quantile_cont(x, [0.25, 0.5, 0.75])") + " UNION ALL " + sizes("width", f"[{at}]")


register("bins_width_value", *_bin_sizes("events", "value"))
register("bins_width_extendedprice", *_bin_sizes("lineitem", "l_extendedprice"))

# W19: with and without the ubiquity cut; W20 is the one DEFAULT that all of the above share.
for _t, _k in ((DOC, "quality = q0"), (DOCL, "quality = q0")):
    for _name, _c in (("on", DEFAULT), ("off", replace(DEFAULT, max_item_share=None))):
        register(f"w19_ubiquity_{_name}_{_t.name}", lambda s, d, t=_t, c=_c, k=_k: flat(mined(s, d, t, c).itemsets).groupBy("k").agg(F.count(F.lit(1)).alias("n_itemsets")), sql(_t, "SELECT k, count(*) AS n_itemsets FROM itemsets GROUP BY k", None, _c))

# Bins and groups.
register(
    "bins_k_sweep",
    lambda s, d: _k_sweep(s, d),
    " UNION ALL ".join(f"SELECT {b} AS bins, item, n FROM ({sql(_rebinned(EVT, b, 'freq'), 'SELECT item, n FROM dict WHERE feature = ' + chr(39) + 'value_mean' + chr(39))})" for b in (2, 4, 8)),
)


def _k_sweep(s, d):
    out = None
    for b in (2, 4, 8):
        own = mined(s, d, _rebinned(EVT, b, "freq")).enc.dictionary.where("feature = 'value_mean'").select(F.lit(b).alias("bins"), "item", "n")
        out = own if out is None else out.unionByName(own)
    return out


register(
    "bins_ntile_ablation",
    lambda s, d: (
        ntile_bins(mined(s, d, ORD).jobs.select("job_id", "n_lines"), Numeric("n_lines"), "job_id")
        .groupBy("n_lines", "bin")
        .agg(F.count(F.lit(1)).alias("n"))
    ),
    sql(
        ORD,
        """SELECT n_lines, CAST(bin AS INTEGER) AS bin, count(*) AS n
FROM (SELECT n_lines, ntile(4) OVER (ORDER BY CAST(n_lines AS DOUBLE), job_id) AS bin
FROM jobs)
GROUP BY ALL""",
    ),
)
register(
    "edges_ranked_ord",
    lambda s, d: s.createDataFrame([(k + 1, round(e, 4)) for k, e in enumerate(ranked_edges(mined(s, d, ORD).jobs, Numeric("total")))], "k int, edge double"),
    sql(ORD, " UNION ALL ".join(f"SELECT {k} AS k, round(\"e_total\"[{k}], 4) AS edge FROM e" for k in (1, 2, 3))),
)


def approx_edges(s, d, accuracy=1000):
    """Edges by bounded sketches: whether each lies within the promised share of the rows around its place."""
    jobs, features = mined(s, d, ORD).jobs, [Numeric("total"), Numeric("spend")]
    edges = {r["feature"]: r["edges"] for r in freq_edges(jobs, features, accuracy=accuracy).collect()}
    tests = [(f.name, k + 1, F.count_if(F.col(f.name) < F.lit(e)), F.count_if(F.col(f.name) <= F.lit(e))) for f in features for k, e in enumerate(edges[f.name])]
    n = F.count(F.lit(1))
    slack = n / accuracy + 1
    rows = [F.struct(F.lit(name).alias("feature"), F.lit(k).alias("k"), ((below <= n * k / 4 + slack) & (through >= n * k / 4 - slack)).alias("within")) for name, k, below, through in tests]
    return jobs.agg(F.array(*rows).alias("rows")).select(F.inline("rows"))


register(
    "edges_approx_ord",
    approx_edges,
    " UNION ALL ".join(f"SELECT '{f}' AS feature, {k} AS k, TRUE AS within" for f in ("total", "spend") for k in (1, 2, 3)),
)


def spike_mode(s, d):
    """The standard request: lines of at most one tax value made the mode, as a column with a spike at its median."""
    lines = table(s, d, "lineitem").select(F.when(F.col("l_linenumber") <= 4, 4).otherwise(F.col("l_quantity").cast("long")).alias("request"))
    f = Numeric("request", std_share=0.4)
    std = std_values(lines, [f])
    return lines.groupBy(F.when(F.col("request") == F.lit(std.get("request")), "request = Std").otherwise("other").alias("item")).agg(F.count(F.lit(1)).alias("n"))


register("spike_mode_items", spike_mode, """WITH r AS (SELECT CASE WHEN l_linenumber <= 4 THEN 4 ELSE CAST(l_quantity AS BIGINT) END AS request FROM lineitem), m AS (SELECT quantile_cont(request, 0.5) AS m FROM r)
SELECT CASE WHEN request = m AND (SELECT count(*) FROM r, m WHERE request = m) >= 0.4 * (SELECT count(*) FROM r) THEN 'request = Std' ELSE 'other' END AS item, count(*) AS n FROM r, m GROUP BY 1""")
register(
    "bins_freq_ord",
    lambda s, d: mined(s, d, ORD).enc.dictionary.where("item like '% = Bin%'").select("item", "n"),
    sql(ORD, "SELECT item, n FROM dict WHERE item LIKE '% = Bin%'"),
)
register(
    "spike_zero_items",
    lambda s, d: mined(s, d, EVT).enc.dictionary.where("item like '% = 0%'").select("item", "n"),
    sql(EVT, "SELECT item, n FROM dict WHERE item LIKE '% = 0%'"),
)
FAMILY = DOC.but(features=(Category("lang", families={"en": "germanic", "de": "germanic", "fr": "romance", "es": "romance"}), *DOC.features[1:]))
register(
    "family_map_lang",
    lambda s, d: mined(s, d, FAMILY).enc.dictionary.where("feature = 'lang'").select("item", "n"),
    sql(FAMILY, "SELECT item, n FROM dict WHERE feature = 'lang'"),
)
RARE = ORD.but(features=tuple(Category("priority", min_share=0.2, other="Rest") if f.name == "priority" else f for f in ORD.features))
register(
    "rare_merge_priority",
    lambda s, d: mined(s, d, RARE).enc.dictionary.where("feature = 'priority'").select("item", "n"),
    sql(RARE, "SELECT item, n FROM dict WHERE feature = 'priority'"),
)
register(
    "flag_items",
    lambda s, d: mined(s, d, ORD_MULTI).enc.dictionary.where("feature = 'suppliers'").select("item", "n", "dropped"),
    sql(ORD_MULTI, "SELECT item, n, dropped FROM dict WHERE feature = 'suppliers'"),
)

# Encoded forms.
register(
    "one_hot_docl",
    lambda s, d: _one_hot(s, d),
    sql(DOCL, "SELECT item, count(*) AS n_true FROM items JOIN dict USING (item) WHERE NOT dropped GROUP BY item"),
)


def _one_hot(s, d):
    wide = one_hot(mined(s, d, DOCL).enc)
    names = wide.columns[1:]
    row = wide.agg(*[F.count(F.when(F.col(f"`{c}`"), 1)).alias(f"c{k}") for k, c in enumerate(names)])
    return row.select(F.inline(F.array(*[F.struct(F.lit(c).alias("item"), F.col(f"c{k}").alias("n_true")) for k, c in enumerate(names)])))


register(
    "ubiquity_dropped_docl",
    lambda s, d: mined(s, d, DOCL).enc.dictionary.where("dropped").select("item", "n", "reason"),
    sql(DOCL, "SELECT item, n, reason FROM dict WHERE dropped"),
)
register(
    "tx_masks_ord",
    lambda s, d: masks(mined(s, d, ORD).enc).select("tid", F.col("mask")[0].alias("mask")),
    sql(
        ORD,
        """SELECT job_id AS tid, CAST(sum(CAST(1 AS BIGINT) << item_id) AS BIGINT) AS mask
FROM items
JOIN dict USING (item)
WHERE NOT dropped
GROUP BY job_id""",
    ),
)
register(
    "tx_collapsed_evt",
    lambda s, d: collapse(mined(s, d, EVT).enc.tx).groupBy("weight").agg(F.count(F.lit(1)).alias("n")),
    sql(
        EVT,
        """SELECT weight, count(*) AS n
FROM (SELECT ids, count(*) AS weight
FROM (SELECT job_id, list(item_id ORDER BY item_id) AS ids
FROM items
JOIN dict USING (item)
WHERE NOT dropped
GROUP BY job_id)
GROUP BY ids)
GROUP BY weight""",
    ),
)

# Mining variants.
register(
    "itemsets_enumerate_evt",
    lambda s, d: flat(mining.named(mining.mine(mined(s, d, EVT).enc, DEFAULT, "enumerate"), mined(s, d, EVT).enc.names)),
    sql(EVT, SET_SQL),
)
KEY = "return_share = 0%"
register(
    "itemsets_keyword_ord",
    lambda s, d: flat(mining.named(mining.mine_for_keyword(mined(s, d, ORD).enc, KEY), mined(s, d, ORD).enc.names)),
    sql(
        ORD,
        f"""SELECT array_to_string(itemset, '|') AS itemset, k, cnt FROM itemsets i WHERE list_contains(itemset, '{KEY}') OR EXISTS (SELECT 1 FROM itemsets j WHERE j.k = i.k + 1 AND list_contains(j.itemset, '{KEY}') AND list_has_all(j.itemset, i.itemset))""",
    ),
)
register(
    "itemsets_by_length",
    lambda s, d: mined(s, d, ORD).itemsets.groupBy("k").agg(F.count(F.lit(1)).alias("n"), F.max("cnt").alias("most")),
    sql(ORD, "SELECT k, count(*) AS n, max(cnt) AS most FROM itemsets GROUP BY k"),
)

# Measures.
register(
    "rules_all_evt",
    lambda s, d: mined(s, d, EVT).rules(None).select("rule_id", "n_xy", "n_x", "n_y", "lift"),
    sql(EVT, "SELECT x || ' => ' || y AS rule_id, n_xy, n_x, n_y, lift FROM rules"),
)
for _m in ("support", "confidence", "lift"):
    register(f"rule_{_m}", lambda s, d, m=_m: mined(s, d, EVT).rules("status = Failed").select("rule_id", m), sql(EVT, f"SELECT x || ' => ' || y AS rule_id, {_m} FROM rules", "status = Failed"))
register(
    "implied_marginals",
    lambda s, d: rules.implied_marginals(mined(s, d, EVT).rules("status = Failed")).select("rule_id", F.round("support_x", 7).alias("support_x"), F.round("support_y", 7).alias("support_y")),
    sql(
        EVT,
        """SELECT x || ' => ' || y AS rule_id, round(CAST(n_x AS DOUBLE) / n, 7) AS support_x, round(CAST(n_y AS DOUBLE) / n, 7) AS support_y
FROM rules""",
        "status = Failed",
    ),
)
register(
    "keyword_lift_evt",
    lambda s, d: (
        rules.keyword_lift(mined(s, d, EVT).rules("status = Failed"), "status = Failed", mined(s, d, EVT).enc.dictionary.where("item = 'status = Failed'").first()["n"])
        .where("lift_keyword is not null")
        .select("rule_id", F.round("lift_keyword", 7).alias("lift_keyword"))
    ),
    sql(
        EVT,
        """SELECT x || ' => ' || y AS rule_id, round(lift, 7) AS lift_keyword
FROM rules
WHERE role = 'C' AND len(consequent) = 1""",
        "status = Failed",
    ),
)
LOOSE = replace(DEFAULT, min_lift=(0, 1))
for _by in ("confidence", "lift"):
    register(f"rank_by_{_by}", lambda s, d, by=_by: rules.ranked(mined(s, d, EVT, LOOSE).rules("status = Failed"), by, 20).select("rule_id", "confidence", "lift"), sql(EVT, f"SELECT x || ' => ' || y AS rule_id, confidence, lift FROM rules ORDER BY round({_by}, 9) DESC, n_xy DESC, x || ' => ' || y LIMIT 20", "status = Failed", LOOSE))
register(
    "rules_single_consequent_ml",
    lambda s, d: _ml_rules(s, d),
    sql(EVT, "SELECT x || ' => ' || y AS rule_id, round(confidence, 9) AS confidence FROM rules WHERE len(consequent) = 1"),
)


def _ml_rules(s, d):
    """The library's rule generator: single-item consequents only, to hold against our general one."""
    from pyspark.ml.fpm import FPGrowth

    m = mined(s, d, EVT)
    # Support a little below the count, the exact lift test on our own counts.
    model = FPGrowth(itemsCol="items", minSupport=(m.config.min_count(m.enc.n) - 0.5) / m.enc.n, minConfidence=0.0).fit(m.enc.tx.select("items"))
    names = F.array(*map(F.lit, m.enc.names))
    text = lambda c: F.array_join(F.array_sort(F.transform(c, lambda i: F.element_at(names, i + 1))), "|")
    found = model.associationRules.where((F.size("antecedent") <= 4)).select(F.concat(text("antecedent"), F.lit(" => "), text("consequent")).alias("rule_id"), F.round("confidence", 9).alias("confidence"))
    return found.join(m.rules(None).select("rule_id"), "rule_id", "left_semi")


def keyword_lost(s, d):
    m = mined(s, d, DOC)
    try:
        m.enc.id_of("digits = 0")
        said = "kept"
    except KeywordLost as e:
        said = str(e)
    return s.createDataFrame([(said,)], "said string")


register(
    "keyword_lost_doc",
    keyword_lost,
    sql(
        DOC,
        "SELECT coalesce((SELECT 'digits = 0: ' || reason FROM dict WHERE item = 'digits = 0' AND dropped), 'kept') AS said",
    ),
)
PROTECT = replace(DEFAULT, protect=("digits = 0",))
register(
    "keyword_protected_doc",
    lambda s, d: mined(s, d, DOC, PROTECT).enc.dictionary.where("item = 'digits = 0'").select("item", "dropped"),
    sql(DOC, "SELECT item, dropped FROM dict WHERE item = 'digits = 0'", None, PROTECT),
)

# Pruning reports.
register(
    "prune_verdicts",
    lambda s, d: prune.explain_pruning(mined(s, d, ORD).rules(KEY)),
    sql(ORD, "SELECT rule_id, condition, outcome, witness_id FROM verdicts", KEY),
)


SLACKS = ((1, 1), (5, 4), (3, 2), (2, 1))


def slack_sweep(s, d):
    return prune.ablation(mined(s, d, ORD).rules(KEY), DEFAULT, SLACKS)


def _slack_sql():
    """All pairs against all settings: which rules each condition drops, counted."""
    grid = ", ".join(f"({ln}, {ld}, {sn}, {sd})" for ln, ld in SLACKS for sn, sd in SLACKS)
    beats = lambda a, b: f"CAST({a}_xy AS HUGEINT) * {b}_n * ln >= CAST({b}_xy AS HUGEINT) * {a}_n * ld"
    condition = "CASE WHEN side = 'antecedent' THEN CASE WHEN role = 'C' THEN 1 ELSE 4 END ELSE CASE WHEN role = 'C' THEN 3 ELSE 2 END END"
    held = f"SELECT ln, ld, sn, sd, short_id, long_id, {condition} AS c, {beats('s', 'g')} AS short_holds, {beats('g', 's')} AS long_holds, g_xy * sn >= s_xy * sd AS enough FROM pairs, (VALUES {grid}) AS grid(ln, ld, sn, sd)"
    gone = f"""SELECT ln, ld, sn, sd, c, CASE
      WHEN c <> 2 AND short_holds THEN long_id WHEN c = 1 AND enough THEN short_id
      WHEN c = 2 AND NOT long_holds THEN long_id WHEN c = 2 AND enough THEN short_id END AS rule_id FROM ({held})"""
    all_rules = "(SELECT count(*) FROM rules)"
    kept = ", ".join(f"{all_rules} - count(DISTINCT CASE WHEN c = {c} THEN rule_id END) AS kept_{c}" for c in (1, 2, 3, 4))
    last = f"SELECT ln / CAST(ld AS DOUBLE) AS c_lift, sn / CAST(sd AS DOUBLE) AS c_supp, {all_rules} AS n_rules, {kept}, {all_rules} - count(DISTINCT rule_id) AS kept_all FROM ({gone}) GROUP BY ln, ld, sn, sd"
    return sql(ORD, last, KEY)


register("prune_slack_sweep", slack_sweep, _slack_sql())
register("prune_none_ord", lambda s, d: mined(s, d, ORD).kept(KEY, conditions=()).select(RULE_COLUMNS), sql(ORD, f"SELECT {RULE_SQL} FROM rules", KEY))

# Across traces.
CAUSES = ((ORD, KEY), (EVT, "active_share = 0%"), (EVTW, "active_mean = Bin1"))
register(
    "common_causes",
    lambda s, d: report.common_causes([(t.name, mined(s, d, t).rules(k)) for t, k in CAUSES]),
    "SELECT feature, count(DISTINCT trace) AS n_traces, count(*) AS n_rules FROM (" + " UNION ALL ".join(f"SELECT '{t.name}' AS trace, split_part(item, ' = ', 1) AS feature FROM ({sql(t, 'SELECT unnest(antecedent) AS item FROM rules WHERE role = ' + chr(39) + 'C' + chr(39), k)})" for t, k in CAUSES) + ") GROUP BY feature",
)
_single = lambda t, k: sql(t, "SELECT DISTINCT split_part(antecedent[1], ' = ', 1) AS feature, split_part(antecedent[1], ' = ', 2) AS v FROM rules WHERE role = 'C' AND len(antecedent) = 1", k)
register(
    "opposite_rules",
    lambda s, d: report.opposite_rules(mined(s, d, EVT).rules("status = Failed"), mined(s, d, EVT).rules("status = Open")),
    f"SELECT feature, a.v AS first_value, b.v AS second_value FROM ({_single(EVT, 'status = Failed')}) a JOIN ({_single(EVT, 'status = Open')}) b USING (feature) WHERE a.v <> b.v",
)
register(
    "rule_table_topk",
    lambda s, d: rules.rule_table(mined(s, d, EVT).rules("status = Failed"), 5).select("label", "rule_id", "lift"),
    sql(
        EVT,
        """SELECT role || CAST(r AS VARCHAR) AS label, rule_id, lift
FROM (SELECT *, x || ' => ' || y AS rule_id, row_number() OVER (PARTITION BY role ORDER BY round(lift, 9) DESC, n_xy DESC, x || ' => ' || y) AS r
FROM rules)
WHERE r <= 5""",
        "status = Failed",
    ),
)
