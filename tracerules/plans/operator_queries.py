"""The operators around the workflow: scans, joins, windows, grouping sets, sets, scalars, streams, extensions."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from tracerules.functions.measures import create_views, register_functions
from tracerules.operators import classify
from tracerules.operators.assemble import DAY_US, asof_join, cents, interval_join, micros, sessions, summarise_series
from tracerules.operators.groups import activity_classes
from tracerules.operators.mining import preview
from tracerules.plans import oracle
from tracerules.plans.context import mined
from tracerules.plans.trace_queries import ORACLES, QUERIES, register, sql
from tracerules.plans.traces import DOCL, EVT, ORD
from tracerules.sources.tables import table
from tracerules.spec import DEFAULT, Activity
from tracerules.streaming import jobs as streams

__all__ = ["ORACLES", "QUERIES"]
K = "return_share = 0%"
day = lambda c: F.floor(micros(c) / F.lit(DAY_US)).cast("long")

# Scans and joins.
register(
    "scan_pruned",
    lambda s, d: (
        table(s, d, "lineitem").where("l_quantity >= 45 and l_returnflag = 'R'")
        .select("l_orderkey", "l_linenumber", "l_quantity")
    ),
    "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_quantity >= 45 AND l_returnflag = 'R'",
)
register(
    "filter_jobs",
    lambda s, d: (
        mined(s, d, ORD).jobs.where("n_lines between 2 and 4 and status in ('F', 'O') and priority like '%-%'")
        .select("job_id", "n_lines", "status")
    ),
    sql(
        ORD,
        """SELECT job_id, n_lines, status
FROM jobs
WHERE n_lines BETWEEN 2 AND 4 AND status IN ('F', 'O') AND priority LIKE '%-%'""",
    ),
)
register(
    "series_summary_ord",
    lambda s, d: summarise_series(table(s, d, "lineitem").select("l_orderkey", F.col("l_quantity").cast("long").alias("q")), ["l_orderkey"], {"q": F.col("q")}),
    """SELECT l_orderkey, count(*) AS n, CAST(sum(q) AS DOUBLE) / count(*) AS q_mean, CAST(count(*) * sum(q * q) - sum(q) * sum(q) AS DOUBLE) / (CAST(count(*) AS DOUBLE) * count(*)) AS q_var, min(q) AS q_min, max(q) AS q_max
FROM (SELECT l_orderkey, CAST(l_quantity AS BIGINT) AS q
FROM lineitem)
GROUP BY l_orderkey""",
)


def resampled(s, d):
    from tracerules.operators.assemble import resample

    return resample(table(s, d, "events").select("user_id", day("ts").alias("day"), cents("value").alias("v")), ["user_id"], F.col("day"), F.col("v"), "value")


register(
    "series_resample_evt",
    resampled,
    """SELECT user_id, min(m) AS value_min, max(m) AS value_max, count(*) AS n_windows
FROM (SELECT user_id, epoch_us(ts) // 86400000000 AS day, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS DOUBLE) / count(*) AS m
FROM events
GROUP BY ALL)
GROUP BY user_id""",
)
register(
    "jobs_without_series",
    lambda s, d: (
        table(s, d, "orders").join(table(s, d, "lineitem").select(F.col("l_orderkey").alias("o_orderkey")), "o_orderkey", "left_anti")
        .select("o_orderkey")
    ),
    "SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)",
)
register(
    "jobs_with_error",
    lambda s, d: (
        table(s, d, "events").select("user_id")
        .distinct()
        .join(table(s, d, "events").where("event_type = 'error'").select("user_id"), "user_id", "left_semi")
    ),
    "SELECT DISTINCT user_id FROM events WHERE event_type = 'error'",
)
register(
    "merge_full_outer",
    lambda s, d: (
        table(s, d, "documents").select("doc_id", "lang")
        .join(table(s, d, "labels").select("doc_id", "quality"), "doc_id", "full")
        .select("doc_id", "lang", F.coalesce("quality", F.lit(-1)).alias("quality"))
    ),
    """SELECT coalesce(a.doc_id, b.doc_id) AS doc_id, lang, coalesce(quality, -1) AS quality
FROM (SELECT doc_id, lang
FROM documents) a
FULL
JOIN (SELECT doc_id, quality
FROM labels) b ON a.doc_id = b.doc_id""",
)
register(
    "merge_levels_dims",
    lambda s, d: (
        table(s, d, "orders").join(table(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey"))
        .join(table(s, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))
        .join(table(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
        .groupBy("r_name", "o_orderstatus")
        .agg(F.count(F.lit(1)).alias("n"))
    ),
    """SELECT r_name, o_orderstatus, count(*) AS n
FROM orders
JOIN customer ON o_custkey = c_custkey
JOIN nation ON c_nationkey = n_nationkey
JOIN region ON n_regionkey = r_regionkey
GROUP BY ALL""",
)


def intervals(s, d):
    """Node samples carry no job: the user is the node, a job is that user's day, 6 to 18 o'clock."""
    e = table(s, d, "events").select("event_id", "user_id", micros("ts").alias("at"))
    jobs = e.select("user_id", F.floor(F.col("at") / F.lit(DAY_US)).cast("long").alias("day")).distinct().select("user_id", "day", (F.col("day") * DAY_US + 21_600_000_000).alias("start"), (F.col("day") * DAY_US + 64_800_000_000).alias("end"))
    return interval_join(e, jobs, "user_id", "at", "start", "end", DAY_US).select("event_id", "day")


register(
    "interval_join_samples",
    intervals,
    """WITH e AS (SELECT event_id, user_id, epoch_us(ts) AS us
FROM events), j AS (SELECT DISTINCT user_id, us // 86400000000 AS day
FROM e) SELECT event_id, day
FROM e
JOIN j ON e.user_id = j.user_id AND us BETWEEN day * 86400000000 + 21600000000 AND day * 86400000000 + 64800000000""",
)


def asof(s, d):
    e = table(s, d, "events").select("event_id", "user_id", "event_type", micros("ts").alias("at"))
    return asof_join(e.where("event_type = 'error'").select("event_id", "user_id", "at"), e.where("event_type = 'purchase'").select("user_id", F.col("at").alias("bought")), "user_id", "at", "bought", "bought", "last_bought").select("event_id", F.coalesce("last_bought", F.lit(-1)).alias("last_bought"))


register(
    "asof_last_event",
    asof,
    """SELECT a.event_id, coalesce((SELECT max(epoch_us(b.ts))
FROM events b
WHERE b.user_id = a.user_id AND b.event_type = 'purchase' AND b.ts <= a.ts), -1) AS last_bought
FROM events a
WHERE a.event_type = 'error'""",
)
register(
    "session_jobs_evt",
    lambda s, d: (
        sessions(table(s, d, "events").select("user_id", micros("ts").alias("at")), "user_id", "at", 21_600_000_000)
        .groupBy("user_id", "session")
        .agg(F.count(F.lit(1)).alias("n"), F.min("at").alias("start"))
        .select("user_id", "n", "start")
    ),
    """SELECT user_id, count(*) AS n, min(us) AS start
FROM (SELECT user_id, us, sum(new) OVER (PARTITION BY user_id ORDER BY us RANGE UNBOUNDED PRECEDING) AS session
FROM (SELECT user_id, epoch_us(ts) AS us, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) > 21600000000 THEN 1 ELSE 0 END AS new
FROM events))
GROUP BY user_id, session""",
)


def brute_pairs(s, d):
    """Nested antecedents by comparing all rules of one consequent: what the equi-join replaces; for small sets only."""
    r = mined(s, d, ORD).rules(K).where("role = 'C' and size(consequent) = 1")
    a = r.select(F.col("rule_id").alias("short_id"), F.col("antecedent").alias("xs"), F.col("consequent").alias("ys"))
    b = r.select(F.col("rule_id").alias("long_id"), F.col("antecedent").alias("xl"), F.col("consequent").alias("yl"))
    inside = (F.size("xs") < F.size("xl")) & F.forall("xs", lambda x: F.array_contains("xl", x))
    return a.crossJoin(b).where((F.col("ys") == F.col("yl")) & inside).select("short_id", "long_id")


register(
    "nested_pairs_bruteforce",
    brute_pairs,
    sql(
        ORD,
        """SELECT short_id, long_id
FROM pairs
WHERE side = 'antecedent' AND role = 'C' AND NOT contains(split_part(short_id, ' => ', 2), '|')""",
        K,
    ),
)

# Aggregation over several groupings.
_status = lambda s, d: mined(s, d, EVT).jobs.select("status", "band", "dur")
_evt = lambda text: sql(EVT, text)
register(
    "cube_status_activity",
    lambda s, d: _status(s, d).cube("status", "band").agg(F.count(F.lit(1)).alias("n")),
    _evt("SELECT status, band, count(*) AS n FROM jobs GROUP BY CUBE (status, band)"),
)
register(
    "rollup_date_status",
    lambda s, d: (
        table(s, d, "orders").select(F.year("o_orderdate").alias("y"), "o_orderstatus")
        .rollup("y", "o_orderstatus")
        .agg(F.count(F.lit(1)).alias("n"))
        .withColumn("y", F.coalesce("y", F.lit(-1)))
    ),
    """SELECT coalesce(y, -1) AS y, o_orderstatus, n
FROM (SELECT CAST(year(o_orderdate) AS INTEGER) AS y, o_orderstatus, count(*) AS n
FROM orders
GROUP BY ROLLUP (1, 2))""",
)


def grouping_sets(s, d):
    _status(s, d).createOrReplaceTempView("evt_jobs")
    return s.sql("SELECT status, band, count(*) AS n FROM evt_jobs GROUP BY GROUPING SETS ((status), (band), ())")


register("grouping_sets_items", grouping_sets, _evt("SELECT status, band, count(*) AS n FROM jobs GROUP BY GROUPING SETS ((status), (band), ())"))
register(
    "percentiles_by_status",
    lambda s, d: (
        _status(s, d).groupBy("status")
        .agg(F.round(F.percentile("dur", F.lit(0.5)), 4).alias("p50"), F.round(F.percentile("dur", F.lit(0.9)), 4).alias("p90"))
    ),
    _evt(
        """SELECT status, round(quantile_cont(dur, 0.5), 4) AS p50, round(quantile_cont(dur, 0.9), 4) AS p90
FROM jobs
GROUP BY status""",
    ),
)
register(
    "distinct_counts",
    lambda s, d: table(s, d, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users")),
    "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY event_type",
)


def approx_users(s, d, error=0.05):
    """Users of each event type by a sketch, held against the exact number: within three times its standard error."""
    counts = table(s, d, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users"), F.approx_count_distinct("user_id", error).alias("about"))
    return counts.select("event_type", "users", (F.abs(F.col("about") - F.col("users")) <= 3 * error * F.col("users") + 1).alias("within"))


register("approx_distinct", approx_users, "SELECT event_type, count(DISTINCT user_id) AS users, TRUE AS within FROM events GROUP BY event_type")
register(
    "conditional_counts",
    lambda s, d: table(s, d, "events").agg(F.count_if(F.col("event_type") == "error").alias("errors"), F.count_if(F.col("value") > 100).alias("large"), F.count(F.lit(1)).alias("n")),
    """SELECT count(*) FILTER (WHERE event_type = 'error') AS errors, count(*) FILTER (WHERE value > 100) AS large, count(*) AS n
FROM events""",
)

# Windows and order.
register(
    "window_running_share",
    lambda s, d: (
        activity_classes(mined(s, d, ORD).jobs, Activity("user"))
        .groupBy("class")
        .agg(F.count(F.lit(1)).alias("users"))
    ),
    sql(ORD, 'SELECT class, count(*) AS users FROM "act_user" WHERE class IS NOT NULL GROUP BY class'),
)
register(
    "window_rank_rules",
    lambda s, d: (
        mined(s, d, EVT).rules("status = Failed")
        .withColumn("r", F.dense_rank().over(Window.partitionBy("role").orderBy(F.desc("n_xy"))))
        .where("r <= 3")
        .select("rule_id", "r")
    ),
    sql(
        EVT,
        """SELECT rule_id, CAST(r AS INTEGER) AS r
FROM (SELECT x || ' => ' || y AS rule_id, dense_rank() OVER (PARTITION BY role ORDER BY n_xy DESC) AS r
FROM rules)
WHERE r <= 3""",
        "status = Failed",
    ),
)


def retries(s, d):
    e = table(s, d, "events").select("event_id", "user_id", micros("ts").alias("at"), "event_type")
    w = Window.partitionBy("user_id").orderBy("at", "event_id")
    return e.withColumn("after_error", (F.lag("event_type").over(w) == "error") & (F.col("at") - F.lag("at").over(w) <= 3_600_000_000 * 24)).where("after_error").select("event_id")


register(
    "window_lag_retries",
    retries,
    """SELECT event_id
FROM (SELECT event_id, lag(event_type) OVER w AS p, epoch_us(ts) - lag(epoch_us(ts)) OVER w AS gap
FROM events
WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id))
WHERE p = 'error' AND gap <= 86400000000""",
)
register(
    "window_moving_mean",
    lambda s, d: (
        table(s, d, "events").select("event_id", "user_id", micros("ts").alias("at"), cents("value").alias("v"))
        .withColumn("recent", F.sum("v").over(Window.partitionBy("user_id").orderBy("at", "event_id").rowsBetween(-2, 0)).cast("long"))
        .select("event_id", "recent")
    ),
    """SELECT event_id, CAST(sum(CAST(round(value * 100) AS BIGINT)) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS recent
FROM events""",
)
register(
    "topk_rules",
    lambda s, d: (
        mined(s, d, EVT).rules("status = Failed")
        .orderBy(F.round("lift", 9).desc(), "rule_id")
        .limit(10)
        .select("rule_id", "lift")
    ),
    sql(
        EVT,
        "SELECT x || ' => ' || y AS rule_id, lift FROM rules ORDER BY round(lift, 9) DESC, x || ' => ' || y LIMIT 10",
        "status = Failed",
    ),
)

# Sets.
register(
    "intersect_items",
    lambda s, d: mined(s, d, ORD).enc.dictionary.select("item").intersect(mined(s, d, EVT).enc.dictionary.select("item")),
    f"SELECT item FROM ({sql(ORD, 'SELECT item FROM dict')}) INTERSECT SELECT item FROM ({sql(EVT, 'SELECT item FROM dict')})",
)
register(
    "except_pruned",
    lambda s, d: mined(s, d, ORD).rules(K).select("rule_id").exceptAll(mined(s, d, ORD).kept(K).select("rule_id")),
    sql(ORD, "SELECT DISTINCT rule_id FROM verdicts", K),
)
register(
    "union_keywords",
    lambda s, d: (
        mined(s, d, EVT).rules("status = Failed")
        .select("rule_id")
        .unionByName(mined(s, d, EVT).rules("status = Open").select("rule_id"))
    ),
    f"SELECT rule_id FROM ({sql(EVT, 'SELECT x || chr(32) || chr(61) || chr(62) || chr(32) || y AS rule_id FROM rules', 'status = Failed')}) UNION ALL SELECT rule_id FROM ({sql(EVT, 'SELECT x || chr(32) || chr(61) || chr(62) || chr(32) || y AS rule_id FROM rules', 'status = Open')})",
)

# Scalars.
register(
    "json_props_k",
    lambda s, d: (
        table(s, d, "events").groupBy(F.get_json_object("props", "$.k").cast("int").alias("k"))
        .agg(F.count(F.lit(1)).alias("n"))
    ),
    "SELECT CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, count(*) AS n FROM events GROUP BY 1",
)
register(
    "string_words",
    lambda s, d: mined(s, d, ORD).enc.dictionary.select("item", F.split_part("item", F.lit(" = "), F.lit(2)).alias("value"), F.regexp_extract("item", "Bin([0-9])", 1).alias("bin"), F.length("item").alias("size")),
    sql(
        ORD,
        """SELECT item, split_part(item, ' = ', 2) AS value, regexp_extract(item, 'Bin([0-9])', 1) AS bin, CAST(length(item) AS INTEGER) AS size
FROM dict""",
    ),
)
register(
    "date_bands",
    lambda s, d: (
        table(s, d, "events").groupBy(F.floor(F.hour("ts") / 6).cast("int").alias("band"), F.dayofweek("ts").alias("dow"))
        .agg(F.count(F.lit(1)).alias("n"))
    ),
    """SELECT CAST(hour(ts) // 6 AS INTEGER) AS band, CAST(dayofweek(ts) + 1 AS INTEGER) AS dow, count(*) AS n
FROM events
GROUP BY ALL""",
)
register(
    "array_ops_items",
    lambda s, d: (
        mined(s, d, EVT).rules("status = Failed")
        .select("rule_id", F.size(F.array_union("antecedent", "consequent")).alias("n_union"), F.size(F.array_intersect("antecedent", "consequent")).alias("n_both"), F.exists("antecedent", lambda x: x.startswith("user")).alias("has_user"))
    ),
    sql(
        EVT,
        """SELECT x || ' => ' || y AS rule_id, CAST(len(antecedent) + len(consequent) AS INTEGER) AS n_union, 0 AS n_both, len(list_filter(antecedent, lambda v: starts_with(v, 'user'))) > 0 AS has_user
FROM rules""",
        "status = Failed",
    ),
)
register(
    "map_lookup",
    lambda s, d: (
        table(s, d, "orders").groupBy(F.create_map(F.lit("F"), F.lit("failed"), F.lit("O"), F.lit("open"))[F.col("o_orderstatus")].alias("name"))
        .agg(F.count(F.lit(1)).alias("n"))
    ),
    """SELECT CASE o_orderstatus WHEN 'F' THEN 'failed' WHEN 'O' THEN 'open' END AS name, count(*) AS n
FROM orders
GROUP BY 1""",
)


# Sampling: a preview of itemsets of up to three items on a sixteenth of the jobs, counted on all.
PREVIEW_SHARE, PREVIEW_LEN = 0.15, 3


def preview_itemsets(s, d):
    enc = mined(s, d, ORD).enc
    found = preview.mine(enc.tx, len(enc.names), PREVIEW_SHARE, PREVIEW_LEN)
    names = F.array(*map(F.lit, enc.names))
    text = F.array_join(F.array_sort(F.transform("itemset", lambda i: F.element_at(names, i + 1))), "|")
    return found.select(text.alias("itemset"), F.col("k").cast("int").alias("k"), F.col("preview").cast("long").alias("preview"), F.col("cnt").cast("long").alias("cnt"))


def _preview_sql():
    floor = f"(SELECT greatest(1, ceil({round(PREVIEW_SHARE * 10_000)} * count(*) / 10000.0)) FROM jobs WHERE {{0}})"
    mine = "substr(md5(CAST({0}.job_id AS VARCHAR)), 1, 1) = '0'"
    parts = []
    for k in range(1, PREVIEW_LEN + 1):
        names = " || '|' || ".join(f"i{j}.item" for j in range(1, k + 1))
        rows = "t i1 " + " ".join(f"JOIN t i{j} ON i{j}.job_id = i1.job_id AND i{j}.item > i{j - 1}.item" for j in range(2, k + 1))
        parts.append(f"SELECT {names} AS itemset, {k} AS k, count(*) FILTER (WHERE {mine.format('i1')}) AS preview, count(*) AS cnt FROM {rows} GROUP BY 1")
    own = f"SELECT * FROM ({' UNION ALL '.join(parts)}) WHERE preview >= {floor.format(mine.format('jobs'))}"
    return sql(ORD, f"SELECT * FROM (WITH t AS MATERIALIZED (SELECT job_id, item FROM items JOIN dict USING (item) WHERE NOT dropped) {own})")


register("hash_sample_jobs", preview_itemsets, _preview_sql())


# SQL surface.
def surface(s, d):
    register_functions(s)
    create_views(mined(s, d, EVT), "status = Failed")
    return s.sql("SELECT rule_id, rule_support(n, n_xy) AS support, rule_confidence(n_xy, n_x) AS confidence, rule_lift(n, n_xy, n_x, n_y) AS lift FROM rules WHERE role = 'C'")


register("sql_surface_rules", surface, sql(EVT, "SELECT x || ' => ' || y AS rule_id, support, confidence, lift FROM rules WHERE role = 'C'", "status = Failed"))


def split_table(s, d):
    register_functions(s)
    create_views(mined(s, d, DOCL), "quality = q0")
    return s.sql("SELECT t.antecedent, t.consequent FROM (SELECT array_join(itemset, '|') AS i FROM itemsets WHERE k = 3) x, LATERAL split_rules(x.i) t")


register(
    "udtf_split_rules",
    split_table,
    sql(
        DOCL,
        """SELECT array_to_string(antecedent, '|') AS antecedent, array_to_string(consequent, '|') AS consequent
FROM (SELECT list_filter(itemset, lambda v, i: ((m >> (i - 1)) & 1) = 1) AS antecedent, list_filter(itemset, lambda v, i: ((m >> (i - 1)) & 1) = 0) AS consequent
FROM (SELECT itemset, unnest(range(1, 7)) AS m
FROM itemsets
WHERE k = 3))""",
    ),
)

# Streams, run to their end; append mode leaves out what the watermark hasn't closed, so the complete forms are held against SQL.
# A pattern, so that a table may be one file or a folder of files.
_folder = lambda d: f"{d}/events.parque[t]"
register(
    "stream_tumbling_share",
    lambda s, d: streams.run_to_table(s, _folder(d), streams.tumbling_share, "update", "tumbling", ["start_s"]),
    """SELECT (epoch_us(ts) // 604800000000) * 604800 AS start_s, count(*) AS n, CAST(count(*) FILTER (WHERE event_type IN ('click', 'view')) AS BIGINT) AS active
FROM events
GROUP BY 1""",
)
register(
    "stream_sliding_share",
    lambda s, d: streams.run_to_table(s, _folder(d), streams.sliding_share, "update", "sliding", ["start_s"]),
    """SELECT start_s, count(*) AS n, CAST(count(*) FILTER (WHERE event_type IN ('click', 'view')) AS BIGINT) AS active
FROM (SELECT event_type, (epoch_us(ts) // 604800000000 - k) * 604800 AS start_s
FROM events, (SELECT unnest([0, 1]) AS k))
GROUP BY 1""",
)
register(
    "stream_item_counts",
    lambda s, d: streams.run_to_table(s, _folder(d), streams.item_counts, "update", "items", ["item"]),
    "SELECT 'event = ' || event_type AS item, count(*) AS n FROM events GROUP BY 1",
)
# A session that the last watermark (a day behind the latest event) hasn't passed is still open and not written.
SESSIONS_SQL = """WITH e AS (SELECT user_id, epoch_us(ts) AS us, event_type FROM events),
  marked AS (SELECT *, CASE WHEN us - lag(us) OVER w < 21600000000 THEN 0 ELSE 1 END AS starts FROM e WINDOW w AS (PARTITION BY user_id ORDER BY us)),
  numbered AS (SELECT *, sum(starts) OVER (PARTITION BY user_id ORDER BY us ROWS UNBOUNDED PRECEDING) AS number FROM marked)
SELECT user_id, min(us) // 1000000 AS start_s, count(*) AS n, CASE WHEN bool_or(event_type = 'error') THEN 'Failed' ELSE 'Passed' END AS status
FROM numbered GROUP BY user_id, number HAVING max(us) + 21600000000 <= (SELECT max(us) - 86400000000 FROM e)"""
register(
    "stream_session_jobs",
    lambda s, d: streams.run_to_table(s, _folder(d), streams.session_jobs, "append", "sessions", ["user_id", "start_s"]),
    SESSIONS_SQL,
)
register(
    "stream_rule_monitor",
    lambda s, d: streams.run_to_table(s, _folder(d), lambda e: streams.rule_monitor(e, s.createDataFrame([("error", "watch"), ("purchase", "good")], "event_type string, label string")), "update", "monitor", ["label"]),
    """SELECT CASE event_type WHEN 'error' THEN 'watch' ELSE 'good' END AS label, count(*) AS n
FROM events
WHERE event_type IN ('error', 'purchase')
GROUP BY 1""",
)
register(
    "stream_without_repeats",
    lambda s, d: streams.run_to_table(s, _folder(d), streams.without_repeats, "append", "once", ["event_id"]).select("event_id", "user_id"),
    "SELECT event_id, user_id FROM events",
)
register(
    "stream_late_counts",
    lambda s, d: streams.late_counts(s, table(s, d, "events").select((F.col("event_id") % 4).alias("batch"), micros("ts").alias("us")), DAY_US * 30),
    """WITH e AS (SELECT event_id % 4 AS batch, epoch_us(ts) AS us
FROM events), t AS (SELECT batch, max(max(us)) OVER (ORDER BY batch ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS seen
FROM e
GROUP BY batch) SELECT e.batch, count(*) FILTER (WHERE us < seen - 2592000000000) AS late, count(*) AS n
FROM e
JOIN t ON e.batch = t.batch
GROUP BY e.batch""",
)

# Extension: predictors that the method's text only names.
# What is known of a document before anybody has judged it.
KNOWN = ("lang", "source", "n_chars", "n_lines", "n_words", "uniq_share", "word_len", "digits")


def _classifier_sql(keyword):
    """Rules are mined on the jobs that aren't held out, from known items and the keyword; the held-out ones are foretold."""
    own, done = [], False
    train = "substr(md5(CAST(job_id AS VARCHAR)), 1, 1) NOT IN ('0', '1', '2', '3')"
    for name, body in oracle.steps(DOCL, DEFAULT, keyword):
        if done:
            body = body.replace("total", "train_total")
        if name == "p1":
            features = ", ".join(f"'{f}'" for f in KNOWN)
            own.append(("train", f"SELECT items.job_id, item, item_id FROM items JOIN dict USING (item) WHERE NOT dropped AND {train} AND (items.feature IN ({features}) OR item = '{keyword}')"))
            own.append(("train_total", f"SELECT count(*) AS n FROM jobs WHERE {train}"))
            num, den = DEFAULT.min_support
            own.append(("common", f"SELECT item FROM train, train_total GROUP BY item HAVING count(*) * {den} >= {num} * max(n)"))
            body, done = "SELECT job_id, item_id AS i1 FROM train JOIN common USING (item)", True
        own.append((name, body))
    own.append(("causes", f"SELECT x || ' => ' || y AS rule_id, antecedent FROM kept WHERE y = '{keyword}'"))
    own.append(("parts", "SELECT rule_id, len(antecedent) AS size, unnest(antecedent) AS item FROM causes"))
    own.append(("held_items", f"SELECT job_id, item FROM items WHERE NOT ({train}) AND feature IN (SELECT feature FROM items WHERE feature <> '{keyword.split(' = ')[0]}')"))
    own.append(("hits", "SELECT DISTINCT job_id FROM (SELECT job_id, rule_id FROM held_items JOIN parts USING (item) GROUP BY job_id, rule_id, size HAVING count(*) = size)"))
    own.append(("told", f"SELECT job_id IN (SELECT job_id FROM hits) AS said, job_id IN (SELECT job_id FROM items WHERE item = '{keyword}') AS truth FROM jobs WHERE NOT ({train})"))
    tp = "count(*) FILTER (WHERE said AND truth)"
    ratio = lambda a, b: f"coalesce(CAST({a} AS DOUBLE) / nullif({b}, 0), 0.0)"
    said, truth = "count(*) FILTER (WHERE said)", "count(*) FILTER (WHERE truth)"
    return oracle.query(own, f"SELECT count(*) AS n, {ratio(tp, said)} AS precision, {ratio(tp, truth)} AS recall, {ratio('2 * ' + tp, f'({said} + {truth})')} AS f1 FROM told")


register("rule_classifier_eval", lambda s, d: classify.evaluate_rules(mined(s, d, DOCL), "quality = q0", KNOWN), _classifier_sql("quality = q0"))
register("tree_baseline_eval", lambda s, d: classify.evaluate_tree(mined(s, d, EVT), "status = Failed"))
register("svm_baseline_eval", lambda s, d: classify.evaluate_svm(mined(s, d, EVT), "status = Failed"))
register("perceptron_baseline_eval", lambda s, d: classify.evaluate_perceptron(mined(s, d, EVT), "status = Failed"))
register("kmeans_baseline_eval", lambda s, d: classify.evaluate_kmeans(mined(s, d, EVT), "status = Failed"))
