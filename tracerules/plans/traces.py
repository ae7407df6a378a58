"""Five stand-in traces on the given tables, each as a plan and as SQL of the same columns.

ORD: orders with lines; EVT: a user's day of events; EVTW: a user's week, the
series averaged by day; DOC: documents; DOCL: labelled documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tracerules.operators.assemble import DAY_US, cents, day_number, merge_levels, micros, resample, summarise_series
from tracerules.sources.tables import table
from tracerules.spec import Activity, Category, Numeric, Trace


def _ratio(a: str, b: str):
    return F.col(a).cast("double") / F.col(b).cast("double")


def ord_jobs(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("job_id"), "l_suppkey", F.col("l_quantity").cast("long").alias("q"), cents("l_discount").alias("d"), cents("l_extendedprice").alias("p"), F.when(F.col("l_returnflag") == "R", 1).otherwise(0).cast("long").alias("r"), day_number("l_shipdate").alias("day"))
    wide = summarise_series(lines, ["job_id"], {"q": F.col("q"), "d": F.col("d"), "p": F.col("p"), "r": F.col("r"), "day": F.col("day")}, ("mean", "var", "min", "max", "sum"))
    # As many suppliers as an order has lines at most: the set is a job's own.
    suppliers = lines.groupBy("job_id").agg(F.size(F.collect_set("l_suppkey")).alias("n_suppliers"))
    summary = wide.join(suppliers, "job_id").select("job_id", F.col("n").alias("n_lines"), F.col("q_mean").alias("qty_mean"), F.col("q_var").alias("qty_var"), F.col("d_mean").alias("disc_mean"), F.col("d_min").alias("disc_min"), F.col("p_sum").alias("spend"), (F.col("day_max") - F.col("day_min")).alias("span"), F.col("r_mean").alias("return_share"), F.when(F.col("n_suppliers") >= 6, "many").otherwise("few").alias("suppliers"))
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("job_id"), F.col("o_custkey").alias("user"), F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority"), cents("o_totalprice").alias("total"))
    customers = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user"), F.col("c_mktsegment").alias("segment"))
    urgency = F.when(F.substring("priority", 1, 1).isin("1", "2"), "Urgent").otherwise("Rest")
    return merge_levels(orders, summary, "job_id", "inner", [(customers, "user")]).withColumn("urgency", urgency)


ORD_SQL = """
SELECT o_orderkey AS job_id, o_custkey AS "user", o_orderstatus AS status, o_orderpriority AS priority, c_mktsegment AS segment,
       CAST(round(o_totalprice * 100) AS BIGINT) AS total, n_lines, qty_mean, qty_var, disc_mean, disc_min, spend, span, return_share, suppliers,
       CASE WHEN substr(o_orderpriority, 1, 1) IN ('1', '2') THEN 'Urgent' ELSE 'Rest' END AS urgency
FROM orders JOIN (
  SELECT l_orderkey, count(*) AS n_lines, CAST(sum(q) AS DOUBLE) / count(*) AS qty_mean,
         CAST(count(*) * sum(q * q) - sum(q) * sum(q) AS DOUBLE) / (CAST(count(*) AS DOUBLE) * count(*)) AS qty_var,
         CAST(sum(d) AS DOUBLE) / count(*) AS disc_mean, min(d) AS disc_min, CAST(sum(p) AS BIGINT) AS spend,
         max(day) - min(day) AS span, CAST(sum(r) AS DOUBLE) / count(*) AS return_share,
         CASE WHEN count(DISTINCT l_suppkey) >= 6 THEN 'many' ELSE 'few' END AS suppliers
  FROM (SELECT l_orderkey, l_suppkey, CAST(l_quantity AS BIGINT) AS q, CAST(round(l_discount * 100) AS BIGINT) AS d,
               CAST(round(l_extendedprice * 100) AS BIGINT) AS p, CASE WHEN l_returnflag = 'R' THEN 1 ELSE 0 END AS r,
               CAST(floor(epoch_us(l_shipdate) / 86400000000.0) AS BIGINT) AS day FROM lineitem)
  GROUP BY l_orderkey
) ON l_orderkey = o_orderkey LEFT JOIN customer ON c_custkey = o_custkey
"""


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").select("user_id", "event_type", micros("ts").alias("us"), cents("value").alias("v"))


def evt_jobs(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _events(spark, sf_dir).withColumn("day", F.floor(F.col("us") / F.lit(DAY_US)).cast("long"))
    is_ = lambda *k: F.when(F.col("event_type").isin(*k), 1).otherwise(0).cast("long")
    base = summarise_series(rows, ["user_id", "day"], {"value": F.col("v"), "active": is_("click", "view"), "error": is_("error"), "buy": is_("purchase"), "us": F.col("us")}, ("mean", "var", "min", "max", "sum"))
    status = F.when(F.col("error_sum") > 0, "Failed").when(F.col("buy_sum") > 0, "Passed").otherwise("Open")
    hour = F.floor((F.col("us_min") - F.col("day") * DAY_US) / F.lit(21_600_000_000)).cast("long")
    return base.select(F.concat_ws(":", F.col("user_id").cast("string"), F.col("day").cast("string")).alias("job_id"), F.col("user_id").alias("user"), status.alias("status"), hour.cast("string").alias("band"), "value_mean", "value_var", "value_min", "value_max", F.floor((F.col("us_max") - F.col("us_min")) / F.lit(1_000_000)).cast("long").alias("dur"), F.col("active_mean").alias("active_share"))


EVT_SQL = """
SELECT CAST(user_id AS VARCHAR) || ':' || CAST(day AS VARCHAR) AS job_id, user_id AS "user",
       CASE WHEN sum(CASE WHEN event_type = 'error' THEN 1 ELSE 0 END) > 0 THEN 'Failed' WHEN sum(CASE WHEN event_type = 'purchase' THEN 1 ELSE 0 END) > 0 THEN 'Passed' ELSE 'Open' END AS status,
       CAST((min(us) - day * 86400000000) // 21600000000 AS VARCHAR) AS band,
       CAST(sum(v) AS DOUBLE) / count(*) AS value_mean,
       CAST(count(*) * sum(v * v) - sum(v) * sum(v) AS DOUBLE) / (CAST(count(*) AS DOUBLE) * count(*)) AS value_var,
       min(v) AS value_min, max(v) AS value_max, (max(us) - min(us)) // 1000000 AS dur,
       CAST(sum(CASE WHEN event_type IN ('click', 'view') THEN 1 ELSE 0 END) AS DOUBLE) / count(*) AS active_share
FROM (SELECT user_id, event_type, epoch_us(ts) AS us, epoch_us(ts) // 86400000000 AS day, CAST(round(value * 100) AS BIGINT) AS v FROM events)
GROUP BY user_id, day
"""


def evtw_jobs(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _events(spark, sf_dir).withColumn("day", F.floor(F.col("us") / F.lit(DAY_US)).cast("long")).withColumn("week", F.floor((F.col("day") + 3) / F.lit(7)).cast("long"))
    active = F.when(F.col("event_type").isin("click", "view"), 1).otherwise(0).cast("long")
    error = F.when(F.col("event_type") == "error", 1).otherwise(0).cast("long")
    keys = ["user_id", "week"]
    base = summarise_series(rows, keys, {"value": F.col("v"), "active": active, "error": error, "us": F.col("us")}, ("mean", "var", "min", "max", "sum"))
    days = resample(rows, keys, F.col("day"), F.col("v"), "dv").withColumnRenamed("n_windows", "n_days").join(resample(rows, keys, F.col("day"), active, "da").drop("n_windows"), keys)
    errors = F.when(F.col("error_sum") == 0, "none").when(F.col("error_sum") == 1, "one").otherwise("many")
    out = base.join(days, keys)
    return out.select(F.concat_ws(":", F.col("user_id").cast("string"), F.col("week").cast("string")).alias("job_id"), F.col("user_id").alias("user"), F.col("n").alias("n_events"), "n_days", "value_mean", "value_var", F.col("dv_min").alias("value_min"), F.col("dv_max").alias("value_max"), "active_mean", F.col("da_min").alias("active_min"), F.col("da_max").alias("active_max"), F.floor((F.col("us_max") - F.col("us_min")) / F.lit(1_000_000)).cast("long").alias("dur"), errors.alias("errors"))


EVTW_SQL = """
SELECT CAST(w.user_id AS VARCHAR) || ':' || CAST(w.week AS VARCHAR) AS job_id, w.user_id AS "user", n_events, n_days, value_mean, value_var,
       value_min, value_max, active_mean, active_min, active_max, dur, errors
FROM (
  SELECT user_id, week, count(*) AS n_events, CAST(sum(v) AS DOUBLE) / count(*) AS value_mean,
         CAST(count(*) * sum(v * v) - sum(v) * sum(v) AS DOUBLE) / (CAST(count(*) AS DOUBLE) * count(*)) AS value_var,
         CAST(sum(a) AS DOUBLE) / count(*) AS active_mean, (max(us) - min(us)) // 1000000 AS dur,
         CASE WHEN sum(e) = 0 THEN 'none' WHEN sum(e) = 1 THEN 'one' ELSE 'many' END AS errors
  FROM evw GROUP BY user_id, week
) w JOIN (
  SELECT user_id, week, count(*) AS n_days, min(dv) AS value_min, max(dv) AS value_max, min(da) AS active_min, max(da) AS active_max
  FROM (SELECT user_id, week, day, CAST(sum(v) AS DOUBLE) / count(*) AS dv, CAST(sum(a) AS DOUBLE) / count(*) AS da FROM evw GROUP BY user_id, week, day)
  GROUP BY user_id, week
) d ON w.user_id = d.user_id AND w.week = d.week
"""
EVTW_SQL = EVTW_SQL.replace("evw", """(SELECT user_id, epoch_us(ts) AS us, epoch_us(ts) // 86400000000 AS day, (epoch_us(ts) // 86400000000 + 3) // 7 AS week,
    CAST(round(value * 100) AS BIGINT) AS v, CASE WHEN event_type IN ('click', 'view') THEN 1 ELSE 0 END AS a, CASE WHEN event_type = 'error' THEN 1 ELSE 0 END AS e FROM events)""")


def doc_jobs(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select(F.col("doc_id").alias("job_id"), "lang", "source", "n_chars", F.coalesce("text", F.lit("")).alias("text"))
    words = F.filter(F.split("text", "[ \t\n\r]+"), lambda w: w != "")
    rows = docs.withColumn("w", words).withColumn("nw", F.size("w").cast("long")).withColumn("letters", F.length(F.array_join("w", "")).cast("long"))
    rows = rows.select("job_id", "lang", "source", "n_chars", F.size(F.split("text", "\n")).cast("long").alias("n_lines"), F.col("nw").alias("n_words"), F.when(F.col("nw") > 0, F.size(F.array_distinct("w")).cast("double") / F.col("nw").cast("double")).alias("uniq_share"), F.when(F.col("nw") > 0, _ratio("letters", "nw")).alias("word_len"), F.length(F.regexp_replace("text", "[^0-9]", "")).cast("long").alias("digits"))
    labels = table(spark, sf_dir, "labels").select(F.col("doc_id").alias("job_id"), F.concat(F.lit("q"), F.col("quality").cast("string")).alias("quality"), F.concat(F.lit("t"), F.col("toxic").cast("string")).alias("toxic"))
    return rows.join(labels, "job_id", "left")


DOC_SQL = r"""
SELECT x.doc_id AS job_id, lang, source, n_chars, length(x.text) - length(replace(x.text, chr(10), '')) + 1 AS n_lines, len(w) AS n_words,
       CASE WHEN len(w) > 0 THEN CAST(len(list_distinct(w)) AS DOUBLE) / CAST(len(w) AS DOUBLE) END AS uniq_share,
       CASE WHEN len(w) > 0 THEN CAST(length(array_to_string(w, '')) AS DOUBLE) / CAST(len(w) AS DOUBLE) END AS word_len,
       length(regexp_replace(x.text, '[^0-9]', '', 'g')) AS digits, 'q' || CAST(quality AS VARCHAR) AS quality, 't' || CAST(toxic AS VARCHAR) AS toxic
FROM (SELECT doc_id, lang, source, n_chars, coalesce(text, '') AS text, list_filter(regexp_split_to_array(coalesce(text, ''), '[ \t\n\r]+'), lambda w: w <> '') AS w FROM documents) x
LEFT JOIN labels ON labels.doc_id = x.doc_id
"""


def docl_jobs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edges and shares are taken anew on the labelled subset."""
    return doc_jobs(spark, sf_dir).where(F.col("quality").isNotNull())


_bins = lambda *names: tuple(Numeric(n) for n in names)

ORD = Trace("ord", ord_jobs, ORD_SQL, (Activity("user"), Category("status"), Category("priority"), Category("segment"), *_bins("total", "n_lines", "qty_mean", "qty_var", "disc_mean"), Numeric("disc_min", zero="0"), *_bins("spend", "span"), Numeric("return_share", zero="0%")), ("return_share = 0%", "status = F"))
EVT = Trace("evt", evt_jobs, EVT_SQL, (Activity("user"), Category("status"), Category("band"), *_bins("value_mean", "value_min", "value_max"), Numeric("value_var", zero="0"), Numeric("dur", zero="0"), Numeric("active_share", zero="0%")), ("active_share = 0%", "status = Failed"))
EVTW = Trace("evtw", evtw_jobs, EVTW_SQL, (Activity("user"), Category("errors"), *_bins("n_events", "n_days", "active_mean", "value_min", "value_max", "value_mean", "value_var", "dur"), Numeric("active_min", zero="0%"), Numeric("active_max", zero="0%")), ("active_mean = Bin1", "errors = none"))
DOC = Trace("doc", doc_jobs, DOC_SQL, (Category("lang"), Activity("source"), *_bins("n_chars", "n_lines", "n_words", "uniq_share", "word_len"), Numeric("digits", zero="0"), Category("quality", missing="none"), Category("toxic", missing="none")), ("quality = q0",))
DOCL = Trace("docl", docl_jobs, f"SELECT * FROM ({DOC_SQL}) WHERE quality IS NOT NULL", (Category("lang"), Activity("source"), *_bins("n_chars", "n_lines", "n_words", "uniq_share", "word_len"), Numeric("digits", zero="0"), Category("quality"), Category("toxic")), ("quality = q0",))

TRACES = {t.name: t for t in (ORD, EVT, EVTW, DOC, DOCL)}

#: Variants for single workloads.
ORD_CLASS = ORD.but(features=tuple(Category("urgency") if f.name == "priority" else f for f in ORD.features), keywords=("urgency = Urgent",))
ORD_MULTI = ORD.but(features=(*ORD.features, Category("suppliers")), keywords=("suppliers = many",))
