"""The driver's contract, and the distributed plans against SQL."""

import os
import time

import duckdb
import pytest

import __spark_entry__

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SAMPLE = ["assemble_ord", "edges_freq_evt", "dictionary_evtw", "itemsets_vertical_evt", "itemsets_fptree_evt", "rules_cause_evt", "nested_pairs_evt", "prune_all_evt", "prune_stepwise_evt", "activity_user_evt", "w1_ord_idle_rules", "w7_ord_class_vs_wait", "w12_box_stats", "w16_overview", "itemsets_keyword_ord", "rules_single_consequent_ml", "prune_slack_sweep", "interval_join_samples", "asof_last_event", "session_jobs_evt", "stream_tumbling_share", "stream_without_repeats", "udtf_split_rules", "sql_surface_rules", "prune_rescue_evtw", "prune_points_evt", "hash_sample_jobs", "rule_classifier_eval", "stream_session_jobs", "stream_late_counts"]


def normal(rows):
    show = lambda v: "None" if v is None or v != v else repr(round(v, 8)) if isinstance(v, float) else str(v)
    return sorted(tuple(map(show, r)) for r in rows)


@pytest.mark.parametrize("name", SAMPLE)
def test_against_sql(spark, sf, name):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df = __spark_entry__.queries()[name](spark, sf)
    columns = sorted(df.columns)
    want = con.sql(f"SELECT {', '.join(chr(34) + c + chr(34) for c in columns)} FROM ({__spark_entry__.oracle_sql()[name]})").fetchall()
    assert normal(df.select([f"`{c}`" for c in columns]).collect()) == normal(want)


def test_entry_has_rows(spark):
    assert __spark_entry__.entry(spark).count() > 0


def test_every_oracle_has_a_query():
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_logs_and_sinks(spark, sf, tmp_path):
    from tracerules.sources.tables import read_csv_log, read_json_log, table, write_results

    e = table(spark, sf, "events").limit(50)
    e.write.option("header", True).csv(f"{tmp_path}/csv")
    e.write.json(f"{tmp_path}/json")
    assert read_csv_log(spark, f"{tmp_path}/csv", "events").count() == 50
    got = read_json_log(spark, f"{tmp_path}/json", "events")
    assert got.select("event_id").exceptAll(e.select("event_id")).count() == 0
    for run in ("1", "2", "2"):
        write_results(spark.range(int(run)), f"{tmp_path}/out", "evt", "k", run)
    assert spark.read.parquet(f"{tmp_path}/out").count() == 3 and os.path.isdir(f"{tmp_path}/out/trace=evt")


def test_pushdown(spark, sf):
    plan = __spark_entry__.queries()["scan_pruned"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(l_quantity)" in plan and "l_tax" not in plan


def test_late_rows_are_dropped_by_the_stream(spark, sf, tmp_path):
    """Three files, the last with a row far behind the watermark (which late rows meet one batch later than closing jobs do)."""
    from tracerules.sources.tables import SCHEMAS
    from tracerules.streaming import jobs

    row = lambda i, ts: (i, ts, 1, "click", 1.0, "{}")
    import datetime as dt

    at = lambda d, h=0: dt.datetime(2024, 1, d, h)
    schema = SCHEMAS["events"]
    for k, rows in enumerate([[row(1, at(1)), row(2, at(20))], [row(4, at(21))], [row(3, at(2)), row(5, at(22))]]):
        spark.createDataFrame(rows, schema).coalesce(1).write.parquet(f"{tmp_path}/in/{k}")
        time.sleep(1.5)  # files are taken in the order of their times
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/in")
    out = jobs.session_jobs(jobs.timed(stream, "1 day"))
    q = out.writeStream.outputMode("append").format("memory").queryName("late").option("checkpointLocation", f"{tmp_path}/cp").trigger(availableNow=True).start()
    q.awaitTermination()
    # The first day's job is over; the row of day 2 comes when the watermark stands at day 19, so it opens no job.
    assert spark.sql("SELECT start_s FROM late").where(f"start_s = {86400 * (19723 + 1)}").count() == 0
    assert spark.sql("SELECT n FROM late").count() >= 1
