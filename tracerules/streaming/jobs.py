"""Streaming forms of assembly and monitoring over the event log.

Each takes a streaming (or plain) events DataFrame; ``run_to_table`` drives a
stream to its end with ``availableNow`` and reads the sink back.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tracerules.sources.scratch import Scratch
from tracerules.sources.tables import SCHEMAS


def timed(events: DataFrame, delay: str = "1 day") -> DataFrame:
    """Events with a zoned timestamp and a watermark."""
    return events.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", delay)


def tumbling_share(events: DataFrame, width: str = "7 days") -> DataFrame:
    """Events and click-or-view events of each fixed window."""
    active = F.when(F.col("event_type").isin("click", "view"), 1).otherwise(0)
    return events.groupBy(F.window("at", width).alias("w")).agg(F.count(F.lit(1)).alias("n"), F.sum(active).alias("active")).select(F.unix_seconds(F.col("w.start")).alias("start_s"), "n", "active")


def sliding_share(events: DataFrame, width: str = "14 days", step: str = "7 days") -> DataFrame:
    active = F.when(F.col("event_type").isin("click", "view"), 1).otherwise(0)
    return events.groupBy(F.window("at", width, step).alias("w")).agg(F.count(F.lit(1)).alias("n"), F.sum(active).alias("active")).select(F.unix_seconds(F.col("w.start")).alias("start_s"), "n", "active")


def session_jobs(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    """A job is a user's events with less than ``gap`` between neighbours; it is over when the watermark has passed its end."""
    error = F.when(F.col("event_type") == "error", 1).otherwise(0)
    rows = events.groupBy("user_id", F.session_window("at", gap).alias("w")).agg(F.count(F.lit(1)).alias("n"), F.sum(error).alias("errors"))
    return rows.select("user_id", F.unix_seconds(F.col("w.start")).alias("start_s"), "n", F.when(F.col("errors") > 0, "Failed").otherwise("Passed").alias("status"))


def item_counts(events: DataFrame) -> DataFrame:
    """Running counts of simple items (update mode)."""
    return events.groupBy(F.concat(F.lit("event = "), F.col("event_type")).alias("item")).agg(F.count(F.lit(1)).alias("n"))


#: Rows of a watch list; it travels to every task.
MOST_WATCHED = 100_000


def rule_monitor(events: DataFrame, watch: DataFrame) -> DataFrame:
    """Events joined with a static watch list (event_type, label) of checked size, counted by label."""
    if watch.limit(MOST_WATCHED + 1).count() > MOST_WATCHED:
        raise ValueError(f"a watch list has at most {MOST_WATCHED} rows")
    return events.join(F.broadcast(watch), "event_type").groupBy("label").agg(F.count(F.lit(1)).alias("n"))


def without_repeats(events: DataFrame) -> DataFrame:
    """Each event once, however often it is delivered within the watermark."""
    return events.dropDuplicatesWithinWatermark(["event_id"])


def late_counts(spark: SparkSession, events: DataFrame, delay_us: int) -> DataFrame:
    """Rows that come later than ``delay_us`` behind the largest time delivered before them, of a stream of deliveries.

    ``events``: batch, us; each batch is delivered as a file of its own, in order, and read as a
    stream one file at a time.  A batch's own table holds its count and its largest time, so a
    batch that is run again after a loss sees the same batches before it and replaces itself."""
    work = Scratch(spark, "late")
    batches = [r["batch"] for r in events.select("batch").distinct().orderBy("batch").collect()]
    for b in batches:
        events.where(F.col("batch") == b).coalesce(1).write.mode("append").parquet(work.path("in"))
    shape = "late long, n long, top long, batch long"

    def put(df: DataFrame, number: int) -> None:
        earlier = [work.path(f"sink/number={k}") for k in range(number)]
        seen = spark.read.schema(shape).parquet(*earlier).agg(F.max("top")).first()[0] if earlier else None
        late = F.count_if(F.col("us") < F.lit(seen) - F.lit(delay_us)) if seen is not None else F.lit(0).cast("long")
        counts = df.groupBy("batch").agg(late.alias("late"), F.count(F.lit(1)).alias("n"), F.max("us").alias("top"))
        counts.select("late", "n", "top", F.col("batch").cast("long").alias("batch")).write.mode("overwrite").parquet(work.path(f"sink/number={number}"))

    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(work.path("in"))
    stream.writeStream.foreachBatch(put).option("checkpointLocation", work.path("progress")).trigger(availableNow=True).start().awaitTermination()
    rows = spark.read.schema(shape).option("recursiveFileLookup", "true").parquet(work.path("sink"))
    return rows.select("batch", "late", "n")


def run_to_table(spark: SparkSession, folder: str, build: Callable[[DataFrame], DataFrame], mode: str, name: str, keys: list[str], delay: str = "1 day") -> DataFrame:
    """Run a query over a folder of event files to the end; the last state of each key is read back.

    ``foreachBatch`` writes each batch to its own folder, so a batch that is run
    again after a loss replaces itself.
    """
    work = Scratch(spark, name)
    stream = spark.readStream.schema(SCHEMAS["events"]).parquet(folder)
    out = build(timed(stream, delay))

    def put(df: DataFrame, batch: int) -> None:
        df.withColumn("batch_id", F.lit(batch)).write.mode("overwrite").parquet(work.path(f"sink/batch={batch}"))

    query = out.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", work.path("progress")).trigger(availableNow=True).start()
    query.awaitTermination()
    rows = spark.read.option("recursiveFileLookup", "true").parquet(work.path("sink"))
    values = [c for c in rows.columns if c not in (*keys, "batch_id")]
    last = rows.groupBy(*keys).agg(F.max_by(F.struct(*values), "batch_id").alias("v"))
    return last.select(*keys, "v.*")
