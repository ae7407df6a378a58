"""Readers and writers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from tracerules.shipping import ship

#: Declared schemas of the log tables that are read as CSV or JSON or as a stream.
SCHEMAS = {
    "events": "event_id BIGINT, ts TIMESTAMP_NTZ, user_id BIGINT, event_type STRING, value DOUBLE, props STRING",
    "orders": "o_orderkey BIGINT, o_custkey BIGINT, o_orderstatus STRING, o_totalprice DOUBLE, o_orderdate TIMESTAMP_NTZ, o_orderpriority STRING",
    "lineitem": "l_orderkey BIGINT, l_partkey BIGINT, l_suppkey BIGINT, l_linenumber INT, l_quantity DOUBLE, l_extendedprice DOUBLE, l_discount DOUBLE, l_tax DOUBLE, l_returnflag STRING, l_linestatus STRING, l_shipdate TIMESTAMP_NTZ",
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Columns and row groups that a plan doesn't need are not read."""
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_csv_log(spark: SparkSession, path: str, name: str) -> DataFrame:
    """CSV log with a header; rows that don't parse keep their text in ``_corrupt``."""
    schema = SCHEMAS[name] + ", _corrupt STRING"
    return spark.read.schema(schema).option("header", True).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt").csv(path)


def read_json_log(spark: SparkSession, path: str, name: str) -> DataFrame:
    schema = SCHEMAS[name] + ", _corrupt STRING"
    return spark.read.schema(schema).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt").json(path)


def stream_events(spark: SparkSession, folder: str, files_per_trigger: int = 1) -> DataFrame:
    """Directory of Parquet event files as a stream."""
    return spark.readStream.schema(SCHEMAS["events"]).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)


def write_results(df: DataFrame, path: str, trace: str, keyword: str, run: str) -> None:
    """Itemsets, rules, dictionaries or edges, partitioned by what they are of; a run written again replaces itself alone."""
    from pyspark.sql import functions as F

    out = df.withColumns({"trace": F.lit(trace), "keyword": F.lit(keyword), "run": F.lit(run)})
    out.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("trace", "keyword", "run").parquet(path)


def write_rule_report(rules: DataFrame, path: str) -> None:
    """One JSON object a rule."""
    rules.write.mode("overwrite").json(path)
