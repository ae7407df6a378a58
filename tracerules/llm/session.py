"""What the text operators need of a session."""

from __future__ import annotations

from pyspark.sql import SparkSession

from tracerules.shipping import ship

#: Rows that travel to Python at once: whole texts are large rows, and a batch stands in memory on both sides.
BATCH_ROWS = 1000


def prepare(spark: SparkSession) -> None:
    """Ship the package; make Arrow batches small unless the session already has smaller ones."""
    ship(spark)
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    now = int(spark.conf.get(name, "10000"))
    if now <= 0 or now > BATCH_ROWS:
        spark.conf.set(name, str(BATCH_ROWS))
