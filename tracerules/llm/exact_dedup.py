"""Exact deduplication against a persistent digest index.

The index is a Parquet table bucketed and sorted by digest.  A batch is read once:
its ids and digests are saved, grouped to one saved row per digest (map-side combined,
so a text with a third of all rows costs one row per task), anti-joined with the index
by sort-merge, and what is new is appended.  The index itself is never exchanged; a
batch costs a merge with it and no more.  Only digests and ids are shuffled, never texts.

Appends leave a file per batch in each bucket, which are sorted on reading; ``compact``
joins them to one sorted file a bucket, whose order is then used as it is.

Every row gets its group's decision by a join on the digest.  Digests that hold a
large part of the batch, few by arithmetic, are broadcast for it (``crowds``), so that
no task gets such a group; the others are shuffled.

Defined results: a null text counts as the empty text, and a text of any length is
hashed whole; a null id never wins over another id of its group; of equal texts the
largest id stays; rows that repeat both id and text are one document, of which
``unique_documents`` keeps one; rows that share an id but not the text are documents
of their own; an empty table gives an empty result.  Other columns may have any name.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tracerules.llm import crowds
from tracerules.sources.scratch import Scratch

INDEX_COLUMNS = "text_sha256 STRING, keep_id BIGINT, group_size BIGINT, batch STRING"


def digest(text_col: str) -> Column:
    return F.sha2(F.coalesce(F.col(f"`{text_col}`"), F.lit("")).cast("binary"), 256)


def digests(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id`` and the digest of the unchanged UTF-8 text."""
    return docs.select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), digest(text_col).alias("text_sha256"))


class DigestIndex:
    """Digests seen so far, at ``location``; opening an existing location again continues it.

    The folder holds generations; a generation counts once its first write has succeeded,
    so a compaction that died is passed over and leaves the one before it in use."""

    def __init__(self, spark: SparkSession, location: str, buckets: int = 64) -> None:
        self.spark, self.location, self.buckets = spark, location.rstrip("/"), buckets
        # One sorted file a bucket is then read in its order, without a sort.
        spark.conf.set("spark.sql.legacy.bucketedTableScan.outputOrdering", "true")
        self.generation = max(self._generations(), default=0)
        self.table = self._open(self.generation)

    def _folder(self, generation: int) -> str:
        return f"{self.location}/generation={generation}"

    def _files(self):
        path = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(self.location)
        return path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()), path

    def _generations(self) -> list[int]:
        fs, path = self._files()
        if not fs.exists(path):
            return []
        names = [s.getPath() for s in fs.listStatus(path) if s.getPath().getName().startswith("generation=")]
        child = lambda p: self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(p, "_SUCCESS")
        return [int(p.getName().split("=")[1]) for p in names if fs.exists(child(p))]

    def _open(self, generation: int) -> str:
        table = f"digest_index_{uuid.uuid4().hex}"
        self.spark.sql(f"CREATE TABLE {table} ({INDEX_COLUMNS}) USING parquet CLUSTERED BY (text_sha256) SORTED BY (text_sha256) INTO {self.buckets} BUCKETS LOCATION '{self._folder(generation)}'")
        return table

    def rows(self) -> DataFrame:
        return self.spark.table(self.table)

    def unseen(self, groups: DataFrame) -> DataFrame:
        """Groups whose digest the index lacks: sort-merge anti-join, without an exchange on the index side."""
        return groups.join(self.rows().select("text_sha256").hint("merge"), "text_sha256", "left_anti")

    def seen(self, groups: DataFrame) -> DataFrame:
        """The index's rows for the groups' digests with ``rows_here``, by the same kind of join."""
        return groups.select("text_sha256", F.col("group_size").alias("rows_here")).join(self.rows().hint("merge"), "text_sha256")

    def append(self, fresh: DataFrame) -> None:
        fresh.select("text_sha256", "keep_id", "group_size", "batch").write.insertInto(self.table)
        self.spark.catalog.refreshTable(self.table)

    def ingest(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", batch: str | None = None) -> DataFrame:
        """Append the batch's new digests and return one decision per row of ``docs``.

        Columns: doc_id, keep_id, group_size (rows with that text in the batch that
        brought it), kept, text_sha256.  Repeating a batch appends nothing, so a
        failed run can be run again.
        """
        batch = batch or uuid.uuid4().hex
        work = Scratch(self.spark, "digests")
        own = work.save(digests(docs, id_col, text_col), "own")
        # Saved, or the anti-join would be moved below the aggregation and get a crowd's rows before they are combined.
        groups = work.save(own.groupBy("text_sha256").agg(F.max("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("group_size")), "groups")
        self.append(self.unseen(groups).withColumn("batch", F.lit(batch)))
        known = work.save(self.seen(groups), "known")
        rows = crowds.joined(own, known, "text_sha256", crowds.is_crowd(F.col("rows_here"), own.count()))
        kept = F.col("doc_id").eqNullSafe(F.col("keep_id")) & (F.col("batch") == batch)
        return rows.select("doc_id", "keep_id", "group_size", kept.alias("kept"), "text_sha256")

    def compact(self) -> None:
        """Write the index anew with one sorted file a bucket; the old files go when the new ones are complete."""
        old, old_folder = self.table, self._folder(self.generation)
        # Read by path: of a bucketed table the exchange would be left out, and with it the one file a bucket.
        rows = self.spark.read.schema(INDEX_COLUMNS).parquet(old_folder).repartition(self.buckets, "text_sha256")
        self.generation += 1
        self.table = self._open(self.generation)
        self.append(rows)
        self.spark.sql(f"DROP TABLE IF EXISTS {old}")
        fs, _ = self._files()
        fs.delete(self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(old_folder), True)

    def close(self) -> None:
        """Forget the table's name; the files stay."""
        self.spark.sql(f"DROP TABLE IF EXISTS {self.table}")


def exact_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Decisions for one table alone, through a fresh index."""
    spark = docs.sparkSession
    buckets = max(8, int(spark.conf.get("spark.sql.shuffle.partitions")))
    index = DigestIndex(spark, Scratch(spark, "digests").path("index"), buckets)
    out = index.ingest(docs, id_col, text_col)
    # The decisions read saved tables only.
    index.close()
    return out


def unique_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that stay, with all their columns."""
    decided = exact_duplicates(docs, id_col, text_col)
    return without(docs, decided, {"doc_id": F.col(f"`{id_col}`").cast("long"), "text_sha256": digest(text_col)})


def without(docs: DataFrame, decided: DataFrame, keys: dict[str, Column]) -> DataFrame:
    """Rows of ``docs`` but those ``decided`` drops; of kept rows with equal keys one stays.  ``keys``: column of ``decided``, and the same of ``docs``.

    A row travels as one column, so its columns' names can't clash with the keys'."""
    held = docs.select(F.struct("*").alias("row"), *[c.alias(f"own_{n}") for n, c in keys.items()])
    dropped = decided.where(~F.col("kept")).select(*keys).distinct()
    match = lambda: [F.col(f"own_{n}").eqNullSafe(F.col(n)) for n in keys]
    out = held.join(dropped, match(), "left_anti")
    again = decided.where("kept").groupBy(*keys).agg(F.count(F.lit(1)).alias("n")).where("n > 1").select(*keys)
    if again.limit(1).count():
        once = out.join(again, match(), "left_anti")
        out = once.unionByName(out.join(again, match()).dropDuplicates([*keys]).select(*out.columns))
    return out.select("row.*")
