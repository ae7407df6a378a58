"""Token ids in a compressed binary store.

Format: a table of blocks.  A block holds consecutive documents in ascending id
order: their frames (each document's little-endian uint32 ids, compressed alone
with one shared zstandard dictionary) joined in ``payload``, and beside it the
offset index: ``doc_ids``, ``inner`` (ids before the block in its shard), ``counts``
and ``frames`` (byte offsets, one more than documents).  Shards are consecutive
too; what all shards before one hold is the sum of one number each.  Every
block names the hash of its dictionary; the dictionary lies in a one-row table of
its own.  A short document is read by decompressing its own frame alone.

Blocks go through Spark's committed writer, so lost executors, retried tasks and
any store that Spark reaches are handled by it.

Defined results: null text is the empty text and holds the end id only; an empty
table gives a store without blocks; documents with a null id come first; rows
with equal ids keep both, in either order, whatever their texts, and ``document``
gives one of them; a text of any length is one frame; a text that spells an added
token of the vocabulary has that token's id, as the library gives it; only id and
text are read.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tracerules.llm.tokens import default_tokenizer_path, encoded

#: Payload bytes after which a block ends.
BLOCK_BYTES = 1 << 20
#: Documents that train the shared dictionary, characters and ids taken of each, and the dictionary's size.
TRAIN_DOCS, TRAIN_CHARS, TRAIN_IDS, DICTIONARY_BYTES = 400, 16384, 2048, 64 << 10
LEVEL = 1

BLOCK_SCHEMA = "first_id long, last_id long, shard int, inner long, dictionary_hash string, doc_ids array<long>, counts array<long>, frames array<long>, payload binary"


def train_dictionary(docs: DataFrame, tokenizer: str, id_col: str, text_col: str) -> bytes:
    """Dictionary trained on windows of the ids of a bounded number of documents; empty where there is too little to learn.

    Documents are chosen by hashed id and text, and so is the window's place in a text, so
    that late parts of long texts teach too.  The bound is the same for any table: it
    limits what the dictionary knows, thus only how small the frames are."""
    some = docs.where(F.length(text_col) > 0).select(F.col(id_col).alias("i"), F.xxhash64(id_col, text_col).alias("h"))
    least = some.orderBy("h").limit(TRAIN_DOCS).agg(F.max("h").alias("h")).first()["h"]
    if least is None:
        return b""
    mark = F.xxhash64(id_col, text_col)
    room = F.greatest(F.length(text_col) - TRAIN_CHARS, F.lit(0)) + 1
    rows = docs.where((F.length(text_col) > 0) & (mark <= least)).select(mark.alias("h"), F.substring(F.col(text_col), F.pmod(F.xxhash64(mark), room).cast("int") + 1, F.lit(TRAIN_CHARS)).alias("t"))
    # Rows that repeat an id and a text have one hash; one of each is enough.
    sample = rows.dropDuplicates(["h"]).orderBy("h").limit(TRAIN_DOCS).collect()
    parts = [t.of(i)[:TRAIN_IDS].tobytes() for t in encoded(pa.array([r["t"] for r in sample], pa.string()), tokenizer) for i in range(t.size)]
    try:
        return zstandard.train_dictionary(DICTIONARY_BYTES, parts, level=LEVEL).as_bytes()
    except zstandard.ZstdError:
        return b""


def dictionary_hash(dictionary: bytes) -> str:
    return hashlib.sha256(dictionary).hexdigest()


def _writer(tokenizer: str, dictionary: bytes):
    name = dictionary_hash(dictionary)

    def block(shard: int, inner: int, ids: list, counts: list[int], frames: list[bytes]) -> pa.RecordBatch:
        offsets = np.append(0, np.cumsum([len(f) for f in frames]))
        own = pa.array(ids, pa.int64())
        ends = [next((x for x in order if x is not None), None) for order in (ids, reversed(ids))]
        row = [*ends, shard, inner, name]
        kinds = [pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.string()]
        one = lambda v: pa.ListArray.from_arrays(pa.array([0, len(v)], pa.int32()), v)
        columns = [pa.array([v], k) for v, k in zip(row, kinds, strict=True)]
        columns += [one(own), one(pa.array(counts, pa.int64())), one(pa.array(offsets, pa.int64())), pa.array([b"".join(frames)], pa.binary())]
        return pa.RecordBatch.from_arrays(columns, ["first_id", "last_id", "shard", "inner", "dictionary_hash", "doc_ids", "counts", "frames", "payload"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        packer = zstandard.ZstdCompressor(level=LEVEL, dict_data=zstandard.ZstdCompressionDict(dictionary) if dictionary else None)
        ids, counts, frames, size, inner, shard = [], [], [], 0, 0, 0
        for batch in batches:
            names = batch.column("doc_id").to_pylist()
            shard = batch.column("shard")[0].as_py() if batch.num_rows else shard
            for t in encoded(batch.column("text"), tokenizer):
                raw = memoryview(t.ids).cast("B")
                at = t.bounds.tolist()
                for i in range(t.size):
                    ids.append(names[t.first + i])
                    counts.append(at[i + 1] - at[i])
                    frames.append(packer.compress(raw[4 * at[i] : 4 * at[i + 1]]))
                    size += len(frames[-1])
                    if size >= BLOCK_BYTES:
                        yield block(shard, inner, ids, counts, frames)
                        inner += sum(counts)
                        ids, counts, frames, size = [], [], [], 0
        if ids:
            yield block(shard, inner, ids, counts, frames)

    return run


class TokenStore:
    """A store at ``location``: ``blocks`` and ``dictionary`` below it."""

    def __init__(self, spark: SparkSession, location: str) -> None:
        self.spark, self.location = spark, location.rstrip("/")

    def write(self, docs: DataFrame, tokenizer: str | None = None, id_col: str = "doc_id", text_col: str = "text") -> TokenStore:
        tokenizer = tokenizer or default_tokenizer_path()
        dictionary = train_dictionary(docs, tokenizer, id_col, text_col)
        self.spark.createDataFrame([(dictionary_hash(dictionary), bytearray(dictionary))], "hash string, dictionary binary").write.mode("overwrite").parquet(f"{self.location}/dictionary")
        rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
        ordered = rows.repartitionByRange("doc_id").sortWithinPartitions("doc_id").withColumn("shard", F.spark_partition_id())
        ordered.mapInArrow(_writer(tokenizer, dictionary), BLOCK_SCHEMA).write.mode("overwrite").parquet(f"{self.location}/blocks")
        return self

    def blocks(self) -> DataFrame:
        """All blocks with ``start``: ids of all documents before the block; payloads are not moved."""
        blocks = self.spark.read.schema(BLOCK_SCHEMA).parquet(f"{self.location}/blocks")
        n = F.aggregate("counts", F.lit(0).cast("long"), lambda s, x: s + x)
        totals = sorted((r["shard"], r["n"]) for r in blocks.groupBy("shard").agg(F.max(F.col("inner") + n).alias("n")).collect())
        before, at = [], 0
        for shard, size in totals:
            before.append((shard, at))
            at += size
        # A row for each partition of the writing job, whatever it held.
        shards = self.spark.createDataFrame(before, "shard int, before long")
        return blocks.join(F.broadcast(shards), "shard").withColumn("start", F.col("before") + F.col("inner"))

    def dictionary(self) -> tuple[str, bytes]:
        row = self.spark.read.parquet(f"{self.location}/dictionary").first()
        return row["hash"], bytes(row["dictionary"])

    def read(self, with_ids: bool = True) -> DataFrame:
        """doc_id, start, n_tokens, ids_crc32 and, if wanted, ids of every document, from the files."""
        name, dictionary = self.dictionary()
        if dictionary_hash(dictionary) != name:
            raise ValueError("the dictionary doesn't match its hash")
        schema = "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids array<long>" * with_ids
        return self.blocks().mapInArrow(_reader(name, dictionary, with_ids), schema)

    def document(self, doc_id: int) -> list[int] | None:
        """Ids of one document: its block by the index, its frame alone."""
        name, dictionary = self.dictionary()
        rows = self.spark.read.schema(BLOCK_SCHEMA).parquet(f"{self.location}/blocks").where((F.col("first_id") <= doc_id) & (F.col("last_id") >= doc_id)).where(F.array_contains("doc_ids", doc_id))
        at = F.array_position("doc_ids", F.lit(doc_id)).cast("int")
        row = rows.select(F.element_at("frames", at).alias("a"), F.element_at("frames", at + 1).alias("b"), "payload").select(F.expr("substring(payload, a + 1, b - a)").alias("frame")).first()
        return None if row is None else np.frombuffer(_unpacker(dictionary).decompress(bytes(row["frame"])), "<u4").tolist()


def _unpacker(dictionary: bytes) -> zstandard.ZstdDecompressor:
    return zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(dictionary) if dictionary else None)


def _reader(name: str, dictionary: bytes, with_ids: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unpack = _unpacker(dictionary)
        for batch in batches:
            for k in range(batch.num_rows):
                if (held := batch.column("dictionary_hash")[k].as_py()) != name:
                    raise ValueError(f"a block was written with dictionary {held}")
                doc_ids, counts = batch.column("doc_ids")[k].values, batch.column("counts")[k].values
                payload, frames = memoryview(batch.column("payload")[k].as_buffer()), batch.column("frames")[k].values.to_pylist()
                start = batch.column("start")[k].as_py()
                bounds = np.append(0, np.cumsum(counts.to_numpy()))
                bodies = [unpack.decompress(payload[a:b]) for a, b in zip(frames, frames[1:], strict=False)]
                columns = [doc_ids, pa.array(start + bounds[:-1]), counts, pa.array([zlib.crc32(b) for b in bodies], pa.int64())]
                names = ["doc_id", "start", "n_tokens", "ids_crc32"]
                if with_ids:
                    values = np.frombuffer(b"".join(bodies), "<u4").astype(np.int64)
                    columns.append(pa.ListArray.from_arrays(pa.array(bounds, pa.int32()), pa.array(values)))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays(columns, names)

    return run
