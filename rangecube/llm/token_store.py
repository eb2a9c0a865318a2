"""Token-id files: ORC with integer run-length encoding, row indexes and Bloom
filters on the document ids.

`write_tokens` encodes every whole text, ends each document with `end_id` and
writes the documents in ascending id order; `read_tokens` reads the files stripe by
stripe, and `find_documents` lets ORC skip stripes and row groups by their
statistics and Bloom filters.

Rows: null texts count as empty (only the end id); a null document id sorts first;
repeated ids stay separate rows; other columns are left out; an empty table gives
files without rows.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from rangecube import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import scratch_path, ship, shuffle_partitions, text_or_empty
from .encoding import forget, library_encoder

ROWS = "block int, doc_id bigint, block_start bigint, n_tokens int, ids array<int>"
#: Documents whose ids go to the JVM in one Arrow batch.
BATCH_DOCS = 512


def _encoder(path: str, end_id: int):
    end = np.array([end_id], "<u4").tobytes()

    def run(batches):
        from pyspark import TaskContext

        encode = library_encoder(path, False, 800_000).encode
        block, at = TaskContext.get().partitionId(), 0
        for batch in batches:
            for i in range(0, batch.num_rows, BATCH_DOCS):
                part = batch.slice(i, BATCH_DOCS)
                packed = [encode(t) + end for t in part.column(1).to_pylist()]
                n = np.array([len(p) // 4 for p in packed], np.int64)
                ends = np.cumsum(n)
                ids = pa.ListArray.from_arrays(
                    pa.array(np.concatenate([[0], ends]).astype(np.int32)),
                    pa.Array.from_buffers(pa.int32(), int(ends[-1]), [None, pa.py_buffer(b"".join(packed))]),
                )
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.full(len(n), block, np.int32)), part.column(0), pa.array(at + ends - n), pa.array(n.astype(np.int32)), ids],
                    ["block", "doc_id", "block_start", "n_tokens", "ids"],
                )
                at += int(ends[-1])

    return run


#: Text behind a file, about, where the shuffle has too few partitions for it.
BLOCK_BYTES = 512 << 20


def write_tokens(docs: DataFrame, path: str, tokenizer: str | None = None, end_id: int = 0, partitions: int | None = None) -> None:
    """Encode `docs` (doc_id, text) and write ORC files under `path`.

    One range shuffle brings the texts into id order; a block is what one task
    writes, and each row holds its place in its block, so that the places of all
    documents follow later from one small sum per block.
    """
    spark = docs.sparkSession
    ship(spark)
    tokenizer = tokenizer or _tokenizer_assets.path("byte_bpe_50k.json")
    if partitions is None:
        held = docs.agg(F.coalesce(F.sum(F.octet_length(F.col("text").cast("string"))), F.lit(0))).first()[0]
        partitions = max(shuffle_partitions(spark), -(-held // BLOCK_BYTES))
    n = partitions
    (
        docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), text_or_empty().alias("text"))
        .repartitionByRange(n, "doc_id")
        .sortWithinPartitions("doc_id")
        .mapInArrow(_encoder(tokenizer, end_id), ROWS)
        .write.option("orc.bloom.filter.columns", "doc_id")
        .option("orc.bloom.filter.fpp", "0.01")
        .option("orc.create.index", "true")
        .option("orc.row.index.stride", "10000")
        .option("orc.stripe.size", str(64 << 20))
        .option("compression", "lz4")
        .orc(path)
    )


def read_tokens(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(ROWS).orc(path)


def find_documents(spark: SparkSession, path: str, doc_ids: list[int]) -> DataFrame:
    """The rows of some documents; the filter reaches the ORC reader, which skips
    stripes and row groups by min/max and Bloom filter."""
    return read_tokens(spark, path).where(F.col("doc_id").isin([int(x) for x in doc_ids]))


def with_starts(tokens: DataFrame) -> DataFrame:
    """Add `start`: the ids of all documents before each one. Only block sums are
    joined, one row for each file that `write_tokens` made."""
    spark = tokens.sparkSession
    sums = tokens.groupBy("block").agg(F.sum(F.col("n_tokens").cast("bigint")).alias("n")).orderBy("block")
    before, at = [], 0
    for block, n in sums.collect():  # one row per written file
        before.append((block, at))
        at += n
    starts = spark.createDataFrame(before, "block int, before bigint")
    return tokens.join(F.broadcast(starts), "block").withColumn("start", F.col("before") + F.col("block_start")).drop("before")


def _crc(batches):
    forget()
    for b in batches:
        ids = b.column(3)
        off, flat = ids.offsets.to_numpy(), ids.values.to_numpy().astype("<u4", copy=False)
        crc = [zlib.crc32(flat[off[i] : off[i + 1]]) for i in range(len(ids))]
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), pa.array(crc, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])


def digest(tokens: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens and the crc32 of the ids as little-endian unsigned
    32-bit integers, from files that were read back."""
    ship(tokens.sparkSession)
    return with_starts(tokens).select("doc_id", "start", F.col("n_tokens").cast("bigint").alias("n_tokens"), "ids").mapInArrow(
        _crc, "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint"
    )


def round_trip(docs: DataFrame, path: str | None = None, **options) -> DataFrame:
    spark = docs.sparkSession
    path = path or scratch_path(spark, "token-ids")
    write_tokens(docs, path, **options)
    return digest(read_tokens(spark, path))
