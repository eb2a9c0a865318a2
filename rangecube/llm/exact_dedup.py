"""Exact dedup by an exchange of Golomb-coded fingerprints.

1. Each partition hashes its texts, sorts the distinct fingerprints of a chunk and
   sends each owner (a range of fingerprints) the gaps between them, Golomb coded.
2. An owner merges what it got and answers each chunk with one bit a fingerprint:
   set if another chunk sent the same one.
3. Rows of fingerprints that are repeated within or across chunks are suspects. Only
   suspects' texts are shuffled, already combined by their bytes within each task,
   so equality is decided by whole texts.

Of equal texts the row with the largest id stays.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import groups_for, join_skewed, materialize, shuffle_partitions, ship, text_or_empty

CHUNK_ROWS = 262_144
OWNER_ROWS = 4_000_000
#: Suspect ids are broadcast up to this many rows (16 MB), else joined by a shuffle.
BROADCAST_ROWS = 2_000_000


def golomb_encode(values: np.ndarray) -> tuple[int, bytes]:
    """Sorted distinct values below 2**63 as gaps: quotients in unary, then k-bit
    remainders, k near the log of the mean gap. Returns (k, bytes)."""
    n = len(values)
    if not n:
        return 0, b""
    gaps = np.diff(values, prepend=values.dtype.type(0)).astype(np.uint64)
    k = max(0, int(math.log2(max(1.0, float(values[-1]) / n * 0.69))))
    q = (gaps >> np.uint64(k)).astype(np.int64)
    ends = np.cumsum(q + 1)
    bits = np.zeros(int(ends[-1]) + n * k, np.uint8)
    bits[ends - 1] = 1
    if k:
        shifts = np.arange(k - 1, -1, -1, dtype=np.uint64)
        bits[int(ends[-1]) :] = ((gaps[:, None] >> shifts) & np.uint64(1)).astype(np.uint8).ravel()
    return k, np.packbits(bits).tobytes()


def golomb_decode(n: int, k: int, data: bytes) -> np.ndarray:
    if not n:
        return np.empty(0, np.uint64)
    bits = np.unpackbits(np.frombuffer(data, np.uint8))
    ends = np.flatnonzero(bits)[:n]
    gaps = np.diff(ends, prepend=-1).astype(np.uint64) - np.uint64(1)
    if k:
        start = int(ends[-1]) + 1
        rest = bits[start : start + n * k].reshape(n, k).astype(np.uint64)
        shifts = np.arange(k - 1, -1, -1, dtype=np.uint64)
        gaps = (gaps << np.uint64(k)) + (rest << shifts).sum(axis=1, dtype=np.uint64)
    return np.cumsum(gaps)


OUTBOX = "chunk bigint, doc_id array<bigint>, print array<bigint>, sha array<binary>, sent array<struct<owner:int,n:int,k:int,code:binary>>"


def _outbox(bits: int, owners: int):
    """Chunks of rows with what they send: fingerprints are cut to `bits` bits, owner
    o has those of [o, o + 1) * 2**bits / owners and gets them less their least."""
    width = -(-(1 << bits) // owners)

    def chunk(number, ids, prints, shas):
        kept = np.unique(prints)
        bounds = np.searchsorted(kept, np.arange(1, owners, dtype=np.int64) * width)
        sent = []
        for o, part in enumerate(np.split(kept, bounds)):
            if len(part):
                k, code = golomb_encode((part - o * width).astype(np.uint64))
                sent.append({"owner": o, "n": len(part), "k": k, "code": code})
        return {"chunk": number, "doc_id": ids, "print": prints, "sha": shas, "sent": sent}

    schema = pa.schema([
        ("chunk", pa.int64()), ("doc_id", pa.list_(pa.int64())), ("print", pa.list_(pa.int64())), ("sha", pa.list_(pa.binary())),
        ("sent", pa.list_(pa.struct([("owner", pa.int32()), ("n", pa.int32()), ("k", pa.int32()), ("code", pa.binary())]))),
    ])

    def run(batches):
        from pyspark import TaskContext

        first, made, held, rows = TaskContext.get().partitionId() << 32, 0, [], 0

        def flush():
            t = pa.Table.from_batches(held)
            prints = t.column(1).to_numpy() >> np.int64(63 - bits)
            row = chunk(first + made, t.column(0).to_pylist(), prints, t.column(2).to_pylist())
            return pa.RecordBatch.from_pylist([row], schema)

        for b in batches:
            held.append(b)
            rows += b.num_rows
            if rows >= CHUNK_ROWS:
                yield flush()
                made, held, rows = made + 1, [], 0
        if rows:
            yield flush()

    return run


def _owner(pdf: pd.DataFrame) -> pd.DataFrame:
    """Decode what all chunks sent and set a chunk's bit where another has the same."""
    lists = [golomb_decode(n, k, c) for n, k, c in zip(pdf["n"], pdf["k"], pdf["code"])]
    _, where, times = np.unique(np.concatenate(lists), return_inverse=True, return_counts=True)
    twice = times[where] > 1
    ends = np.cumsum([len(x) for x in lists])[:-1]
    return pd.DataFrame({"chunk": pdf["chunk"], "owner": pdf["owner"], "bitmap": [np.packbits(x).tobytes() for x in np.split(twice, ends)]})


def _suspects(bits: int, owners: int):
    width = -(-(1 << bits) // owners)

    def run(batches):
        for b in batches:
            for at in range(b.num_rows):
                row = b.slice(at, 1).to_pylist()[0]
                prints = np.array(row["print"], np.int64)
                kept, where, times = np.unique(prints, return_inverse=True, return_counts=True)
                flag = times > 1
                bounds = np.searchsorted(kept, np.arange(owners + 1, dtype=np.int64) * width)
                for a in row["answers"] or ():
                    i, j = bounds[a["owner"]], bounds[a["owner"] + 1]
                    flag[i:j] |= np.unpackbits(np.frombuffer(a["bitmap"], np.uint8), count=int(j - i)).astype(bool)
                cols = [pa.array(row["doc_id"], pa.int64()), pa.array(row["sha"], pa.binary()), pa.array(flag[where])]
                yield pa.RecordBatch.from_arrays(cols, ["doc_id", "sha", "suspect"])

    return run


def find_suspects(docs: DataFrame) -> DataFrame:
    """(doc_id, sha, suspect) for every row, stored; equal texts are all suspects,
    and of different texts about one in a thousand."""
    spark = docs.sparkSession
    ship(spark)
    rows = docs.count()
    bits = min(62, max(16, math.ceil(math.log2(max(rows, 1))) + 10))
    owners = max(groups_for(rows, OWNER_ROWS), min(shuffle_partitions(spark), groups_for(rows, 10_000)))
    positive = F.shiftrightunsigned(F.xxhash64("text"), 1)
    hashed = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), text_or_empty().alias("text")).select(
        "doc_id", positive.alias("print"), F.unhex(F.sha2(F.col("text"), 256)).alias("sha")
    )
    outbox = materialize(hashed.mapInArrow(_outbox(bits, owners), OUTBOX), "outbox")
    sent = outbox.select("chunk", F.explode("sent").alias("s")).select("chunk", "s.owner", "s.n", "s.k", "s.code")
    answers = (
        sent.groupBy("owner")
        .applyInPandas(_owner, "chunk bigint, owner int, bitmap binary")
        .groupBy("chunk")
        .agg(F.collect_list(F.struct("owner", "bitmap")).alias("answers"))  # one per owner
    )
    flagged = outbox.select("chunk", "doc_id", "print", "sha").join(answers, "chunk", "left").drop("chunk")
    return materialize(flagged.mapInArrow(_suspects(bits, owners), "doc_id bigint, sha binary, suspect boolean"), "suspects")


def exact_groups(docs: DataFrame) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256 for every row.

    Null texts count as empty. A null id is smaller than any other. Rows that repeat
    both id and text count in group_size and are marked alike: an id names one
    document. Other columns are left out; an empty table gives no rows.
    """
    flagged = find_suspects(docs)
    rows, many = flagged.agg(F.count("*"), F.coalesce(F.sum(F.col("suspect").cast("bigint")), F.lit(0))).first()
    suspects = flagged.where("suspect").select(F.col("doc_id").alias("__id"), "sha")
    ids = suspects.select("__id").distinct()
    if many <= BROADCAST_ROWS:
        ids = F.broadcast(ids)
    texts = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), text_or_empty().alias("text"))
    texts = texts.join(ids, F.col("doc_id").eqNullSafe(F.col("__id")), "left_semi")
    # grouping by the whole text compares bytes; copies meet in the map tasks first
    by_text = texts.groupBy("text").agg(F.max("doc_id").alias("keep_id"), F.count("*").alias("group_size"))
    by_text = by_text.withColumn("sha", F.unhex(F.sha2("text", 256)))
    groups = by_text.groupBy("sha").agg(
        F.max("keep_id").alias("keep_id"), F.max("group_size").alias("group_size"), F.count("*").alias("texts")
    )
    groups = materialize(groups, "groups")
    if groups.where("texts > 1").limit(1).count():
        raise ValueError("different texts share a SHA-256 digest; group them by text instead")
    joined = join_skewed(suspects, groups.drop("texts"), "sha", "group_size", rows)
    dup = joined.select(F.col("__id").alias("doc_id"), "keep_id", "group_size", "sha")
    single = flagged.where("not suspect").select("doc_id", F.col("doc_id").alias("keep_id"), F.lit(1).cast("bigint").alias("group_size"), "sha")
    return single.unionByName(dup).select(
        "doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), F.lower(F.hex("sha")).alias("text_sha256")
    )
