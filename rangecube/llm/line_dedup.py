"""Line dedup over content-defined chunks of lines.

Texts are cut into lines, at line breaks and behind sentence ends, so wrapped passages
are cut alike. A rolling hash over the hashes of two lines chooses the boundaries: a
chunk begins at each place where that hash isn't above the hashes on both sides. This
depends on at most four lines around the place, so a passage is cut alike wherever it
stands, and of any two places in a row one at least is a boundary.

Chunks meet by their heads, the two lines at the boundary, so any repeated passage of
three lines holds a chunk that is found. From there matches grow line by line: around
heads that occur more than once every two lines in a row are compared, byte for byte,
and those that stand at an earlier place go. So all whole lines of a repeated passage
go, but for its first occurrence.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, join_skewed, materialize, ship, small_batches
from .encoding import forget, released

_SPLIT = re.compile(r"(?<=\n)|(?<=[.!?] )")
_FACTOR = np.uint64(0x9E3779B97F4A7C15)
#: Bytes of a line's digest; two make the digest of two lines in a row.
DIGEST = 12


def lines_of(text: str) -> list[str]:
    """The lines, blanks behind them included; together they are the text."""
    if "\0" in text:
        return [x for x in _SPLIT.split(text) if x]
    for end in ("\n", ". ", "! ", "? "):
        text = text.replace(end, end + "\0")
    return [x for x in text.split("\0") if x]


def full_lines(lines: list[str]) -> list[int]:
    """The lines that aren't blank; only these are compared."""
    return [i for i, x in enumerate(lines) if not x.isspace()]


def rolling(digests: list[bytes]) -> np.ndarray:
    """The rolling hash of every two lines in a row, from the lines' digests."""
    h = np.frombuffer(b"".join(x[:8] for x in digests), "<u8")
    r = (h[:-1] + _FACTOR * h[1:]) * _FACTOR
    return r ^ (r >> np.uint64(29))


def heads_of(rolled: np.ndarray, doc: np.ndarray) -> np.ndarray:
    """Where chunks begin: of each two places in a row in one document the one with the
    smaller hash, both if they are equal; a lone place."""
    same = doc[1:] == doc[:-1]
    head = np.zeros(len(rolled), bool)
    head[:-1] |= same & (rolled[:-1] <= rolled[1:])
    head[1:] |= same & (rolled[1:] <= rolled[:-1])
    lone = np.ones(len(rolled), bool)
    lone[:-1] &= ~same
    lone[1:] &= ~same
    return head | lone


def digest(line: str) -> bytes:
    return xxhash.xxh3_128_digest(line.strip())[:DIGEST]


def _heads(batches):
    """Per document the places and the hashes of its chunk heads."""
    forget()
    for b in batches:
        for i in range(0, b.num_rows, 1000):
            part = b.slice(i, 1000)
            digests, counts = [], []
            for text in part.column(2).to_pylist():
                own = [digest(x) for x in lines_of(text) if not x.isspace()]
                digests += own
                counts.append(len(own))
            doc = np.repeat(np.arange(len(counts)), counts)
            place = np.arange(len(doc)) - np.repeat(np.cumsum(counts) - counts, counts)
            if len(doc) < 2:
                continue
            pair = np.flatnonzero(doc[1:] == doc[:-1])
            rolled, doc, place = rolling(digests)[pair], doc[pair], place[pair]
            head = heads_of(rolled, doc) if len(pair) else np.zeros(0, bool)
            rolled, doc, place = rolled[head], doc[head], place[head]
            rows, n = np.unique(doc, return_counts=True)
            if not len(rows):
                continue
            off = pa.array(np.concatenate([[0], np.cumsum(n)]).astype(np.int32))
            lists = [pa.ListArray.from_arrays(off, pa.array(place.astype(np.int32))), pa.ListArray.from_arrays(off, pa.array(rolled.view(np.int64)))]
            at = pa.array(rows)
            yield pa.RecordBatch.from_arrays([part.column(0).take(at), part.column(1).take(at), *lists], ["doc_id", "key", "places", "prints"])


def _around(batches):
    """Two kinds of rows for each document with repeated heads: every two lines in a row
    that reach a line beyond such a head or less, and the lines of these once a batch."""
    forget()
    for b in batches:
        for i in range(0, b.num_rows, 500):
            rows, held = [], {}
            for row in b.slice(i, 500).to_pylist():
                lines = [x.strip() for x in lines_of(row["text"]) if not x.isspace()]
                near = sorted({p + d for p in row["heads"] for d in (-1, 0, 1) if 0 <= p + d < len(lines) - 1})
                own = {}
                for k in near:
                    for j in (k, k + 1):
                        if j not in own:
                            own[j] = digest(lines[j])
                            held[own[j], lines[j]] = None
                    rows.append((row["doc_id"], row["key"], k, own[k] + own[k + 1]))
            n = len(rows)
            a, k, q, h = zip(*rows) if rows else ((), (), (), ())
            m = len(held)
            cols = [pa.array([*a, *[None] * m], pa.int64()), pa.array([*k, *[None] * m], pa.int64()), pa.array([*q, *[None] * m], pa.int32())]
            cols += [pa.array([*h, *[x for x, _ in held]], pa.binary()), pa.array([*[None] * n, *[x for _, x in held]], pa.string())]
            yield pa.RecordBatch.from_arrays(cols, ["doc_id", "key", "seq", "print", "line"])


def without(lines: list[str], drop) -> tuple[str, int]:
    """The text without the two lines at each place in `drop` and the blank lines behind
    them, and the number of passages that this takes out."""
    full = full_lines(lines)
    gone = {i for p in drop for i in range(full[p], full[p + 1] + 1)}
    kept, runs, before = [], 0, False
    for i, line in enumerate(lines):
        out = i in gone or before and line.isspace()
        runs += out and not before
        if not out:
            kept.append(line)
        before = out
    return "".join(kept), runs


def _removed(names: list[str], count: str):
    at_text, at_drop = names.index("text"), names.index("__drop")

    def run(batches):
        forget()
        for b in batches:
            for i in range(0, b.num_rows, 500):
                part = b.slice(i, 500)
                texts, gone = [], []
                for text, drop in zip(part.column(at_text).to_pylist(), part.column(at_drop).to_pylist()):
                    n = 0
                    if drop:
                        text, n = without(lines_of(text), drop)
                    texts.append(text)
                    gone.append(n)
                cols = {name: part.column(k) for k, name in enumerate(names) if name not in ("text", "__drop")}
                cols |= {"text": pa.array(texts, pa.string()), count: pa.array(gone, pa.int32())}
                yield pa.RecordBatch.from_arrays(list(cols.values()), list(cols))

    return run


def repeated_places(docs: DataFrame) -> DataFrame:
    """(doc_id, key, seqs): the places of each document whose two lines, not counting
    blank ones, stand at an earlier place. `key` is the hash of the text, so rows of one
    id with other texts are other documents; null ids come last.

    Joins with texts are sort merge joins whatever the sizes, so the plan that small
    tables test is the one that large tables run.
    """
    ship(docs.sparkSession)
    texts = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.xxhash64("text").alias("key"), F.col("text").cast("string").alias("text")).where("text is not null")
    found = materialize(texts.mapInArrow(released(_heads), "doc_id bigint, key bigint, places array<int>, prints array<bigint>"), "chunk-heads")
    heads = found.select("doc_id", "key", F.explode(F.arrays_zip("places", "prints")).alias("h")).select("doc_id", "key", F.col("h.places").alias("seq"), F.col("h.prints").alias("print"))
    total = found.agg(F.coalesce(F.sum(F.size("prints")), F.lit(0))).first()[0]
    twice = materialize(heads.groupBy("print").agg(F.count("*").alias("n")).where("n > 1"), "repeated-heads")
    suspects = join_skewed(heads, twice, "print", "n", total)
    per_doc = materialize(suspects.groupBy("doc_id", "key").agg(F.collect_set("seq").alias("heads")), "suspect-documents")
    same_doc = (F.col("t.key") == F.col("p.key")) & F.col("t.doc_id").eqNullSafe(F.col("p.doc_id"))
    held = texts.alias("t").join(per_doc.hint("merge").alias("p"), same_doc).select("t.doc_id", "t.key", "t.text", "p.heads")
    held = materialize(held.mapInArrow(released(_around), "doc_id bigint, key bigint, seq int, print binary, line string"), "compared-lines")
    # lines with one digest are compared byte for byte; copies meet in the map tasks first
    clash = held.where("line is not null").select("print", "line").distinct().groupBy("print").count().where("count > 1")
    if clash.limit(1).count():
        raise ValueError("different lines share a 96-bit digest; take longer digests")
    pairs = held.where("line is null").drop("line")
    place = F.struct(F.coalesce("doc_id", F.lit(2**63 - 1)).alias("d"), "key", "seq")
    first = materialize(pairs.groupBy("print").agg(F.min(place).alias("first"), F.count("*").alias("n")).where("n > 1"), "first-places")
    again = join_skewed(pairs, first, "print", "n", total).where(F.col("first") != place)
    out = materialize(again.groupBy("doc_id", "key").agg(F.collect_set("seq").alias("seqs")), "repeated-places")
    for done in (found, twice, per_doc, held, first):
        discard(done)
    return out


def remove_repeated(docs: DataFrame, count: str = "chunks_removed") -> DataFrame:
    """The table with repeated passages of lines removed from `text`, and in the column
    `count` how many passages were; a column of that name is replaced.

    A line goes if it and the next or last line that isn't blank stand together at an
    earlier place; places are in the order (doc_id, text hash, place) and null ids come
    last. Lines are equal if their bytes are, blanks at their ends aside. A passage under
    three lines is only found if it begins with a chunk. Null and empty texts stay as
    they are; rows that repeat id and text are one document and are treated alike; other
    columns are kept; an empty table stays empty.
    """
    ship(docs.sparkSession)
    docs = docs.drop(count)
    names = docs.columns
    with small_batches(docs.sparkSession):
        places = repeated_places(docs)
    drop = places.select(F.col("doc_id").alias("__id"), F.col("key").alias("__k"), F.col("seqs").alias("__drop"))
    cond = (F.xxhash64("text") == F.col("__k")) & F.col("doc_id").cast("bigint").eqNullSafe(F.col("__id"))
    joined = docs.join(drop.hint("merge"), cond, "left").drop("__id", "__k")
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in joined.schema if f.name not in ("text", "__drop"))
    out = joined.mapInArrow(released(_removed(joined.columns, count)), f"{schema + ', ' if schema else ''}text string, `{count}` int")
    return out.select(*names, count)
