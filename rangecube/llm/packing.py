"""Best-fit packing of documents into sequences, improved by local search.

Documents become pieces of at most `capacity` tokens. Pieces are dealt by a hash
into groups of bounded size; within a group they are packed best fit, longest
first, and then the emptiest sequences are emptied: documents move into free room,
or are exchanged one for one or two for one with shorter ones, whenever that makes
a fuller sequence fuller, until no sequence can be emptied or the total leaves no
fewer sequences.

Rows: null texts count as empty (only the end id); null and repeated ids stay
separate documents; other columns are left out; an empty table packs to nothing.
"""

from __future__ import annotations

import bisect
import zlib

import numpy as np
import pyarrow as pa
from rangecube import _tokenizer_assets
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import groups_for, materialize, ship, small_batches, text_or_empty
from .encoding import forget, library_encoder

PIECES = "doc_id bigint, piece int, start bigint, length bigint"


def _pieces(path: str, end_id: int, capacity: int, whole_ids: bool):
    end = np.array([end_id], "<u4").tobytes()
    step = 4 * capacity
    cached = 200_000 if whole_ids else 1_200_000  # ids need the room themselves

    def run(batches):
        encode = library_encoder(path, True, cached).encode
        for batch in batches:
            for i in range(0, batch.num_rows, 512):
                part = batch.slice(i, 512)
                rows, cuts = [], []
                for doc, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                    ids = encode(text) + end
                    for k, at in enumerate(range(0, len(ids), step)):
                        cut = ids[at : at + step]
                        rows.append((doc, k, at // 4, len(cut) // 4))
                        cuts.append(cut)
                doc, k, at, n = zip(*rows)
                cols = [pa.array(doc, pa.int64()), pa.array(k, pa.int32()), pa.array(at, pa.int64()), pa.array(n, pa.int64())]
                if whole_ids:
                    off = np.concatenate([[0], np.cumsum(n)]).astype(np.int32)
                    flat = pa.Array.from_buffers(pa.int32(), int(off[-1]), [None, pa.py_buffer(b"".join(cuts))])
                    cols.append(pa.ListArray.from_arrays(pa.array(off), flat))
                else:
                    cols.append(pa.array([zlib.crc32(c) for c in cuts], pa.int64()))
                yield pa.RecordBatch.from_arrays(cols, ["doc_id", "piece", "start", "length", "ids" if whole_ids else "ids_crc32"])

    return run


def encode_pieces(docs: DataFrame, tokenizer: str | None = None, end_id: int = 1, capacity: int = 4096, whole_ids: bool = True) -> DataFrame:
    """Pieces of whole texts: doc_id, piece, start, length, and `ids` or, with
    whole_ids=False, the crc32 of the ids."""
    ship(docs.sparkSession)
    tokenizer = tokenizer or _tokenizer_assets.path("word_bpe_49k.json")
    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), text_or_empty().alias("text")).mapInArrow(
        _pieces(tokenizer, end_id, capacity, whole_ids), PIECES + (", ids array<int>" if whole_ids else ", ids_crc32 bigint")
    )


def best_fit(lengths, capacity: int) -> list[list[int]]:
    """Bins of item numbers: each item, longest first, goes where it leaves least."""
    bins: list[list[int]] = []
    room: list[tuple[int, int]] = []  # (free tokens, bin), ascending
    for x in sorted(range(len(lengths)), key=lambda i: (-lengths[i], i)):
        at = bisect.bisect_left(room, (lengths[x], -1))
        if at == len(room):
            bins.append([x])
            free, b = capacity - lengths[x], len(bins) - 1
        else:
            free, b = room.pop(at)
            free -= lengths[x]
            bins[b].append(x)
        if free:
            bisect.insort(room, (free, b))
    return bins


def empty_bins(bins: list[list[int]], lengths, capacity: int) -> list[list[int]]:
    """Swap-based local search. Every step makes the sum of squared fills larger, so
    it ends; a bin whose last item leaves is gone. Pairs of items are sought among the
    longest seventeen of a bin, and the search ends once the eight emptiest bins resist:
    that bounds the time for which bins are improved. Items are packed all the same."""
    total = int(sum(lengths))
    least = -(-total // capacity)
    n = len(lengths)
    size = np.asarray(lengths, np.int64)
    where = np.empty(n, np.int64)
    for b, items in enumerate(bins):
        where[items] = b
    held = [set(x) for x in bins]
    fill = np.array([int(size[x].sum()) for x in bins], np.int64)
    live, stuck = len(bins), np.zeros(len(bins), bool)

    def put(item: int, to: int) -> None:
        old = int(where[item])
        held[old].discard(item)
        held[to].add(item)
        fill[old] -= size[item]
        fill[to] += size[item]
        where[item] = to

    def step(victim: int) -> bool:
        mine = sorted(held[victim], key=lambda i: (-lengths[i], i))
        room = capacity - fill
        room[victim] = 0
        room[fill == 0] = 0
        for a in mine:  # move: the fullest bin that has room
            fits = np.flatnonzero(room >= size[a])
            if len(fits):
                put(a, int(fits[np.argmin(room[fits])]))
                return True
        near = np.flatnonzero((room[where] > 0) & (where != victim))
        if not len(near):
            return False
        free = room[where[near]]
        for a in mine:  # one for one: a longer item of the victim for a shorter one
            gain = size[a] - size[near]
            ok = np.flatnonzero((gain > 0) & (gain <= free) & (fill[where[near]] + gain > fill[victim]))
            if len(ok):
                b = int(near[ok[np.argmax(gain[ok])]])
                to = int(where[b])
                put(b, victim)
                put(a, to)
                return True
        for i, a in enumerate(mine[:16]):  # two for one: two of the victim's for one
            for c in mine[i + 1 : 17]:
                gain = size[a] + size[c] - size[near]
                ok = np.flatnonzero((gain > 0) & (gain <= free) & (fill[where[near]] + gain > fill[victim]))
                if len(ok):
                    b = int(near[ok[np.argmax(gain[ok])]])
                    to = int(where[b])
                    put(b, victim)
                    put(a, to)
                    put(c, to)
                    return True
        return False

    while live > least:
        open_ = np.flatnonzero((fill > 0) & (fill < capacity) & ~stuck)
        if not len(open_):
            break
        victim = int(open_[np.argmin(fill[open_])])
        moved = False
        while held[victim] and step(victim):
            moved = True
        if not held[victim]:
            live -= 1
            stuck[:] = False
        elif not moved:
            stuck[victim] = True
            if int(stuck.sum()) >= 8:  # the eight emptiest can't be emptied: fuller ones are harder
                break
        else:
            stuck[victim] = True
    return [sorted(x) for x in held if x]


def _pack(capacity: int):
    def run(table: pa.Table) -> pa.Table:
        forget()
        order = table.select(["doc_id", "piece", "start"]).to_pandas().sort_values(["doc_id", "piece", "start"], kind="stable").index
        table = table.take(pa.array(order.to_numpy()))
        lengths = table.column("length").to_pylist()
        bins = empty_bins(best_fit(lengths, capacity), lengths, capacity)
        group = table.column("group")[0].as_py()
        seq, off = np.empty(len(table), np.int64), np.empty(len(table), np.int64)
        for b, items in enumerate(bins):
            at = 0
            for i in items:
                seq[i], off[i] = (group << 32) + b, at
                at += lengths[i]
        return table.drop_columns(["group"]).append_column("sequence_id", pa.array(seq)).append_column("offset", pa.array(off))

    return run


def pack_pieces(pieces: DataFrame, capacity: int = 4096, per_group: int = 16_384) -> DataFrame:
    """Add sequence_id and offset to stored pieces. Their columns are kept. Pieces that
    fill a sequence are one of their own, of a negative number, and don't move. A group
    takes about `per_group` of the others whatever their ids, as each is dealt by its
    place in the stored table; each group leaves about one underfull sequence. Null and
    repeated ids are no matter, pieces of one length are taken in the order of their ids
    and places, and an empty table packs to nothing."""
    ship(pieces.sparkSession)
    placed = pieces.withColumn("group", F.monotonically_increasing_id())
    full = placed.where(F.col("length") >= capacity).withColumn("sequence_id", -1 - F.col("group")).withColumn("offset", F.lit(0).cast("bigint")).drop("group")
    part = placed.where(F.col("length") < capacity)
    groups = groups_for(pieces.where(F.col("length") < capacity).count(), per_group)
    dealt = part.withColumn("group", F.pmod(F.xxhash64("doc_id", "piece", "group"), F.lit(groups)))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in pieces.schema) + ", sequence_id bigint, offset bigint"
    return full.unionByName(dealt.groupBy("group").applyInArrow(_pack(capacity), schema))


def pack_documents(docs: DataFrame, tokenizer: str | None = None, end_id: int = 1, capacity: int = 4096, whole_ids: bool = True) -> DataFrame:
    """Encode, cut and pack whole documents; the pieces are stored once before they
    are packed, so that a lost executor costs no second encoding."""
    with small_batches(docs.sparkSession):
        pieces = materialize(encode_pieces(docs, tokenizer, end_id, capacity, whole_ids), "pieces")
    # groups that carry ids are smaller, to bound what a task holds
    return pack_pieces(pieces, capacity, 4096 if whole_ids else 16_384)
