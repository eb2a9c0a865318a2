"""Byte-level BPE by dynamic programming over prefixes.

For every prefix of a byte string, BPE has exactly one last token. It is the token
ending there that fits what comes before: the prefix without it must end in a token
with which it forms a pair that BPE leaves as it is. Keeping the last token of each
prefix makes appending exact and cheap, and lets an edit re-encode only near it.
"""

from __future__ import annotations

import base64
import hashlib
from array import array

import pyarrow as pa
from rangecube import _tokenizer_assets
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ship, text_or_empty
from .encoding import BLANK_RUN, MARKS, UNIT, is_word, pack


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


def merge_lowest(data: bytes, ranks: dict[bytes, int]) -> list[int]:
    """Plain BPE: join the neighbours of lowest rank, leftmost first, until none join."""
    parts = [data[i : i + 1] for i in range(len(data))]
    while len(parts) > 1:
        best, at = None, -1
        for i in range(len(parts) - 1):
            r = ranks.get(parts[i] + parts[i + 1])
            if r is not None and (best is None or r < best):
                best, at = r, i
        if best is None:
            break
        parts[at : at + 2] = [parts[at] + parts[at + 1]]
    return [ranks[p] for p in parts]


class PrefixBPE:
    """Last token of every prefix, for byte strings that are one match of the pattern."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.bytes_of = {i: t for t, i in ranks.items()}
        self.longest = max(map(len, ranks), default=1)
        # the tokens that BPE makes of their own bytes; no other can end a prefix
        self.good = {t: i for t, i in ranks.items() if len(t) == 1 or merge_lowest(t, ranks) == [i]}
        self.pairs: dict[tuple[int, int], bool] = {}

    def fits(self, left: int, right: int) -> bool:
        """BPE leaves the two tokens, side by side, as they are."""
        got = self.pairs.get((left, right))
        if got is None:
            if len(self.pairs) > 500_000:
                self.pairs.clear()
            got = merge_lowest(self.bytes_of[left] + self.bytes_of[right], self.ranks) == [left, right]
            self.pairs[left, right] = got
        return got

    def extend(self, data: bytes, last: list[int], start: int = 0) -> list[int]:
        """Fill last[i], the last token of data[: i + 1], for i from `start` on."""
        good, longest, pairs = self.good.get, self.longest, self.pairs
        del last[start:]
        for end in range(start + 1, len(data) + 1):
            for at in range(max(0, end - longest), end):
                t = good(data[at:end])
                if t is None:
                    continue
                if at:
                    fit = pairs.get((last[at - 1], t))
                    if not (self.fits(last[at - 1], t) if fit is None else fit):
                        continue
                last.append(t)
                break
            else:
                raise ValueError("a byte of the text is not in the vocabulary")
        return last

    def tokens(self, last: list[int]) -> list[int]:
        out, at = [], len(last)
        while at:
            t = last[at - 1]
            out.append(t)
            at -= len(self.bytes_of[t])
        return out[::-1]

    def encode(self, data: bytes) -> list[int]:
        whole = self.ranks.get(data)  # as the library does, before any merge
        return [whole] if whole is not None else self.tokens(self.extend(data, []))


class PieceState:
    """One match of the pattern that grows or is edited; each state is exact."""

    def __init__(self, bpe: PrefixBPE, data: bytes = b""):
        self.bpe, self.data, self.last = bpe, b"", []
        self.append(data)

    def append(self, more: bytes) -> None:
        at = len(self.data)
        self.data += more
        self.bpe.extend(self.data, self.last, at)

    def edit(self, start: int, end: int, by: bytes) -> None:
        """Replace data[start:end]. Prefixes before `start` stay; behind the edit the
        old last tokens return as soon as a token's length of prefixes agrees again."""
        old, shift = self.last, start + len(by) - end
        self.data = self.data[:start] + by + self.data[end:]
        self.last = old[:start]
        same, done = 0, start
        while done < len(self.data):
            self.bpe.extend(self.data[: done + 1], self.last, done)
            was = done - shift
            same = same + 1 if done >= start + len(by) and old[was] == self.last[done] else 0
            done += 1
            if same >= self.bpe.longest:
                self.last += old[done - shift :]
                break

    def ids(self) -> list[int]:
        whole = self.bpe.ranks.get(self.data)
        return ([whole] if whole is not None else self.bpe.tokens(self.last)) if self.data else []


class EditableText:
    """A text under the pattern: an edit splits and encodes again only from the match
    before it up to the first old boundary that returns."""

    def __init__(self, bpe: PrefixBPE, text: str, pattern: str = _tokenizer_assets.PATTERN):
        self.bpe, self.split = bpe, regex.compile(pattern)
        self.text, self.pieces = "", []
        self._redo(text, [], 0, [], 0)

    def _redo(self, text, head, at, tail, tail_at) -> None:
        """head: pieces that stay; tail: old pieces, the first of which began at
        tail_at of the new text."""
        starts, pos = {}, tail_at
        for k, (p, ids) in enumerate(tail):
            starts[pos] = k
            pos += len(p)
        pieces = head
        for m in self.split.finditer(text, at):
            if m.start() in starts and m.start() > tail_at:
                pieces += tail[starts[m.start()] :]
                break
            pieces.append((m.group(), self.bpe.encode(m.group().encode())))
        self.text, self.pieces = text, pieces

    def edit(self, start: int, end: int, by: str) -> None:
        text = self.text[:start] + by + self.text[end:]
        head, at = [], 0
        while len(head) < len(self.pieces) and at + len(self.pieces[len(head)][0]) < start:
            at += len(self.pieces[len(head)][0])
            head.append(self.pieces[len(head)])
        if head:  # a run of blanks may be cut differently by what now follows it
            p = head.pop()
            at -= len(p[0])
        k, pos = len(head), at
        while k < len(self.pieces) and pos < end:
            pos += len(self.pieces[k][0])
            k += 1
        self._redo(text, head, at, self.pieces[k:], pos + start + len(by) - end)

    def ids(self) -> list[int]:
        return [i for _, ids in self.pieces for i in ids]


class _Cache(dict):
    def __init__(self, make, most: int, longest: int):
        self.make, self.most, self.longest, self.elder = make, most, longest, {}

    def __missing__(self, key):
        got = self.elder.get(key)
        if got is None:
            got = self.make(key)
        if len(key) <= self.longest:
            if len(self) >= self.most:
                self.elder = dict(self)
                self.clear()
            self[key] = got
        return got


class TextCodec:
    """encode(text) -> ids, decode(ids) -> bytes, with units and pieces kept in
    dictionaries of bounded size (see encoding.py for why units may be cut apart)."""

    def __init__(self, path: str, pattern: str = _tokenizer_assets.PATTERN):
        self.bpe = PrefixBPE(load_ranks(path))
        self.split = regex.compile(pattern)
        # ids are kept packed: a third of the room that tuples take
        self.piece = _Cache(lambda p: pack(self.bpe.encode(p.encode())), 100_000, 64)
        self.plain = _Cache(self._ids, 100_000, 80)
        self.after_blank = _Cache(self._after_blank, 1_000_000, 80)
        size = max(self.bpe.bytes_of, default=-1) + 1
        self.bytes_of = [self.bpe.bytes_of.get(i, b"") for i in range(size)]
        self.names = [str(i) for i in range(size)]

    def _ids(self, unit: str) -> bytes:
        return b"".join([self.piece[p] for p in self.split.findall(unit)])

    def _after_blank(self, unit: str) -> bytes:
        stem = unit.rstrip(MARKS)
        if is_word(stem):  # a word and marks are two matches
            if len(stem) != len(unit):
                return self.after_blank[stem] + self.plain[unit[len(stem) :]]
            return pack(self.bpe.encode(b" " + unit.encode()))
        return self._ids(" " + unit)

    def encode(self, text: str) -> list[int]:
        if BLANK_RUN.search(text):
            packed = b"".join(map(self.plain.__getitem__, UNIT.findall(text)))
        else:
            head, *rest = text.split(" ")
            packed = self.plain[head] + b"".join(map(self.after_blank.__getitem__, rest))
        return array("I", packed).tolist()

    def decode(self, ids) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, ids))


_KEPT: dict[str, TextCodec] = {}


def codec(path: str) -> TextCodec:
    if path not in _KEPT:
        _KEPT[path] = TextCodec(path)
    return _KEPT[path]


def _round_trip(path: str, with_ids: bool):
    def run(batches):
        c = codec(path)
        for batch in batches:
            for i in range(0, batch.num_rows, 256):
                part = batch.slice(i, 256)
                rows = []
                for text in part.column(1).to_pylist():
                    ids = c.encode(text)
                    names = ",".join(map(c.names.__getitem__, ids))
                    rows.append((len(ids), hashlib.sha256(names.encode()).hexdigest(), hashlib.sha256(c.decode(ids)).hexdigest(), ids if with_ids else None))
                n, a, b, ids = zip(*rows)
                cols = [part.column(0), pa.array(n, pa.int64()), pa.array(a), pa.array(b)]
                names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
                if with_ids:
                    cols.append(pa.array(ids, pa.list_(pa.int32())))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays(cols, names)

    return run


def encode_and_decode(docs: DataFrame, ranks: str | None = None, with_ids: bool = False) -> DataFrame:
    """Encode every whole text and decode its ids again: doc_id, n_tokens, sha-256
    of the decimal ids joined by commas, sha-256 of the decoded bytes, and the ids
    themselves if asked for. Null texts count as empty and have no ids; null and
    repeated document ids stay rows of their own; other columns are left out."""
    ship(docs.sparkSession)
    ranks = ranks or _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
    schema = "doc_id bigint, n_tokens bigint, ids_sha256 string, decoded_sha256 string" + (", ids array<int>" if with_ids else "")
    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), text_or_empty().alias("text")).mapInArrow(_round_trip(ranks, with_ids), schema)
