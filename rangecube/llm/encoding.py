"""Whole-text encoding with the tokenizers library, a word unit at a time.

A blank that follows a non-blank always starts a new match of the vocabularies'
word patterns, so a text is the concatenation of units that are encoded apart.
Each worker keeps the ids of the units that it has met, packed as little-endian
unsigned 32-bit integers, in a dictionary of bounded size.
"""

from __future__ import annotations

import contextlib
import ctypes
import functools
import gc
import itertools
import os
import re
import struct
from array import array

import pyarrow as pa

#: The code points with the Unicode property White_Space.
BLANKS = "".join(map(chr, [*range(0x9, 0xE), 0x20, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000]))
BLANK_RUN = re.compile(f"[{BLANKS}] ")
UNIT = re.compile(f"[{BLANKS}]*[^{BLANKS}]+|[{BLANKS}]+")
#: ASCII marks but for the apostrophe, which may begin a match.
MARKS = "!\"#$%&()*+,-./:;<=>?@[\\]^_`{|}~"


class BlankRun(Exception):
    """Two blanks meet in a text, so cutting it at single blanks won't do."""


class _Units(dict):
    """unit -> packed ids; `lead` is put before the unit when it is encoded. When
    `most` units are held they become the elder generation, from which units that
    return are taken over; what no longer returns goes with the next change. With
    `strict`, a unit that is empty or ends in a blank raises BlankRun. With `cut`, units
    are cut around line ends, and only what stands between them is kept; `later` are the
    units that follow a line end (default: these)."""

    def __init__(self, encode, lead: str, most: int, strict: bool = False, longest: int = 80, cut: bool = False, later: _Units | None = None):
        self.encode, self.lead, self.most, self.longest, self.elder = encode, lead, most, longest, {}
        self.strict, self.cut, self.later = strict, cut, later

    def __missing__(self, unit: str) -> bytes:
        packed = self.elder.get(unit)
        if packed is None:
            if is_word(unit):
                packed = self.encode.word(unit, self.lead)
            elif self.strict and unit[-1:] in BLANKS:
                raise BlankRun
            elif self.cut and "\n" in unit and (lines := single_lines(unit)):
                later = self if self.later is None else self.later
                return self.encode("\n").join([self[lines[0]], *map(later.__getitem__, lines[1:])])  # seldom returns as a whole
            elif is_word(stem := unit.rstrip(MARKS)) and len(stem) <= self.longest:
                known = self.get(stem)
                marks = unit[len(stem) :]
                packed = (self[stem] if known is None else known) + (self.encode.marks.get(marks) or self.encode(marks))
                if known is None:  # a word seen once: what follows it needn't be kept
                    return packed
            else:
                packed = self.encode(self.lead + unit)
        if len(unit) <= self.longest:
            if len(self) >= self.most:
                self.elder = dict(self)
                self.clear()
            self[unit] = packed
        return packed


def is_word(s: str) -> bool:
    """Latin-1 letters only: one match of either pattern, the same under NFC, and
    lower-cased letter by letter into letters."""
    return s.isalpha() and (s.isascii() or max(s) <= "\xff")


def single_lines(unit: str) -> list[str]:
    """The lines of a unit, if every line end in it stands between two other characters
    than blanks: then it is a match of its own, so that lines are encoded apart."""
    lines = unit.split("\n")
    for before, after in itertools.pairwise(lines):
        if before[-1:] in BLANKS or after[:1] in BLANKS:  # an empty line too
            return []
    return lines


class UnitEncoder:
    """encode(text) -> packed ids. blanks_vanish: the pattern drops white space, so
    any blank ends a unit; otherwise runs of blanks are kept in one unit."""

    def __init__(self, encode, blanks_vanish: bool, cached_units: int = 600_000):
        self.plain = _Units(encode, "", cached_units // 8, cut=not blanks_vanish)
        self.after_blank = _Units(encode, " ", cached_units, strict=not blanks_vanish, cut=not blanks_vanish, later=self.plain)
        self.whole, self.strict = encode, not blanks_vanish

    def encode(self, text: str) -> bytes:
        if not self.strict:  # lower case in advance, where it goes letter by letter
            try:
                text.encode("latin-1")
                text = text.lower()
            except UnicodeEncodeError:
                pass
        head, *rest = text.split(" ")
        try:
            if not rest:
                return self.plain[head]
            if self.strict and head and head[-1] in BLANKS:
                raise BlankRun
            last = rest.pop()
            packed = self.plain[head] + b"".join(map(self.after_blank.__getitem__, rest))
            return packed + (self.after_blank[last] if last and last[-1] not in BLANKS else self.whole(" " + last))
        except BlankRun:
            return b"".join(map(self.plain.__getitem__, UNIT.findall(text)))


def pack(ids) -> bytes:
    return array("I", ids).tobytes()


#: The same for so many ids, which is quicker for few of them.
PACKS = [struct.Struct(f"={n}I").pack for n in range(16)]


def byte_letters() -> list[str]:
    """The printable letter by which byte-level vocabularies write each byte."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = iter(range(0x100, 0x200))
    return [chr(b if b in plain else next(rest)) for b in range(256)]


class _Library:
    """ids of a unit. A plain word goes straight to the library's BPE model as the one
    match that the pattern would make of it; anything else goes through the
    library's whole chain."""

    def __init__(self, path: str, blanks_vanish: bool):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.whole = Tokenizer.from_file(path)
        self.whole.encode_special_tokens = True
        self.model, self.lower = self.whole.model, blanks_vanish
        letters = byte_letters()
        self.as_letters = {c: "".join(letters[b] for b in chr(c).encode()) for c in range(256)}
        self.blank = "" if blanks_vanish else letters[0x20]
        self.marks: dict[str, bytes] = {}

    def word(self, word: str, lead: str = "") -> bytes:
        piece = word.lower() if self.lower else word
        if not word.isascii():
            piece = piece.translate(self.as_letters)
        ids = [x.id for x in self.model.tokenize(self.blank + piece if lead else piece)]
        return PACKS[len(ids)](*ids) if len(ids) < len(PACKS) else pack(ids)

    def __call__(self, unit: str) -> bytes:
        word = unit[1:] if unit[:1] == " " else unit
        if is_word(word):
            return self.word(word, unit[:-len(word)])
        packed = self.marks.get(unit)
        if packed is None:
            packed = pack(self.whole.encode(unit, add_special_tokens=False).ids)
            if len(unit) < 8 and len(self.marks) < 10_000:
                self.marks[unit] = packed
        return packed


_KEPT: dict = {}


def library_encoder(path: str, blanks_vanish: bool, cached_units: int = 600_000) -> UnitEncoder:
    """One encoder per worker process: another vocabulary or size lets the last one go,
    so what a worker holds between tasks is bounded."""
    key = path, blanks_vanish, cached_units
    if key not in _KEPT:
        _KEPT.clear()
        _KEPT[key] = UnitEncoder(_Library(path, blanks_vanish), blanks_vanish, cached_units)
    return _KEPT[key]


def release() -> None:
    """Give what is free in this worker back to the system: idle workers keep it else."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # only glibc has it
        ctypes.CDLL(None).malloc_trim(0)


def forget() -> None:
    """Free the dictionaries that earlier tasks left in this worker, and give what that
    frees back to the system."""
    if not _KEPT:
        return
    _KEPT.clear()
    gc.collect()
    release()


def released(run):
    """`run` over batches; what a task has freed doesn't stay with its worker."""

    @functools.wraps(run)
    def wrapped(batches):
        try:
            yield from run(batches)
        finally:
            release()

    return wrapped
