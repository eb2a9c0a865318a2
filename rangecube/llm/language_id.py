"""Language identification by rank-order profiles.

A profile is a list of the most frequent n-grams of one to three letters, word ends
included, in order of frequency. A document's own list is compared to each
language's: the out-of-place distance adds up how far each n-gram's rank is from
its rank in the profile, or the length of the list where the profile lacks it.
"""

from __future__ import annotations

import functools
import sys

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import ship, small_batches
from .encoding import forget, released

#: n-grams in a profile, and the labelled documents a language's profile is learned
#: from: about so many, chosen by the hash of their ids.
TOP, LEARN_DOCS = 400, 4000


@functools.cache
def _letters() -> np.ndarray:
    return np.fromiter((chr(c).isalpha() for c in range(sys.maxunicode + 1)), bool, sys.maxunicode + 1)


def grams(text: str) -> np.ndarray:
    """All n-grams of 1, 2 and 3 letters as numbers, 21 bits a letter; a word's end
    and beginning count as the letter 1, but not by themselves or inside."""
    a = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.int64)
    a = np.where(_letters()[a], a, 1)
    a = np.concatenate([[1], a, [1]])
    a = a[np.concatenate([[True], (a[1:] != 1) | (a[:-1] != 1)])]
    one = a[a != 1]
    two = (a[:-1] << 21) | a[1:]
    inner = (a[:-2] << 42) | (a[1:-1] << 21) | a[2:]
    return np.concatenate([one, two, inner[a[1:-1] != 1]]) if len(one) else one


def ranked(codes: np.ndarray, top: int = TOP) -> np.ndarray:
    """The most frequent n-grams, ties by their numbers."""
    kinds, n = np.unique(codes, return_counts=True)
    return kinds[np.argsort(-n, kind="stable")[:top]]


class Profiles:
    def __init__(self, by_language: dict[str, list[int]], top: int = TOP):
        self.languages, self.top = sorted(by_language), top
        self.kinds = np.array(sorted({g for p in by_language.values() for g in p}), np.int64)
        self.rank = np.full((len(self.kinds) + 1, len(self.languages)), -1, np.int64)
        for k, lang in enumerate(self.languages):
            p = np.array(by_language[lang], np.int64)
            self.rank[np.searchsorted(self.kinds, p), k] = np.arange(len(p))

    def distances(self, mine: np.ndarray) -> np.ndarray:
        at = np.searchsorted(self.kinds, mine)
        known = at < len(self.kinds)
        known[known] = self.kinds[at[known]] == mine[known]
        rank = self.rank[np.where(known, at, len(self.kinds))]
        off = np.abs(rank - np.arange(len(mine))[:, None])
        return np.where(rank < 0, self.top, np.minimum(off, self.top)).sum(axis=0)

    def predict(self, text: str | None) -> tuple[str, float]:
        codes = grams(text or "")
        if not len(codes) or not self.languages:
            return "und", 0.0
        mine = ranked(codes, self.top)
        d = self.distances(mine)
        k = int(np.argmin(d))
        return self.languages[k], 1.0 - float(d[k]) / (self.top * len(mine))


def _count(batches):
    """The n-grams of each language, counted once a batch; a few texts at a time, as a
    letter has 24 bytes of n-grams."""
    forget()
    for b in batches:
        by: dict[str, tuple[np.ndarray, np.ndarray]] = {}
        for i in range(0, b.num_rows, 200):
            part = b.slice(i, 200)
            lists: dict[str, list[np.ndarray]] = {}
            for lang, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                lists.setdefault(lang, []).append(grams(text))
            for lang, more in lists.items():
                kinds, n = np.unique(np.concatenate(more), return_counts=True)
                if lang in by:
                    kinds, at = np.unique(np.concatenate([by[lang][0], kinds]), return_inverse=True)
                    total = np.zeros(len(kinds), np.int64)
                    np.add.at(total, at, np.concatenate([by[lang][1], n]))
                    n = total
                by[lang] = kinds, n
        for lang, (kinds, n) in by.items():
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(kinds), pa.string()), pa.array(kinds), pa.array(n.astype(np.int64))], ["lang", "gram", "n"])


def learn(docs: DataFrame, top: int = TOP, learn_docs: int = LEARN_DOCS) -> Profiles:
    """Profiles of labelled documents (text, lang, doc_id): rows without text or label
    are left out, and null ids are chosen like one id; repeated rows count each; other
    columns aren't read; an empty table gives no profile. The driver gets `top` n-grams
    a language. Ties of frequency are broken by the n-grams' numbers."""
    ship(docs.sparkSession)
    rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("lang").cast("string").alias("lang"), F.col("text").cast("string").alias("text")).where(
        "text is not null and lang is not null"
    )
    counts = rows.groupBy("lang").count().withColumn("keep", F.least(F.lit(1.0), F.lit(float(learn_docs)) / F.col("count")))
    chosen = (
        rows.join(F.broadcast(counts.select("lang", "keep")), "lang")  # a row a language
        .where(F.shiftrightunsigned(F.xxhash64("doc_id"), 1).cast("double") < F.col("keep") * float(2**63))
        .select("lang", "text")
    )
    total = chosen.mapInArrow(released(_count), "lang string, gram bigint, n bigint").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    place = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "gram"))
    with small_batches(docs.sparkSession):
        best = total.withColumn("place", place).where(F.col("place") <= top).select("lang", "place", "gram").collect()
    out: dict[str, list[int]] = {}
    for lang, _, gram in sorted(tuple(r) for r in best):
        out.setdefault(lang, []).append(gram)
    return Profiles(out, top)


def predict(docs: DataFrame, profiles: Profiles, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """`keep` columns, lang_pred and score of every whole text; `und` and 0 for texts
    that are null or have no letter."""
    ship(docs.sparkSession)

    def run(batches):
        for b in batches:
            for i in range(0, b.num_rows, 2000):
                part = b.slice(i, 2000)
                found = [profiles.predict(t) for t in part.column(0).to_pylist()]
                cols = [*part.columns[1:], pa.array([x for x, _ in found], pa.string()), pa.array([y for _, y in found], pa.float64())]
                yield pa.RecordBatch.from_arrays(cols, [*part.schema.names[1:], "lang_pred", "score"])

    taken = docs.select(F.col("text").cast("string").alias("__text"), *keep)
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in taken.schema.fields[1:])
    return taken.mapInArrow(run, f"{schema}, lang_pred string, score double")


def keep_identified(docs: DataFrame, profiles: Profiles | None = None) -> DataFrame:
    """The rows of `docs` that get a language: those whose text is null or has no
    letter are rejected. A null `lang` becomes the prediction. Without `profiles` they
    are learned from the rows that have a label; if none has, or there is no such column,
    all with letters stay. Repeated rows are treated alike, other columns are kept, and
    an empty table stays empty."""
    ship(docs.sparkSession)
    names = docs.columns
    at_text, at_lang = names.index("text"), names.index("lang") if "lang" in names else -1
    profiles = profiles or (learn(docs) if at_lang >= 0 else Profiles({}))

    def run(batches):
        forget()
        for b in batches:
            for i in range(0, b.num_rows, 2000):
                part = b.slice(i, 2000)
                found, keep = [], []
                langs = part.column(at_lang).to_pylist() if at_lang >= 0 else [None] * part.num_rows
                for text, lang in zip(part.column(at_text).to_pylist(), langs):
                    got = profiles.predict(text)[0]
                    keep.append(got != "und" or not profiles.languages and len(grams(text or "")) > 0)
                    found.append(lang if lang is not None or got == "und" else got)
                cols = [pa.array(found, pa.string()) if k == at_lang else c for k, c in enumerate(part.columns)]
                yield pa.RecordBatch.from_arrays(cols, names).filter(pa.array(keep, pa.bool_()))

    return docs.mapInArrow(released(run), ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema))


def fold(doc_id: str = "doc_id"):
    """crc32 of the id as text, modulo 4; fold 2 is held out."""
    return F.crc32(F.col(doc_id).cast("string").cast("binary")) % 4


def evaluate(docs: DataFrame) -> DataFrame:
    """doc_id, held_out, lang_pred, score: profiles are learned from folds 0, 1 and 3.
    Rows of null ids are in no fold: predicted, never learned from. Repeated rows are
    predicted alike; other columns are left out; with nothing to learn from, every
    prediction is `und`."""
    profiles = learn(docs.where(fold() != 2))
    rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.coalesce(fold() == 2, F.lit(False)).alias("held_out"), "text")
    return predict(rows, profiles, ("doc_id", "held_out"))
