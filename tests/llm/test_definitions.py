"""Operators held against their definitions, written anew here."""

import itertools
import math
import random
import struct

import corpus_pipeline
import numpy as np
import pytest
import xxhash
from rangecube.llm import hnsw
from rangecube.llm.hash_tree import balanced, grown, shard_documents
from rangecube.llm.language_id import Profiles, evaluate
from rangecube.llm.packing import best_fit, empty_bins
from rangecube.llm.warc import salvage


def reached(tree, doc_id):
    """The race at each node, from the hash of the id and the child's name."""
    node = tree
    while node.shard is None:
        draws = []
        for c in node.children:
            h = 42 if doc_id is None else xxhash.xxh64_intdigest(struct.pack("<q", doc_id), seed=42)
            h = xxhash.xxh64_intdigest(struct.pack("<i", c.name), seed=h)
            draws.append((-math.log(((h >> 11) + 0.5) / 2**53) / c.total(), c.name, c))
        node = min(draws, key=lambda d: d[:2])[2]
    return node.shard


def test_shards_are_drawn(spark):
    ids = [*range(300), None, -5, 2**62]
    df = spark.createDataFrame([(i, "x") for i in ids], "doc_id long, text string")
    got = {r.doc_id: (r.shard, r.grown_shard) for r in shard_documents(df).collect()}
    tree = balanced()
    assert got == {i: (reached(tree, i), reached(grown(tree), i)) for i in ids}


def profile(texts, top):
    """n-grams of words between blanks, marks and digits, by frequency and then by code."""
    n = {}
    for t in texts:
        for w in "".join(c if c.isalpha() else " " for c in t.lower()).split():
            w = "\1" + w + "\1"
            for size in (1, 2, 3):
                for i in range(len(w) - size + 1):
                    g = w[i : i + size]
                    if g != "\1" and not (size == 3 and g[1] == "\1"):
                        n[g] = n.get(g, 0) + 1
    code = lambda g: sum(ord(c) << 21 * k for k, c in enumerate(reversed(g)))
    return [code(g) for g in sorted(n, key=lambda g: (-n[g], code(g)))[:top]]


def test_rank_order_distance():
    rnd = random.Random(3)
    word = lambda letters: "".join(rnd.choice(letters) for _ in range(rnd.randint(1, 7)))
    texts = {k: [" ".join(word(s) for _ in range(80)) for _ in range(5)] for k, s in (("a", "abcdefgh"), ("b", "efghijkl"), ("c", "äöüabc"))}
    top = 60
    lists = {k: profile(t, top) for k, t in texts.items()}
    known = Profiles(lists, top)
    for text in [*itertools.chain(*texts.values()), "a", "Ä-b 12 Fg!", "zzz"]:
        mine = profile([text], top)
        far = {k: sum(min(abs(p.index(g) - i), top) if g in p else top for i, g in enumerate(mine)) for k, p in lists.items()}
        lang = min(sorted(far), key=far.get)
        assert known.predict(text) == (lang, pytest.approx(1 - far[lang] / (top * len(mine))))


def fewest(lengths, capacity):
    """The least number of bins, by trying all."""
    best = len(lengths)

    def go(i, fills):
        nonlocal best
        if len(fills) >= best:
            return
        if i == len(lengths):
            best = len(fills)
            return
        for k in {f: k for k, f in enumerate(fills)}.values():
            if fills[k] + lengths[i] <= capacity:
                go(i + 1, [*fills[:k], fills[k] + lengths[i], *fills[k + 1 :]])
        go(i + 1, [*fills, lengths[i]])

    go(0, [])
    return best


def test_packing_is_near_the_least():
    rnd, equal = random.Random(8), 0
    for _ in range(150):
        lengths = [rnd.randint(5, 60) for _ in range(rnd.randint(3, 10))]
        first = best_fit(lengths, 100)
        bins = empty_bins(first, lengths, 100)
        assert sorted(i for b in bins for i in b) == list(range(len(lengths)))
        assert max(sum(lengths[i] for i in b) for b in bins) <= 100
        least = fewest(sorted(lengths, reverse=True), 100)
        assert least <= len(bins) <= min(len(first), least + 1)
        equal += len(bins) == least
    assert equal >= 140


def test_recall_of_shards(spark):
    """Every link of 3,000 vectors, near copies in groups of up to 300, by brute force."""
    rng, v = np.random.default_rng(4), []
    while sum(map(len, v)) < 3000:
        c, k = rng.normal(size=32), int(rng.choice([1, 2, 5, 300], p=[0.6, 0.2, 0.19, 0.01]))
        v.append(c + rng.normal(size=(k, 32)) * rng.uniform(0.1, 0.35))
    v = np.concatenate(v)[:3000]
    u = hnsw.unit(v)
    near = (u @ u.T >= 0.9).sum(axis=1) - 1
    df = spark.createDataFrame([(i, x.tolist()) for i, x in enumerate(v)], "vec_id long, embedding array<double>")
    rows = hnsw.near_vectors(df).collect()
    found = np.zeros(len(v))
    for r in rows:
        found[r.vec_id] = r.n_links
    some = near > 0
    assert (found <= near).all() and np.mean(found[some] / near[some]) >= 0.99


def test_foreign_revisit_and_no_letters(spark):
    head = "WARC/1.1\r\nWARC-Type: revisit\r\nWARC-Record-ID: <urn:uuid:1>\r\nWARC-Date: 2024-01-01T00:00:00Z\r\nContent-Length: 0\r\n\r\n\r\n\r\n"
    assert [x[0] for x in salvage(b"junk" * 50 + head.encode())] == ["gap", "record"]


def test_pipeline_edges(spark, tmp_path):
    """An empty table, and rows that repeat, lack ids or bring columns of their own."""
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    text = "Eins zwei drei vier. Fünf sechs sieben acht. Neun zehn elf zwölf. " * 3
    rows = [(1, text, "de", "s", 1), (1, text, "de", "s", 1), (None, text + "Ende.", None, None, None), (2, None, None, None, None), (3, "x" * 200_000, "de", "s", 1)]
    for name, some in (("empty", []), ("full", rows)):
        spark.createDataFrame(some, schema).write.parquet(str(tmp_path / name / "documents.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path / "empty")).count() == 0
    assert {r.doc_id for r in corpus_pipeline.run(spark, str(tmp_path / "full")).collect()} >= {1, 3}
    bare = spark.createDataFrame([(1, text, 7), (2, "12", 8)], "doc_id long, text string, row long")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        bare = stage(spark, bare, "")
    assert bare.columns == ["doc_id", "text", "row"] and [r.doc_id for r in bare.collect()] == [1]
    assert evaluate(spark.createDataFrame([], schema)).count() == 0
