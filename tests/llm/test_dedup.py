import hashlib
import math
import random
import re
import zlib

import numpy as np
import pytest
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st

from rangecube.llm import simhash
from rangecube.llm.exact_dedup import exact_groups, golomb_decode, golomb_encode
from rangecube.llm.hash_tree import Node, assign, balanced, grown, shard_documents
from rangecube.llm.hnsw import near_vectors
from rangecube.llm.language_id import evaluate, grams
from rangecube.llm.line_dedup import digest, heads_of, lines_of, remove_repeated, rolling

RND = random.Random(11)
WORDS = [f"{a}{b}" for a in ("ka", "lo", "mi", "tu", "re", "so") for b in ("na", "vi", "pe", "dor", "x", "lum")]


def prose(n, rnd=RND):
    return " ".join(rnd.choice(WORDS) + ("." if rnd.random() < 0.12 else "") for _ in range(n))


COMMON = prose(80)
BODIES = [prose(RND.randint(1, 120)) for _ in range(40)]
TEXTS = [*BODIES, *BODIES[:5], *BODIES[:3], "", None, " ", "x" * 40_000, COMMON, "A b " + COMMON, BODIES[7].upper(), *[BODIES[0]] * 30]
DOCS = [(i * 7 % 1009, t, RND.choice(["aa", None]), i) for i, t in enumerate(TEXTS)] + [(14, TEXTS[2], "aa", 1), (None, BODIES[3], "aa", 0)]
SCHEMA = "doc_id long, text string, n long, shard long"


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(DOCS, SCHEMA.replace("n long", "lang string")).repartition(5)


@given(st.sets(st.integers(0, 2**50), max_size=200))
@settings(max_examples=100, deadline=None)
def test_golomb_round_trip(values):
    v = np.array(sorted(values), np.uint64)
    k, code = golomb_encode(v)
    assert (golomb_decode(len(v), k, code) == v).all()


def test_exact_groups(spark, docs):
    got = sorted((tuple(r) for r in exact_groups(docs).collect()), key=repr)
    by = {}
    for d, t, *_ in DOCS:
        by.setdefault(t or "", []).append(d)
    want = []
    for t, ids in by.items():
        keep = max((i for i in ids if i is not None), default=None)
        want += [(i, keep, len(ids), i == keep, hashlib.sha256(t.encode()).hexdigest()) for i in ids]
    assert got == sorted(want, key=repr)
    assert exact_groups(docs.limit(0)).count() == 0


def test_hash_tree(spark, docs):
    rows = shard_documents(docs).collect()
    assert len(rows) == len(DOCS)
    want = [((t or ""), d) for d, t, *_ in DOCS]
    assert sorted((len(t.encode()) + 1, zlib.crc32(t.encode())) for t, _ in want) == sorted((r.size, r.text_crc32) for r in rows)
    by = {}
    for r in rows:
        assert r.law == "key" and 0 <= r.shard < 16 and r.grown_shard in (r.shard, 16)
        by.setdefault(r.shard, []).append(r.slot)
    assert all(sorted(s) == list(range(len(s))) for s in by.values())
    assert shard_documents(docs.limit(0)).count() == 0


def test_tree_moves_only_within_changed_subtrees(spark):
    ids = spark.range(40_000).withColumnRenamed("id", "doc_id")
    old = balanced(16)
    heavy = Node(0, children=tuple(Node(r.name, children=tuple(Node(k.name, children=tuple(Node(s.name, 3.0 if s.shard == 5 else 1.0, s.shard) for s in k.children)) for k in r.children)) for r in old.children))
    df = assign(assign(assign(ids, old, "doc_id", "a"), heavy, "doc_id", "b"), grown(old), "doc_id", "c")
    moved = df.groupBy("a", "b", "c").count().collect()
    share = {}
    for r in moved:
        share[r.a] = share.get(r.a, 0) + r["count"]
        assert r.c in (r.a, 16)
        if r.a != r.b:  # into the region that grew, or within its racks
            assert r.b // 4 == 1 and (r.a // 4 != 1 or r.b // 2 == 2)
            assert r.a // 2 != 2 or r.b == 5
    assert all(abs(n - 2500) < 300 for n in share.values())
    assert abs(sum(r["count"] for r in moved if r.c == 16) - 40_000 / 17) < 300


def reference_fingerprint(text):
    words = [w for w in __import__("re").split(rb"[\x20\x09-\x0d]+", (text or "").encode().lower()) if w]
    if not words:
        return 0
    sh = [b" ".join(words)] if len(words) < 3 else [b" ".join(words[i : i + 3]) for i in range(len(words) - 2)]
    hs = [xxhash.xxh64_intdigest(s, 42) for s in sh]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def least(ids):
    return min((i for i in ids if i is not None), default=None)


def brute_components(keys, near):
    part = list(range(len(keys)))
    changed = True
    while changed:
        changed = False
        for i in range(len(keys)):
            for j in range(i):
                if part[i] != part[j] and near(keys[i], keys[j]):
                    lo, hi = sorted((part[i], part[j]))
                    part = [lo if p == hi else p for p in part]
                    changed = True
    return part


def test_simhash_groups(docs):
    got = sorted((tuple(r) for r in simhash.near_groups(docs).collect()), key=repr)
    prints = [reference_fingerprint(t) for _, t, *_ in DOCS]
    part = brute_components(prints, lambda a, b: (a ^ b).bit_count() <= 2)
    want = [(DOCS[i][0], f"{p:016x}", least([DOCS[j][0] for j in range(len(DOCS)) if part[j] == part[i]])) for i, p in enumerate(prints)]
    assert got == sorted(want, key=repr)
    assert simhash.near_groups(docs.limit(0)).count() == 0


@pytest.mark.parametrize("limit", [20_000, 3])
def test_covering_finds_every_pair(spark, limit):
    rnd = random.Random(2)
    base = [rnd.getrandbits(64) for _ in range(60)]
    prints = list({p ^ sum(1 << i for i in rnd.sample(range(64), rnd.randint(0, 3))) for p in base * 8})
    signed = [p - (1 << 64) if p >> 63 else p for p in prints]
    df = spark.createDataFrame([(s,) for s in signed], "fp long")
    links = [(a & (2**64 - 1), b & (2**64 - 1)) for a, b in simhash.near_links(df, 2, limit).collect()]
    assert all((a ^ b).bit_count() <= 2 for a, b in links)
    want = brute_components(prints, lambda a, b: (a ^ b).bit_count() <= 2)
    have = {frozenset(x) for x in links}
    got = brute_components(prints, lambda a, b: frozenset((a, b)) in have)
    assert got == want


def test_masks_cover():
    for r in (1, 2, 3):
        ms = simhash.masks(r)
        rnd = random.Random(1)
        for _ in range(2000):
            d = sum(1 << i for i in rnd.sample(range(64), r))
            assert any(d & m == 0 for m in ms)


def test_near_vectors(spark):
    rnd = np.random.default_rng(4)
    base = rnd.normal(size=(300, 16))
    rows = [(i, v.tolist(), 0) for i, v in enumerate(base)]
    rows += [(1000 + i, (base[i % 60] + rnd.normal(size=16) * 0.12).tolist(), 1) for i in range(200)]
    rows += [(2000 + i, base[5].tolist(), 2) for i in range(50)] + [(2100, (base[5] * 2).tolist(), 2), (2100, (base[5] * 2).tolist(), 2)]
    bad = [(3000, None, 1), (3001, [0.0] * 16, 1), (3002, [float("nan")] * 16, 1), (3003, [], 1), (3004, [1.0, None] * 8, 1), (3005, [float("inf")] + [1.0] * 15, 1)]
    df = spark.createDataFrame(rows + bad, "vec_id long, embedding array<double>, n long")
    got = sorted((tuple(r) for r in near_vectors(df).collect()), key=repr)
    v = np.array([r[1] for r in rows])
    u = v / np.linalg.norm(v, axis=1, keepdims=True)
    near = u @ u.T >= 0.9
    part = list(range(len(rows)))
    stack, seen = [], set()
    for i in range(len(rows)):
        if i not in seen:
            stack, group = [i], []
            seen.add(i)
            while stack:
                x = stack.pop()
                group.append(x)
                for y in np.flatnonzero(near[x]):
                    if int(y) not in seen:
                        seen.add(int(y))
                        stack.append(int(y))
            for x in group:
                part[x] = min(rows[y][0] for y in group)
    want = [(r[0], int(near[i].sum()) - 1, part[i], r[0] == part[i]) for i, r in enumerate(rows)] + [(b[0], 0, b[0], True) for b in bad]
    assert got == sorted(want, key=repr)
    assert near_vectors(df.limit(0)).count() == 0


def test_language_id(spark):
    rnd = random.Random(8)
    make = {"en": ["the", "and", "with", "thing", "house"], "de": ["der", "und", "straße", "nicht", "schön"], "fr": ["le", "où", "être", "beaucoup", "fenêtre"]}
    rows = [(i, " ".join(rnd.choice(make[lang]) for _ in range(rnd.randint(8, 60))), lang, 0.5) for i in range(300) for lang in [rnd.choice(list(make))]]
    rows += [(1001, None, "en", 0.1), (1002, "123 -- !!", "fr", 0.1), (1003, "", None, 0.1), (None, "le où être", "fr", 0.2), (1004, "the and " * 30_000, None, 0.3), (1004, "the and " * 30_000, None, 0.3)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, score double")
    got = evaluate(df).collect()
    assert len(got) == len(rows)
    lang = {r[0]: r[2] for r in rows}
    for r in got:
        assert r.held_out == (r.doc_id is not None and zlib.crc32(str(r.doc_id).encode()) % 4 == 2) and 0 <= r.score <= 1
        if r.doc_id in (1001, 1002, 1003):
            assert (r.lang_pred, r.score) == ("und", 0.0)
        elif r.doc_id == 1004:
            assert r.lang_pred == "en"
        else:
            assert r.lang_pred == (lang[r.doc_id] if r.doc_id is not None else "fr")
    assert evaluate(df.limit(0)).count() == 0
    assert {r.lang_pred for r in evaluate(df.drop("lang").selectExpr("*", "cast(null as string) as lang")).collect()} == {"und"}
    assert len(grams("ab c")) == 3 + 5 + 3


def brute_lines(rows):
    """Every two full lines in a row that stand at an earlier place go, with the blank
    lines between and behind them; nothing here is the library's."""
    cut, first, out = {}, {}, []
    for d, t, *_ in rows:
        parts = re.findall(r".*?(?:\n|[.!?] |\Z)", t or "", re.S)
        cut[d, t] = parts = [x for x in parts if x]
        full = [x.strip() for x in parts if x.strip()]
        for q, two in enumerate(zip(full, full[1:])):
            place = (d if d is not None else 2**63 - 1, t, q)
            first[two] = min(first.get(two, place), place)
    for d, t, *_ in rows:
        parts = cut[d, t]
        at = [i for i, x in enumerate(parts) if x.strip()]
        gone = set()
        for q, (i, j) in enumerate(zip(at, at[1:])):
            if first[parts[i].strip(), parts[j].strip()] != (d if d is not None else 2**63 - 1, t, q):
                gone |= set(range(i, j + 1))
                while j + 1 < len(parts) and not parts[j + 1].strip():
                    j += 1
                    gone.add(j)
        out.append((d, None if t is None else "".join(x for i, x in enumerate(parts) if i not in gone)))
    return sorted(out, key=repr)


@given(st.text(st.sampled_from("ab.!?\n \0"), max_size=60))
def test_lines_make_the_text(text):
    assert "".join(lines_of(text)) == text


@given(st.lists(st.integers(0, 6), min_size=3, max_size=12), st.lists(st.integers(7, 20), max_size=6), st.lists(st.integers(7, 20), max_size=6))
def test_heads_do_not_shift(passage, ahead, behind):
    """Away from its edges a passage has the same heads wherever it stands, and of two
    places in a row one is a head."""

    def heads(lines):
        rolled = rolling([digest(f"line {x}") for x in lines])
        return heads_of(rolled, np.zeros(len(rolled), int))

    whole = heads([*ahead, *passage, *behind])
    inner = slice(len(ahead), len(ahead) + len(passage) - 1)
    alone, here = heads(passage), whole[inner]
    assert (here[1:-1] == alone[1:-1]).all()
    assert (alone <= here).all() if len(passage) > 2 else True
    assert (whole[1:] | whole[:-1]).all()


def test_repeated_passages_go(spark):
    rnd = random.Random(21)
    passage = ". ".join(prose(9, rnd).replace(".", "").capitalize() for _ in range(14)) + ".\n"
    rows = []
    for i in range(60):
        lines = [prose(9, rnd).replace(".", "").capitalize() + "." + rnd.choice(["\n", " "]) for _ in range(rnd.randint(1, 30))]
        if i % 3 == 0:
            lines.insert(rnd.randrange(len(lines) + 1), passage)
        rows.append((i, "".join(lines), "en", "s", 0))
    rows += [(100, rows[1][1], "en", "s", 0), (101, None, None, None, 0), (102, "", "x", "s", 0), (103, "one line", "x", "s", 0), (1, rows[1][1], "en", "again", 0), (None, rows[2][1], "en", "s", 0)]
    rows += [(104, "Very long. " + "x" * 3_000_000 + ". " + passage, "x", "s", 0)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, print string, seq long").repartition(6)
    got = remove_repeated(df)
    assert got.columns == [*df.columns, "chunks_removed"]
    assert remove_repeated(got).columns == got.columns
    out = got.collect()
    assert sorted(((r.doc_id, r.text) for r in out), key=repr) == brute_lines(rows)
    middle = passage.split(". ")[6]
    assert sum(middle in (r.text or "") for r in out) == 1
    clean = {r[0]: r[1] for r in rows if r[0] is not None and r[0] % 3 and r[0] < 60}
    assert all(r.text == clean[r.doc_id] for r in out if r.doc_id in clean)
    assert remove_repeated(df.limit(0)).count() == 0


def test_near_documents(spark):
    rnd = random.Random(31)
    base = [" ".join("".join(rnd.choice("abcdeiou") for _ in range(5)) for _ in range(rnd.randint(150, 300))) for _ in range(40)]
    rows = [(i, t, "aa", 0) for i, t in enumerate(base)]
    for i in range(30):
        w = base[i % 15].split(" ")
        w[rnd.randrange(len(w))] = "changed"
        rows.append((100 + i, " ".join(w), "aa", 0))
    rows += [(200, base[3], "aa", 0), (201, base[3].upper(), None, 0), (202, "", None, 0), (203, None, None, 0), (204, "a b", None, 0), (205, " ".join(sorted(base[3].split(" "))), "x", 0), (200, base[3], "aa", 1), (None, base[4], "aa", 1)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, node long").repartition(4)
    got = sorted(((r.doc_id, r.component_id) for r in simhash.near_documents(df).collect()), key=repr)
    sets = [set(simhash.shingles_of(simhash.words_of(t or ""), 5)) for _, t, *_ in rows]
    near = lambda i, j: (not sets[i] and not sets[j]) or len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])
    part = brute_components(list(range(len(rows))), near)
    want = [(rows[i][0], least([rows[j][0] for j in range(len(rows)) if part[j] == part[i]])) for i in range(len(rows))]
    assert got == sorted(want, key=repr)
    kept = sorted(r.doc_id for r in simhash.drop_near_copies(df).collect())
    assert kept == sorted(d for d, c in want if d == c)
    assert simhash.drop_near_copies(df.limit(0)).count() == 0
