import random

from rangecube.llm import simhash
from test_dedup import brute_components, least


def held_against_brute_force(spark, texts):
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4)
    got = sorted((r.doc_id, r.component_id) for r in simhash.near_documents(df).collect())
    sets = [set(simhash.shingles_of(simhash.words_of(t), 5)) for t in texts]
    part = brute_components(list(range(len(texts))), lambda i, j: (not sets[i] and not sets[j]) or len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]))
    assert got == [(i, least([j for j in range(len(texts)) if part[j] == p])) for i, p in enumerate(part)]


def words(rnd, n):
    return ["".join(rnd.choice("abcdeiou") for _ in range(5)) for _ in range(n)]


def changed(rnd, w, n):
    w = list(w)
    for _ in range(n):
        w[rnd.randrange(len(w))] = words(rnd, 1)[0]
    return w


def test_no_near_pair_is_missed(spark):
    """Short and long texts with one word or more changed."""
    rnd = random.Random(5)
    texts = []
    for n in [1, 3, 5, 6, *[20, 30, 50, 100, 200] * 6]:
        w = words(rnd, n)
        texts += [" ".join(w), " ".join([*w[1:], "end"]), " ".join(changed(rnd, w, max(1, n // 50)))]
    held_against_brute_force(spark, [*texts, "", " ", "\n"])


def test_groups_about_the_limit(spark):
    """Many copies of a text whose likenesses lie on both sides of 0.8."""
    rnd = random.Random(6)
    w = words(rnd, 120)
    held_against_brute_force(spark, [" ".join(changed(rnd, w, rnd.randint(1, 4))) for _ in range(150)])


def test_failed_representative(spark):
    """Texts of one fingerprint that aren't like the first but like each other."""
    rnd, texts = random.Random(7), []
    for _ in range(12):
        w = words(rnd, 180)
        blocks = [w[i : i + 6] for i in range(0, len(w), 6)]
        rnd.shuffle(blocks)
        texts += [" ".join(sum(blocks, [])), " ".join(w), " ".join([*w, w[-1]])]
    held_against_brute_force(spark, texts)
