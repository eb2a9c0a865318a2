import random

import corpus_pipeline
from rangecube.llm.simhash import shingles_of, words_of
from test_dedup import brute_components, brute_lines

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def test_stages_against_brute_force(spark, tmp_path):
    rnd = random.Random(41)
    word = lambda: "".join(rnd.choice("abcdeiou") for _ in range(5))
    sentence = lambda: " ".join(word() for _ in range(9)).capitalize() + "." + rnd.choice(["\n", " "])
    rows = [(i, "".join(sentence() for _ in range(rnd.randint(10, 25))), rnd.choice(["en", "de"])) for i in range(50)]
    for i in range(20):
        w = rows[i][1].split(" ")
        w[len(w) // 2] = "changed"
        rows.append((100 + i, " ".join(w), "en"))
    rows += [(200, rows[0][1], "en"), (201, "12 34 !", "en"), (202, None, "en"), (203, "", None), (204, "nur ein satz", None)]
    df = spark.createDataFrame([(d, t, x, "s", len(t or "")) for d, t, x in rows], "doc_id long, text string, lang string, source string, n_chars long")
    df.write.parquet(str(tmp_path / "documents.parquet"))
    seen, docs = {}, spark.read.parquet(str(tmp_path / "documents.parquet"))
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, str(tmp_path))
        if k < 3:
            assert out.columns == COLUMNS
        out.write.parquet(str(tmp_path / str(k)))
        docs = spark.read.parquet(str(tmp_path / str(k)))
        seen[k] = docs.collect()
    assert sorted(r.doc_id for r in seen[0]) == sorted(d for d, t, _ in rows if d not in (201, 202, 203))
    assert all(r.lang for r in seen[0])
    first = [(r.doc_id, r.text) for r in seen[0]]
    assert sorted(((r.doc_id, r.text) for r in seen[1]), key=repr) == [x for x in brute_lines(first) if x[1].strip()]
    assert all(r.n_chars == len(r.text) for r in seen[1])
    second = [(r.doc_id, r.text) for r in seen[1]]
    sets = [set(shingles_of(words_of(t), 5)) for _, t in second]
    part = brute_components(list(range(len(second))), lambda i, j: len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]))
    want = {min(second[j][0] for j in range(len(second)) if part[j] == p) for p in part}
    kept = {r.doc_id for r in seen[2]}
    assert kept == want
    assert {r.doc_id for r in seen[3]} == kept
    assert {(r.doc_id, r.piece, r.length) for r in seen[3]} == {(r.doc_id, r.piece, r.length) for r in corpus_pipeline.run(spark, str(tmp_path)).collect()}
