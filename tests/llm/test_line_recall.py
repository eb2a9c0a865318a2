import random

from rangecube.llm import queries
from rangecube.llm.line_dedup import lines_of

RND = random.Random(77)


def sentence():
    return " ".join("".join(RND.choice("abcdeiou") for _ in range(5)) for _ in range(10)).capitalize() + "."


def spread(sentences):
    return "".join(s + RND.choice(["\n", " ", "\n\n"]) for s in sentences)


def test_planted_passages_go_whole(spark, tmp_path):
    """Passages of 50 to 100 words, each at random places of two documents."""
    docs, planted = [[sentence() for _ in range(RND.randint(3, 20))] for _ in range(120)], []
    for i in range(60):
        passage = [sentence() for _ in range(RND.randint(5, 10))]
        planted += passage
        for d in (docs[i], docs[60 + i]):
            at = RND.randrange(len(d) + 1)
            d[at:at] = passage
    rows = [(i, spread(d), "en", "s", 0) for i, d in enumerate(docs)] + [(200, "\n\n\n\n", "en", "s", 0), (201, "\n \n\n", "en", "s", 0), (202, "Lone line.\n", "en", "s", 0), (203, "Lone line.\n\n\n", "en", "s", 0)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").repartition(4).write.parquet(str(tmp_path / "documents.parquet"))
    out = {r.doc_id: r for r in queries.op1_line_dedup(spark, str(tmp_path)).collect()}
    left = [x.strip() for r in out.values() for x in lines_of(r.text) if x.strip()]
    assert all(left.count(s) == 1 for s in planted)
    assert all(left.count(s) == 1 for d in docs for s in d)
    assert all(out[i].text == rows[i][1] for i in range(60))
    assert all(out[60 + i].chunks_removed == 1 for i in range(60))
    assert all(out[d].text == t for d, t, *_ in rows[120:])
