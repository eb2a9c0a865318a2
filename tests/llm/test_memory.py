import pyarrow as pa
from rangecube.llm import encoding, language_id
from rangecube.llm.common import small_batches


def test_batches_are_bounded_by_bytes(spark):
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    was = spark.conf.get(name, None)

    def sizes(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([b.num_rows]), pa.array([b.nbytes])], ["n", "bytes"])

    texts = spark.range(6000, numPartitions=1).selectExpr("repeat('x', 2000) AS text")
    with small_batches(spark, 1 << 20):
        seen = texts.mapInArrow(sizes, "n long, bytes long").collect()
    assert sum(r.n for r in seen) == 6000 and max(r.bytes for r in seen) <= 1.1 * (1 << 20)
    assert spark.conf.get(name, None) == was


def test_released_tasks_give_all_rows():
    freed = []
    run = encoding.released(lambda batches: (b for b in batches))
    encoding_release, encoding.release = encoding.release, lambda: freed.append(1)
    try:
        assert list(run([1, 2, 3])) == [1, 2, 3] and freed == [1]
    finally:
        encoding.release = encoding_release


def test_counting_frees_dictionaries_and_takes_few_texts_at_a_time(monkeypatch):
    texts = [f"wort {i % 7} und mehr davon" for i in range(900)]
    batch = pa.RecordBatch.from_arrays([pa.array(["de", "en", "de"] * 300), pa.array(texts)], ["lang", "text"])
    want: dict = {}
    for lang, text in zip(batch.column(0).to_pylist(), texts):
        for g in language_id.grams(text).tolist():
            want[lang, g] = want.get((lang, g), 0) + 1
    most, concat = [], language_id.np.concatenate
    monkeypatch.setattr(language_id.np, "concatenate", lambda xs, *a, **k: most.append(len(xs)) or concat(xs, *a, **k))
    encoding._KEPT["held"] = 1
    rows = [r for b in language_id._count([batch]) for r in b.to_pylist()]
    assert not encoding._KEPT and max(most) <= 200
    assert {(r["lang"], r["gram"]): r["n"] for r in rows} == want and len(rows) == len(want)
