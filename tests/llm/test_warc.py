import gzip
import hashlib
import random

import pytest

from rangecube.llm.common import scratch_path
from rangecube.llm.warc import build_record, gzip_member, read_archives, round_trip, salvage, write_archives

BIG = "<html>é" + "x" * 200
PAGES = [(i, f"http://h/{i}", h, 1) for i, h in enumerate([BIG, "small", "small", None, "", BIG, BIG + "2", "y" * 300_000, "WARC/1.1\r\n" * 40, BIG, "\x1f\x8b\x08" * 50])]
PAGES += [(5, None, BIG, 2), (None, "http://h/n", BIG, 3), (None, "http://h/n", "z" * 150, 3)]


@pytest.fixture(scope="module")
def pages(spark):
    return spark.createDataFrame(PAGES, "page_id long, url string, html string, digest long").repartition(3)


def test_round_trip(pages):
    got = sorted((tuple(r) for r in round_trip(pages).collect()), key=repr)
    want = []
    for p, _, h, _ in PAGES:
        b = (h or "").encode()
        first = min((q for q, _, g, _ in PAGES if g == h and q is not None), default=None)
        again = len(b) >= 100 and first is not None and p is not None and first != p
        want.append((p, len(b), hashlib.sha256(b).hexdigest(), "revisit" if again else "response", first if again else None))
    assert got == sorted(want, key=repr)
    assert round_trip(pages.limit(0)).count() == 0


def test_files_are_gzip_members_that_roll(spark, pages):
    folder = scratch_path(spark, "warc-test")
    files = write_archives(pages.coalesce(1), folder, roll=2000)
    assert files.count() > 2 and files.agg({"records": "sum"}).first()[0] == len(PAGES)
    for r in files.collect():
        assert gzip.open(r.path).read().count(b"WARC-Record-ID") == r.records
    rows = read_archives(files, folder).collect()
    assert sorted(r.payload.decode() for r in rows if r.record_type == "response" and r.url == "http://h/7") == ["y" * 300_000]
    plain = write_archives(pages, scratch_path(spark, "warc-plain"), compress=False)
    assert read_archives(plain, plain._folder).where("gap is null").count() == len(PAGES)


@pytest.mark.parametrize("compress", [True, False])
def test_salvage(compress):
    rnd = random.Random(6)
    recs = []
    for i in range(12):
        body = bytes(rnd.randrange(256) for _ in range(400)) + (b"WARC/1.1\r\n" if i % 4 == 0 else b"\x1f\x8b\x08")
        rec = build_record(i, f"http://h/{i}", body, hashlib.sha256(body).hexdigest(), None, False)
        recs.append(gzip_member(rec) if compress else rec)
    starts = [sum(map(len, recs[:i])) for i in range(13)]
    whole = b"".join(recs)
    read = lambda d: [(x[3]["warc-record-id"], x[1], x[2]) if x[0] == "record" else ("gap", x[1], x[2]) for x in salvage(d)]
    assert read(whole) == [(f"<urn:x-page:{i}>", starts[i], starts[i + 1]) for i in range(12)]
    hurt = bytearray(whole)
    at = starts[4] + len(recs[4]) // 2
    hurt[at : at + 8] = bytes(8)
    got = read(bytes(hurt))
    assert [g for g in got if g[0] != "gap"] == [(f"<urn:x-page:{i}>", starts[i], starts[i + 1]) for i in range(12) if i != 4]
    assert [g for g in got if g[0] == "gap"] == [("gap", starts[4], starts[5])]
    cut = whole[: starts[6] - 20] + b"noise" + whole[starts[7] :]
    names = [g[0] for g in read(cut)]
    assert names == [f"<urn:x-page:{i}>" for i in range(5)] + ["gap"] + [f"<urn:x-page:{i}>" for i in range(7, 12)]
    assert read(b"") == [] and read(b"junk") == [("gap", 0, 4)]
