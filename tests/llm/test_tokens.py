import random
import zlib
from array import array

from rangecube import _tokenizer_assets as P
import pytest
import tiktoken
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from rangecube.llm.encoding import UnitEncoder, _Library, library_encoder
from rangecube.llm.packing import best_fit, empty_bins, pack_documents
from rangecube.llm.prefix_bpe import EditableText, PieceState, codec, encode_and_decode
from rangecube.llm.token_store import find_documents, read_tokens, round_trip, write_tokens

TEXTS = ["", None, "Hello,  world\n\n x", "l'été   déjà's 12 \t", "a" * 5000, "naïve*** café%%% don't <|endoftext|>", "Straße und ñandú. İx ́y", "a b " * 9000, " lead", "x　 y"]
DOCS = [(i, t, "en", i) for i, t in enumerate(TEXTS)] + [(3, TEXTS[3], None, 1), (None, "no id", None, 2)]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(DOCS, "doc_id long, text string, start string, block long")


def library(name):
    t = Tokenizer.from_file(P.path(name))
    t.encode_special_tokens = True
    return lambda s: t.encode(s or "", add_special_tokens=False).ids


@pytest.mark.parametrize("name,vanish", [("byte_bpe_50k.json", False), ("word_bpe_49k.json", True)])
@settings(max_examples=150, deadline=None)
@given(st.text(st.sampled_from("ab'sé \n\t.,*9_ß́İ漢　<|"), max_size=40))
def test_units_encode_as_whole_texts(name, vanish, text):
    assert list(array("I", library_encoder(P.path(name), vanish).encode(text))) == library(name)(text)


def test_lines_are_encoded_apart():
    """Words on both sides of a line end are known words, not one new unit each time."""
    path = P.path("byte_bpe_50k.json")
    enc, calls = UnitEncoder(_Library(path, False), False), []
    whole = enc.whole.whole

    class Counting:
        def encode(self, text, **options):
            calls.append(text)
            return whole.encode(text, **options)

    enc.whole.whole = Counting()
    words = ["The", "été", "Of", "den", "ñandú", "Retiti", "onst", "Ña"]
    pairs = [f"{a}.\n{b}," for a in words for b in words]
    texts = [f"{' '.join(pairs)} end", "\n".join(pairs), "x.\n".join(pairs) + "\n"]
    odd = ["a\n\nb c\n\n\nd", "a \nb", "a\n b\n", "\nx\ny", "l'\n's don\n't", "a\t\nb c\n\td", "q\n" * 9000 + "q", " \n", "3\n4 %\n%"]
    for text in texts[:2]:
        assert list(array("I", enc.encode(text))) == library("byte_bpe_50k.json")(text)
    assert len(calls) <= 4, calls  # the marks and the line end, however many pairs there are
    for text in [texts[2], *odd, *(f"x {t} y" for t in odd)]:
        assert list(array("I", enc.encode(text))) == library("byte_bpe_50k.json")(text)


def test_token_files(spark, docs, tmp_path):
    got = sorted(((r.doc_id if r.doc_id is not None else -1), r.n_tokens, r.ids_crc32, r.start) for r in round_trip(docs, str(tmp_path / "t")).collect())
    encode, at, want = library("byte_bpe_50k.json"), 0, []
    for d, t, *_ in sorted(DOCS, key=lambda r: -1 if r[0] is None else r[0]):
        ids = encode(t) + [0]
        want.append((-1 if d is None else d, len(ids), zlib.crc32(array("I", ids).tobytes()), at))
        at += len(ids)
    assert got == sorted(want)
    assert {r.doc_id for r in find_documents(spark, str(tmp_path / "t"), [2, 5]).collect()} == {2, 5}
    assert "PushedFilters: [In(doc_id" in find_documents(spark, str(tmp_path / "t"), [2, 5])._jdf.queryExecution().toString()
    write_tokens(docs.limit(0), str(tmp_path / "none"))
    assert read_tokens(spark, str(tmp_path / "none")).count() == 0


def own():
    ranks = codec(P.path("byte_bpe_multi_50k.tiktoken")).bpe.ranks
    return tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})


@settings(max_examples=150, deadline=None)
@given(st.text(st.sampled_from("abthe'sé \n\t.,*9_ß́漢字中文кот　"), max_size=60))
def test_prefix_bpe_is_the_librarys(text):
    c = codec(P.path("byte_bpe_multi_50k.tiktoken"))
    ids = c.encode(text)
    assert ids == own().encode_ordinary(text)
    assert c.decode(ids) == text.encode()


def test_appends_and_edits_are_exact():
    c, rnd, lib = codec(P.path("byte_bpe_multi_50k.tiktoken")), random.Random(3), own()
    piece = PieceState(c.bpe)
    for part in (b"in", b"tern", b"ation", b"alis", b"ation"):
        piece.append(part)
        assert piece.ids() == c.bpe.encode(piece.data)
    for _ in range(60):
        i, j = sorted(rnd.randrange(len(piece.data) + 1) for _ in "ab")
        piece.edit(i, j, bytes(rnd.choice(b"aeintsrl") for _ in range(rnd.randrange(5))) + b"e" * (len(piece.data) < 20))
        assert piece.ids() == c.bpe.encode(piece.data)
    text = EditableText(c.bpe, "The  quick brown fox's  den\n\n was here. " * 3)
    for _ in range(150):
        i, j = sorted(rnd.randrange(len(text.text) + 1) for _ in "ab")
        text.edit(i, min(j, i + 9), "".join(rnd.choice("ab  '\ns9.") for _ in range(rnd.randrange(8))))
        assert text.ids() == lib.encode_ordinary(text.text)


def test_encode_and_decode_rows(docs):
    import hashlib

    lib = own()
    got = {(r.doc_id, r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in encode_and_decode(docs).collect()}
    sha = lambda b: hashlib.sha256(b).hexdigest()
    want = {(d, len(ids := lib.encode_ordinary(t or "")), sha(",".join(map(str, ids)).encode()), sha((t or "").encode())) for d, t, *_ in DOCS}
    assert got == want
    assert encode_and_decode(docs.limit(0)).count() == 0


def test_packing(docs):
    encode = library("word_bpe_49k.json")
    rows = pack_documents(docs).collect()
    assert len({(r.doc_id, r.piece) for r in rows}) >= len(TEXTS)
    bins = {}
    for r in rows:
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for b in bins.values():
        at = 0
        for off, n in sorted(b):
            assert off == at
            at += n
        assert at <= 4096
    by_doc = {}
    for r in rows:
        by_doc.setdefault(r.doc_id, set()).add((r.piece, r.start, tuple(r.ids)))
    for d, t, *_ in DOCS:
        ids = encode(t) + [1]
        assert by_doc[d] == {(k, k * 4096, tuple(ids[k * 4096 : (k + 1) * 4096])) for k in range(-(-len(ids) // 4096))}
    assert pack_documents(docs.limit(0)).count() == 0


def test_local_search_empties_bins():
    rnd = random.Random(5)
    for _ in range(30):
        lengths = [rnd.choice((rnd.randint(1, 100), rnd.randint(20, 60))) for _ in range(80)]
        first = best_fit(lengths, 100)
        after = empty_bins(first, lengths, 100)
        assert sorted(i for b in after for i in b) == list(range(80))
        assert all(sum(lengths[i] for i in b) <= 100 for b in after) and len(after) <= len(first)
    # 4 goes in for 3, which then fits beside 7
    assert sorted(empty_bins([[0, 1], [2], [3]], [5, 3, 7, 4], 10)) == [[0, 3], [1, 2]]
    # 4 and 1 go in for 3, which then fits beside 5
    assert len(empty_bins([[0, 1], [2], [3, 4]], [5, 3, 5, 4, 1], 10)) == 2
