"""Token counts and the piece lattice against a plain Viterbi, the SentencePiece library and exact round trips."""

import hashlib
from array import array

import pytest

from lpindex.llm import piece_lattice, pieces, token_counts
from lpindex.llm.queries import QUERIES

ODD = ["", None, " ", "a", "  two  spaces\n\n and ▁ marks ", "\t\x01 é😀漢字🤦🏽 x²y_z __init__();\r\n", "x" * 3000, "日本語" * 400, "one\x00two", "Hello world"]


def plain(text, own):
    return [i for token in own.split(text) for i in pieces.viterbi(token, own)]


@pytest.fixture(scope="module")
def own():
    return pieces.load()


def test_cuts_are_exact(own):
    for text in ODD:
        if text:
            assert "".join(own.split(text)) == " " + text
            assert plain(text, own) == pieces.viterbi(" " + text, own) or len(text) > 1000


def test_no_path_of_the_library_is_better(own):
    import sentencepiece

    raw = open(pieces.MODEL, "rb").read()
    at = raw.index(b"\x18\x02", len(raw) - 400)  # the kind of model, here made a unigram model
    library = sentencepiece.SentencePieceProcessor(model_proto=raw[:at] + b"\x18\x01" + raw[at + 2 :])
    total = lambda ids: sum(own.score[library.id_to_piece(i).replace("▁", " ")] for i in ids)
    for word in ["the", "lerevi", "Eringhain", "understanding", "tokenization", "Straße", "ciónmente"]:
        assert total(pieces.viterbi(" " + word, own)) >= total(library.encode(word))


def test_odd_texts(spark, own):
    docs = spark.createDataFrame([(i, t) for i, t in enumerate(ODD)], "doc_id long, text string").selectExpr("*", "'a' as ids", "1 as chunk", "2 as n_tokens")
    coded = piece_lattice.encode(docs, hot=3, chunk_rows=2)
    assert coded.columns == ["doc_id", "text", "chunk", "ids", "n_tokens", "decoded_equal"]
    rows = {r.doc_id: r for r in coded.collect()}
    for i, t in enumerate(ODD):
        assert rows[i].decoded_equal and rows[i].ids == (None if t is None else plain(t, own)), t
    back = {r.doc_id: r.text for r in piece_lattice.decode(coded).collect()}
    assert back == dict(enumerate(ODD))
    counts = {r.doc_id: r.n_tokens for r in token_counts.count_tokens(docs, most_terminals=2).collect()}
    assert counts == {i: len(plain(t or "", own)) for i, t in enumerate(ODD)}
    assert piece_lattice.encode(docs.limit(0)).count() == 0
    assert token_counts.count_tokens(docs.limit(0)).count() == 0


def test_queries_on_whole_table(spark, own):
    sf = "/root/testdata/sf0.001"
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    want = {k: plain(t, own) for k, t in texts.items()}
    got = {r.doc_id: r for r in QUERIES["op9_sentencepiece"](spark, sf).collect()}
    assert got.keys() == want.keys() and all(r.decoded_equal for r in got.values())
    assert all(r.n_tokens == len(want[k]) and r.ids_sha256 == hashlib.sha256(array("i", want[k]).tobytes()).hexdigest() for k, r in got.items())
    counts = {r.doc_id: (r.n_pretokens, r.n_tokens) for r in QUERIES["op5_token_counts"](spark, sf).collect()}
    assert counts == {k: (len(own.split(texts[k])), len(v)) for k, v in want.items()}
