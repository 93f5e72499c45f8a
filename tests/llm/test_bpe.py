import hashlib
import random

import numpy as np
from binstrata import _tokenizer_assets
import pytest
import tiktoken

from binstrata.llm import bpe
from binstrata.llm.queries import op1_byte_bpe

VOCABULARY = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")


@pytest.fixture(scope="module")
def pair():
    ranks = bpe.read_ranks(VOCABULARY)
    reference = tiktoken.Encoding("reference", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    return bpe.Codec(bpe.Tables(ranks), _tokenizer_assets.PATTERN, bpe.newer_symbols()), reference


def ids(codec, text):
    return np.frombuffer(codec.encode(text), dtype="<u4").tolist()


def test_random_texts_match_merging(pair):
    codec, reference = pair
    draw = random.Random(7)
    for alphabet in ("ab", "the and ing tion", "éèñ日本語  ", "0123 .,;!?'s't", "aAbB\n\r\t  "):
        for _ in range(400):
            text = "".join(draw.choice(alphabet) for _ in range(draw.randint(0, 60)))
            assert ids(codec, text) == reference.encode_ordinary(text)


def test_every_code_point_is_cut_as_by_tiktoken(pair):
    """Letters and numbers that one engine knows and the other does not, beside letters, numbers, blanks and marks."""
    codec, reference = pair
    for low in range(0, 0x110000, 0x1000):
        some = [chr(c) for c in range(low, low + 0x1000) if not 0xD800 <= c < 0xE000]
        text = "".join(f"a{c} {c}1{c}{c}." for c in some)
        assert ids(codec, text) == reference.encode_ordinary(text), hex(low)


def test_long_piece_and_empty(pair):
    codec, reference = pair
    text = "ababcabcd" * 5000
    assert ids(codec, text) == reference.encode_ordinary(text)
    assert ids(codec, "") == ids(codec, None) == []
    assert codec.decode(codec.encode(text)).decode() == text


def test_small_vocabulary_with_unreachable_entry():
    ranks = {bytes([i]): i for i in range(256)} | {b"ab": 256, b"bc": 257, b"abc": 258, b"xyz": 259}
    codec = bpe.Codec(bpe.Tables(ranks), r"\S+|\s+")
    assert 259 not in codec.halves
    assert codec.encode_piece(b"xyz") == [259]  # a whole piece
    assert codec.encode_piece(b"xyza") == [120, 121, 122, 97]  # merging never forms it inside
    assert codec.encode_piece(b"abc") == [258]
    assert codec.encode_piece(b"bcab") == [257, 256]


def test_columns_and_round_trip(spark, pair):
    _, reference = pair
    texts = ["It's  a\n\ntest ", None, "", "É日" * 50, "same", "same"]
    df = spark.createDataFrame([(i, t, "x", i) for i, t in enumerate(texts)], "doc_id long, text string, ids string, n_tokens long")
    tokenizer = bpe.default_tokenizer(spark)
    encoded = bpe.encode_documents(df, tokenizer)
    got = {r.doc_id: r.ids for r in encoded.collect()}
    assert got == {i: reference.encode_ordinary(t or "") for i, t in enumerate(texts)}
    back = {r.doc_id: bytes(r.bytes).decode() for r in bpe.decode_documents(encoded, tokenizer).collect()}
    assert back == {i: t or "" for i, t in enumerate(texts)}
    assert bpe.round_trip(df.limit(0), tokenizer).count() == 0


def test_query_against_reference(spark, pair):
    _, reference = pair
    sf = "/root/testdata/sf0.001"
    texts = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    rows = op1_byte_bpe(spark, sf).collect()
    assert {r.doc_id for r in rows} == set(texts)
    for r in rows:
        want = reference.encode_ordinary(texts[r.doc_id])
        assert r.n_tokens == len(want)
        assert r.ids_sha256 == hashlib.sha256(np.array(want, dtype="<u4").tobytes()).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256(texts[r.doc_id].encode()).hexdigest()
