import random

from binstrata import _tokenizer_assets
import pytest
import tiktoken

from binstrata.llm import bpe, token_counts
from binstrata.llm.queries import op3_token_counts

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def codec():
    return bpe.Codec(bpe.Tables(bpe.read_ranks(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"))), _tokenizer_assets.PATTERN)


def plain_spans(codec, text):
    out, at = [], 0
    raw = text.encode()
    index = [i for i, c in enumerate(text) for _ in c.encode()]
    for token in (codec.bytes_of[i] for i in __import__("numpy").frombuffer(codec.encode(text), dtype="<u4")):
        out.append((index[at], index[at + len(token) - 1] + 1))
        at += len(token)
    assert at == len(raw)
    return out


def plain_count(spans, low, high, rule):
    total = 0
    for a, b in spans:
        inside = max(0, min(b, high) - max(a, low))
        if rule == "start":
            total += low <= a < high
        elif rule == "majority":
            total += 2 * inside > b - a or (2 * inside == b - a and low <= a < high)
        else:
            total += inside / (b - a)
    return total


def test_rules_against_brute_force(codec):
    import numpy as np

    draw = random.Random(5)
    for _ in range(60):
        text = "".join(draw.choice("ab \n\n日é'st1.  ") for _ in range(draw.randint(0, 80)))
        spans = plain_spans(codec, text)
        starts, ends = token_counts.token_spans(codec, text)
        assert list(zip(starts.tolist(), ends.tolist(), strict=True)) == spans
        cuts = sorted(draw.randint(0, len(text)) for _ in range(6))
        low, high = np.array(cuts[:-1]), np.array(cuts[1:])
        for rule in token_counts.RULES:
            counts, _ = token_counts.allocate(starts, ends, low, high, rule)
            assert counts.tolist() == pytest.approx([plain_count(spans, a, b, rule) for a, b in zip(low, high, strict=True)])


def test_lines_cover_the_text():
    for text in ("", "\n", "a", "a\n", "\n\na\n\nb", "a\nb\n"):
        found = token_counts.lines(text)
        assert "".join(text[a:b] for _, a, b in found) == text
        assert len(found) == max(1, len(text.splitlines()))


def test_fields_and_edge_cases(spark):
    tokenizer = bpe.default_tokenizer(spark)
    df = spark.createDataFrame([(1, "title here", None), (2, None, "body"), (3, "é", "日本 " * 20_000), (3, "é", "x")], "doc_id long, title string, name string")
    whole = token_counts.with_fields(df, ["title", "name"])
    rows = token_counts.section_tokens(whole, tokenizer, text_col="text_of_fields", sections_col="sections").collect()
    assert len(rows) == 8 and {r.name for r in rows} == {"title", "name"}
    assert all(r.tokens == 0 for r in rows if r.start == r.stop)
    odd = spark.createDataFrame([(1, "some text", None), (2, None, []), (3, "ab cd", [("x", -5, 99), None, ("y", 4, 2)])], f"doc_id long, text string, s {token_counts.SECTIONS}")
    got = sorted(tuple(r) for r in token_counts.section_tokens(odd, tokenizer, sections_col="s").collect())
    assert [(r[0], r[1], r[5] == r[7]) for r in got] == [(1, -1, True), (2, -1, True), (3, 0, True), (3, 1, False)]
    assert token_counts.section_tokens(odd.limit(0), tokenizer).count() == 0


def test_query_against_reference(spark):
    ranks = bpe.read_ranks(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"))
    reference = tiktoken.Encoding("reference", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    rows = {}
    for r in op3_token_counts(spark, SF).collect():
        rows.setdefault(r.doc_id, []).append(r)
    for d in spark.read.parquet(f"{SF}/documents.parquet").collect():
        ids = reference.encode_ordinary(d.text)
        _, offsets = reference.decode_with_offsets(ids)
        mine = sorted(rows.pop(d.doc_id), key=lambda r: r.section)
        assert mine[0].text_tokens == len(ids) == sum(r.tokens for r in mine)
        assert [r.tokens for r in mine] == [sum(r.start <= o < r.stop for o in offsets) for r in mine]
    assert not rows
