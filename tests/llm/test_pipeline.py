import hashlib
import re

import numpy as np
from binstrata import _tokenizer_assets
import tiktoken
from pyspark.sql import functions as F

import corpus_pipeline
from binstrata.llm import bpe, mixing, simhash, toxicity
from binstrata.llm.common import held_out

SF = "/root/testdata/sf0.001"


def plain_shingles(text):
    """The set of five-word shingles; a text of fewer words is one, one without words has none."""
    words = [w for w in "".join(" " if c in " \t\n\x0b\x0c\r" else c for c in low(text)).split(" ") if w]
    return {" ".join(words[i : i + 5]) for i in range(max(1, len(words) - 4))} if words else set()


def plain_classes(items, ids, alike):
    least = list(ids)
    changed = True
    while changed:
        changed = False
        for i in range(len(items)):
            for j in range(i):
                if least[i] != least[j] and alike(items[i], items[j]):
                    least[i] = least[j] = min(least[i], least[j])
                    changed = True
    return least


def low(text):
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")


def test_first_words(spark):
    df = spark.createDataFrame([(" a  b\nc ", 2), ("one", 1), ("x y", 2), ("x y", 0)], "t string, n int")
    assert [r[0] for r in df.select(mixing.first_words(F.col("t"), F.col("n"))).collect()] == [" a  b", "one", "x y", ""]


def test_stages_against_brute_force(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = {r.doc_id: r for r in docs.collect()}
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    machine = toxicity.train(docs.where(~held_out()), labels.where(~held_out()))
    reader = toxicity.Reader({b: i for i, b in enumerate(machine.buckets.tolist())})
    stage = [f for _, f in corpus_pipeline.STAGES]

    clean = stage[0](spark, docs, SF)
    assert clean.columns == docs.columns
    kept = {i for i, r in rows.items() if machine.score(reader.read(r.text)) < 0.3}
    assert {r.doc_id for r in clean.collect()} == kept

    unique = stage[1](spark, clean, SF)
    last = {}
    for i in sorted(kept):
        last[low(rows[i].text)] = i
    assert sorted(r.doc_id for r in unique.collect()) == sorted(last.values())

    apart = stage[2](spark, unique, SF).cache()
    ids = sorted(last.values())
    sets = [plain_shingles(rows[i].text) for i in ids]
    alike = lambda a, b: len(a & b) >= 0.8 * len(a | b) - 1e-9
    assert sorted(r.doc_id for r in apart.collect()) == sorted(set(plain_classes(sets, ids, alike)))

    mixed = stage[3](spark, apart, SF)
    taken = {r.doc_id: r for r in mixing.mix(apart).collect()}
    words = {}
    for r in mixed.collect():
        words.setdefault(r.doc_id, []).append(len(re.findall(r"[^\x20\x09-\x0D]+", r.text)))
        assert rows[r.doc_id].text.startswith(r.text)
    assert {i: sum(w) for i, w in words.items()} == {i: r.taken for i, r in taken.items() if r.taken}

    reference = tiktoken.Encoding("reference", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=bpe.read_ranks(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")), special_tokens={})
    want = []
    for r in mixed.collect():
        ids = reference.encode_ordinary(r.text)
        want.append((r.doc_id, len(ids), hashlib.sha256(np.array(ids, dtype="<u4").tobytes()).hexdigest(), hashlib.sha256(r.text.encode()).hexdigest()))
    assert sorted(tuple(r) for r in stage[4](spark, mixed, SF).collect()) == sorted(want)
    assert sorted(tuple(r) for r in corpus_pipeline.run(spark, SF).collect()) == sorted(want)


def test_similar_documents(spark):
    base = [f"w{i}" for i in range(300)]
    near = [" ".join([*base[:k], "changed", *base[k + 1 :]]) for k in range(0, 300, 10)]
    other = [" ".join(f"u{j}x{i}" for i in range(300)) for j in range(20)]
    half = " ".join([*base[:150], *(f"v{i}" for i in range(150))])
    texts = [" ".join(base), *near, *other, half, None, "", "one two", "one two", "one three"]
    df = spark.createDataFrame([(i, t, "k") for i, t in enumerate(texts)], "doc_id long, text string, fps string")
    got = {r.doc_id: r.component_id for r in simhash.similar_documents(df).collect()}
    assert all(got[i] == 0 for i in range(31))  # one group of near copies
    assert all(got[i] == i for i in range(31, 52))  # others, and one that shares half
    assert (got[53], got[55], got[56]) == (52, 54, 56)
    assert simhash.similar_documents(df.limit(0)).count() == 0


def test_odd_rows(spark):
    rows = [(1, None, None, None, None), (2, "", "en", "a", 0), (3, "same text here", "en", "a", 1), (4, "SAME text here", "en", "a", 1), (4, "SAME text here", "en", "a", 1), (5, "x " * 30_000, None, "b", 2)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, df.limit(0), SF).count() == 0
        df = spark.createDataFrame(stage(spark, df, SF).collect() or [], stage(spark, df, SF).schema)
    assert {r.doc_id for r in df.collect()} == {4, 5}


def test_null_and_repeated_ids(spark):
    """Decisions are made for rows, not for all rows of an id."""
    long = " ".join(f"w{i}" for i in range(40))
    rows = [(None, "Same text", 0), (None, "unique one", 0), (None, long, 0), (3, "same text", 0), (5, "other a", 0), (5, "other b", 0), (7, "OTHER A", 0), (8, long + " more", 0), (9, "y", 0), (9, "y", 0), (9, "Y", 0)]
    df = spark.createDataFrame([(i, t, "en", "s", n) for i, t, n in rows], "doc_id long, text string, lang string, source string, n_chars long")
    unique = corpus_pipeline.drop_copies(spark, df, SF)
    kept = [(r.doc_id, r.text) for r in unique.collect()]
    assert sorted(kept, key=str) == sorted([(None, "unique one"), (None, long), (3, "same text"), (5, "other b"), (7, "OTHER A"), (8, long + " more"), *[x for x in kept if x[0] == 9]], key=str)
    assert len([x for x in kept if x[0] == 9]) == 1
    near = [(r.doc_id, r.text) for r in corpus_pipeline.drop_near_copies(spark, unique, SF).collect()]
    assert sorted(set(kept) - set(near), key=str) == [(8, long + " more")]
