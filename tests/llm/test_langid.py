import collections
import itertools
import re
import zlib

import numpy as np

from binstrata.llm import langid
from binstrata.llm.queries import op8_language

SF = "/root/testdata/sf0.01"


def plain_best(scores, penalty):
    best = None
    for path in itertools.product(range(scores.shape[1]), repeat=len(scores)):
        total = sum(scores[i, s] for i, s in enumerate(path)) - penalty * sum(a != b for a, b in itertools.pairwise(path))
        best = total if best is None else max(best, total)
    return best


def test_viterbi_is_best_over_all_paths():
    draw = np.random.default_rng(2)
    lengths = np.array([0, 5, 1, 7, 3, 0, 6])
    scores = draw.normal(size=(lengths.sum(), 3)) * 3
    labels = langid.viterbi(scores, lengths, 1.5)
    at = 0
    for n in lengths:
        part, path = scores[at : at + n], labels[at : at + n].tolist()
        got = sum(part[i, s] for i, s in enumerate(path)) - 1.5 * sum(a != b for a, b in itertools.pairwise(path))
        assert n == 0 or abs(got - plain_best(part, 1.5)) < 1e-9
        at += n


def test_scripts():
    assert [langid.script(w) for w in ("Word", "слово", "λέξη", "漢字", "かな", "ƿ", "ꙮ")] == ["latin", "cyrillic", "greek", "han", "kana", "latin", "other"]


def test_mixed_text_and_edge_cases(spark):
    learn = [(i, t, la) for i in range(20) for t, la in (("the house and the garden with flowers", "en"), ("das schöne haus und der garten mit blumen", "de"), ("это дом и сад с цветами", "ru"))]
    df = spark.createDataFrame(learn, "doc_id long, text string, lang string")
    model = langid.train(df.unionByName(spark.createDataFrame([(1, None, "en"), (2, "x", None)], df.schema)))
    assert model.languages == ["de", "en", "ru"]
    texts = ["the garden and the house with the flowers das haus und der garten mit der blumen", "это сад the", None, "", "12 -- 34", "İ the house and the garden", "the house " * 40_000, "½ ² Ⅷ ௰", "½house² and Ⅷgarden"]
    rows = spark.createDataFrame([(i, t, "zz", "s") for i, t in enumerate(texts)], "doc_id long, text string, lang_pred string, spans string")
    got = {r.doc_id: r for r in langid.identify(rows, model).collect()}
    assert [s.lang for s in got[0].spans] == ["en", "de"]
    assert texts[0][got[0].spans[0].start : got[0].spans[0].end] == "the garden and the house with the flowers"
    assert got[1].lang_pred == "ru" and {s.lang for s in got[1].spans} <= {"ru", "en"}
    assert [got[i].lang_pred for i in (2, 3, 4)] == ["und"] * 3 and got[3].score == 0.0
    assert got[5].lang_pred == "en" and got[5].spans[-1].end == len(texts[5])
    assert got[6].lang_pred == "en" and got[6].score == 1.0
    assert (got[7].lang_pred, got[7].score, got[7].spans) == ("und", 0.0, [])  # numbers, no letters
    assert got[8].lang_pred == "en" and got[8].spans[0].start == 1
    nothing = langid.train(df.limit(0))
    assert {r.lang_pred for r in langid.identify(rows, nothing).collect()} == {"und"}
    assert langid.identify(rows.limit(0), model).count() == 0


def test_held_out_accuracy(spark):
    docs = {r.doc_id: r.lang for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    rows = op8_language(spark, SF).collect()
    assert {r.doc_id for r in rows} == set(docs)
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) and 0 <= r.score <= 1 for r in rows)
    marks = [r.lang_pred == docs[r.doc_id] for r in rows if r.held_out]
    assert sum(marks) / len(marks) >= 0.97


def test_query_against_brute_force(spark):
    """Counts, scores and the best sequence worked out text by text, without what the query shares between words."""
    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet").collect()
    words_of = lambda t: [w.lower() for w in re.findall(r"[^\W\d_]+", t or "") if w.isalpha()]
    marks = lambda w: [*w, *(f"^{w}$"[i : i + 2] for i in range(len(w) + 1)), *(f"^{w}$"[i : i + 3] for i in range(len(w)))]
    counts, letters = {}, {}
    for d in docs:
        if d.lang is not None and zlib.crc32(str(d.doc_id).encode()) % 4 != 2:
            for w in words_of(d.text):
                mine = counts.setdefault(d.lang, collections.Counter())
                mine.update(zlib.crc32(m.encode()) % langid.BUCKETS for m in marks(w))
                letters[d.lang, langid.script(w)] = letters.get((d.lang, langid.script(w)), 0) + len(w)
    langs = sorted(counts)
    total = {la: sum(counts[la].values()) + 0.1 * langid.BUCKETS for la in langs}
    every = {s: max(1, sum(letters.get((la, s), 0) for la in langs)) for s in langid.SCRIPT_NAMES}
    got = {r.doc_id: r for r in op8_language(spark, sf).collect()}
    agree = 0
    for d in docs:
        found = words_of(d.text)
        if not found:
            assert got[d.doc_id].lang_pred == "und"
            agree += 1
            continue
        scores = np.array([[sum(np.log((counts[la][zlib.crc32(m.encode()) % langid.BUCKETS] + 0.1) / total[la]) for m in marks(w)) for la in langs] for w in found])
        fit = np.array([[letters.get((la, langid.script(w)), 0) / every[langid.script(w)] >= 0.002 for la in langs] for w in found])
        scores = np.where(fit | ~fit.any(axis=1, keepdims=True), scores, scores.min(axis=1, keepdims=True) - 1000)
        best, came = scores[0], []
        for row in scores[1:]:
            came.append([i if best[i] >= best.max() - 12.0 else int(best.argmax()) for i in range(len(langs))])
            best = np.maximum(best, best.max() - 12.0) + row
        labels = [int(best.argmax())]
        for back in reversed(came):
            labels.append(back[labels[-1]])
        share = np.bincount(labels[::-1], weights=[len(w) for w in found], minlength=len(langs))
        agree += got[d.doc_id].lang_pred == langs[int(share.argmax())] and abs(got[d.doc_id].score - share.max() / share.sum()) < 1e-9
    assert agree >= len(docs) - 1  # scores are held as 32-bit floats in the query
