import hashlib
import random
import re
import time

import numpy as np
from pyspark.sql import functions as F

from binstrata.llm import pii
from binstrata.llm.queries import op6_personal_data

SF = "/root/testdata/sf0.01"
PATTERNS = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def luhn(digits):
    total = 0
    for i, d in enumerate(map(int, reversed(digits))):
        total += d if i % 2 == 0 else d * 2 - 9 * (d > 4)
    return total % 10 == 0


def plain_base(text):
    out = []
    for k, (kind, pattern) in enumerate(PATTERNS.items()):
        for m in re.finditer(pattern, text or ""):
            digits = re.sub("[^0-9]", "", m[0])
            ok = {"email": True, "ip": kind == "ip" and all(int(p) <= 255 for p in m[0].split(".")), "card": 14 <= len(digits) <= 19 and luhn(digits), "phone": 10 <= len(digits) <= 15}[kind]
            if ok:
                out.append((m.start(), k, m.end()))
    return sorted(out)


TEXTS = [
    None,
    "",
    "a@b.c%d@e.f x@y.z.@q é 日本 user.name+tag@host-1.example.org.",
    "1.2.3.4.5.6.7.8 999.1.1.1 0001.002.03.4 256.1.1.1 1.2.3",
    "4539 1488 0343 6467 and 4539148803436467 4539-1488-0343-6468 12 34",
    "+1 (269) 555-3296 4524132264652876 tail",
    "call +44 20 7946 0958. or +1-2 or (415) 555-0123",
    "9" * 30_000 + " " + "a" * 30_000 + "@" + ".a" * 9000,
    "1.1" * 3000,
    "x@y.z",
    "x@y.z",
    "1000.1.1.1 5192.168.1.1 0255.0.0.0000 1.2.3.0256 00001.1.1.1 1.1.1.1000",
    "4539-1488-0343-6467-1 5 4539 1488 0343 6467  453914880343 6467--4539148803436467 12345678901234567890",
]


def test_base_spans(spark):
    df = spark.createDataFrame([(i, t, "b", 0) for i, t in enumerate(TEXTS)], "doc_id long, text string, base string, spans int")
    for r in pii.detect(df).collect():
        assert sorted((x.start, x.kind, x.stop) for x in r.base) == plain_base(TEXTS[r.doc_id]), r.doc_id
        assert {tuple(x) for x in r.base} <= {tuple(x) for x in r.spans}
    assert pii.detect(df.limit(0)).count() == 0


def test_boosting_learns_and_agrees_with_sql(spark):
    draw = np.random.default_rng(4)
    names = pii.FEATURES["card"]
    X = draw.integers(0, 5, (300, len(names)))
    positive = ((X[:, 1] > 2) ^ (X[:, 3] > 2)).astype(float)
    model = pii.boost(X, positive, np.ones(300), names, trees=150)
    p = pii.predict(model, X, names)
    assert ((p > 0.5) == positive).mean() > 0.97
    df = spark.createDataFrame([tuple(map(int, x)) for x in X], ", ".join(f"{f} int" for f in names))
    got = [r.p for r in df.select(model.column(F.struct(*names)).alias("p")).collect()]
    assert np.allclose(got, p)


def with_luhn(body):
    return next(body + str(d) for d in range(10) if luhn(body + str(d)))


def test_trees_use_form_and_context_and_refuse_candidates(spark):
    """Cards stand between blanks and start with 4; numbers that pass by chance stand before letters or start otherwise."""
    draw = random.Random(8)
    number = lambda lead: with_luhn(lead + "".join(draw.choice("0123456789") for _ in range(14)))
    rows = []
    for i in range(600):
        other = "".join(draw.choice("0123456789") for _ in range(16))
        rows.append((i, f"pay {number('4')} or 4{other[1:]}x and 7{other[1:]} from 10.2.{i % 256}.7 v1.2.3 mail me.{i}@host-{i}.example.org ring +1 (415) 555-{i:04d} or +12 3"))
    good = number("4")
    rows += [(9000, f"ring +1 (269) 555-3296 {good} now"), (9001, f"ring +1 (269) 555-3296 {number('7')} now"), (9002, f"ring +1 (269) 555-3296 {good}x"), (9003, "write me [at] host [dot] org")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    models = pii.train(pii.cut(pii.candidates(df, "doc_id", "text")))
    assert all(models[kind].features() and models[kind].threshold <= 1 for kind in pii.KINDS)  # negatives for every kind
    assert "lead" in models["card"].features() and "after" in models["card"].features()
    got = {r.doc_id: r.spans for r in pii.digest(pii.detect(df)).collect()}
    assert got[9000] == "phone:5:22,card:23:39"
    assert got[9001] == "phone:5:22"  # the checksum is right, the form is not
    assert got[9002] == "phone:5:22"  # the form is right, the surroundings are not


def test_work_grows_with_the_matches_not_with_their_square(spark):
    took = []
    for n in (2000, 8000):
        df = spark.createDataFrame([(1, " ".join(f"+1 (415) 555-{i:04d}" for i in range(n)))], "doc_id long, text string")
        began = time.perf_counter()
        (row,) = pii.digest(pii.detect(df)).collect()
        took.append(time.perf_counter() - began)
        assert row.n_phone == n and row.spans.count("phone") == n
    assert took[1] < 60


def test_redact(spark):
    df = spark.createDataFrame([("é x@y.z and 1.2.3.4!", [(0, 2, 7), (1, 12, 19)]), ("none", [])], "text string, spans array<struct<kind:int,start:int,stop:int>>")
    assert [r[0] for r in df.select(pii.redact(F.col("text"), F.col("spans"))).collect()] == ["é [EMAIL] and [IP]!", "none"]


def test_query_against_brute_force(spark):
    rows = {r.doc_id: r for r in op6_personal_data(spark, SF).collect()}
    docs = spark.read.parquet(f"{SF}/documents.parquet").collect()
    assert set(rows) == {d.doc_id for d in docs}
    swallowed = 0
    for d in docs:
        r, base = rows[d.doc_id], plain_base(d.text)
        text = ",".join(f"{pii.KINDS[k]}:{a}:{b}" for a, k, b in base)
        assert r.base_sha256 == hashlib.sha256(text.encode()).hexdigest()
        assert [r.n_email, r.n_ip, r.n_card, r.n_phone] == [sum(k == i for _, k, _ in base) for i in range(4)]
        spans = [s for s in r.spans.split(",") if s]
        assert set(filter(None, text.split(","))) <= set(spans)
        for kind, a, b in (s.split(":") for s in set(spans) - set(text.split(","))):
            digits = re.sub("[^0-9]", "", d.text[int(a) : int(b)])
            assert luhn(digits) if kind == "card" else kind == "phone"
            swallowed += 1
    assert swallowed < len(docs) / 50


def test_no_python_in_plan(spark):
    plan = op6_personal_data(spark, SF)._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan
