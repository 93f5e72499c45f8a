import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from binstrata.llm import toxicity
from binstrata.llm.common import held_out
from binstrata.llm.queries import op4_toxicity

SF = "/root/testdata/sf0.01"


def test_score_counts_pairs():
    machine = toxicity.Machine(np.arange(3), -1.0, np.array([0.5, 0.25, 2.0]), np.array([[1.0, 2.0], [3.0, -1.0], [0.5, 0.5]]))
    pairs = (1 * 3 + 2 * -1) + (1 * 0.5 + 2 * 0.5) + (3 * 0.5 + -1 * 0.5)
    assert machine.score([0, 1, 2]) == pytest.approx(1 / (1 + np.exp(-(-1.0 + 2.75 + pairs))))
    assert machine.score([]) == pytest.approx(1 / (1 + np.e))


def test_learns_a_pair_that_no_sum_of_weights_gives():
    # label 1 exactly if one of the two terms is present: the two together count for less
    rows = [[], [0], [1], [0, 1]] * 60
    labels = np.array([0, 1, 1, 0] * 60, dtype=float)
    machine = toxicity.Machine(np.arange(2), *toxicity.fit(rows, labels, 2, epochs=400))
    assert [machine.score(r) > 0.5 for r in ([], [0], [1], [0, 1])] == [False, True, True, False]


def test_edge_cases(spark):
    docs = [(i, ("you vile fool" if i % 2 else "a fine day") + f" w{i}", "x") for i in range(60)] + [(100, None, "x"), (101, "", "x"), (102, "VILE " * 50_000, "x"), (102, "VILE " * 50_000, "x")]
    labels = [(i, i % 2) for i in range(60)] + [(100, 1), (5, 1), (999, 1), (7, None)]
    df = spark.createDataFrame(docs, "doc_id long, text string, score string")
    machine = toxicity.train(df, spark.createDataFrame(labels, "doc_id long, toxic int"))
    got = toxicity.score(df, machine).collect()
    assert len(got) == len(docs)
    by = {r.doc_id: r.score for r in got}
    assert by[1] > 0.5 > by[0] and by[102] > 0.5 and by[100] == by[101]
    assert all(0 <= r.score <= 1 for r in got)
    assert toxicity.score(df.limit(0), machine).count() == 0
    nothing = toxicity.train(df, spark.createDataFrame([], "doc_id long, toxic int"))
    assert all(r.score < 1e-6 for r in toxicity.score(df, nothing).collect())


def test_held_out_accuracy(spark):
    rows = {r.doc_id: r for r in op4_toxicity(spark, SF).collect()}
    assert all(r.held_out == (zlib.crc32(str(i).encode()) % 4 == 2) and r.predicted == int(r.score >= 0.3) for i, r in rows.items())
    marks = [(r.toxic, rows[r.doc_id].predicted) for r in spark.read.parquet(f"{SF}/labels.parquet").collect() if rows[r.doc_id].held_out]
    assert sum(t == p for t, p in marks) / len(marks) >= 0.9
    assert not any(p for t, p in marks if not t)


def test_score_means_the_same_when_the_sample_is_bounded(spark):
    """One label in ten; where texts tell nothing the score is that share, however many rows are fitted."""
    docs = spark.createDataFrame([(i, "same words in every text") for i in range(2000)], "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 10 == 0)) for i in range(2000)], "doc_id long, toxic int")
    for max_rows in (16_000, 300):
        machine = toxicity.train(docs, labels, max_rows=max_rows)
        slots = toxicity.Reader({b: i for i, b in enumerate(machine.buckets.tolist())}).read("same words in every text")
        assert 0.05 < machine.score(slots) < 0.2


def test_query_against_brute_force(spark):
    """Terms, weights and all pairs of factors worked out one by one; held-out labels change nothing."""
    sf = "/root/testdata/sf0.001"
    docs, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    machine = toxicity.train(docs.where(~held_out()), labels.where(~held_out()))
    turned = labels.withColumn("toxic", F.when(held_out(), 1 - F.col("toxic")).otherwise(F.col("toxic")))
    again = toxicity.train(docs.where(~held_out()), turned.where(~held_out()))
    assert again.bias == machine.bias and np.array_equal(again.weights, machine.weights)
    slot_of = {b: i for i, b in enumerate(machine.buckets.tolist())}
    got = {r.doc_id: r for r in op4_toxicity(spark, sf).collect()}
    for d in docs.collect():
        found = set()
        for word in re.findall(r"[^\W\d_]+", (d.text or "").lower()):
            parts = ["=" + word, *("^" + word[:n] for n in range(3, 7) if len(word) > n), *(word[i : i + 5] for i in range(len(word) - 4))]
            found |= {slot_of[b] for b in (zlib.crc32(p.encode()) % toxicity.BUCKETS for p in parts) if b in slot_of}
        near = machine.factors[sorted(found)] @ machine.factors[sorted(found)].T
        z = machine.bias + sum(machine.weights[i] for i in found) + float(np.triu(near, 1).sum())
        assert got[d.doc_id].score == pytest.approx(1 / (1 + np.exp(-np.clip(z, -30, 30))), abs=1e-9)
        assert got[d.doc_id].predicted == int(got[d.doc_id].score >= 0.3)
