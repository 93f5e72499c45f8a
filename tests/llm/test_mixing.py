import duckdb
import pytest
from pyspark.sql import functions as F

from binstrata.llm.mixing import mix, schedule, targets
from binstrata.llm.queries import ORACLES, op10_mix_sources

SF = "/root/testdata/sf0.001"


def plain_targets(sizes, weights=(3, 1, 2)):
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = {s: weights[i % 3] for i, s in enumerate(names)}
    goal, left, open_ = {}, 1.5 * sum(sizes.values()), set(names)
    while open_:
        unit = left / sum(weight[s] for s in open_)
        full = {s for s in open_ if unit * weight[s] > 2 * sizes[s]}
        for s in full or open_:
            goal[s] = 2 * sizes[s] if full else unit * weight[s]
            left -= goal[s] if full else 0
        open_ -= full or set(open_)
    return goal


def test_targets(spark):
    for sizes in ({"a": 100, "b": 5000, "c": 700, None: 30, "": 9}, {"a": 10}, {"x": 0, "y": 4}, {"x": 0}):
        df = spark.createDataFrame([(s, n) for s, n in sizes.items()], "source string, size long")
        got = {r.source: r.target for r in targets(df).collect()}
        want = plain_targets(sizes)
        assert got.keys() == want.keys()
        for s in want:
            assert got[s] == pytest.approx(want[s])


def test_schedule_is_even(spark):
    df = spark.createDataFrame([("a", 40_000), ("b", 60_000), ("c", 100_000)], "source string, size long")
    goals = targets(df)
    share = {r.no: r.target for r in goals.collect()}
    rows = schedule(goals, slots=4096).orderBy("slot").collect()
    seen = dict.fromkeys(share, 0)
    for r in rows:
        assert r["rank"] == seen[r.no]
        seen[r.no] += 1
        for no in share:
            assert abs(seen[no] - share[no] / sum(share.values()) * r.slot) < 8


def test_edge_cases(spark):
    rows = [(0, None, "a"), (1, "", "a"), (2, "one two three", None), (3, "x " * 40_000, "a"), (4, "w " * 10, "b"), (4, "w " * 10, "b"), (5, "u v", "b"), (6, " \t", "c")]
    df = spark.createDataFrame([(*r, 7) for r in rows], "doc_id long, text string, source string, taken int")
    out = mix(df).collect()
    assert sorted(r.doc_id for r in out) == [0, 1, 2, 3, 4, 4, 5, 6]
    assert {r.doc_id: r["size"] for r in out} == {0: 0, 1: 0, 2: 3, 3: 40_000, 4: 10, 5: 2, 6: 0}
    assert all(0 <= r.taken <= 2 * r["size"] for r in out)
    for source in ("a", "b", None):
        ids = [i for i, _, s in rows if s == source]
        mine = [r for r in out if r.doc_id in ids]
        assert abs(sum(r.taken for r in mine) - mine[0].target) <= 4
    assert mix(df.limit(0)).count() == 0


def test_query_equals_sql(spark):
    con = duckdb.connect()
    con.execute(f"create view documents as select * from '{SF}/documents.parquet'")
    want = con.execute(ORACLES["op10_mix_sources"]).fetchall()
    rows = op10_mix_sources(spark, SF)
    assert rows.columns == ["doc_id", "size", "source_size", "target", "taken"]
    assert {tuple(r) for r in rows.collect()} == set(want)
    near = rows.join(spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "source"), "doc_id").groupBy("source").agg(F.sum("taken").alias("taken"), F.max("target").alias("target")).collect()
    assert all(abs(r.taken - r.target) <= 0.01 * r.target + 2 for r in near)
