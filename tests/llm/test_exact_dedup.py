import hashlib

import duckdb
from pyspark.sql import functions as F

from binstrata.llm.exact_dedup import exact_duplicates
from binstrata.llm.queries import ORACLES, op9_exact_dedup

SF = "/root/testdata/sf0.001"


def expected(rows, keep):
    groups = {}
    for i, text in rows:
        low = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")
        groups.setdefault(low, []).append(i)
    out = set()
    for text, ids in groups.items():
        best = keep(x for x in ids if x is not None) if any(x is not None for x in ids) else None
        out |= {(i, best, len(ids), i == best, hashlib.sha256(text.encode()).hexdigest()) for i in ids}
    return out


ROWS = [(1, "Same É"), (2, "same É"), (3, "same é"), (4, None), (5, ""), (6, " "), (7, "x" * 100_000), (8, "X" * 100_000), (None, "same É"), (9, "solo"), (9, "solo")]


def test_small_cases_and_collisions(spark):
    df = spark.createDataFrame([(i, t, "k", 1) for i, t in ROWS], "doc_id long, text string, key string, group_size int")
    for keep, best in (("min", min), ("max", max)):
        got = {tuple(r) for r in exact_duplicates(df, keep=keep).collect()}
        assert got == expected(ROWS, best)
        # a hash of one value: all texts collide, and bytes tell them apart
        got = {tuple(r) for r in exact_duplicates(df, keep=keep, key=F.unhex(F.lit("00" * 16))).collect()}
        assert got == expected(ROWS, best)


def test_empty(spark):
    assert exact_duplicates(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_query_equals_sql(spark):
    con = duckdb.connect()
    con.execute(f"create view documents as select * from '{SF}/documents.parquet'")
    want = set(map(tuple, con.execute(ORACLES["op9_exact_dedup"]).fetchall()))
    got = {tuple(r) for r in op9_exact_dedup(spark, SF).collect()}
    assert got == want


def test_no_python_in_plan(spark):
    plan = op9_exact_dedup(spark, SF)._jdf.queryExecution().toString()
    assert "Python" not in plan and "Pandas" not in plan
