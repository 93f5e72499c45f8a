import duckdb
import numpy as np
from pyspark.sql import functions as F

from binstrata import workloads
from binstrata.operators import kmeans, quota, sampler
from binstrata.operators.index import count_matrix
from binstrata.workloads.accuracy import PUBLISHED, XYZ
from binstrata.workloads.indexing import TRIPLE_SQL
from binstrata.workloads.registry import carried_sql, finish, picked_sql
from binstrata.workloads.sampling import KEY_SQL, _stratified_sql, kd_sql
from tests.conftest import SF


def moved(rows, centers, iterations):
    """Lloyd's algorithm over an array of rows."""
    centers = np.array(centers, dtype=float)
    for _ in range(iterations):
        near = ((rows[:, None, :] - centers) ** 2).sum(axis=2).argmin(axis=1)
        centers = np.array([rows[near == i].mean(axis=0) if (near == i).any() else c for i, c in enumerate(centers)])
    return centers


def test_center_distances_of_all_samples(spark):
    """All samples against the SQL of each, and jobs for the whole: one for each sample and iteration were 340."""
    spark.sparkContext.setJobGroup("w7", "all samples")
    got = {(r.method, r.den): r.distance for r in workloads.QUERIES["w7_center_distances"](spark, SF).collect()}
    jobs = spark.sparkContext.statusTracker().getJobIdsForGroup("w7")
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    con = duckdb.connect()
    con.execute(f"create view lineitem as select * from '{SF}/lineitem.parquet'")
    read = lambda sql: np.array(con.execute(sql).fetchall(), dtype=float)
    dims = ", ".join(XYZ)
    every = read(finish(TRIPLE_SQL, f"SELECT {dims} FROM triples ORDER BY {KEY_SQL}, rid"))
    start = every[:10]
    whole = moved(every, start, 10)
    want = {}
    for num, den in PUBLISHED.values():
        index = TRIPLE_SQL + f"matrix AS (SELECT bin, sector, CAST(count(*) AS BIGINT) AS ones FROM triples GROUP BY bin, sector),\nquotas AS ({carried_sql(num, den)}),\npicked AS ({picked_sql(rows='triples')}),\n"
        tree = kd_sql("price", ("X", "Y", *XYZ), 7)
        parts = {
            "simple": every[: len(every) * num // den],
            "stratified": read(finish(TRIPLE_SQL + _stratified_sql("triples", "sector", num, den).replace("SELECT r.*, 0 AS bin, sector AS sector FROM triples r", "SELECT r.* REPLACE (0 AS bin) FROM triples r"), f"SELECT {dims} FROM picked")),
            "kdtree": read(finish(tree + _stratified_sql("kd7", "leaf", num, den), f"SELECT {dims} FROM picked")),
            "index": read(finish(index, f"SELECT {dims} FROM picked")),
        }
        for m, rows in parts.items():
            want[m, den] = np.sqrt(((whole - moved(rows, start, 10)) ** 2).sum(axis=1)).mean()
    assert got.keys() == want.keys()
    assert all(abs(got[k] - want[k]) <= 1e-9 * want[k] for k in want), (got, want)
    assert len(jobs) < 170


def test_samples_move_as_each_alone(spark):
    rng = np.random.default_rng(3)
    rows = [(i, int(a), None if i == 7 else int(b), int(m)) for i, (a, b, m) in enumerate(zip(rng.integers(-(10**12), 10**12, 3000), rng.integers(-50, 50, 3000), rng.integers(0, 8, 3000), strict=True))]
    df = spark.createDataFrame(rows, "rid long, a long, b long, mask int").repartition(3)
    start = kmeans.first_centers(df.where("b is not null"), ["a", "b"], 5, 1)
    got = kmeans.lloyd_samples(df, ["a", "b"], 5, 4, start, 4)
    for run, part in enumerate((df, *(df.where(F.col("mask").bitwiseAND(1 << i) != 0) for i in range(4)))):
        assert got[run] == [(r.a, r.b) for r in sorted(kmeans.lloyd(part, ["a", "b"], 5, 4, start).collect())]
    assert kmeans.lloyd_samples(df.limit(0), ["a", "b"], 5, 4, [], 4) == [[]] * 5


def test_marks_of_several_rates_equal_samples(spark):
    rates = [(1, 2), (1, 10), (1, 1), (1, 1000)]
    df = spark.range(4000).select(F.col("id").alias("rid"), (F.col("id") % 37 % 5).cast("int").alias("bin"), (F.col("id") / 400).cast("int").alias("sector")).withColumn("draw", sampler.draws(5))
    coarse = df.withColumn("draw", F.col("draw").bitwiseAND(0))
    for rows, draw in ((df, "draw"), (df, None)):
        ends = sampler.cell_ends(rows, quota.quotas_at(count_matrix(rows), rates, 5), 5, 200, ("rate",), draw)
        marked = sampler.with_marks(rows, ends, len(rates), "draw", 5, 200).select("rid", "marks").collect()
        for i, (num, den) in enumerate(rates):
            assert {r.rid for r in marked if r.marks >> i & 1} == {r.rid for r in sampler.sample(rows, count_matrix(rows), num, den, 5).collect()}
    # rows that all draw the same: the keys decide
    alike = sampler.with_marks(coarse, ends.withColumn("_end", F.lit(0).cast("long")), 1, "draw", 5, 200).where("marks = 1").select("rid").collect()
    assert {r.rid for r in alike} == {r.rid for r in sampler.sample(df, count_matrix(df), 1, 2, 5).collect()}
