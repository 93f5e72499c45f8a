import datetime as dt

import pytest
from pyspark.sql import functions as F

from binstrata.operators.index import build_index, positions
from binstrata.streaming import counts

def _bin():
    return F.expr("cast(v div 10 as int)")


@pytest.fixture
def files(spark, tmp_path):
    start = dt.datetime(2024, 1, 1)
    rows = [(i, start + dt.timedelta(minutes=20 * i), i * 7 % 50) for i in range(300)]
    for part in range(5):
        mine = rows[part * 60 : part * 60 + 60]
        again = rows[part * 60 - 3 : part * 60] if part else []
        spark.createDataFrame(mine + again, "rid long, ts timestamp, v long").coalesce(1).write.parquet(str(tmp_path / "in" / f"p{part}"))
    return str(tmp_path / "in" / "*"), rows, tmp_path


def run(df, path, name, mode, trigger=True):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", path).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


def test_counts_equal_batch_and_drop_repeats(spark, files):
    path, rows, tmp = files
    stream = counts.source(spark, path, "rid long, ts timestamp, v long")
    got = run(counts.windowed_counts(stream, _bin(), late="2 hours", ident="rid"), str(tmp / "c1"), "counted", "update")
    last = {(r.window.start, r.bin): r.ones for r in counts.latest(got).collect()}
    want = {}
    for _, ts, v in rows:
        key = (ts.replace(hour=0, minute=0), v // 10)
        want[key] = want.get(key, 0) + 1
    assert last == want


def test_samples_of_closed_windows(spark, files):
    path, rows, tmp = files
    stream = counts.source(spark, path, "rid long, ts timestamp, v long")
    got = run(counts.window_samples(stream, _bin(), 2, 1), str(tmp / "c2"), "sampled", "append").collect()
    assert got
    by = {}
    for r in got:
        by.setdefault((r.start, r.bin), []).append(r.rid)
    from hashlib import md5

    for (start, bin_), rids in by.items():
        day = [i for i, ts, v in rows if v // 10 == bin_ and start <= ts.replace(tzinfo=dt.timezone.utc).timestamp() * 1000 < start + 86_400_000]
        assert sorted(rids) == sorted(sorted(day, key=lambda i: md5(f"1:{i}".encode()).hexdigest())[:2])


def test_appends_are_idempotent(spark, files):
    path, rows, tmp = files
    write = counts.append_batches(str(tmp / "index"), lambda b: b.dropDuplicates(["rid"]).select("rid", _bin().alias("bin")))
    data = spark.createDataFrame(rows, "rid long, ts timestamp, v long")
    for number, part in enumerate((data.where("rid < 100"), data.where("rid >= 100"), data.where("rid >= 100"))):
        write(part, min(number, 1))
    got = positions(spark.read.parquet(str(tmp / "index" / "version=1")))
    assert {tuple(r) for r in got.collect()} == {tuple(r) for r in positions(build_index(data.select("rid", _bin().alias("bin")))).collect()}


def test_sessions_and_catalog(spark, files):
    path, rows, tmp = files
    stream = counts.source(spark, path, "rid long, ts timestamp, v long").withColumn("u", F.col("rid") % 2)
    catalog = spark.createDataFrame([(b, b // 2) for b in range(5)], "bin int, parent int")
    joined = counts.with_catalog(stream.withColumn("bin", _bin()), catalog)
    assert joined.isStreaming and "parent" in joined.columns
    got = run(counts.session_counts(stream, _bin(), "u", "2 hours"), str(tmp / "c3"), "sessions", "append")
    assert set(got.columns) == {"window", "u", "bin", "ones"}
