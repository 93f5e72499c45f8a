import numpy as np
import pytest
from pyspark.sql import functions as F

from binstrata.functions import codecs, udtfs
from binstrata.functions.expressions import edge_bin, real_bin, sector_by_size
from binstrata.operators import binning, index, parallel
from binstrata.sources import datasource, records, store, tables
from binstrata.workloads.indexing import eight
from tests.conftest import SF


def found(df):
    out = {}
    for r in df.collect():
        out.setdefault(r.bin, set()).add(r.rid)
    return out


def test_worked_index(spark):
    rows = eight(spark)
    bins = binning.distinct_bins(rows, "v")
    low = index.build_index(binning.assign_distinct(rows, "v", bins))
    assert found(index.positions(low)) == {0: {1, 7}, 1: {2, 3}, 2: {4, 6}, 3: {0, 5}}
    high = index.rollup_index(low, binning.coarsen(bins, 2))
    assert found(index.positions(high)) == {0: {1, 2, 3, 7}, 1: {0, 4, 5, 6}}
    assert index.verify_index(low, 8).first().sound and not index.verify_index(low, 9).first().sound


def test_bins_of_doubles_and_edges(spark):
    values = [None, float("nan"), float("inf"), float("-inf"), 0.0, 9.99, 10.0, -3.0, 5.0]
    df = spark.createDataFrame([(v,) for v in values], "v double")
    got = [r[0] for r in df.select(real_bin(F.col("v"), 0.0, 10.0, 5)).collect()]
    assert got == [-1, -2, 4, 0, 0, 4, 4, 0, 2]
    assert [r[0] for r in spark.createDataFrame([(v,) for v in (None, -1, 0, 4, 5, 9, 10, 11)], "v long").select(edge_bin(F.col("v"), [0, 5, 10])).collect()] == [-1, 0, 0, 0, 1, 1, 1, 1]
    with pytest.raises(ValueError):
        edge_bin(F.col("v"), [3, 1])


@pytest.mark.parametrize("rows", [[], [(0, 5)], [(i, 7) for i in range(9)], [(0, None), (1, 3), (2, -4)]])
def test_degenerate_tables(spark, rows):
    df = spark.createDataFrame(rows, "rid long, v long")
    bins = binning.equal_interval_bins(df, "v", 10)
    got = found(index.positions(index.build_index(df.withColumn("bin", bins.column(F.col("v"))))))
    assert sorted(r for s in got.values() for r in s) == [r for r, _ in rows]
    assert got.get(-1, set()) == {r for r, v in rows if v is None}
    dense = binning.equal_density_bins(df, "v", 3)
    assert df.withColumn("bin", dense.column(F.col("v"))).count() == len(rows)


def test_bin_bounds_are_what_the_column_does(spark):
    df = spark.range(-50, 1000).select(F.col("id").alias("v"))
    bins = binning.equal_interval_bins(df, "v", 13)
    got = {r.bin: (r.a, r.b) for r in df.groupBy(bins.column(F.col("v")).alias("bin")).agg(F.min("v").alias("a"), F.max("v").alias("b")).collect()}
    assert got == {i: bins.bounds(i) for i in range(13)}


def test_storage_and_content_positions(spark, tmp_path):
    df = spark.range(1000).select(F.col("id").alias("k"), (F.col("id") * 7919 % 1000).alias("u"))
    df.repartition(5).write.parquet(str(tmp_path / "t"))
    placed = tables.with_rid(spark.read.parquet(str(tmp_path / "t")), "storage")
    assert sorted(r.rid for r in placed.collect()) == list(range(1000))
    ranked = tables.with_rid(df, "content", order=["u"], buckets=8)
    assert all(r.rid == r.u for r in ranked.collect())


def test_store_data_source_and_freshness(spark, tmp_path):
    rows = spark.range(100_000).select(F.col("id").alias("rid"), (F.col("id") % 300).cast("int").alias("bin"))
    built = index.build_index(rows)
    store.save_index(built, str(tmp_path / "i"), "v")
    part = store.load_index(spark, str(tmp_path / "i"), "v", bins=[3, 130])
    assert {r.rid for r in index.positions(part).collect()} == {i for i in range(100_000) if i % 300 in (3, 130)}
    scan = part._jdf.queryExecution().executedPlan().collectLeaves().head()
    assert any("bin_group" in str(x) for x in scan.partitionFilters().mkString("|").split("|"))
    datasource.register(spark)
    via = spark.read.format("binstrata").options(path=str(tmp_path / "i"), variable="v", bins="3,130").load()
    assert via.agg(F.sum("ones")).first()[0] == part.agg(F.sum("ones")).first()[0]
    rows.write.parquet(str(tmp_path / "d"))
    mark = store.fingerprint(spark.read.parquet(str(tmp_path / "d")))
    store.check_fresh(spark.read.parquet(str(tmp_path / "d")), mark)
    rows.limit(5).write.mode("append").parquet(str(tmp_path / "d"))
    with pytest.raises(RuntimeError):
        store.check_fresh(spark.read.parquet(str(tmp_path / "d")), mark)


def test_binary_records(spark, tmp_path):
    data = np.zeros(10, dtype=records.RECORD)
    data["X"], data["TAG"] = np.arange(10), np.arange(10) + 2**31
    (tmp_path / "a.bin").write_bytes(data.tobytes())
    got = records.read_records(spark, str(tmp_path)).orderBy("row").collect()
    assert [(r.X, r.TAG) for r in got] == [(float(i), 2**31 + i) for i in range(10)]


def test_blocks_do_not_share_bitmaps(spark):
    n = 4 * 32_768 * 2
    rows = spark.range(n).select(F.col("id").alias("rid"), (F.col("id") % 3).cast("int").alias("bin"))
    built = parallel.build_block_indices(parallel.plan_blocks(rows, n, 4))
    assert built.groupBy("bin", "chunk").count().where("count > 1").count() == 0
    assert built.agg(F.sum("ones")).first()[0] == n


def test_matrix_from_bitmaps(spark):
    rows = spark.range(100_000).select(F.col("id").alias("rid"), (F.col("id") * 31 % 7).cast("int").alias("bin")).withColumn("sector", sector_by_size(F.col("rid")))
    a = {tuple(r) for r in index.count_matrix(rows).collect()}
    assert a == {tuple(r) for r in index.matrix_from_index(index.build_index(rows)).collect()}


def test_union_aggregate_is_the_native_one(spark):
    rows = spark.range(70_000).select(F.col("id").alias("rid"), (F.col("id") * 13 % 6).cast("int").alias("bin"))
    built = index.build_index(rows).withColumn("g", F.col("bin") % 2)
    got = built.groupBy("g", "chunk").agg(codecs.bits_or("bits").alias("mine"))
    want = built.groupBy("g", "chunk").agg(F.bitmap_or_agg("bits").alias("native"))
    assert got.join(want, ["g", "chunk"]).where("mine = native").count() == want.count() == 6


def test_table_functions(spark):
    udtfs.register(spark)
    assert [r.rid for r in spark.sql("select * from bit_positions(X'0501', 2)").collect()] == [32_768, 32_770, 32_776]
    assert [(r.j, r.bin) for r in spark.sql("select * from quantile_line(array(1, 0, 3), 4)").collect()] == [(0, 0), (1, 2), (2, 2), (3, 2)]
    assert [(r.rows, r.mean) for r in spark.sql("select * from predict_error(array(4, 4), array(1d, 3d), array(1, 2), 4)").collect()] == [(2, 2.0), (4, 2.0)]


def test_manifest_and_files(spark):
    rows, n = tables.grid_events(spark, SF)
    got = index.build_manifest(parallel.plan_blocks(rows, n, 4), ["y"]).orderBy("block").collect()
    assert sum(r.rows for r in got) == n and all(a.last_rid < b.first_rid for a, b in zip(got, got[1:], strict=False))
