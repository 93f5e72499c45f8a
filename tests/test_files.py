import pytest
from pyspark.sql import functions as F

from binstrata.operators import multires
from binstrata.operators.index import count_matrix
from binstrata.sources import files


@pytest.mark.parametrize("kind", files.FORMATS)
def test_round_trip(spark, tmp_path, kind):
    df = spark.createDataFrame([(1, "a,b", 1.5), (2, 'q"uote', -3.0), (3, "é\tx", 0.25)], "id long, s string, x double")
    files.write(df, str(tmp_path / kind), kind)
    got = files.read(spark, str(tmp_path / kind), df.schema, kind)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, df.collect()))


def test_others(spark, tmp_path):
    files.write(spark.range(3), "", "noop")
    (tmp_path / "t.txt").write_text("a\nb\n")
    assert [r.value for r in files.read_text(spark, str(tmp_path / "t.txt")).collect()] == ["a", "b"]
    with pytest.raises(ValueError):
        files.write(spark.range(3), str(tmp_path / "x"), "xml")


def test_level_copies(spark, tmp_path):
    rows = spark.range(400).select(F.col("id").alias("rid"), (F.col("id") % 2).cast("int").alias("bin"), F.lit(0).alias("sector"))
    levels = multires.build_levels(rows, count_matrix(rows), [(1, 2)] * 3)
    multires.store_level_copies(levels, 3, str(tmp_path / "c"))
    got = spark.read.parquet(str(tmp_path / "c")).groupBy("level").count().collect()
    assert {r.level: r["count"] for r in got} == {1: 200, 2: 100, 3: 50}
