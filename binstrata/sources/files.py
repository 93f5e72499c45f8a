"""Reading and writing results in the usual formats, with schemas given rather than inferred."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

FORMATS = ("parquet", "orc", "json", "csv")


def write(df: DataFrame, path: str, kind: str = "parquet", mode: str = "error", partitions: list[str] | None = None) -> None:
    """Write a result; CSV gets a header, `noop` works the plan out and keeps nothing."""
    out = df.write.mode("overwrite" if kind == "noop" else mode)
    if kind == "noop":
        out.format("noop").save()
        return
    if kind not in FORMATS:
        raise ValueError(f"no such format: {kind}")
    if kind == "csv":
        out = out.option("header", True)
    if partitions:
        out = out.partitionBy(*partitions)
    out.format(kind).save(path)


def read(spark: SparkSession, path: str, schema, kind: str = "parquet") -> DataFrame:
    reader = spark.read.schema(schema)
    if kind == "csv":
        reader = reader.option("header", True)
    return reader.format(kind).load(path)


def read_text(spark: SparkSession, path: str) -> DataFrame:
    """Rows (value): one a line."""
    return spark.read.text(path)
