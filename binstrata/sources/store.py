"""The index on disk: partitioned so that value conditions prune files, with the files it was built from."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

GROUP = 64


def shared_folder(spark: SparkSession) -> str:
    """A folder that driver and executors share: the session's `spark.checkpoint.dir`.

    A session without one whose driver and executors are one process, as in tests, gets a
    temporary folder of its own.
    """
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if not folder and not re.fullmatch(r"local(\[[^\]]*\])?", context.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        context.setCheckpointDir(folder or tempfile.mkdtemp(prefix="binstrata-"))
    return context.getCheckpointDir()


def pin(df: DataFrame) -> DataFrame:
    """A reliable checkpoint: cuts lineage, and a lost executor does not lose it."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def hold(df: DataFrame) -> DataFrame:
    """The rows, written as Parquet to the shared folder: columns are packed and the plan starts anew."""
    path = f"{shared_folder(df.sparkSession).rstrip('/')}/held-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.parquet(path)


def save_index(index: DataFrame, path: str, variable: str, level: str = "low", group: int = GROUP, mode: str = "overwrite") -> None:
    """Parquet by variable, level and group of bins, sorted by bin and chunk within files."""
    rows = index.withColumns({"variable": F.lit(variable), "level": F.lit(level), "bin_group": F.expr(f"cast(floor(bin / {group}) as int)")})
    rows.repartition("bin_group").sortWithinPartitions("bin", "chunk").write.mode(mode).partitionBy("variable", "level", "bin_group").option("compression", "zstd").parquet(path)


def load_index(spark: SparkSession, path: str, variable: str, level: str = "low", bins: list[int] | None = None, group: int = GROUP) -> DataFrame:
    """The index, or some bins of it: the groups they are in prune directories, the bins prune row groups."""
    rows = spark.read.parquet(path).where((F.col("variable") == variable) & (F.col("level") == level))
    if bins is not None:
        rows = rows.where(F.col("bin_group").isin(sorted({b // group for b in bins}))).where(F.col("bin").isin(list(bins)))
    return rows.drop("variable", "level", "bin_group")


def fingerprint(df: DataFrame) -> str:
    """Digest of the files a table is read from and their row counts; an index is stale if it changes."""
    files = df.select(F.col("_metadata.file_name").alias("f"), F.col("_metadata.file_size").alias("s")).groupBy("f", "s").agg(F.count(F.lit(1)).alias("n"))
    row = files.agg(F.md5(F.concat_ws("|", F.sort_array(F.collect_list(F.concat_ws(":", "f", "s", "n")))).cast("binary")).alias("d")).first()  # one entry a file
    return row.d


def check_fresh(df: DataFrame, known: str) -> None:
    if fingerprint(df) != known:
        raise RuntimeError("the data files have changed since the index was built")
