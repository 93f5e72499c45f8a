"""Index metadata of a stream: count matrices by window, samples of closed windows, index appends."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from binstrata.functions.expressions import order_key
from binstrata.operators.index import append_index


def source(spark, path: str, schema, files: int = 1) -> DataFrame:
    """Files of a folder as a stream, a few at a time."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)


def windowed_counts(stream: DataFrame, bin_column, size: str = "1 day", slide: str | None = None, late: str = "1 hour", time: str = "ts", ident: str | None = None) -> DataFrame:
    """Rows (window, bin, ones): time windows stand for sectors; rows later than `late` are dropped.

    With `ident`, rows seen again within the watermark count once. State is one row for each
    open window and bin (and, with `ident`, each row within the watermark).
    """
    marked = stream.withWatermark(time, late)
    if ident:
        marked = marked.dropDuplicatesWithinWatermark([ident])
    span = F.window(time, size, slide) if slide else F.window(time, size)
    return marked.groupBy(span.alias("window"), bin_column.alias("bin")).agg(F.count(F.lit(1)).alias("ones"))


def session_counts(stream: DataFrame, bin_column, user: str, gap: str = "30 minutes", late: str = "1 hour", time: str = "ts") -> DataFrame:
    """The same with sessions of a user as sectors."""
    return stream.withWatermark(time, late).groupBy(F.session_window(time, gap).alias("window"), user, bin_column.alias("bin")).agg(F.count(F.lit(1)).alias("ones"))


def with_catalog(stream: DataFrame, catalog: DataFrame) -> DataFrame:
    """Stream-static join with what is known of each bin."""
    return stream.join(catalog.select("bin", "parent"), "bin", "left")


def window_samples(stream: DataFrame, bin_column, k: int, seed: int | str, size: str = "1 day", late: str = "1 hour", time: str = "ts") -> DataFrame:
    """Rows (start, bin, rid): of each bin and window, once it is closed, the k rows of smallest keys.

    The state of a window and bin is k keys and ids, however many rows arrive.
    """
    marked = stream.withWatermark(time, late)
    span = F.window(time, size)
    rows = marked.select(time, F.unix_millis(span["start"].cast("timestamp")).alias("start"), F.unix_millis(span["end"].cast("timestamp")).alias("stop"), bin_column.alias("bin"), order_key(F.col("rid"), seed).alias("key"), "rid")

    def keep(group: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            _, rids = state.get
            state.remove()
            yield pd.DataFrame({"start": group[0], "bin": group[2], "rid": list(rids)})
            return
        keys, rids = state.get if state.exists else ([], [])
        best = set(zip(keys, rids, strict=True))
        for part in parts:
            best |= set(zip(part["key"], part["rid"].tolist(), strict=True))
            best = set(sorted(best)[:k])
        ordered = sorted(best)
        state.update(([x for x, _ in ordered], [int(r) for _, r in ordered]))
        state.setTimeoutTimestamp(max(int(group[1]), state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame({"start": [], "bin": [], "rid": []}).astype({"start": "int64", "bin": "int32", "rid": "int64"})

    return rows.groupBy("start", "stop", "bin").applyInPandasWithState(keep, "start long, bin int, rid long", "keys array<string>, rids array<long>", "append", GroupStateTimeout.EventTimeTimeout)


def append_batches(path: str, assign: Callable[[DataFrame], DataFrame]) -> Callable[[DataFrame, int], None]:
    """For foreachBatch: write the index with each batch's bits, once for each batch id.

    Versions are folders by batch id; a batch that is run again finds its version there.
    """

    def run(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
        place = jvm.org.apache.hadoop.fs.Path(path)
        files = place.getFileSystem(conf)
        done = sorted(int(s.getPath().getName().split("=")[1]) for s in files.listStatus(place) if s.getPath().getName().startswith("version=") and files.exists(jvm.org.apache.hadoop.fs.Path(s.getPath(), "_SUCCESS"))) if files.exists(place) else []
        if number in done:
            return
        before = [v for v in done if v < number]
        rows = assign(batch)
        if before:
            old = spark.read.parquet(f"{path}/version={before[-1]}")
        else:
            old = append_index_start(spark)
        append_index(old, rows).write.mode("overwrite").parquet(f"{path}/version={number}")

    return run


def append_index_start(spark) -> DataFrame:
    return spark.createDataFrame([], "bin int, chunk long, bits binary, ones long")


def latest(df_counts: DataFrame) -> DataFrame:
    """Of update-mode output the last count of each window and bin."""
    last = Window.partitionBy("window", "bin").orderBy(F.desc("ones"))
    return df_counts.withColumn("_n", F.row_number().over(last)).where("_n = 1").drop("_n")
