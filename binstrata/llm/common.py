"""What the operators share: reading tables, cutting lineage, per-worker memory."""

from __future__ import annotations

import re
import sys
import tempfile
import types
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Words of the contracts: runs of anything but the space and the six ASCII blanks.
BLANKS = r"[\x20\x09-\x0D]+"
#: Rows an Arrow batch is cut into inside a worker, so that long texts do not pile up.
SLICE_ROWS = 512


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The session's folder for checkpoints, which the driver and all executors see.

    It comes from the session (`spark.checkpoint.dir`); only a session without one whose
    driver and executors are one process, as in tests, gets a temporary folder of its own.
    """
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if not folder and not re.fullmatch(r"local(\[[^\]]*\])?", context.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        context.setCheckpointDir(folder or tempfile.mkdtemp(prefix="binstrata-"))
    return context.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """A reliable checkpoint in the shared folder; a lost executor does not lose it."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def held_out(doc_id: str = "doc_id") -> Column:
    """The rows that no model learns from."""
    return F.pmod(F.crc32(F.col(doc_id).cast("string").cast("binary")), F.lit(4)) == 2


def lower_ascii(text: Column) -> Column:
    """Lower-case A-Z and nothing else; null counts as empty."""
    upper = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
    return F.translate(F.coalesce(text, F.lit("")), upper, upper.lower())


def word_count(text: Column) -> Column:
    """Number of words, without building them: blanks end a word or lead the text."""
    body = F.coalesce(text, F.lit(""))
    trimmed = F.regexp_replace(body, rf"^{BLANKS}|{BLANKS}$", "")
    return F.when(trimmed == "", F.lit(0)).otherwise(F.size(F.split(trimmed, BLANKS))).cast("long")


def once_per_worker(kind: str, key: object, build: Callable[[], object]) -> object:
    """Keep what `build` makes, one thing of each kind, for as long as the Python worker lives.

    Functions come to the workers by value, so their modules cannot hold it. A new key
    replaces what was kept under the old one.
    """
    home = sys.modules.setdefault("_binstrata_worker", types.ModuleType("_binstrata_worker"))
    store = home.__dict__.setdefault("store", {})
    if kind not in store or store[kind][0] != key:
        store.pop(kind, None)
        store[kind] = (key, build())
    return store[kind][1]


def slices(batches: Iterator[pa.RecordBatch], rows: int = SLICE_ROWS) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)
