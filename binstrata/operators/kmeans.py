"""Lloyd's algorithm as one aggregation an iteration, for one table or for a table and samples of it together."""

from __future__ import annotations

import sys
from collections.abc import Iterator
from decimal import Decimal

import numpy as np
import pyarrow as pa
from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from binstrata.functions.expressions import order_key

#: Rows that are measured at once, and the bits of the lower half of a whole number: sums of either half of so many are exact in doubles.
BLOCK, HALF = 1 << 16, 26

# functions go to Python workers by value, so executors need no copy of the package
cloudpickle.register_pickle_by_value(sys.modules[__name__])


def nearest_center(dims: list[str], centers: list[tuple[float, ...]]) -> Column:
    """Number of the nearest centre; ties go to the lower number. All in generated code."""
    gaps = [F.struct(sum(((F.col(d).cast("double") - F.lit(float(c))) * (F.col(d).cast("double") - F.lit(float(c))) for d, c in zip(dims, center, strict=True)), F.lit(0.0)).alias("gap"), F.lit(i).alias("i")) for i, center in enumerate(centers)]
    return (F.least(*gaps) if len(gaps) > 1 else gaps[0])["i"]


def first_centers(df: DataFrame, dims: list[str], k: int, seed: int | str = 0) -> list[tuple[float, ...]]:
    """The k rows of smallest keys; both runs of a comparison start from the original's."""
    rows = df.withColumn("_key", order_key(F.col("rid"), seed)).orderBy("_key", "rid").limit(k).select(*dims).collect()
    return [tuple(float(x) for x in r) for r in rows]


def lloyd(df: DataFrame, dims: list[str], k: int, iterations: int, init: list[tuple] | None = None, seed: int | str = 0, tol: float = 0.0) -> DataFrame:
    """Rows (cluster, dims...): the centres after some iterations. A cluster without rows keeps its centre.

    Rows are read once an iteration and only k sums return; cache the input if it fits.
    """
    centers = list(init) if init is not None else first_centers(df, dims, k, seed)
    for _ in range(iterations if centers else 0):
        sums = df.groupBy(nearest_center(dims, centers).alias("cluster")).agg(F.count(F.lit(1)).alias("n"), *(F.sum(F.col(d).cast("decimal(38,0)")).alias(d) for d in dims))
        moved = list(centers)
        for r in sums.collect():  # k rows
            moved[r.cluster] = tuple(float(r[d]) / r.n for d in dims)
        change = max((sum((a - b) ** 2 for a, b in zip(x, y, strict=True)) for x, y in zip(centers, moved, strict=True)), default=0.0)
        centers = moved
        if change <= tol * tol:
            break
    schema = "cluster int, " + ", ".join(f"{d} double" for d in dims)
    return df.sparkSession.createDataFrame([(i, *c) for i, c in enumerate(centers)], schema)


def _nearest(values: np.ndarray, centers: np.ndarray) -> np.ndarray:
    """`nearest_center` for columns of values and rows of centres."""
    gaps = np.zeros((len(centers), values.shape[1]))
    for column, place in zip(values, centers.T, strict=True):
        gap = column - place[:, None]
        gaps += gap * gap
    return gaps.argmin(axis=0)


def lloyd_samples(df: DataFrame, dims: list[str], k: int, iterations: int, init: list[tuple], samples: int, mask: str = "mask") -> list[list[tuple[float, ...]]]:
    """The centres that `lloyd` finds for all rows, then for each sample: row i of them has bit i of `mask`.

    All move together, so rows are read once an iteration whatever the number of samples,
    and each task gives k sums for each. Dimensions are whole numbers below 2^63; sums are exact.
    """
    runs = samples + 1
    centers = [[tuple(c) for c in init] for _ in range(runs)]

    def sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        places = [np.array(c, dtype=np.float64).reshape(len(c), len(dims)) for c in now]
        total = np.zeros((runs, 1 + 2 * len(dims), k), dtype=np.int64)
        for block in _blocks(batches):
            nulls = np.zeros(block.num_rows, dtype=bool)
            whole = []
            for d in range(len(dims)):
                column = block.column(d)
                nulls |= column.is_null().to_numpy(zero_copy_only=False)
                whole.append(column.fill_null(0).to_numpy())
            values = np.array([w.astype(np.float64) for w in whole])
            halves = [h.astype(np.float64) for w in whole for h in (w >> HALF, w & (1 << HALF) - 1)]
            marks = block.column(len(dims)).fill_null(0).to_numpy()
            for run in range(runs):
                at = np.flatnonzero(marks >> (run - 1) & 1) if run else slice(None)
                near = _nearest(values[:, at], places[run])
                near[nulls[at]] = 0  # as in `nearest_center`, where all gaps are null
                total[run, 0] += np.bincount(near, minlength=k)
                for i, half in enumerate(halves, 1):
                    total[run, i] += np.bincount(near, half[at], k).astype(np.int64)
        run, cluster = np.nonzero(total[:, 0])
        parts = total[run, :, cluster]
        exact = [[Decimal((int(r[1 + 2 * d]) << HALF) + int(r[2 + 2 * d])) for r in parts] for d in range(len(dims))]
        columns = [pa.array(run.astype(np.int32)), pa.array(cluster.astype(np.int32)), pa.array(parts[:, 0]), *(pa.array(x, pa.decimal128(38, 0)) for x in exact)]
        yield pa.record_batch(columns, names=["run", "cluster", "n", *dims])

    schema = "run int, cluster int, n long, " + ", ".join(f"{d} decimal(38,0)" for d in dims)
    read = df.select(*(F.col(d).cast("long").alias(d) for d in dims), F.col(mask).cast("long").alias("_mask"))
    for _ in range(iterations if init else 0):
        now = [list(c) for c in centers]
        for r in read.mapInArrow(sums, schema).groupBy("run", "cluster").agg(F.sum("n").alias("n"), *(F.sum(d).cast("decimal(38,0)").alias(d) for d in dims)).collect():  # k rows a sample
            centers[r.run][r.cluster] = tuple(float(r[d]) / r.n for d in dims)
        if centers == now:
            break
    return centers


def _blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The rows of all batches, up to BLOCK at once."""
    kept, rows = [], 0
    for batch in batches:
        for at in range(0, batch.num_rows, BLOCK):
            part = batch.slice(at, BLOCK)
            if rows + part.num_rows > BLOCK:
                yield pa.concat_batches(kept)
                kept, rows = [], 0
            kept.append(part)
            rows += part.num_rows
    if rows:
        yield pa.concat_batches(kept)
