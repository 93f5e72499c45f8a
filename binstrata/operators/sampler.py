"""Index samples: the quota of each cell, drawn at random among its 1-bits."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from binstrata.functions.expressions import order_key
from binstrata.operators.index import build_index
from binstrata.operators.quota import cell_quotas

#: Most cells whose quotas are broadcast; a larger matrix is joined by shuffling.
MOST_CELLS = 2_000_000
#: Keys are placed among so many; rows owed to a cell, on average, from which a threshold pays.
UNIT, FEW = 1 << 32, 16


def with_quota(rows: DataFrame, quotas: DataFrame, cells: int | None = None, *more: Column) -> DataFrame:
    """Join each row with its cell's quota (and `more` of its columns); cells without a quota fall out.

    Quotas are broadcast only if the number of cells is given and small enough.
    """
    small = quotas.where("quota > 0").select("bin", "sector", "quota", *more)
    if cells is not None and cells <= MOST_CELLS:
        small = F.broadcast(small)
    return rows.join(small, ["bin", "sector"])


def _draw(key: Column, kind: str) -> Column:
    """A key's place among all keys, as a number below UNIT; it ascends with the key."""
    return F.conv(F.substring(key, 1, 8), 16, 10).cast("long") if kind == "md5" else F.shiftright(key, 32) + (UNIT >> 1)


def index_sample(rows: DataFrame, quotas: DataFrame, seed: int | str = 0, key: str = "md5", cells: int | None = None, plan: str = "threshold", margin: float = 0.25) -> DataFrame:
    """The rows (rid, bin, sector, ...) whose random order within their cell is within the quota.

    `rank` sorts each cell. `threshold` first drops, before anything is shuffled, the rows
    whose key lies so far beyond the cell's rate that they cannot be among the smallest,
    and sorts what is left; cells that come out short are drawn again in full. Both give
    the same sample. `quotas` has the columns bin, sector, ones, quota.
    """
    if plan not in ("rank", "threshold"):
        raise ValueError(f"no such plan: {plan}")
    limit = ((F.col("quota") * (1 + margin) + 8 * F.sqrt("quota")) / F.col("ones") * UNIT).alias("_limit")
    by_cell = Window.partitionBy("bin", "sector").orderBy("_key", "rid")
    pick = lambda df: df.withColumn("_n", F.row_number().over(by_cell)).where("_n <= quota")
    keyed = with_quota(rows, quotas, cells, limit).withColumn("_key", order_key(F.col("rid"), seed, key))
    if plan == "rank":
        return pick(keyed).drop("_key", "_n", "quota", "_limit")
    near = pick(keyed.where((F.col("_limit") >= UNIT) | (_draw(F.col("_key"), key) < F.col("_limit"))))
    # cells whose rows all pass cannot be short
    thinned = quotas.where("quota > 0").select("bin", "sector", "quota", limit).where(F.col("_limit") < UNIT)
    short = thinned.join(near.where(F.col("_limit") < UNIT).groupBy("bin", "sector").count(), ["bin", "sector"], "left").where("coalesce(count, 0) < quota").select("bin", "sector")
    again = pick(keyed.join(short, ["bin", "sector"], "left_semi"))
    whole = near.join(short, ["bin", "sector"], "left_anti").select(*again.columns)
    return whole.unionByName(again).drop("_key", "_n", "quota", "_limit")


def cell_ends(rows: DataFrame, quotas: DataFrame, seed: int | str = 0, cells: int | None = None, more: tuple[str, ...] = (), draw: str | None = None) -> DataFrame:
    """Rows (bin, sector, _end, _last): draw and position of the last row, in random order, within each cell's quota.

    Rows whose draw lies so low that they are in the sample are counted; only rows near the
    quota are moved and ranked. A cell that comes out short is ranked in full. `rows` is read
    three times and had better be held. Columns `more` tell several quotas of a cell apart
    and are kept; `draw` is a column of rows that holds their draws (see `draws`), if they have one.
    """
    key = order_key(F.col("rid"), seed)
    near = lambda sign: (F.col("quota") + sign * 8 * F.sqrt("quota")) / F.col("ones") * UNIT
    by = ["bin", "sector", *more]

    def ends(rows: DataFrame, quotas: DataFrame, low: Column, high: Column) -> DataFrame:
        known = rows.select("rid", "bin", "sector", *([F.col(draw).alias("_end")] if draw else []))
        drawn = with_quota(known, quotas, cells, low.alias("_from"), high.alias("_to"), *map(F.col, more))
        if draw is None:
            drawn = drawn.withColumn("_end", _draw(key, "md5"))
        below = drawn.where(F.col("_end") < F.col("_from")).groupBy(*by).agg(F.count(F.lit(1)).alias("_below"))
        # keys are made again where rows are ranked: they are longer than all else that moves
        moved = drawn.where((F.col("_end") >= F.col("_from")) & (F.col("_end") <= F.col("_to"))).select("rid", *by).repartition(*by)
        ranked = moved.withColumn("_n", F.row_number().over(Window.partitionBy(*by).orderBy(key, "rid")))
        want = quotas.where("quota > 0").select(*by, "quota").join(below, by, "left").select(*by, (F.col("quota") - F.coalesce("_below", F.lit(0))).alias("_n"))
        return ranked.join(want, [*by, "_n"]).select(*by, _draw(key, "md5").alias("_end"), F.col("rid").alias("_last"))

    found = ends(rows, quotas, near(-1), near(1)).persist()
    short = quotas.where("quota > 0").join(found, by, "left_anti")
    if short.isEmpty():
        return found
    return found.unionByName(ends(rows, short, F.lit(0.0), F.lit(float(UNIT))))


def draws(seed: int | str = 0) -> Column:
    """The draw of a row in `cell_ends`."""
    return _draw(order_key(F.col("rid"), seed), "md5")


def with_mark(rows: DataFrame, ends: DataFrame, name: str, seed: int | str = 0, cells: int | None = None) -> DataFrame:
    """Add the boolean column `name`: whether a row is in the sample that `cell_ends` ends. Gives the rows of `index_sample`."""
    if cells is not None and cells <= MOST_CELLS:
        ends = F.broadcast(ends)
    key = lambda rid: order_key(F.col(rid), seed)
    draw = _draw(key("rid"), "md5")
    same = (key("rid") < key("_last")) | ((key("rid") == key("_last")) & (F.col("rid") <= F.col("_last")))
    inside = F.when(draw != F.col("_end"), draw < F.col("_end")).otherwise(same)
    return rows.join(ends, ["bin", "sector"], "left").withColumn(name, F.coalesce(inside, F.lit(False))).drop("_end", "_last")


def with_marks(rows: DataFrame, ends: DataFrame, rates: int, draw: str, seed: int | str = 0, cells: int | None = None) -> DataFrame:
    """Add the int column `marks`: bit i tells whether a row, whose draw is in the column `draw`, is in the sample that `ends` of rate i ends."""
    last = F.struct("_end", order_key(F.col("_last"), seed).alias("_key"), "_last")
    wide = ends.groupBy("bin", "sector").agg(*(F.max(F.when(F.col("rate") == i, last)).alias(f"_e{i}") for i in range(rates)))
    wide = wide.select("bin", "sector", *(F.col(f"_e{i}.{c}").alias(f"{c}{i}") for i in range(rates) for c in ("_end", "_key", "_last")))
    if cells is not None and cells <= MOST_CELLS:
        wide = F.broadcast(wide)
    met = rows.join(wide, ["bin", "sector"], "left")
    # keys are only made for rows that draw the same as a last one
    alike = F.lit(False)
    for i in range(rates):
        alike = alike | F.coalesce(F.col(draw) == F.col(f"_end{i}"), F.lit(False))
    met = met.withColumn("_key", F.when(alike, order_key(F.col("rid"), seed)))
    bits = F.lit(0)
    for i in range(rates):
        same = (F.col("_key") < F.col(f"_key{i}")) | ((F.col("_key") == F.col(f"_key{i}")) & (F.col("rid") <= F.col(f"_last{i}")))
        bits = bits + F.when(F.col(draw) < F.col(f"_end{i}"), 1 << i).when((F.col(draw) == F.col(f"_end{i}")) & same, 1 << i).otherwise(0)
    return met.withColumn("marks", bits.cast("int")).select(*rows.columns, "marks")


def sample(rows: DataFrame, matrix: DataFrame, num: int, den: int, seed: int | str = 0, rule: str = "carry_all", n: int | None = None, **options) -> DataFrame:
    """Quotas at the rate num/den, then the sample.

    If the numbers of rows and cells are known and cells are owed but a few rows each,
    a threshold would drop hardly any, and cells are ranked as they are.
    """
    cells = options.get("cells")
    if n is not None and cells is not None and "plan" not in options and n * num < FEW * den * cells:
        options["plan"] = "rank"
    return index_sample(rows, cell_quotas(matrix, num, den, rule, seed), seed, **options)


def sampled_bitvectors(picked: DataFrame) -> DataFrame:
    """Rows (bin, chunk, bits, ones): the sampled bits of each bitvector."""
    return build_index(picked)


def index_sample_from_bits(index: DataFrame, quotas: DataFrame, seed: int | str = 0) -> DataFrame:
    """Rows (bin, sector, rid) drawn from stored bitvectors; raw data are not read.

    For sectors that are single chunks (sector = chunk - 1). Each bitmap is a whole cell,
    so the draw needs no shuffle of rows. The order is that of the xxhash64 key's stand-in
    here: a keyed 64-bit mix of the position.
    """
    cells = index.withColumn("sector", (F.col("chunk") - 1).cast("int")).join(quotas.where("quota > 0").select("bin", "sector", "quota"), ["bin", "sector"])
    start = int.from_bytes(str(seed).encode()[:7].rjust(7, b"\0"), "big")

    def draw(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                bits = np.unpackbits(np.frombuffer(batch.column(2)[i].as_py(), dtype=np.uint8), bitorder="little")
                at = np.flatnonzero(bits) + np.int64(32_768) * batch.column(1)[i].as_py()
                mix = (at.astype(np.uint64) + np.uint64(start)) * np.uint64(0x9E3779B97F4A7C15)
                mix ^= mix >> np.uint64(29)
                mix *= np.uint64(0xBF58476D1CE4E5B9)
                mix ^= mix >> np.uint64(32)
                got = np.sort(at[np.lexsort((at, mix))[: batch.column(3)[i].as_py()]])
                yield pa.record_batch([pa.array(np.full(len(got), batch.column(0)[i].as_py(), dtype=np.int32)), pa.array(np.full(len(got), batch.column(1)[i].as_py(), dtype=np.int32)), pa.array(got)], names=["bin", "sector", "rid"])

    return cells.select(F.col("bin").cast("int"), "sector", "bits", "quota").mapInArrow(draw, "bin int, sector int, rid long")


def materialise(df: DataFrame, rids: DataFrame) -> DataFrame:
    """The records of sampled positions. Which side is hashed, and whether it is broadcast, depends on its size at run time."""
    return df.join(rids.select("rid").distinct(), "rid", "left_semi")


def entropy(counts: DataFrame, column: str = "ones", base: float = 2.0) -> DataFrame:
    """One row: Shannon entropy of counts."""
    total = counts.agg(F.sum(column).cast("double").alias("_n"))
    # one row
    share = F.col(column) / F.col("_n")
    return counts.where(F.col(column) > 0).crossJoin(F.broadcast(total)).agg(F.coalesce(F.sum(-share * F.log(share) / F.log(F.lit(base))), F.lit(0.0)).alias("entropy"))
