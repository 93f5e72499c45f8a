"""Samples of a part of the data: value conditions choose bitvectors, dimensions mask positions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from binstrata.functions.expressions import CHUNK
from binstrata.operators.binning import Bins
from binstrata.operators.index import count_matrix, positions
from binstrata.operators.sampler import sample
from binstrata.plans.predicates import bins_for, parse


def touched(where: str | None, column: str, bins: Bins, level: int = 1) -> tuple[list[int], list[int]] | None:
    """Interior and edge bins of a condition, from bin bounds alone; None without a condition."""
    if not where:
        return None
    spans = [(i, *bins.bounds(i)) for i in range(bins.count)] + [(-1, 0, 0)]
    return bins_for(parse(where), column, spans)


def load_bitvectors(index: DataFrame, wanted: list[int] | None, rids: tuple[int, int] | None = None) -> DataFrame:
    """The index rows of some bins (by a filter that reaches the scan) and, of a range of positions, their chunks."""
    out = index if wanted is None else index.where(F.col("bin").isin([int(b) for b in wanted]) if wanted else F.lit(False))
    if rids is not None:
        low, high = rids
        out = out.where(F.col("chunk").between(low // CHUNK + 1, high // CHUNK + 1))
    return out


def subset_from_index(index: DataFrame, rows: DataFrame, column: str, bins: Bins, where: str | None = None, rids: tuple[int, int] | None = None, edge_policy: str = "exact") -> DataFrame:
    """Rows (bin, rid) that meet a value condition and lie in a range of positions.

    Interior bins come from the index alone. Values of edge bins are looked up in `rows`
    (`exact`), or whole edge bins are let in (`snap`).
    """
    parts = touched(where, column, bins)
    inside, edge = parts if parts is not None else (None, [])
    got = positions(load_bitvectors(index, inside, rids))
    if edge:
        some = positions(load_bitvectors(index, edge, rids))
        if edge_policy == "exact":
            some = some.join(rows.where(parse(where).sql()).select("rid"), "rid", "left_semi").select("bin", "rid")
        got = got.unionByName(some)
    if rids is not None:
        got = got.where(F.col("rid").between(*rids))
    return got


def subset(rows: DataFrame, where: str | None = None, within: dict[str, tuple] | None = None) -> DataFrame:
    """The subset without sampling: conditions that reach the scan."""
    out = rows if not where else rows.where(parse(where).sql())
    for dim, (low, high) in (within or {}).items():
        out = out.where(F.col(dim).between(low, high))
    return out


def sample_subset(rows: DataFrame, num: int, den: int, where: str | None = None, within: dict[str, tuple] | None = None, seed: int | str = 0, **options) -> DataFrame:
    """A sample of the subset: cells are counted again on the rows that are left, quotas follow.

    `rows` has rid, bin, sector and the columns of the conditions. The conditions are
    arguments, not filters on the result: a sample of a subset is not a subset of a sample.
    """
    left = subset(rows, where, within)
    return sample(left, count_matrix(left), num, den, seed, **options)


def loaded(index: DataFrame, wanted: list[int] | None) -> DataFrame:
    """One row: bins, bitmaps and bytes that a request reads."""
    return load_bitvectors(index, wanted).agg(F.countDistinct("bin").alias("bins"), F.count(F.lit(1)).alias("bitmaps"), F.coalesce(F.sum(F.length("bits")), F.lit(0)).alias("bytes"))
