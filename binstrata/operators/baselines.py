"""What index samples are compared with: simple, spatially stratified and KD-tree stratified samples."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from binstrata.functions.expressions import div, order_key, unit_hash
from binstrata.operators.sampler import FEW, sample
from binstrata.sources.store import pin

SMALL = 50_000
#: Rows of a tree up to which its nodes are ranked.
NODE_ROWS = 500_000
#: Counts of a level that are sent to the driver, and rows of a level that are ranked, at most, if they are not alike.
SLOTS, RANKED = 16_384, 1_000_000
WHOLE = ("bigint", "int", "smallint", "tinyint")


def simple_random(df: DataFrame, num: int, den: int, seed: int | str = 0, n: int | None = None) -> DataFrame:
    """floor(n*num/den) rows without replacement: those of the smallest keys.

    Few rows are found by a bounded heap in each task. For many, the key that ends the
    sample is found by counting; rows are then filtered where they are.
    """
    n = df.count() if n is None else n
    k = n * num // den
    keyed = df.withColumn("_key", order_key(F.col("rid"), seed))
    if k <= SMALL:
        return keyed.orderBy("_key", "rid").limit(k).drop("_key")
    # the k-th key is found by counting keys by their first digits, at most 65,536 counts each time
    first, left = _holds(keyed, 1, k)
    second, left = _holds(keyed.where(F.substring("_key", 1, 4) == first), 5, left)
    head = F.substring("_key", 1, 8)
    last = keyed.where(head == first + second).orderBy("_key", "rid").limit(left)  # a row in 2^32
    return keyed.where(head < first + second).unionByName(last).drop("_key")


def _holds(keyed: DataFrame, at: int, k: int) -> tuple[str, int]:
    """The four digits from `at` on that the k-th smallest key has, and its place among keys that have them."""
    for digits, n in sorted((r.d, r["count"]) for r in keyed.groupBy(F.substring("_key", at, 4).alias("d")).count().collect()):
        if k <= n:
            return digits, k
        k -= n
    return "ffff", k


def simple_bernoulli(df: DataFrame, num: int, den: int, seed: int | str = 0) -> DataFrame:
    """Each row with probability num/den, by its hash; the size varies."""
    return df.where(unit_hash(F.col("rid"), seed, den) < num)


def bernoulli_md5(df: DataFrame, num: int, den: int, seed: int | str = 0) -> DataFrame:
    """The same draw by a key that other engines can repeat."""
    draw = F.conv(F.substring(order_key(F.col("rid"), seed), 1, 8), 16, 10).cast("long")
    return df.where(draw * den < F.lit(num) * (1 << 32))


def stratified(df: DataFrame, strata: str, num: int, den: int, seed: int | str = 0, rule: str = "carry_all", n: int | None = None, count: int | None = None) -> DataFrame:
    """The same share of each stratum, strata being a column of positions' regions; `n` rows in `count` strata, if known."""
    rows = df.withColumn("bin", F.lit(0)).withColumn("sector", F.col(strata))
    cells = rows.groupBy("bin", "sector").agg(F.count(F.lit(1)).alias("ones"))
    return sample(rows, cells, num, den, seed, rule, n, cells=count).select(*df.columns)


def kdtree_strata(df: DataFrame, dims: list[str], depth: int, exact: bool = True, n: int | None = None, held: bool = False) -> DataFrame:
    """Add `leaf`: median splits, level by level, dimensions in turn.

    Exact splits halve each node by rank (ties by rid). Trees over more than NODE_ROWS rows
    are cut as in `kdtree_strata_ranged`, without moving rows (`held`: `df` is cached already);
    smaller ones are ranked, one shuffle a level. With `exact=False` each level takes one pass for approximate medians
    and splits by comparison, without moving rows.
    """
    if exact and (df.count() if n is None else n) > NODE_ROWS and all(t in WHOLE for c, t in df.dtypes if c in (*dims, "rid")):
        return kdtree_strata_ranged(df if held else pin(df), dims, depth)
    rows = df.withColumn("leaf", F.lit(0).cast("long"))
    for level in range(depth):
        dim = dims[level % len(dims)]
        if exact:
            node = Window.partitionBy("leaf")
            rank = F.row_number().over(node.orderBy(dim, "rid"))
            rows = rows.withColumn("_r", rank).withColumn("_c", F.count(F.lit(1)).over(node)).withColumn("leaf", F.col("leaf") * 2 + F.when(F.col("_r") * 2 > F.col("_c"), 1).otherwise(0)).drop("_r", "_c")
        else:
            cuts = rows.groupBy("leaf").agg(F.percentile_approx(dim, 0.5, 10_000).alias("_cut"))
            # at most 2^depth rows
            rows = rows.join(F.broadcast(cuts), "leaf").withColumn("leaf", F.col("leaf") * 2 + F.when(F.col(dim) > F.col("_cut"), 1).otherwise(0)).drop("_cut")
    return rows


def kdtree_strata_ranged(df: DataFrame, dims: list[str], depth: int, ranges: int = 64) -> DataFrame:
    """The exact leaves of `kdtree_strata` without moving rows, for large tables of whole numbers.

    The (value, rid) at which each node is cut is found level by level in `df`, which is read
    some two or three times a level and had better be held; a row's leaf is then looked up.
    """
    low = dict(zip(dims, df.agg(*(F.min(d) for d in dims)).first(), strict=True))
    # nulls come first, so they stand below the least value
    coded = {d: F.coalesce(F.col(d).cast("long"), F.lit((low[d] or 0) - 1).cast("long")) for d in dims}
    ends = df.agg(F.count(F.lit(1)), F.min("rid"), F.max("rid"), *(f(coded[d]) for d in dims for f in (F.min, F.max))).first()
    rids = (ends[1] or 0, ends[2] or 0)
    nodes = [(ends[0], {d: (ends[3 + 2 * i] or 0, ends[4 + 2 * i] or 0) for i, d in enumerate(dims)})]
    names = list(dict.fromkeys(dims))
    levels: list[tuple] = []
    for level in range(depth):
        dim = dims[level % len(dims)]
        rows = df.withColumn("leaf", _leaves(levels)(F.col("rid"), *(coded[d] for d in names)) if level else F.lit(0).cast("long"))
        at = _medians(rows, coded[dim], [c // 2 for c, _ in nodes], [b[dim] for _, b in nodes], rids, max(ranges, SLOTS >> level))
        # a node of less than two rows has no left half
        cuts = [x or (b[dim][0] - 1, 0) for x, (_, b) in zip(at, nodes, strict=True)]
        levels.append((names.index(dim), np.array([v for v, _ in cuts]), np.array([w for _, w in cuts])))
        halves = []
        for (count, bounds), cut in zip(nodes, at, strict=True):
            least, greatest = bounds[dim]
            halves.append((count // 2, bounds | {dim: (least, cut[0] if cut else least)}))
            halves.append((count - count // 2, bounds | {dim: (cut[0] if cut else least, greatest)}))
        nodes = halves
    return df.withColumn("leaf", _leaves(levels)(F.col("rid"), *(coded[d] for d in names)) if depth else F.lit(0).cast("long"))


def _leaves(levels: list[tuple]) -> Callable[..., Column]:
    """A function of rid and the dimensions: down the tree, whose levels are (dimension, values, rids of the cuts)."""
    levels = list(levels)

    def leaf(rid: pd.Series, *dims: pd.Series) -> pd.Series:
        at = np.zeros(len(rid), dtype=np.int64)
        for i, values, rids in levels:
            here, cut = dims[i].to_numpy(), values[at]
            at = at * 2 + ((here > cut) | ((here == cut) & (rid.to_numpy() > rids[at])))
        return pd.Series(at)

    # else the optimiser would copy a leaf into each condition on it
    return F.pandas_udf(leaf, "long").asNondeterministic()


def _looked_up(values: list[int]) -> Column:
    """The value of a row's leaf, from one value a leaf."""
    return F.get(F.expr("array(" + ", ".join(f"bigint('{v}')" for v in values) + ")"), F.col("leaf").cast("int"))


def _medians(rows: DataFrame, value: Column, places: list[int], spans: list[tuple[int, int]], rids: tuple[int, int], slots: int) -> list[tuple[int, int] | None]:
    """The (value, rid) in each leaf's given place, from 1, in that order; None for place 0.

    Rows are counted in `slots` equal parts of what span is left of a leaf, until few rows
    are left to rank; if a value has more of them, the search goes on among its rids.
    """
    rows = rows.withColumn("_x", value)
    left, lows, highs, open_ = list(places), [a for a, _ in spans], [b for _, b in spans], [p > 0 for p in places]
    values: list[int] | None = None
    by = "_x"
    while any(open_):
        widths = [max(1, -(-(b - a + 1) // slots)) for a, b in zip(lows, highs, strict=True)]
        inside = rows.withColumns({"_low": _looked_up(lows), "_high": _looked_up([b if o else a - 1 for a, b, o in zip(lows, highs, open_, strict=True)])}).where((F.col(by) >= F.col("_low")) & (F.col(by) <= F.col("_high")))
        if values is not None:
            inside = inside.where(F.col("_x") == _looked_up(values))
        counts: dict[int, list] = {}
        for r in inside.groupBy("leaf", div(F.col(by) - F.col("_low"), _looked_up(widths)).alias("slot")).count().collect():  # at most `slots` rows a leaf
            counts.setdefault(r.leaf, []).append((r.slot, r["count"]))
        few = 0
        for leaf, found in counts.items():
            for slot, c in sorted(found):
                if left[leaf] <= c:
                    break
                left[leaf] -= c
            few += c
            lows[leaf] += slot * widths[leaf]
            highs[leaf] = min(highs[leaf], lows[leaf] + widths[leaf] - 1)
        done = all(a == b for a, b, o in zip(lows, highs, open_, strict=True) if o)
        if few <= RANKED or done and by == "rid":
            break
        if done:
            by, values, lows, highs = "rid", lows, [rids[0]] * len(left), [rids[1]] * len(left)
    last = rows.withColumns({"_low": _looked_up(lows), "_high": _looked_up([b if o else a - 1 for a, b, o in zip(lows, highs, open_, strict=True)])}).where((F.col(by) >= F.col("_low")) & (F.col(by) <= F.col("_high")))
    if values is not None:
        last = last.where(F.col("_x") == _looked_up(values))
    ranked = last.select("leaf", "_x", "rid", _looked_up(left).alias("_place")).withColumn("_r", F.row_number().over(Window.partitionBy("leaf").orderBy("_x", "rid")))
    at = {r.leaf: (r._x, r.rid) for r in ranked.where("_r = _place").collect()}  # one row a leaf
    return [at[i] if o else None for i, o in enumerate(open_)]


def kdtree_sample(df: DataFrame, dims: list[str], depth: int, num: int, den: int, seed: int | str = 0, exact: bool = True, n: int | None = None) -> DataFrame:
    strata = kdtree_strata(df, dims, depth, exact, n)
    if n is not None and n * num >= FEW * den << depth:
        strata = pin(strata)  # a threshold reads it more than once
    return stratified(strata, "leaf", num, den, seed, n=n, count=1 << depth)


def kdtree_permutation(strata: DataFrame) -> DataFrame:
    """Rows (leaf, pos, rid): the order of the tree without rewriting the data."""
    return strata.select("leaf", (F.row_number().over(Window.partitionBy("leaf").orderBy("rid")) - 1).alias("pos"), "rid")


def kdtree_reorganise(strata: DataFrame, path: str, partitions: int = 64) -> None:
    """Write the data in the order of the tree's leaves."""
    strata.repartitionByRange(partitions, "leaf").sortWithinPartitions("leaf", "rid").write.mode("overwrite").parquet(path)


def post_filter(sample: DataFrame, where: str) -> DataFrame:
    """How baselines serve a value subset: sample everything, then filter."""
    return sample.where(where)


def resample_until(measure: Callable[[int, int], float], rates: list[tuple[int, int]], target: float) -> tuple[tuple[int, int] | None, list[tuple]]:
    """Sample and measure at one rate after another until the error is low enough; and the history."""
    history = []
    for num, den in rates:
        error = measure(num, den)
        history.append((num, den, error))
        if error <= target:
            return (num, den), history
    return None, history
