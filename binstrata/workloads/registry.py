"""The register of queries, and what they share: prepared variables in Spark and the same in SQL."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from binstrata.functions.expressions import sector_by_number
from binstrata.operators.binning import Bins, equal_interval_bins
from binstrata.operators.quota import UNITS, seeded_start
from binstrata.sources import tables

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
SEED = 7


def query(sql: str | None = None, name: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name or f.__name__] = f
        if sql:
            ORACLES[name or f.__name__] = sql
        return f

    return add


@dataclass
class Variable:
    """A variable with positions, bins and sectors."""

    rows: DataFrame
    n: int
    bins: Bins

    @property
    def matrix(self) -> DataFrame:
        return self.rows.groupBy("bin", "sector").agg(F.count(F.lit(1)).alias("ones"))


def base(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, int]:
    """Rows (rid, v, and the dimensions) of a variable, and how many."""
    if name in ("val", "drift"):
        rows, n = tables.grid_events(spark, sf_dir)
        return rows.withColumnRenamed(name, "v"), n
    rows, n = tables.particles(spark, sf_dir)
    return rows.withColumn("v", F.col("VX")), n


def variable(spark: SparkSession, sf_dir: str, name: str, bins: int, sectors: int, group: int = 1) -> Variable:
    """`bins` equal intervals (in groups of `group`) and `sectors` runs of positions."""
    rows, n = base(spark, sf_dir, name)
    cut = equal_interval_bins(rows, "v", bins)
    bin_ = cut.column(F.col("v"))
    if group > 1:
        bin_ = F.expr(f"cast(_low div {group} as int)")
    rows = rows.withColumn("_low", cut.column(F.col("v"))).withColumn("bin", bin_).drop("_low")
    return Variable(rows.withColumn("sector", sector_by_number(F.col("rid"), n, sectors)), n, cut)


EVENTS_SQL = """
n AS (SELECT CAST(count(*) AS BIGINT) AS n FROM events),
ev AS (SELECT event_id AS rid, CAST(event_id * 8 // n.n AS INTEGER) AS t, event_id AS x, user_id AS y, ts,
              CASE event_type WHEN 'click' THEN 0 WHEN 'error' THEN 1 WHEN 'purchase' THEN 2 WHEN 'signup' THEN 3 WHEN 'view' THEN 4 END AS z,
              CAST(round(value * 100) AS BIGINT) AS val, n.n AS n FROM events, n),
"""
LINES_SQL = """
n AS (SELECT CAST(count(*) AS BIGINT) AS n FROM lineitem),
li AS (SELECT CAST(row_number() OVER (ORDER BY l_orderkey, l_linenumber, l_partkey, l_suppkey) - 1 AS BIGINT) AS rid,
              l_orderkey AS X, l_partkey AS Y, l_suppkey AS Z, CAST(round(l_extendedprice * 100) AS BIGINT) AS VX,
              CAST(round(l_extendedprice * 100) AS BIGINT) * (100 - CAST(round(l_discount * 100) AS BIGINT)) AS VY,
              CAST(round(l_extendedprice * 100) AS BIGINT) * (100 + CAST(round(l_tax * 100) AS BIGINT)) AS VZ,
              CAST(l_quantity AS BIGINT) AS MASS, l_linenumber AS line, n.n AS n FROM lineitem, n),
"""


def base_sql(name: str) -> str:
    """CTEs that end in `base`: rid, v, n and the dimensions."""
    if name == "val":
        return EVENTS_SQL + "base AS (SELECT *, val AS v FROM ev),"
    if name == "drift":
        return EVENTS_SQL + "base AS (SELECT *, val + abs(2 * rid - n) * 20000 // n AS v FROM ev),"
    return LINES_SQL + "base AS (SELECT *, VX AS v FROM li),"


def variable_sql(name: str, bins: int, sectors: int, group: int = 1) -> str:
    """CTEs that end in `rows_`: base with bin and sector; and `matrix`."""
    return (
        base_sql(name)
        + f"""
span AS (SELECT min(v) AS lo, max(v) AS hi FROM base),
rows_ AS (SELECT base.*, CAST((v - lo) * {bins} // (hi - lo + 1) // {group} AS INTEGER) AS bin, CAST(rid * {sectors} // n AS INTEGER) AS sector FROM base, span),
matrix AS (SELECT bin, sector, CAST(count(*) AS BIGINT) AS ones FROM rows_ GROUP BY bin, sector),
"""
    )


def carried_sql(num: int, den: int, seed: int | str = SEED, matrix: str = "matrix", partition: str = "") -> str:
    """Quotas that carry the fraction, as a SELECT over (bin, sector, ones)."""
    start = seeded_start(seed)
    order = "PARTITION BY bin ORDER BY sector" if partition == "bin" else "ORDER BY bin, sector"
    value = lambda c: f"(({c}) * {num * UNITS} + {start * den}) // {den * UNITS}"
    return f"""SELECT bin, sector, ones, CAST({value('upto')} - {value('upto - ones')} AS BIGINT) AS quota
FROM (SELECT *, sum(ones) OVER ({order} ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS upto FROM {matrix})"""


def picked_sql(quotas: str = "quotas", rows: str = "rows_", seed: int | str = SEED) -> str:
    """The sampled rows, as a SELECT."""
    return f"""SELECT * FROM (SELECT r.*, q.quota, row_number() OVER (PARTITION BY r.bin, r.sector ORDER BY md5(concat('{seed}:', CAST(r.rid AS VARCHAR))), r.rid) AS place
FROM {rows} r JOIN {quotas} q ON r.bin = q.bin AND r.sector = q.sector) WHERE place <= quota"""


def sample_sql(name: str, bins: int, sectors: int, num: int, den: int, group: int = 1, seed: int | str = SEED) -> str:
    """CTEs that end in `picked`: the index sample."""
    return variable_sql(name, bins, sectors, group) + f"quotas AS ({carried_sql(num, den, seed)}),\npicked AS ({picked_sql(seed=seed)}),\n"


def finish(ctes: str, select: str) -> str:
    return "WITH " + ctes.rstrip().rstrip(",") + "\n" + select
