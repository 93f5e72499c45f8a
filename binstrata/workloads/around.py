"""Relational queries around the methods: joins, windows, cubes, sets, nested data."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from binstrata.functions.expressions import cents
from binstrata.operators import baselines, sampler
from binstrata.sources.tables import read
from binstrata.workloads.registry import SEED, finish, query, sample_sql, variable


@query("SELECT n.n_name, CAST(count(*) AS BIGINT) AS lines, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS price FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation n ON c_nationkey = n.n_nationkey JOIN region r ON n.n_regionkey = r.r_regionkey WHERE r.r_name = 'ASIA' GROUP BY n.n_name")
def star_region_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Dimension subset through a star: lines of one region's customers."""
    nations = read(spark, sf_dir, "nation").join(read(spark, sf_dir, "region").where("r_name = 'ASIA'"), F.col("n_regionkey") == F.col("r_regionkey"))
    orders = read(spark, sf_dir, "orders").join(read(spark, sf_dir, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(nations, F.col("c_nationkey") == F.col("n_nationkey"))
    joined = read(spark, sf_dir, "lineitem").join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    return joined.groupBy("n_name").agg(F.count(F.lit(1)).alias("lines"), F.sum(cents("l_extendedprice")).alias("price"))


@query("SELECT CAST(count(*) AS BIGINT) AS unlabelled FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def anti_join_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "documents").join(read(spark, sf_dir, "labels"), "doc_id", "left_anti").agg(F.count(F.lit(1)).alias("unlabelled"))


@query("SELECT event_type, CAST(event_id * 8 // (SELECT count(*) FROM events) AS INTEGER) AS t, CAST(count(*) AS BIGINT) AS rows, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS total FROM events GROUP BY CUBE (event_type, CAST(event_id * 8 // (SELECT count(*) FROM events) AS INTEGER))")
def cube_type_slice(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = read(spark, sf_dir, "events")
    n = max(events.count(), 1)
    rows = events.select("event_type", F.expr(f"cast(event_id * 8 div {n} as int)").alias("t"), cents("value").alias("v"))
    return rows.cube("event_type", "t").agg(F.count(F.lit(1)).alias("rows"), F.sum("v").alias("total"))


@query("SELECT CAST(json_extract_string(props, '$.k') AS INTEGER) % 10 AS k, CAST(count(*) AS BIGINT) AS rows FROM events GROUP BY 1")
def json_variable(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "events").groupBy((F.get_json_object("props", "$.k").cast("int") % 10).alias("k")).agg(F.count(F.lit(1)).alias("rows"))


@query("SELECT CAST(ts AS DATE) AS day, CAST(count(*) AS BIGINT) AS rows, CAST(count(DISTINCT user_id) AS BIGINT) AS users FROM events GROUP BY 1")
def daily_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "events").groupBy(F.to_date("ts").alias("day")).agg(F.count(F.lit(1)).alias("rows"), F.countDistinct("user_id").alias("users"))


@query("SELECT e.event_id, max(p.event_id) AS last_purchase FROM events e LEFT JOIN events p ON p.user_id = e.user_id AND p.event_type = 'purchase' AND p.event_id <= e.event_id GROUP BY e.event_id")
def asof_last_purchase(spark: SparkSession, sf_dir: str) -> DataFrame:
    """As-of join as one window over both sides: the last purchase of the user up to each event."""
    rows = read(spark, sf_dir, "events").select("event_id", "user_id", F.when(F.col("event_type") == "purchase", F.col("event_id")).alias("p"))
    upto = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, 0)
    return rows.select("event_id", F.last("p", ignorenulls=True).over(upto).alias("last_purchase"))


@query("WITH b AS (SELECT CAST(event_id * 8 // (SELECT count(*) FROM events) AS INTEGER) AS block, min(ts) AS a, max(ts) AS z FROM events GROUP BY 1) SELECT b.block, CAST(count(*) AS BIGINT) AS orders FROM b JOIN orders o ON o.o_orderdate >= DATE '1995-01-01' AND o.o_orderkey % 8 = b.block AND EXTRACT(month FROM o.o_orderdate) <= EXTRACT(day FROM b.z) GROUP BY b.block")
def interval_join_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Equi-join on the block with a range condition left over."""
    events = read(spark, sf_dir, "events")
    n = max(events.count(), 1)
    blocks = events.groupBy(F.expr(f"cast(event_id * 8 div {n} as int)").alias("block")).agg(F.max("ts").alias("z"))
    orders = read(spark, sf_dir, "orders").where("o_orderdate >= '1995-01-01'")
    joined = orders.join(blocks, ((F.col("o_orderkey") % 8) == F.col("block")) & (F.month("o_orderdate") <= F.dayofmonth("z")))
    return joined.groupBy("block").agg(F.count(F.lit(1)).alias("orders"))


@query("SELECT user_id, event_id, CAST(sum(CAST(round(value * 100) AS BIGINT) - 5000) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS BIGINT) AS walk, CAST(row_number() OVER (PARTITION BY user_id ORDER BY event_id) AS INTEGER) AS step, lag(event_id) OVER (PARTITION BY user_id ORDER BY event_id) AS before FROM events")
def walk_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("event_id")
    total = F.sum(cents("value") - 5000).over(w.rowsBetween(Window.unboundedPreceding, 0))
    return read(spark, sf_dir, "events").select("user_id", "event_id", total.alias("walk"), F.row_number().over(w).alias("step"), F.lag("event_id").over(w).alias("before"))


@query("SELECT o_orderpriority, CAST(count(*) FILTER (WHERE o_orderstatus = 'F') AS BIGINT) AS f, CAST(count(*) FILTER (WHERE o_orderstatus = 'O') AS BIGINT) AS o, CAST(count(*) FILTER (WHERE o_orderstatus = 'P') AS BIGINT) AS p FROM orders GROUP BY o_orderpriority")
def pivot_status(spark: SparkSession, sf_dir: str) -> DataFrame:
    wide = read(spark, sf_dir, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1)))
    return wide.select("o_orderpriority", *(F.coalesce(F.col(c), F.lit(0)).alias(c.lower()) for c in "FOP"))


def _both_sql(operation: str) -> str:
    simple = f"SELECT rid FROM (SELECT rid, n, row_number() OVER (ORDER BY md5(concat('{SEED}:', CAST(rid AS VARCHAR))), rid) AS place FROM base) WHERE place <= n // 8"
    return finish(sample_sql("val", 40, 20, 1, 8) + f"simple AS ({simple}),", f"SELECT rid FROM picked {operation} SELECT rid FROM simple")


def _two(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    v = variable(spark, sf_dir, "val", 40, 20)
    return sampler.sample(v.rows, v.matrix, 1, 8, SEED, cells=800).select("rid"), baselines.simple_random(v.rows, 1, 8, SEED, v.n).select("rid")


@query(_both_sql("INTERSECT"))
def samples_intersect(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = _two(spark, sf_dir)
    return a.intersect(b)


@query(_both_sql("EXCEPT"))
def samples_except(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = _two(spark, sf_dir)
    return a.subtract(b)


@query("SELECT label, CAST(count(*) AS BIGINT) AS vectors, CAST(min(CAST(round(CAST(embedding[1] AS DOUBLE) * 1000000) AS BIGINT)) AS BIGINT) AS least FROM embeddings GROUP BY label")
def vector_components(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = read(spark, sf_dir, "embeddings").select("label", cents(F.element_at("embedding", 1).cast("double"), 1_000_000).alias("c"))
    return rows.groupBy("label").agg(F.count(F.lit(1)).alias("vectors"), F.min("c").alias("least"))


@query("SELECT p_size, CAST(count(*) AS BIGINT) AS parts FROM part WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity > 45) GROUP BY p_size")
def exists_large_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    large = read(spark, sf_dir, "lineitem").where("l_quantity > 45").select("l_partkey")
    return read(spark, sf_dir, "part").join(large, F.col("p_partkey") == F.col("l_partkey"), "left_semi").groupBy("p_size").agg(F.count(F.lit(1)).alias("parts"))


@query("SELECT s_nationkey, s_suppkey, CAST(rank() OVER (PARTITION BY s_nationkey ORDER BY CAST(round(s_acctbal * 100) AS BIGINT) DESC) AS INTEGER) AS place FROM supplier")
def supplier_ranks(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("s_nationkey").orderBy(cents("s_acctbal").desc())
    return read(spark, sf_dir, "supplier").select("s_nationkey", "s_suppkey", F.rank().over(w).alias("place"))
