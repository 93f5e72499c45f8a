"""Given tables, positions of rows, and the derived variables that the experiments use."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from binstrata.functions.expressions import cents, div

EVENT_TYPES = ("click", "error", "purchase", "signup", "view")


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def with_rid(df: DataFrame, policy: str = "dense_key", key: str | None = None, order: list[str] | None = None, buckets: int = 64, name: str = "rid") -> DataFrame:
    """Add the 0-based position of each row in the table's native order.

    `dense_key`: a column already holds it. `storage`: order of files and of rows in them;
    needs a table read from files, costs one count a file and no shuffle. `content`: rank
    by unique columns; rows are cut at quantiles of the first of them, ranked within each
    cut, and moved up by the rows of the cuts before, so no task sorts the whole table.
    """
    if policy == "dense_key":
        return df.withColumn(name, F.col(key).cast("long"))
    if policy == "storage":
        placed = df.select("*", F.col("_metadata.file_path").alias("_file"), F.col("_metadata.row_index").alias("_row"))
        files = placed.groupBy("_file").agg((F.max("_row") + 1).alias("_rows"))
        before = Window.orderBy("_file").rowsBetween(Window.unboundedPreceding, -1)
        offsets = files.select(F.col("_file").alias("_f"), F.coalesce(F.sum("_rows").over(before), F.lit(0)).alias("_before"))
        return placed.join(offsets, F.col("_file") == F.col("_f")).withColumn(name, F.col("_before") + F.col("_row")).drop("_file", "_row", "_f", "_before")
    if policy != "content":
        raise ValueError(f"no such policy: {policy}")
    cuts = sorted({float(x) for x in df.approxQuantile(order[0], [i / buckets for i in range(1, buckets)], 0.001)}) if buckets > 1 else []
    bucket = F.lit(0)
    for low in range(0, len(cuts), 16):  # how many cuts are at or below the key
        bucket = bucket + sum((F.when(F.col(order[0]) >= c, 1).otherwise(0) for c in cuts[low : low + 16]), F.lit(0))
    placed = df.withColumn("_cut", bucket.cast("int"))
    sizes = placed.groupBy("_cut").agg(F.count(F.lit(1)).alias("_rows"))
    upto = Window.orderBy("_cut").rowsBetween(Window.unboundedPreceding, -1)  # one row a cut
    offsets = sizes.select(F.col("_cut").alias("_c"), F.coalesce(F.sum("_rows").over(upto), F.lit(0)).alias("_before"))
    ranked = placed.withColumn("_rank", F.row_number().over(Window.partitionBy("_cut").orderBy(*order)))
    # as many rows as cuts, so it may be broadcast
    return ranked.join(F.broadcast(offsets), F.col("_cut") == F.col("_c")).withColumn(name, (F.col("_before") + F.col("_rank") - 1).cast("long")).drop("_cut", "_rank", "_c", "_before")


def grid_events(spark: SparkSession, sf_dir: str, steps: int = 8) -> tuple[DataFrame, int]:
    """`events` as a gridded variable: rid, t, x, y, z and the value in cents; and the row count."""
    events = read(spark, sf_dir, "events")
    n = events.count()
    code = F.array_position(F.array(*map(F.lit, EVENT_TYPES)), F.col("event_type")).cast("int") - 1
    rows = with_rid(events, key="event_id")
    val = cents("value")
    drift = val + div(F.abs(F.col("rid") * 2 - n) * 20_000, max(n, 1))
    return rows.select("rid", div(F.col("rid") * steps, max(n, 1)).cast("int").alias("t"), F.col("rid").alias("x"), F.col("user_id").alias("y"), code.alias("z"), "ts", val.alias("val"), drift.alias("drift")), n


def walk_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A running sum along each user's events: neighbours in time have near values."""
    rows = with_rid(read(spark, sf_dir, "events"), key="event_id")
    along = Window.partitionBy("user_id").orderBy("rid").rowsBetween(Window.unboundedPreceding, 0)
    return rows.select("rid", F.col("user_id").alias("y"), F.sum(cents("value") - 5000).over(along).alias("walk"))


def particles(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, int]:
    """`lineitem` as particle records: position, three related attributes, mass and tag."""
    lines = with_rid(read(spark, sf_dir, "lineitem"), "content", order=["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"])
    price = cents("l_extendedprice")
    rows = lines.select(
        "rid",
        F.col("l_orderkey").alias("X"),
        F.col("l_partkey").alias("Y"),
        F.col("l_suppkey").alias("Z"),
        price.alias("VX"),
        (price * (100 - cents("l_discount"))).alias("VY"),
        (price * (100 + cents("l_tax"))).alias("VZ"),
        F.col("l_quantity").cast("long").alias("MASS"),
        F.col("l_linenumber").cast("long").alias("line"),
    )
    return rows, lines.count()


def doc_lengths(spark: SparkSession, sf_dir: str) -> DataFrame:
    return with_rid(read(spark, sf_dir, "documents"), key="doc_id").select("rid", "n_chars")
