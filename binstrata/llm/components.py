"""Connected components of an edge table, by contracting stars; nothing is collected."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from binstrata.llm.common import cut


def _state(edges: DataFrame) -> tuple:
    row = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
    return row[0], row[1]


def _star(edges: DataFrame, larger: bool) -> DataFrame:
    """Hang neighbours of each node on the least node in sight.

    `larger`: the neighbours above the node; else the node itself and those below it.
    """
    if larger:
        near = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = near.groupBy("u").agg(F.min("v").alias("low")).select("u", F.least("u", "low").alias("low"))
        hung = near.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("low").alias("v"))
    else:  # every edge points from the larger to the smaller node
        least = edges.groupBy("u").agg(F.min("v").alias("low"))
        hung = edges.join(least, "u").select(F.explode(F.array(F.struct(F.col("v").alias("u"), F.col("low").alias("v")), F.struct(F.col("u"), F.col("low").alias("v")))).alias("e")).select("e.u", "e.v")
    return hung.where("u > v").distinct()


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """Rows (node, root) for every node of an edge but the roots: root is the least node reachable.

    `edges`: columns u, v of one orderable type. Self-loops and repeats are harmless.
    """
    now = cut(edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u > v").distinct())
    seen = _state(now)
    for _ in range(rounds if seen[0] else 0):
        now = cut(_star(_star(now, larger=True), larger=False))
        state = _state(now)
        if state == seen:
            break
        seen = state
    else:
        if seen[0]:
            raise RuntimeError(f"components did not settle in {rounds} rounds")
    return now.select(F.col("u").alias("node"), F.col("v").alias("root"))
