"""Mixing sources to target weights by a low-discrepancy schedule of equal-token blocks.

Every slot of the schedule takes one block of words. Slot i looks at the i-th point of
the golden-ratio sequence (32-bit integers, so that every engine agrees); cumulative
targets cut the range of points into one stretch for each source, so after any number of
slots each source is within a few blocks of its share. The r-th slot of a source takes
the r-th block of its documents, laid end to end in a shuffled order and started anew
once they are used up.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from binstrata.llm.common import cut, word_count

WEIGHTS = (3, 1, 2)
#: Fixed value: 2^32 divided by the golden ratio.
GOLDEN = 2654435769
POINTS = 1 << 32
#: Slots of a schedule at most; blocks hold as many words as that takes, at any size of the input.
SLOTS = 1 << 20
#: Stretches of the shuffled order that positions are summed over, for each source.
STRETCHES = 1024
#: Cells of the range of points by which slots find their source.
CELLS = 4096
SHARE, MOST = 1.5, 2.0


def _order(id_col: str, seed: int) -> Column:
    return F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(F.col(id_col).cast("string"), F.lit("")))), 1, 8), 16, 10).cast("long")


def targets(sized: DataFrame, weights: tuple = WEIGHTS, share: float = SHARE, most: float = MOST) -> DataFrame:
    """One row for each source: source, no, source_size, weight, target.

    Sources are numbered by code point, null last, and take the weights in turn. Targets
    share `share` times all words by weight; none is above `most` times its source's
    words. A source is full if the level, a common factor of the weights, reaches its
    bound; the level is where bounds and shares fill the total.
    """
    sums = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
    by_name = Window.orderBy(F.col("source").isNull(), "source")  # one row a source, already summed
    cycle = F.array(*(F.lit(float(w)) for w in weights))
    numbered = sums.withColumn("no", F.row_number().over(by_name).cast("long"))
    numbered = numbered.withColumn("weight", F.element_at(cycle, ((F.col("no") - 1) % len(weights) + 1).cast("int")))
    numbered = numbered.withColumn("bound", F.col("source_size") * F.lit(most))
    by_fill = Window.orderBy(F.col("bound") / F.col("weight"), "no")
    whole = Window.orderBy(F.lit(1)).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    filling = numbered.select(
        "*",
        (F.sum("source_size").over(whole) * F.lit(share)).alias("total"),
        (F.sum("bound").over(by_fill.rowsBetween(Window.unboundedPreceding, 0)) - F.col("bound")).alias("before"),
        F.sum("weight").over(by_fill.rowsBetween(0, Window.unboundedFollowing)).alias("open"),
    )
    filling = filling.withColumn("level", (F.col("total") - F.col("before")) / F.col("open"))
    level = F.max(F.when(F.col("level") <= F.col("bound") / F.col("weight"), F.col("level"))).over(whole)
    return filling.select("source", "no", "source_size", "weight", F.least("bound", F.coalesce(level, F.lit(0.0)) * F.col("weight")).alias("target"))


def schedule(goals: DataFrame, slots: int = SLOTS) -> DataFrame:
    """Rows (slot, no, rank, block): which block of which source each slot takes.

    `goals`: rows of `targets`. Slots are numbered from 1, ranks and blocks from 0; `rank`
    counts the slots of a source and `block` starts anew when its words are used up.
    A source's last block may be short; its words are never taken more than twice.
    """
    goals = goals.withColumn("words", F.round("target").cast("long"))
    running = Window.orderBy("no").rowsBetween(Window.unboundedPreceding, 0)
    whole = Window.orderBy(F.lit(1)).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    spread = goals.select("no", "source_size", "words", F.sum("words").over(running).alias("upto"), F.sum("words").over(whole).alias("total")).where("words > 0")
    point = lambda c: F.expr(f"cast(cast({c} as decimal(20,0)) * {POINTS} div total as long)")
    spread = spread.select("no", "source_size", "total", block_words(F.col("total"), slots).alias("words"), point("upto - words").alias("low"), point("upto").alias("high"))
    wide = POINTS // CELLS
    spread = spread.withColumn("cell", F.explode(F.sequence(F.floor(F.col("low") / wide), F.floor((F.col("high") - 1) / wide)))).where("high > low")
    ends = spread.agg(F.coalesce(F.max(F.expr("(total + words - 1) div words")), F.lit(0)).alias("n"))
    numbers = ends.select(F.explode(F.when(F.col("n") > 0, F.sequence(F.lit(0), F.expr("(n - 1) div 4096"))).otherwise(F.array().cast("array<long>"))).alias("lot"), "n")
    numbers = numbers.repartition("lot").select(F.explode(F.sequence(F.col("lot") * 4096 + 1, F.least(F.col("lot") * 4096 + 4096, "n"))).alias("slot"))
    points = numbers.withColumn("point", F.expr(f"cast(cast(slot as decimal(20,0)) * {GOLDEN} % {POINTS} as long)"))
    points = points.withColumn("cell", F.floor(F.col("point") / wide))
    hit = points.join(spread, "cell").where("point >= low and point < high")
    ranked = hit.withColumn("rank", F.row_number().over(Window.partitionBy("no").orderBy("slot")).cast("long") - 1)
    # the ring of a source: rank r covers words [r*words, (r+1)*words) of its documents, laid round twice
    blocks = F.expr("(source_size + words - 1) div words")
    return ranked.where(F.col("rank") < 2 * blocks).select("slot", "no", "rank", (F.col("rank") % blocks).alias("block"), "words")


def block_words(total: Column, slots: int = SLOTS) -> Column:
    return F.greatest(F.lit(1).cast("long"), F.ceil(total / slots))


def positions(sized: DataFrame, goals: DataFrame, id_col: str, seed: int = 0) -> DataFrame:
    """`sized` with no, target, source_size and start: the words before a document in its source's order.

    Sums run over stretches of the order first and within each stretch then, so no task
    holds a whole source.
    """
    known = goals.select(F.col("source").alias("goal_source"), "no", "source_size", "target")
    rows = sized.join(known, F.col("source").eqNullSafe(F.col("goal_source"))).drop("goal_source")
    rows = rows.withColumn("order", _order(id_col, seed))
    rows = rows.withColumn("stretch", F.expr(f"order * {STRETCHES} div {POINTS}"))
    sums = rows.groupBy("no", "stretch").agg(F.sum("size").alias("words"))
    upto = Window.partitionBy("no").orderBy("stretch").rowsBetween(Window.unboundedPreceding, 0)
    sums = sums.select("no", "stretch", (F.sum("words").over(upto) - F.col("words")).alias("ahead"))
    inside = Window.partitionBy("no", "stretch").orderBy("order", id_col, "size").rowsBetween(Window.unboundedPreceding, 0)
    rows = rows.join(sums, ["no", "stretch"])
    return rows.withColumn("start", F.col("ahead") + F.sum("size").over(inside) - F.col("size")).drop("stretch", "ahead")


def mix(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights: tuple = WEIGHTS, share: float = SHARE, most: float = MOST, slots: int = SLOTS, seed: int = 0) -> DataFrame:
    """One row for each input row: id, size, source_size, target, taken, start.

    `taken` counts the words that the schedule takes from the document, each pass over it
    anew; it never exceeds twice its size. Null and blank texts have size 0 and give
    nothing. Null sources are a source of their own. Repeated rows are taken like others.
    The order depends on the ids and the seed alone, so reruns agree.
    """
    sized = cut(df.select(df[id_col].alias("id"), df[source_col].cast("string").alias("source"), word_count(df[text_col].cast("string")).alias("size")))
    goals = cut(targets(sized, weights, share, most))
    placed = positions(sized, goals, "id", seed)
    plan = schedule(goals, slots)
    times = plan.groupBy("no", "block", "words").agg(F.count(F.lit(1)).alias("times"))
    placed = cut(placed.withColumn("row", F.struct("id", "start")))
    total = goals.agg(F.coalesce(F.sum(F.round("target").cast("long")), F.lit(0)).alias("total")).select(block_words(F.col("total"), slots).alias("words"))
    # one row: the number of words in a block
    pieces = placed.where("size > 0").crossJoin(F.broadcast(total))
    pieces = pieces.select("no", "id", "start", "size", F.explode(F.expr("sequence(start div words, (start + size - 1) div words)")).alias("block"))
    overlap = F.least(F.col("start") + F.col("size"), (F.col("block") + 1) * F.col("words")) - F.greatest("start", F.col("block") * F.col("words"))
    taken = pieces.join(times, ["no", "block"]).groupBy("no", "start", "id", "size").agg(F.sum(overlap * F.col("times")).cast("long").alias("taken"))
    out = placed.join(taken.select(F.col("no").alias("tn"), F.col("start").alias("ts"), F.col("id").alias("ti"), F.col("size").alias("tz"), "taken"), (F.col("no") == F.col("tn")) & (F.col("start") == F.col("ts")) & F.col("id").eqNullSafe(F.col("ti")) & (F.col("size") == F.col("tz")), "left")
    return out.select(F.col("id").alias(id_col), "size", "source_size", "target", F.coalesce("taken", F.lit(0).cast("long")).alias("taken"), "start")


def first_words(text: Column, n: Column) -> Column:
    """A text up to the end of its n-th word, blanks as they are."""
    pieces = F.split(text, rf"(?<=[^\x20\x09-\x0D])(?=[\x20\x09-\x0D])", -1)  # each piece but blanks at the end holds one word
    return F.array_join(F.slice(pieces, 1, n.cast("int")), "")


def mixed_documents(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """The mix itself: each row as often as it is taken, with all its columns.

    A row taken once and a half comes once whole and once cut after the last word taken;
    where a source's schedule starts anew, so does the document. Rows without words are
    never taken. Rows that repeat an id are taken alike.
    """
    taken = mix(df, id_col, text_col, **options).where("taken > 0").groupBy(F.col(id_col).alias("mix_id")).agg(F.max("taken").alias("mix_taken"), F.max("size").alias("mix_size"))
    rows = df.join(taken, F.col(id_col).eqNullSafe(F.col("mix_id")))
    rounds = F.sequence(F.lit(1).cast("long"), F.expr("(mix_taken + mix_size - 1) div mix_size"))
    rows = rows.withColumn("mix_round", F.explode(rounds))
    part = F.col("mix_taken") - (F.col("mix_round") - 1) * F.col("mix_size")
    text = F.when(part >= F.col("mix_size"), F.col(text_col)).otherwise(first_words(F.col(text_col), part))
    return rows.withColumn(text_col, text).drop("mix_id", "mix_taken", "mix_size", "mix_round")
