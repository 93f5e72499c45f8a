"""Exact dedup: groups of equal texts by a 128-bit content hash, checked byte by byte.

Built from SQL functions only. The hash table (id, 16-byte hash, digest) is written once;
grouping and the join back touch no text. Bytes are compared in groups of two or more
rows only: a bitmap over hash prefixes, of a fixed size, marks these groups, and only
texts it lets through are shuffled. Hash groups with more than one text, should there be
any, are told apart by the text itself.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from binstrata.llm.common import cut, lower_ascii

#: log2 of the bits in the bitmap of hash prefixes: 2^26 bits are 8 MB, whatever the input.
FILTER_BITS = 26
CHUNK_BITS = 15  # Spark's bitmaps hold 2^15 bits


def _prefix(key: Column) -> Column:
    """The first FILTER_BITS bits of a hash, as a number."""
    return F.shiftright(F.conv(F.hex(F.substring(key, 1, 4)), 16, 10).cast("long"), 32 - FILTER_BITS)


def _marked(keys: DataFrame) -> DataFrame:
    """Bitmap of the prefixes of `keys`: at most 2^(FILTER_BITS-15) rows of 4 KB."""
    at = _prefix(F.col("key"))
    chunk, bit = F.shiftright(at, CHUNK_BITS), at.bitwiseAND((1 << CHUNK_BITS) - 1)
    return keys.groupBy(chunk.alias("chunk")).agg(F.bitmap_construct_agg(bit).alias("bits"))


def _let_through(df: DataFrame, bitmap: DataFrame) -> DataFrame:
    at = _prefix(F.col("key"))
    bit = at.bitwiseAND((1 << CHUNK_BITS) - 1)
    byte = F.conv(F.hex(F.substring(F.col("bits"), (F.shiftright(bit, 3) + 1).cast("int"), F.lit(1))), 16, 10).cast("long")
    # the bitmap's size is bounded by FILTER_BITS, so it may be broadcast
    joined = df.join(F.broadcast(bitmap), F.shiftright(at, CHUNK_BITS) == F.col("chunk"))
    mask = F.element_at(F.array(*(F.lit(1 << i) for i in range(8))), (bit.bitwiseAND(7) + 1).cast("int"))
    return joined.where(byte.bitwiseAND(mask) != 0).drop("chunk", "bits")


def exact_duplicates(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: str = "min", key: Column | None = None) -> DataFrame:
    """One row for each input row: id, keep_id, group_size, kept, text_sha256.

    Texts are equal if they are the same after lower-casing A-Z; null is an empty text,
    and empty texts are equal. The row with the smallest (`keep="min"`) or largest id of
    a group stays. Rows that repeat an id share its fate; null ids stay only in a group
    without other ids. An empty table gives no rows; other columns are left out.

    `key`: another hash of the column `text`, for tests of hash collisions.
    """
    text = lower_ascii(df[text_col].cast("string"))
    hashed = F.unhex(F.md5(F.col("text").cast("binary"))) if key is None else key
    whole = df.select(df[id_col].alias("id"), text.alias("text")).withColumn("key", hashed)
    rows = cut(whole.select("id", "key", F.unhex(F.sha2(F.col("text").cast("binary"), 256)).alias("digest")))
    pick = F.min if keep == "min" else F.max
    # written, so that the join below shuffles both sides anew and a hot group's rows can be split
    groups = cut(rows.groupBy("key").agg(F.count(F.lit(1)).alias("group_size"), pick("id").alias("keep_id")))
    bitmap = _marked(groups.where("group_size > 1").select("key"))
    texts = _let_through(whole, bitmap).groupBy("key", "text").agg(F.count(F.lit(1)).alias("group_size"), pick("id").alias("keep_id"))
    collided = cut(texts.groupBy("key").agg(F.count(F.lit(1)).alias("texts")).where("texts > 1").select("key"))
    out = rows.join(groups, "key")
    if not collided.isEmpty():
        apart = whole.join(collided, "key", "left_semi").select("id", "key", "text", F.unhex(F.sha2(F.col("text").cast("binary"), 256)).alias("digest"))
        apart = apart.join(texts, ["key", "text"]).select("key", "id", "digest", "group_size", "keep_id")
        out = out.join(collided, "key", "left_anti").select(apart.columns).unionByName(apart)
    return out.select(
        F.col("id").alias(id_col),
        "keep_id",
        "group_size",
        F.col("id").eqNullSafe(F.col("keep_id")).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"),
    )
