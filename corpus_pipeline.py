"""From raw documents to token digests in five stages, each written and read again."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from binstrata.llm import bpe, exact_dedup, mixing, simhash, toxicity
from binstrata.llm.common import cut, held_out, shared_folder, table
from binstrata.llm.queries import TOXIC_FROM

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that score at least TOXIC_FROM go; the scorer learns as in the query op4.

    Null and empty texts have the score of no terms; repeated rows fare alike; without
    labels of both kinds all documents get the share of label 1.
    """
    labels = table(spark, sf_dir, "labels")
    machine = toxicity.train(docs.where(~held_out()), labels.where(~held_out()))
    return toxicity.keep_below(docs, machine, TOXIC_FROM).select(*COLUMNS)


def named(docs: DataFrame) -> DataFrame:
    """Documents with `row`, their id and a hash of their text: ids may be null or name several texts."""
    return docs.withColumn("row", F.struct(F.col("doc_id"), F.xxhash64("text").alias("mark")))


def without(docs: DataFrame, gone: DataFrame) -> DataFrame:
    """`docs` without the rows in `gone`, of which there are fewer than of those that stay."""
    out = gone.select(F.col("row.doc_id").alias("gone_id"), F.col("row.mark").alias("gone_mark")).distinct()
    return docs.join(out, F.col("doc_id").eqNullSafe(F.col("gone_id")) & (F.col("row.mark") == F.col("gone_mark")), "left_anti")


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents equal but for the case of A-Z the one with the largest id stays, once if its row is repeated.

    Null and empty texts are equal; null ids come before all others; of rows with one id
    and texts that differ in case alone one stays.
    """
    rows = named(docs)
    judged = cut(exact_dedup.exact_duplicates(rows, id_col="row", keep="max").select("row", "kept"))
    stay = without(rows, judged.where("not kept"))
    repeated = cut(judged.where("kept").groupBy("row").count().where("count > 1").select("row"))
    if not repeated.isEmpty():
        again = repeated.select(F.col("row.doc_id").alias("again_id"), F.col("row.mark").alias("again_mark"))
        same = stay.join(again, F.col("doc_id").eqNullSafe(F.col("again_id")) & (F.col("row.mark") == F.col("again_mark")), "left_semi")
        stay = without(stay, repeated).unionByName(same.dropDuplicates(["row"]))
    return stay.select(*COLUMNS)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents whose sets of five-word shingles are alike (0.8 or more), also through others, the one with the smallest id stays.

    Texts of fewer words are one shingle, null and blank ones are alike; null ids come
    before all others; rows that repeat an id and its text stay or go together.
    """
    rows = named(docs)
    classes = simhash.similar_documents(rows, id_col="row")
    return without(rows, classes.where(F.col("row") != F.col("component_id"))).select(*COLUMNS)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the schedule takes them; one that it takes in part is cut after its last word.

    Null and blank texts have no words and are never taken; null sources are one source;
    rows that repeat an id are taken alike.
    """
    return mixing.mixed_documents(docs).select(*COLUMNS)


def tokenize(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of each row's ids and decoded bytes; a null text counts as empty, repeated rows stay repeated."""
    return bpe.round_trip(docs, bpe.default_tokenizer(spark))


def remove(spark: SparkSession, folder: str) -> None:
    """Delete a folder through the file system that holds it."""
    path = spark._jvm.org.apache.hadoop.fs.Path(folder)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("toxicity", drop_toxic),
    ("exact dedup", drop_copies),
    ("simhash near-dedup", drop_near_copies),
    ("mix sources", mix),
    ("byte bpe", tokenize),
]

#: SQL has no factorization machine and no byte-level BPE; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over `documents`; each but the last is written to the shared folder and reread.

    A stage's folder is deleted once the next one is written; the last one's input stays,
    as the result is read from it.
    """
    docs = table(spark, sf_dir, "documents")
    folder = f"{shared_folder(spark)}/corpus-{uuid.uuid4().hex}"
    for number, (_, stage) in enumerate(STAGES[:-1]):
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{number}")
        docs = spark.read.parquet(f"{folder}/{number}")
        if number:
            remove(spark, f"{folder}/{number - 1}")
    return STAGES[-1][1](spark, docs, sf_dir)
