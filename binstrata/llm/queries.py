"""The queries opN_<name> and, where SQL can say the same, their DuckDB text."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from binstrata.llm import bpe, chat, exact_dedup, langid, mixing, neighbours, pii, simhash, token_counts, toxicity
from binstrata.llm.common import held_out, table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(f: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    QUERIES[f.__name__] = f
    return f


@query
def op1_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.round_trip(table(spark, sf_dir, "documents"), bpe.default_tokenizer(spark))


@query
def op9_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_duplicates(table(spark, sf_dir, "documents"), keep="max")


UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
ORACLES["op9_exact_dedup"] = f"""
WITH d AS (SELECT doc_id, translate(coalesce(text, ''), '{UPPER}', '{UPPER.lower()}') AS t FROM documents)
SELECT doc_id,
       max(doc_id) OVER same AS keep_id,
       CAST(count(*) OVER same AS BIGINT) AS group_size,
       doc_id = max(doc_id) OVER same AS kept,
       sha256(t) AS text_sha256
FROM d WINDOW same AS (PARTITION BY t)
"""


@query
def op7_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(table(spark, sf_dir, "documents"))


@query
def op10_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents")).drop("start")


ORACLES["op10_mix_sources"] = rf"""
WITH sized AS (
  SELECT doc_id AS id, source,
         CAST(CASE WHEN text IS NULL THEN 0 ELSE len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')) END AS BIGINT) AS size
  FROM documents),
sums AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM sized GROUP BY source),
numbered AS (SELECT *, row_number() OVER (ORDER BY source IS NULL, source) AS no FROM sums),
weighted AS (SELECT *, CASE (no - 1) % 3 WHEN 0 THEN 3.0::DOUBLE WHEN 1 THEN 1.0::DOUBLE ELSE 2.0::DOUBLE END AS weight,
                    source_size * 2.0::DOUBLE AS bound FROM numbered),
filling AS (SELECT *, (SELECT sum(source_size) FROM weighted) * 1.5::DOUBLE AS total,
                   sum(bound) OVER (ORDER BY bound / weight, no ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) - bound AS before,
                   sum(weight) OVER (ORDER BY bound / weight, no ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS open
            FROM weighted),
level AS (SELECT coalesce(max((total - before) / open) FILTER (WHERE (total - before) / open <= bound / weight), 0.0::DOUBLE) AS v FROM filling),
goals AS (SELECT source, no, source_size, least(bound, v * weight) AS target, CAST(round(least(bound, v * weight)) AS BIGINT) AS words FROM filling, level),
spread AS (SELECT no, source_size, words, CAST(sum(words) OVER (ORDER BY no ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS HUGEINT) AS upto,
                  CAST((SELECT sum(words) FROM goals) AS HUGEINT) AS total FROM goals),
stretches AS (SELECT no, source_size, greatest(1, CAST(ceil(total / {mixing.SLOTS}::DOUBLE) AS BIGINT)) AS words,
                     (upto - words) * {mixing.POINTS} // total AS low, upto * {mixing.POINTS} // total AS high, total FROM spread WHERE words > 0),
slots AS (SELECT unnest(range(1, 1 + (SELECT CAST(max((total + words - 1) // words) AS BIGINT) FROM stretches))) AS slot),
hits AS (SELECT s.no, count(*) AS n FROM slots JOIN stretches s
         ON (slot::HUGEINT * {mixing.GOLDEN}) % {mixing.POINTS} >= s.low AND (slot::HUGEINT * {mixing.GOLDEN}) % {mixing.POINTS} < s.high GROUP BY s.no),
ring AS (SELECT s.no, s.source_size, s.words, least(h.n, 2 * ((s.source_size + s.words - 1) // s.words)) AS n,
                (s.source_size + s.words - 1) // s.words AS blocks FROM stretches s JOIN hits h USING (no)),
used AS (SELECT no, n // blocks AS rounds, least(source_size, (n % blocks) * words) AS rest FROM ring),
placed AS (SELECT d.id, d.size, g.source_size, g.target, g.no,
                  sum(d.size) OVER (PARTITION BY g.no ORDER BY substr(md5(concat('0:', CAST(d.id AS VARCHAR))), 1, 8), d.id, d.size
                                    ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) - d.size AS start
           FROM sized d JOIN goals g ON d.source IS NOT DISTINCT FROM g.source)
SELECT p.id AS doc_id, p.size, p.source_size, p.target,
       CAST(coalesce(u.rounds * p.size + least(p.size, greatest(0, u.rest - p.start)), 0) AS BIGINT) AS taken
FROM placed p LEFT JOIN used u USING (no)
"""


#: A document is rejected from this score on.
TOXIC_FROM = 0.3


@query
def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    machine = toxicity.train(docs.where(~held_out()), labels.where(~held_out()))
    return toxicity.score(docs, machine).select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= TOXIC_FROM).cast("int").alias("predicted"))


@query
def op8_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = langid.train(docs.where(~held_out()))
    return langid.identify(docs, model, spans=False).select("doc_id", held_out().alias("held_out"), "lang_pred", "score")


@query
def op6_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.digest(pii.detect(table(spark, sf_dir, "documents")))


@query
def op2_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings")
    return neighbours.nearest(vectors, vectors.where("vec_id % 20 = 0"), k=20)


@query
def op3_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.section_tokens(table(spark, sf_dir, "documents"), bpe.default_tokenizer(spark)).drop("name")


@query
def op5_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.repair(table(spark, sf_dir, "conversations"))
