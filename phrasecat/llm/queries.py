"""One query per training-data operator, with production parameters, over its whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from phrasecat.llm import decontaminate, near_dup, ogg_media, pfair_mix, quality_cnn, quote_threads, secret_layers, token_counts, toxic_mil, zip_warc
from phrasecat.llm.shared import table

#: The tokenizer's file name in the folder of public vocabularies, and the limit of a context.
VOCABULARY, TOKEN_LIMIT = "word_bpe_49k.json", 2048


def op1_ogg_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ogg_media.media_features(table(spark, sf_dir, "documents"))


def op2_quality_cnn(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_cnn.quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))

def op3_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op4_quote_threads(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quote_threads.conversations(table(spark, sf_dir, "conversations"))


def op5_near_dup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dup.near_duplicates(table(spark, sf_dir, "documents"))


def op6_pfair_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = pfair_mix.mixed(table(spark, sf_dir, "documents").select("doc_id", "source"))
    return out.withColumn("source", F.coalesce("source", F.lit("")))


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from phrasecat import _tokenizer_assets

    return token_counts.token_counts(table(spark, sf_dir, "documents"), _tokenizer_assets.path(VOCABULARY), TOKEN_LIMIT)


def op8_zip_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return zip_warc.warc_round_trip(table(spark, sf_dir, "pages"))


def op9_secret_layers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_layers.secret_spans(table(spark, sf_dir, "documents"))


def op10_toxic_mil(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxic_mil.toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def queries() -> dict:
    every = (
        op1_ogg_media, op2_quality_cnn, op3_decontaminate, op4_quote_threads, op5_near_dup,
        op6_pfair_mix, op7_token_counts, op8_zip_warc, op9_secret_layers, op10_toxic_mil,
    )
    return {f.__name__: f for f in every}


#: hex SHA-1 to base 32: five hex digits are four base-32 digits
_BASE32 = (
    "array_to_string(list_transform(range(32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', CAST(1 + ((CAST('0x' || substr(h, CAST(1 + 5 * (i // 4) AS BIGINT), 5) AS BIGINT) "
    ">> CAST(5 * (3 - i % 4) AS BIGINT)) & 31) AS BIGINT), 1)), '')"
)
OP8_SQL = f"""
WITH p AS (SELECT page_id, coalesce(html, '') AS payload, sha1(coalesce(html, '')) AS h FROM pages),
best AS (SELECT h, max(page_id) AS best FROM p GROUP BY h)
SELECT page_id, CAST(strlen(payload) AS BIGINT) AS payload_bytes, {_BASE32} AS payload_digest,
       CASE WHEN page_id = best OR best IS NULL THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN page_id = best OR best IS NULL THEN NULL ELSE best END AS refers_to
FROM p JOIN best USING (h)
"""


def oracle_sql() -> dict[str, str]:
    return {"op4_quote_threads": quote_threads.ORACLE, "op6_pfair_mix": pfair_mix.oracle(), "op8_zip_warc": OP8_SQL}
