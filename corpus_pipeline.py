"""Training-data pipeline over documents.

STAGES lists (name, function) in order; each function takes (spark, docs, sf_dir) and returns a DataFrame that is
written as Parquet and read again as the next one's docs.  The first four return the columns of documents, the last
adds the mixing schedule.

ORACLE_SQL is None: the classifier, the alignment and the decoding worklist have no SQL form; tests hold ``run``
against brute force.
"""

from __future__ import annotations

from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

import phrasecat
from phrasecat.llm import decontaminate, near_dup, pfair_mix, quality_cnn, secret_layers
from phrasecat.llm.shared import stored, table

cloudpickle.register_pickle_by_value(phrasecat)


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose quality score is below the threshold go; a null or empty text is scored like a blank one, repeated rows alike."""
    return quality_cnn.kept_by_quality(docs, table(spark, sf_dir, "labels"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate component stays: the one with the smallest doc_id.  Null and empty texts and null ids stay."""
    return near_dup.without_near_duplicates(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a copy, edited or not, of a benchmark item go; null and empty texts stay, and without items all do."""
    return decontaminate.without_contaminated(docs, table(spark, sf_dir, "benchmark"))


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets in the texts, decoded layers included, are replaced by a mark of their kind; n_chars follows.  A null text stays null."""
    cleaned = secret_layers.redacted(docs)
    return cleaned.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else cleaned


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document gets its slot and position in the mixture of sources; a null source is the source ''."""
    return pfair_mix.mixed(docs)


STAGES = [
    ("quality classifier", quality),
    ("near-duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("secret scans", secrets),
    ("mixing", mixing),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; each stage's result is a table in the shared folder, read again by the next."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), "pipeline-" + name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
