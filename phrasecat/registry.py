"""All queries of the library and their DuckDB twins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def _load():
    from phrasecat.oracles import relational, text, topics  # noqa: F401  importing them fills the tables

    return text.Q, text.SQL


def queries() -> dict:
    return dict(_load()[0])


def oracle_sql() -> dict[str, str]:
    return dict(_load()[1])


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Device logs from text to category at the published settings: the cluster report of the whole pipeline."""
    from phrasecat.plans import workloads

    report = workloads.fitted(spark, sf_dir, "logs-masked", workloads.PUBLISHED.with_(cut=workloads.LOG_CUT))[1].report
    return report.select("cluster", "size", "density", "is_categorical", "top_phrases")
