"""From clusters to annotations: dense clusters are categories, the others topics named by frequent phrases."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def decide(density: DataFrame, threshold: float = 0.25) -> DataFrame:
    """(cluster, size, density, is_categorical): strictly above the threshold; an undefined density is not."""
    return density.withColumn("is_categorical", F.coalesce(F.col("density") > threshold, F.lit(False)))


def topic_phrases(phrases: DataFrame, assigned: DataFrame, k: int = 5, freq_unit: str = "documents") -> DataFrame:
    """(cluster, rank, phrase, freq): each cluster's most frequent phrases, ties by phrase.

    ``documents`` counts documents that hold a phrase, ``occurrences`` their occurrences (n_occ).
    """
    count = F.count("*") if freq_unit == "documents" else F.sum("n_occ")
    g = phrases.join(assigned.select("doc_id", "cluster"), "doc_id").groupBy("cluster", "phrase").agg(count.alias("freq"))
    by = Window.partitionBy("cluster").orderBy(F.desc("freq"), "phrase")
    return g.withColumn("rank", F.row_number().over(by)).filter(F.col("rank") <= k).select("cluster", "rank", "phrase", "freq")


def report(decided: DataFrame, top: DataFrame) -> DataFrame:
    """(cluster, size, density, is_categorical, top_phrases)."""
    lists = top.groupBy("cluster").agg(F.array_sort(F.collect_list(F.struct("rank", "phrase", "freq"))).alias("t"))
    lists = lists.select("cluster", F.transform("t", lambda x: F.struct(x["phrase"].alias("phrase"), x["freq"].alias("freq"))).alias("top_phrases"))
    return decided.join(lists, "cluster", "left")


def annotate(assigned: DataFrame, reported: DataFrame) -> DataFrame:
    """(doc_id, cluster, kind, labels): every document once."""
    kind = F.when(F.col("is_categorical"), "category").otherwise("topic")
    labels = F.when(F.col("is_categorical"), F.array(F.concat(F.lit("cluster "), F.col("cluster").cast("string")))).otherwise(
        F.coalesce(F.transform("top_phrases", lambda x: x["phrase"]), F.array().cast("array<string>"))
    )
    named = reported.select("cluster", kind.alias("kind"), labels.alias("labels"))
    return assigned.select("doc_id", "cluster").join(named, "cluster").select("doc_id", "cluster", "kind", "labels")
