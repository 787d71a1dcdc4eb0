"""Silhouettes under Hamming distance from per-cluster bit counts, and pairwise for any metric on small data."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from phrasecat.operators.bits import bit_counts, to_clusters
from phrasecat.sources.io import settle


def points(coded: DataFrame, n_bits: int = 32) -> DataFrame:
    """(doc_id, cluster, a, b, s) of rows (doc_id, code, cluster), exact, without pairs of documents.

    Distances depend on the code alone, so they are found once per (code, cluster) and joined back.  A singleton scores 0;
    with one cluster b and s are null.
    """
    each = settle(coded.groupBy("code", "cluster").agg(F.count("*").alias("weight")), "points")
    far = to_clusters(each, settle(bit_counts(each, n_bits, "weight"), "bits"), n_bits)
    kind = dict(coded.dtypes)["cluster"]
    a = F.when(F.col("n") > 1, F.col("own") / (F.col("n") - 1))
    g = far.select("code", F.col("cluster").cast(kind).alias("cluster"), "n", a.alias("a"), F.col("distance").alias("b"))
    s = F.when(F.col("b").isNull(), None).when(F.col("n") == 1, 0.0).when(F.greatest("a", "b") == 0, 0.0).otherwise((F.col("b") - F.col("a")) / F.greatest("a", "b"))
    return coded.select("doc_id", "code", "cluster").join(g.withColumn("s", s), ["code", "cluster"]).select("doc_id", "cluster", "a", "b", "s")


def pairwise(points_: DataFrame, distance: Column) -> DataFrame:
    """The same from all pairs of rows (doc_id, cluster, and what ``distance`` uses as x.*, y.*): small data and checks."""
    x, y = points_.alias("x"), points_.alias("y")
    pairs = x.crossJoin(y).filter("x.doc_id != y.doc_id").select(F.col("x.doc_id").alias("doc_id"), F.col("x.cluster").alias("cluster"), F.col("y.cluster").alias("to"), distance.alias("d"))
    means = pairs.groupBy("doc_id", "cluster", "to").agg(F.avg("d").alias("m"))
    g = means.groupBy("doc_id", "cluster").agg(F.max(F.when(F.col("to") == F.col("cluster"), F.col("m"))).alias("a"), F.min(F.when(F.col("to") != F.col("cluster"), F.col("m"))).alias("b"))
    s = F.when(F.col("b").isNull(), None).when(F.col("a").isNull(), 0.0).when(F.greatest("a", "b") == 0, 0.0).otherwise((F.col("b") - F.col("a")) / F.greatest("a", "b"))
    return g.withColumn("s", s)


def density(points_: DataFrame) -> DataFrame:
    return points_.groupBy("cluster").agg(F.count("*").alias("size"), F.avg("s").alias("density"))


def average(points_: DataFrame) -> DataFrame:
    return points_.agg(F.avg("s").alias("silhouette"), F.count_distinct("cluster").alias("clusters"), F.count("*").alias("documents"))


def ranked(points_: DataFrame) -> DataFrame:
    """Points by silhouette within their cluster, the order of a silhouette plot."""
    return points_.withColumn("place", F.row_number().over(Window.partitionBy("cluster").orderBy(F.desc("s"), "doc_id")))
