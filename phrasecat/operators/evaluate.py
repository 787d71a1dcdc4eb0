"""Measures: contingency, accuracy by correspondence groups, improvement ratios, rare labels, external indices."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def contingency(assigned: DataFrame, truth: DataFrame) -> DataFrame:
    """(cluster, label, n)."""
    return assigned.select("doc_id", "cluster").join(truth.select("doc_id", "label").filter("label IS NOT NULL"), "doc_id").groupBy("cluster", "label").agg(F.count("*").alias("n"))


def majority(table: DataFrame) -> DataFrame:
    """(cluster, label): each cluster's most frequent label, ties to the smaller name."""
    by = Window.partitionBy("cluster").orderBy(F.desc("n"), "label")
    return table.withColumn("r", F.row_number().over(by)).filter("r = 1").select("cluster", "label")


def best_match(table: DataFrame) -> DataFrame:
    """(cluster, label): one-to-one, greedily by largest cell (ties by cluster, then label); unmatched clusters have no row.

    The cells number clusters x labels: a report, held by the driver.
    """
    cells = sorted(table.collect(), key=lambda r: (-r.n, r.cluster, r.label))
    taken, labels, out = set(), set(), []
    for r in cells:
        if r.cluster not in taken and r.label not in labels:
            taken.add(r.cluster)
            labels.add(r.label)
            out.append((r.cluster, r.label))
    kinds = dict(table.dtypes)
    return table.sparkSession.createDataFrame(out, f"cluster {kinds['cluster']}, label string")


def accuracy(table: DataFrame, mapping: DataFrame | None = None) -> DataFrame:
    """One row: documents right and all, accuracy, clusters, share of the largest label (what no clustering at all would get)."""
    named = mapping if mapping is not None else majority(table)
    hit = table.join(named.withColumnRenamed("label", "mapped"), "cluster", "left").agg(
        F.sum(F.when(F.col("mapped") == F.col("label"), F.col("n")).otherwise(0)).alias("accurate"), F.sum("n").alias("documents"), F.count_distinct("cluster").alias("clusters")
    )
    largest = table.groupBy("label").agg(F.sum("n").alias("n")).agg(F.max("n").alias("largest"))
    return hit.crossJoin(F.broadcast(largest)).select(
        "accurate", (F.col("documents") - F.col("accurate")).alias("inaccurate"), "documents", (F.col("accurate") / F.col("documents")).alias("accuracy"), "clusters",
        (F.col("largest") / F.col("documents")).alias("majority_share"),
    )


def group_table(table: DataFrame, groups: DataFrame, axis: str = "label") -> DataFrame:
    """(grp, accurate, inaccurate, accuracy) with a row Overall, from a user's groups (grp, cluster, label) of many clusters to many labels.

    ``label``: a document belongs to the group of its label and is right if its cluster is in that group; ``cluster``: the other way round.
    """
    pairs = groups.select("grp", "cluster", "label")
    sides = pairs.select("grp", F.col(axis)).distinct()
    other = "cluster" if axis == "label" else "label"
    ok = pairs.select("grp", F.col(other).alias("ok")).distinct()
    inside = table.join(sides, axis)
    hit = inside.join(ok, (inside["grp"] == ok["grp"]) & (inside[other] == ok["ok"]), "left").select(inside["grp"], "n", F.col("ok").isNotNull().alias("right"))
    g = hit.rollup("grp").agg(F.sum(F.when(F.col("right"), F.col("n")).otherwise(0)).alias("accurate"), F.sum(F.when(F.col("right"), 0).otherwise(F.col("n"))).alias("inaccurate"))
    return g.select(F.coalesce("grp", F.lit("Overall")).alias("grp"), "accurate", "inaccurate", (F.col("accurate") / (F.col("accurate") + F.col("inaccurate"))).alias("accuracy"))


def improvement(scores: DataFrame, method: str, base: str) -> DataFrame:
    """(k, gain): relative gain of one method's value over another's, per k, from (method, k, silhouette)."""
    a = scores.filter(F.col("method") == method).select("k", F.col("silhouette").alias("x"))
    b = scores.filter(F.col("method") == base).select("k", F.col("silhouette").alias("y"))
    return a.join(b, "k").select("k", (F.col("x") / F.col("y") - 1).alias("gain"))


def best_k(scores: DataFrame, method: str, base: str) -> DataFrame:
    return improvement(scores, method, base).agg(F.max_by("k", F.struct("gain", -F.col("k"))).alias("k"), F.max("gain").alias("gain"))


def label_report(table: DataFrame) -> DataFrame:
    """(label, documents, majority_in): of how many clusters each label is the majority; 0 is a class not found, above 1 a split one."""
    owned = majority(table).groupBy("label").agg(F.count("*").alias("majority_in"))
    return table.groupBy("label").agg(F.sum("n").alias("documents")).join(owned, "label", "left").select("label", "documents", F.coalesce("majority_in", F.lit(0).cast("long")).alias("majority_in"))


def external_indices(table: DataFrame) -> DataFrame:
    """One row: purity, adjusted Rand index, normalised mutual information (arithmetic mean)."""
    two = lambda c: c * (c - 1) / 2
    n = F.col("n").cast("double")
    cells = table.agg(F.sum(two(n)).alias("ij"), F.sum(n).alias("all"))
    rows = table.groupBy("cluster").agg(F.sum("n").cast("double").alias("m"), F.max("n").cast("double").alias("top"))
    cols = table.groupBy("label").agg(F.sum("n").cast("double").alias("m"))
    r = rows.agg(F.sum(two(F.col("m"))).alias("i"), F.sum("top").alias("pure"), F.sum(-F.col("m") * F.log("m")).alias("hr"))
    c = cols.agg(F.sum(two(F.col("m"))).alias("j"), F.sum(-F.col("m") * F.log("m")).alias("hc"))
    h = table.agg(F.sum(-n * F.log(n)).alias("hij"))
    one = cells.crossJoin(F.broadcast(r)).crossJoin(F.broadcast(c)).crossJoin(F.broadcast(h))
    total = F.col("all")
    expected = F.col("i") * F.col("j") / two(total)
    hr, hc, hij = (F.col(x) / total + F.log(total) for x in ("hr", "hc", "hij"))
    top = (F.col("i") + F.col("j")) / 2 - expected
    return one.select(
        (F.col("pure") / total).alias("purity"),
        F.when(top == 0, 1.0).otherwise((F.col("ij") - expected) / top).alias("adjusted_rand"),
        F.when(hr + hc < 1e-12, 1.0).otherwise(2 * (hr + hc - hij) / (hr + hc)).alias("nmi"),
    )
