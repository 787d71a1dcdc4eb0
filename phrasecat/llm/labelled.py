"""Bounded samples of labelled rows for fitting the classifiers."""

from __future__ import annotations

import zlib

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def remainder(doc_id: Column, parts: int) -> Column:
    """crc32 of the id's text, modulo ``parts``: what assigns documents to folds."""
    return F.crc32(doc_id.cast("string")) % parts


def remainder_of(doc_id: int, parts: int) -> int:
    return zlib.crc32(str(doc_id).encode()) % parts


def sample(docs: DataFrame, labels: DataFrame, label: str, allowed: Column, most: dict[int, int]) -> DataFrame:
    """(doc_id, text, y) of at most ``most[y]`` labelled documents of each class, in the order of an id hash.

    The ids are a top-k of fixed size, so they may be broadcast to the scan of the texts.
    """
    clean = labels.filter(F.col(label).isin(*most) & F.col("doc_id").isNotNull() & allowed).groupBy("doc_id").agg(F.max(label).alias("y"))
    chosen = None
    for y, n in most.items():
        part = clean.filter(F.col("y") == y).orderBy(F.xxhash64("doc_id"), "doc_id").limit(n)
        chosen = part if chosen is None else chosen.union(part)
    return docs.select("doc_id", "text").filter("text IS NOT NULL").join(F.broadcast(chosen), "doc_id")


def texts_for_fitting(docs: DataFrame, labels: DataFrame, label: str, allowed: Column, most: dict[int, int], total: dict[int, int]):
    """(texts, y) for a fit in the driver: whole texts of any length, in the order of an id hash, at most ``most[y]`` of a class and
    until ``total[y]`` bytes of it are reached (the text that reaches it is still whole)."""
    import numpy as np

    rows = sample(docs, labels, label, allowed, most)
    sizes = rows.groupBy("doc_id", "y").agg(F.sum(F.octet_length("text")).alias("size")).withColumn("h", F.xxhash64("doc_id"))
    found = sizes.toArrow().sort_by([("h", "ascending"), ("doc_id", "ascending")]).to_pylist()
    held, ids = dict.fromkeys(total, 0), []
    for r in found:
        if held[r["y"]] < total[r["y"]]:
            held[r["y"]] += r["size"]
            ids.append((r["doc_id"], int(r["y"])))
    if not ids:
        return [], np.zeros(0, int)
    chosen = docs.sparkSession.createDataFrame(ids, f"doc_id {dict(docs.dtypes)['doc_id']}, y int")
    got = docs.select("doc_id", "text").filter("text IS NOT NULL").join(F.broadcast(chosen), "doc_id").toArrow().sort_by("doc_id")
    return [t.encode("utf-8", "surrogatepass") for t in got["text"].to_pylist()], got["y"].to_numpy().astype(int)


def held_out_measures(score, y, at: float = 0.3) -> dict[str, float]:
    """Accuracy, precision, recall at the threshold and the area under the ROC curve (ties count half)."""
    import numpy as np

    score, y = np.asarray(score, float), np.asarray(y, int)
    p = score >= at
    order = np.argsort(score, kind="stable")
    ranks = np.empty(len(score))
    ranks[order] = np.arange(1, len(score) + 1)
    for v in np.unique(score[np.r_[False, np.diff(score[order]) == 0][np.argsort(order)]]) if len(score) < 20_000 else []:
        ranks[score == v] = ranks[score == v].mean()
    n1, n0 = (y == 1).sum(), (y == 0).sum()
    auc = (ranks[y == 1].sum() - n1 * (n1 + 1) / 2) / max(1, n1 * n0)
    return {"n": len(y), "accuracy": float((p == y).mean()), "precision": float((p & (y == 1)).sum() / max(1, p.sum())), "recall": float((p & (y == 1)).sum() / max(1, n1)), "auc": float(auc)}
