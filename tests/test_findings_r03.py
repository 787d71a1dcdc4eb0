"""Small cases of the third round's findings."""

from __future__ import annotations

import numpy as np
import pytest

from phrasecat.operators import hac, linkage


@pytest.mark.parametrize("listed", [24, 2])
def test_average_linkage_is_shared_by_tasks(spark, listed, monkeypatch):
    """dendrogram, dendrogram_leaves, hac_average, hac_cut_k, cophenetic_heights: once a merge after the other, all in one task."""
    monkeypatch.setattr(linkage, "LISTED", listed)
    monkeypatch.setattr(linkage, "BANDED", 500)
    rng, jobs, found = np.random.default_rng(3), [], linkage._looked_for
    monkeypatch.setattr(linkage, "_looked_for", lambda *a: (jobs.append(len(a[2])), found(*a))[1])
    for n, n_bits, shared in ((1, 8, 0), (2, 8, 0), (256, 8, 1 << 16), (900, 11, 1 << 18), (1_500, 32, 1 << 20), (800, 64, 1 << 18)):
        monkeypatch.setattr(linkage, "SHARED", shared)
        codes = rng.choice(1 << n_bits, n, replace=False) if n_bits < 32 else rng.integers(0, 1 << 32, n) if n_bits == 32 else rng.integers(-(1 << 62), 1 << 62, n)
        weights = rng.integers(1, 5, n) if n != 256 else np.ones(n, int)  # all codes of 8 bits: nothing but ties
        hist = spark.createDataFrame(list(zip(codes.tolist(), weights.tolist(), strict=True)), "code long, weight long")
        jobs.clear()
        got = [tuple(r)[1:] for r in hac.dendrogram(hist, "average", n_bits).orderBy("step").collect()]
        assert got == hac.agglomerate(codes, weights, "average", n_bits)
        assert len(jobs) < max(2, n // 4)  # looks at all clusters, each for many of them


def test_leaves_of_a_chain_are_not_copied_at_every_merge(spark):
    """dendrogram_leaves: a node's leaves were copied with every merge above it."""
    n = 40_000
    hist = spark.range(n).selectExpr("id AS code", "1L AS weight")
    tree = spark.range(n - 1).selectExpr("CAST(id AS int) AS step", f"IF(id = 0, 0L, id + {n - 1}) AS left_id", "id + 1 AS right_id", "id / 1e6D AS height", "id + 2 AS size")
    drawn = hac.leaf_colours(hist, tree, hist.selectExpr("code", "1 AS cluster")).orderBy("place").toPandas()
    assert drawn.code.tolist() == list(range(n)) and drawn.height.tolist()[:3] == [0, 0, 1e-6]
    assert len(hac.cophenetic(hist, tree).toPandas()) == n


def test_posteriors_of_documents_do_not_go_by_the_driver(spark, monkeypatch):
    """exp_log_accuracy: once the driver held a number by topic of every document, twice over, and sent them to all tasks."""
    from pyspark.sql import functions as F

    from phrasecat.topicmodel import blocks
    from phrasecat.topicmodel import model as M

    monkeypatch.setattr(blocks, "LEAST_BLOCKS", 3)
    spec, steps, step, sent = M.TopicSpec(num_topics=3), [], blocks._Blocks.step, []
    spread = blocks._spread_out
    monkeypatch.setattr(blocks._Blocks, "step", lambda self, *a: (steps.append((out := step(self, *a))[3]), out)[1])
    monkeypatch.setattr(blocks, "_spread_out", lambda parted, names, *a: (sent.append(names), spread(parted, names, *a))[1])
    bag = spark.range(300).selectExpr("id AS doc_id", "explode(sequence(0, 5)) AS i").selectExpr("doc_id", "concat('w', pmod(xxhash64(doc_id, i), 40)) AS word").groupBy("doc_id", "word").agg(F.count("*").alias("n"))
    from phrasecat.sources.io import settle

    found = []
    for tables in (4, 2):  # more tables kept than stand at a time, too
        monkeypatch.setattr(blocks, "TABLES", tables)
        state, topics, trace = blocks.fit(settle(bag, "bag"), 1_800, spec, 12, 2, None, 2)
        rows = {(r.doc_id, r.topic): r.prob for r in topics.collect()}
        assert len(rows) == 900 and len(trace) == 12
        assert all(abs(sum(rows[d, k] for k in range(3)) - 1) < 1e-9 for d in range(300))
        found.append(rows)
    assert found[0] == found[1] and sent == ["own_words"] * 2
    assert all(x is None or hasattr(x, "_settled_at") for x in steps) and sum(x is not None for x in steps) == 10
