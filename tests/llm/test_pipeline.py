from __future__ import annotations

import re

import corpus_pipeline as C
import numpy as np
from pyspark.sql import functions as F

from phrasecat.llm import decontaminate as D
from phrasecat.llm import pfair_mix, quality_cnn, secret_layers
from test_classifiers_and_tokens import plain_quality
from test_near_dup import brute
from test_threads_and_mixing import earliest_deadline_first


def words(text):
    return re.findall(rb"[0-9a-z\x80-\xff]+", re.sub(rb"[A-Z]+", lambda m: m[0].lower(), text.encode()))


def best_alignment(item, text):
    """The greatest local alignment score of two word lists, the whole table row by row."""
    at = np.arange(len(text) + 1) * -D.GAP
    row = np.zeros(len(text) + 1, int)
    best = 0
    codes = np.array([hash(w) for w in text])
    for w in item:
        new = np.zeros_like(row)
        new[1:] = row[:-1] + np.where(codes == hash(w), D.MATCH, D.MISMATCH)
        new = np.maximum(np.maximum(new, row + D.GAP), 0)
        row = np.maximum.accumulate(new + at) - at  # gaps along the row
        best = max(best, int(row.max()))
    return best


def test_stages_and_brute_force(spark, sf):
    """Every stage by plain means: window-by-window scores, all pairs of shingle sets, every text against every item, one scan a text."""
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    assert [n for n, _ in C.STAGES] == ["quality classifier", "near-duplicates", "decontamination", "secret scans", "mixing"]
    net = quality_cnn.fitted(docs, spark.read.parquet(f"{sf}/labels.parquet"))
    rows = {r.doc_id: r for r in docs.collect()}
    kept = {i: r.text for i, r in rows.items() if plain_quality(net, (r.text or "").encode()) >= 0.3}
    component = brute(sorted(kept.items()))
    kept = {i: t for i, t in kept.items() if component[i] == i}
    items = [words(r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    score = {i: max(best_alignment(x, words(t)) / (D.MATCH * len(x)) for x in items) for i, t in kept.items() if words(t)}
    bad = {i for i, s in score.items() if s >= D.LEAST_SCORE}
    kept = {i: secret_layers.redact(t) for i, t in kept.items() if i not in bad}
    out = C.run(spark, sf).collect()
    assert {r.doc_id: r.text for r in out} == kept
    assert all(r.n_chars == len(r.text) for r in out) and len({r.mix_position for r in out}) == len(out)
    assert bad and len(kept) > 0.6 * len(rows)
    # the mixture: sources' blocks run where the plain simulation runs them
    size = {}
    for i in kept:
        size[rows[i].source] = size.get(rows[i].source, 0) + 1
    shares = {s: int(n**0.5) for s, n in size.items()}
    order = earliest_deadline_first(shares, max(r.mix_slot for r in out) + 1)
    assert all(order[r.mix_slot] == r.source for r in out)


def test_stages_keep_columns_and_take_odd_tables(spark, sf, odd_docs, no_docs):
    for docs in (odd_docs, no_docs):
        for _, stage in C.STAGES[:-1]:
            assert stage(spark, docs, sf).columns == docs.columns
    assert pfair_mix.mixed(odd_docs).count() == 8
    assert C.secrets(spark, odd_docs.withColumn("n_chars", F.lit(1)), sf).filter("doc_id = 4").first().n_chars == 7
