"""Small cases of the second round's findings, each of which failed or was cut before."""

from __future__ import annotations

import random
import time
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from phrasecat.baselines import ablations, bow, euclid
from phrasecat.operators import hac, pairs, phraserank, simhash, wordrank
from phrasecat.oracles import relational, text, topics
from phrasecat.sources import logline
from phrasecat.topicmodel import gibbs
from phrasecat.topicmodel import model as M


@pytest.mark.parametrize("linkage", ["average", "complete"])
def test_dendrogram_takes_more_than_18000_codes(spark, linkage):
    """hac_average, hac_complete, hac_cut_k, dendrogram, dendrogram_leaves, cophenetic_heights, exp_embedding_categories: once refused."""
    hist = spark.range(18_100).selectExpr("id * 64 AS code", "1L AS weight")
    tree = hac.dendrogram(hist, linkage).toPandas()
    assert len(tree) == 18_099 and tree["size"].max() == 18_100
    assert (np.diff(tree.height) > -1e-9).all()


@pytest.mark.parametrize("method", ["all", "bands"])
def test_near_pairs_meet_in_blocks_and_come_once(spark, method, monkeypatch):
    """hamming_pairs, near_pairs_banded: pairs meet as blocks of codes, no row per pair that does not match."""
    monkeypatch.setattr(simhash, "BLOCK", 50)
    rng = random.Random(5)
    for n_bits, bits in ((32, 5), (64, 5), (12, 0), (16, 3)):
        base = [rng.getrandbits(n_bits) for _ in range(80)]
        codes = {c ^ sum(1 << b for b in rng.sample(range(n_bits), rng.randrange(6))) for c in base for _ in range(4)}
        codes = sorted(c - (1 << 64) if c >= 1 << 63 else c for c in codes)
        found = simhash.near_pairs(spark.createDataFrame([(c, 1) for c in codes], "code long, weight long"), bits, n_bits, method)
        assert "NestedLoop" not in found._jdf.queryExecution().toString() and "Cartesian" not in found._jdf.queryExecution().toString()
        apart = lambda a, b: ((a ^ b) & ((1 << 64) - 1)).bit_count()
        want = {(a, b, apart(a, b)): 1 for k, a in enumerate(codes) for b in codes[k + 1 :] if apart(a, b) <= bits}
        assert Counter((r.a, r.b, r.distance) for r in found.collect()) == want


def test_generated_corpus_has_the_shape_of_the_given_one(spark, sf):
    """generate_corpus: once made 300 documents of 40 words up and read no table."""
    from phrasecat.functions.textprep import words_of

    got = {r.doc_id: r.n for r in topics.generate_corpus(spark, sf).groupBy("doc_id").agg(F.sum("n").alias("n")).collect()}
    sizes = text.docs(spark, sf).select("doc_id", F.size(words_of(F.col("text"))).alias("n")).filter("n > 0").collect()
    assert got == {r.doc_id: r.n for r in sizes}


def test_log_lines_come_from_events(spark, sf):
    """source_logline: once made 500 lines up; its twin is in test_queries.py."""
    got = relational.source_logline(spark, sf)
    assert got.count() == spark.read.parquet(f"{sf}/events.parquet").count() and got.rdd.getNumPartitions() >= 1
    assert logline.load(relational.events(spark, sf, "event_id", "user_id", "event_type").filter("false")).count() == 0


def test_recursion_starts_from_a_table(spark, sf):
    """subquery_recursive: once doubled a constant."""
    groups = spark.read.parquet(f"{sf}/documents.parquet").select("source", "lang").distinct().count()
    assert relational.subquery_recursive(spark, sf).count() == 20 * groups


def test_topical_scores_need_no_exchange(spark, monkeypatch):
    """phrase_rank_topical: once a row per word and topic went through a shuffle with its phrase."""
    scores = spark.createDataFrame([(1, "a b", ["a", "b"], 1, 2.0), (1, "a a z", ["a", "a", "z"], 1, 3.0), (2, "z", ["z"], 1, 1.0)], "doc_id long, phrase string, words array<string>, n_occ long, s_intra double")
    ranks = spark.createDataFrame([(0, "a", 0.5), (0, "b", 0.25), (3, "b", 0.0)], "topic int, word string, score double")
    got = phraserank.topical(scores, ranks)
    assert "Exchange" not in got._jdf.queryExecution().toString()
    want = {(1, "a b", 0, 1.5), (1, "a b", 3, 0.0), (1, "a a z", 0, 3.0)}
    assert {tuple(r) for r in got.collect()} == want
    monkeypatch.setattr(phraserank, "IN_ROW", 1)
    assert {tuple(r) for r in phraserank.topical(scores, ranks).collect()} == want
    assert phraserank.topical(scores, ranks.filter("false")).count() == 0


def test_sequential_sampler_is_quick_and_keeps_its_counts():
    """gibbs_collapsed_topics, gibbs_stale_topics: 180,000 tokens once took 1.9 s a sweep, totals over the vocabulary for every document."""
    rng = np.random.default_rng(3)
    held = [np.sort(rng.zipf(1.3, 600) % 50_000) for _ in range(300)]
    chain = gibbs.Chain(held, 50_000, M.TopicSpec(num_topics=3), np.random.default_rng(1))
    began = time.process_time()
    chain.sweep()
    assert time.process_time() - began < 1.0
    fresh = gibbs.Chain(held, 50_000, chain.s, rng, None, list(chain.z), chain.y)
    assert (fresh.c == chain.c).all() and (fresh.b == chain.b).all() and (fresh.m == chain.m).all()


@pytest.mark.parametrize("scale", [1.0, -1.0])
def test_documents_that_share_a_key_meet_in_blocks_once(spark, monkeypatch, scale):
    """bow_pair_distances, exact_cosine: once a row per shared key went through a shuffle."""
    for name, value in (("LEAST", 30), ("MOST", 40), ("CELLS", 500), ("OFTEN", 3), ("COLUMNS", 2)):
        monkeypatch.setattr(pairs, name, value)
    rng = random.Random(11)
    held = {d: {f"k{int(rng.paretovariate(0.6)) % 400}": rng.random() * (scale if rng.random() < 0.3 else 1) for _ in range(rng.randrange(1, 12))} for d in range(-40, 120)}
    rows = spark.createDataFrame([(d, k, x) for d, m in held.items() for k, x in m.items()], "doc_id long, key string, x double")
    got = pairs.dots(rows, "key", "x")
    assert got._jdf.queryExecution().toString().count("Join") == 0
    want = {(a, b): sum(x * held[b][k] for k, x in held[a].items() if k in held[b]) for a in held for b in held if a < b and held[a].keys() & held[b].keys()}
    found = got.collect()
    assert len(found) == len(want) and {(r.a, r.b): r.dot for r in found} == pytest.approx(want, abs=1e-12)
    assert pairs.dots(rows.filter("false"), "key", "x").count() == 0


def test_baselines_of_pairs_take_no_join_of_pairs(spark):
    """bow_pair_distances, exact_cosine: distances and cosines as before."""
    rows = spark.createDataFrame([(1, "p", 3.0, 1), (1, "q", 4.0, 1), (2, "q", 2.0, 1), (3, "r", 1.0, 1), (4, "p", 0.0, 1)], "doc_id long, phrase string, score double, n_occ long")
    assert [tuple(r) for r in ablations.exact_cosine(rows).collect()] == [(1, 2, pytest.approx(0.8))]
    unit = spark.createDataFrame([(1, "p", 0.6), (1, "q", 0.8), (2, "q", 1.0), (3, "r", 1.0)], "doc_id long, term string, x double")
    assert [tuple(r) for r in bow.pair_distances(unit).collect()] == [(1, 2, pytest.approx(0.4**0.5))]


def test_locality_keeps_no_row_per_pair(spark):
    """simhash_locality: once every pair was a row of a shuffle."""
    rng = np.random.default_rng(4)
    x = np.where(rng.random((60, 25)) < 0.3, rng.random((60, 25)) + 0.1, 0)
    codes = rng.integers(0, 1 << 32, 60)
    f = spark.createDataFrame([(int(d), f"p{p}", float(x[d, p]), 1) for d, p in zip(*np.nonzero(x), strict=True)], "doc_id long, phrase string, score double, n_occ long")
    coded = spark.createDataFrame([(d, int(c)) for d, c in enumerate(codes)], "doc_id long, code long")
    got = simhash.locality(f, coded, 1.0)
    assert "doc_id < " not in got._jdf.queryExecution().toString()
    unit = x / np.maximum(np.sqrt((x * x).sum(1)), 1e-300)[:, None]
    a, b = np.nonzero(np.triu(unit @ unit.T > 0, 1))
    want = np.corrcoef([(int(codes[i]) ^ int(codes[j])).bit_count() for i, j in zip(a, b, strict=True)], np.arccos(np.minimum(1, (unit[a] * unit[b]).sum(1))))[0, 1]
    assert got.first().pairs == len(a) and got.first().correlation == pytest.approx(want, abs=1e-9)


@pytest.mark.parametrize("switch", [True, False])
def test_few_documents_are_drawn_and_ranked_without_a_job_a_step(spark, monkeypatch, switch):
    """exp_log_accuracy, exp_ticket_silhouettes, improvement_ratio, best_k: once a Spark job for every sweep and step, a row for every copy."""
    spec = M.TopicSpec(num_topics=3, switch=switch)
    bag = gibbs.generate(spark, spec, 60, 40, 12)["bag"].toPandas()
    bag = spark.createDataFrame([(int(d) + 100 * k, w, int(n)) for k in range(3) for d, w, n in bag.itertuples(index=False)], "doc_id long, word string, n long")
    found = []
    for most in (4_000_000, 0):
        monkeypatch.setattr(gibbs, "HERE_ENTRIES", most)
        monkeypatch.setattr(wordrank, "HERE_ENTRIES", most)
        tracker, before = spark.sparkContext.statusTracker(), []
        spark.sparkContext.setJobGroup(f"few-{switch}-{most}", "steps")
        s, topics_, trace = gibbs.fit_blocked(bag, spec, 12, 4)
        ranked = wordrank.rank_implicit(bag, topics_, M.topic_words(s, spec, "all"), iters=30, trace=before)
        counts = {r.word: (*(r[f"c{k}"] for k in range(3)), r.b) for r in s.words.collect()}
        found.append((counts, {(r.doc_id, r.topic): r.prob for r in topics_.collect()}, trace, {(r.topic, r.word): r.score for r in ranked.collect()}))
        found[-1] += (len(tracker.getJobIdsForGroup(f"few-{switch}-{most}")),)
    for a, b in zip(found[0][:4], found[1][:4], strict=True):
        keys = sorted(a) if isinstance(a, dict) else range(len(a))
        assert len(a) == len(b)
        np.testing.assert_allclose([a[k] for k in keys], [b[k] for k in keys], rtol=1e-9)
    assert found[0][4] < found[1][4] - 30


def test_average_linkage_of_documents_keeps_no_matrix(spark, monkeypatch):
    """bow_silhouette, best_k, improvement_ratio, exp_ticket_silhouettes, exp_page_silhouettes: once refused more than 12,000 documents."""
    for name, value in (("LOCAL", 12), ("PIECE", 37), ("CELLS", 2_000), ("OFTEN", 6), ("LISTED", 0), ("SHORTEST", 9)):
        monkeypatch.setattr(euclid, name, value)
    rng = np.random.default_rng(8)
    x = np.where(rng.random((150, 60)) < 0.08 * (1 + (np.arange(60) < 6) * 5), rng.integers(1, 5, (150, 60)), 0).astype(float)
    x[:, 0] += x.sum(1) == 0
    x[90:110] = x[90]  # copies
    x = np.concatenate([x, np.eye(60)[:2]])
    x /= np.sqrt((x * x).sum(1))[:, None]
    unit = spark.createDataFrame([(3 * int(d) - 50, f"t{t}", float(x[d, t])) for d, t in zip(*np.nonzero(x), strict=True)], "doc_id long, term string, x double")
    square = np.maximum(0, 2 - 2 * x @ x.T)
    d = np.sqrt(np.where(square < 1e-12, 0, square))
    # a plain way: the least mean distance of all pairs of clusters, found anew for every merge
    parts, want = [[i] for i in range(len(x))], {}
    while len(parts) > 1:
        member = np.array([[i in p for i in range(len(x))] for p in map(set, parts)], float)
        mean = member @ d @ member.T / np.outer(member.sum(1), member.sum(1))
        mean[np.tril_indices(len(parts))] = np.inf
        a, b = np.unravel_index(np.argmin(mean), mean.shape)
        parts[a] += parts.pop(b)
        want[len(parts)] = {frozenset(p) for p in parts}
    ks = [2, 5, 10, 20]
    got = bow.clustered(unit, ks).toPandas()
    for k in ks:
        mine = got[got.k == k].sort_values("doc_id")
        label = mine.cluster.to_numpy() - 1
        assert {frozenset(np.flatnonzero(label == c)) for c in range(k)} == want[k]
        assert mine.silhouette.nunique() == 1 and mine.silhouette.iloc[0] == pytest.approx(bow.silhouette_of(d, label))
    rows = spark.createDataFrame(got[got.doc_id > -50].assign(method="bow")[["method", "k", "doc_id", "cluster"]], "method string, k int, doc_id long, cluster int")
    found = {r.k: r.in_words for r in bow.judged(unit, rows).collect()}
    for k in ks:
        label = got[got.k == k].sort_values("doc_id").cluster.to_numpy()[1:]
        assert found[k] == pytest.approx(bow.silhouette_of(d[1:, 1:], np.unique(label, return_inverse=True)[1]))
    assert bow.clustered(unit.filter("false"), ks).count() == 0 and bow.judged(unit.filter("false"), rows).count() == 0
    assert bow.clustered(unit.filter("doc_id = -50"), ks).count() == 0


def test_driver_sweeps_go_in_strips_of_documents(spark, monkeypatch):
    """exp_ticket_silhouettes, exp_page_silhouettes, improvement_ratio, best_k: a sweep once read every entry for every topic."""
    bag = gibbs.generate(spark, M.TopicSpec(num_topics=3), 50, 40, 12)["bag"].toPandas()
    bag = spark.createDataFrame([(int(d) + 100 * k, w, int(n)) for k in range(2) for d, w, n in bag.itertuples(index=False)], "doc_id long, word string, n long")
    spec, found = M.TopicSpec(num_topics=3), []
    for strip in (1 << 18, 7):
        monkeypatch.setattr(gibbs, "STRIP", strip)
        vocab, ids = gibbs.numbered(bag)
        here = gibbs._held_here(gibbs.packed(bag, ids), spec, len(vocab))
        assert len(here.strips) > (strip == 7) * 20
        mix = np.log(np.random.default_rng(2).dirichlet(np.ones(len(vocab)), 3))
        found.append((*here.draw(mix, np.zeros(3), 4), here))
    assert (found[0][0] == found[1][0]).all() and (found[0][1] == found[1][1]).all() and found[0][2] == pytest.approx(found[1][2])
    assert found[0][0].sum() == bag.agg(F.sum("n")).first()[0] and found[0][1].sum() == 100


@pytest.mark.parametrize("switch", [True, False])
def test_large_bags_are_drawn_in_blocks(spark, monkeypatch, switch):
    """gibbs_blocked_topics, no_switch_topics, exp_document_categories: words of one document once took part in every sweep's tables."""
    monkeypatch.setattr(gibbs, "IN_BLOCKS", 0)
    monkeypatch.setattr(gibbs, "MAX_CELLS", 100)
    monkeypatch.setattr(gibbs, "_blocked_by_tables", None)
    monkeypatch.setattr(gibbs.blocks, "LEAST_BLOCKS", 5)
    monkeypatch.setattr(gibbs.blocks, "STRIP", 70)
    spec = M.TopicSpec(num_topics=3, switch=switch)
    made = gibbs.generate(spark, spec, 120, 200, 40, concentration=0.05)
    own = made["topics"].selectExpr("doc_id", "concat('own', doc_id) AS word", "doc_id % 3 + 1 AS n")
    bag = made["bag"].union(own).union(spark.createDataFrame([(-7, "alone", 300)], "doc_id long, word string, n long"))
    s, topics_, trace = gibbs.fit_blocked(bag, spec, 30, 15)
    again = gibbs.fit_blocked(bag.repartition(7), spec, 30, 15)
    assert trace == again[2] and sorted(topics_.collect()) == sorted(again[1].collect())
    found = topics_.groupBy("doc_id").agg(F.max_by("topic", "prob").alias("z"), F.sum("prob").alias("all"))
    cells = Counter((r.z, r.topic) for r in found.join(made["topics"], "doc_id").collect())
    assert found.count() == 121 and all(r["all"] == pytest.approx(1) for r in found.collect())
    assert sum(max(n for (z, _), n in cells.items() if z == k) for k in {z for z, _ in cells}) == 120
    counts = {r.word: r.c0 + r.c1 + r.c2 + r.b for r in s.words.collect()}
    assert counts == pytest.approx({r.word: r.n for r in bag.groupBy("word").agg(F.sum("n").alias("n")).collect()})
    assert s.vocabulary == len(counts) and sum(s.topic_tokens) + s.jargon_tokens == pytest.approx(sum(counts.values())) and sum(s.docs_in) == pytest.approx(121)
    assert (s.jargon_tokens > 0) == switch
    # the chain of the other ways has the same distribution
    monkeypatch.setattr(gibbs, "IN_BLOCKS", 1 << 40)
    monkeypatch.setattr(gibbs, "MAX_CELLS", 8_000_000)
    plain = gibbs.fit_blocked(bag, spec, 30, 15)
    assert np.mean(trace[15:]) == pytest.approx(np.mean(plain[2][15:]), rel=0.01)
    assert sorted(s.docs_in) == pytest.approx(sorted(plain[0].docs_in), abs=2)
    first = M.init_topics(bag, spec)
    assert gibbs.fit_blocked(bag, spec, 2, 0, first)[2] == gibbs.fit_blocked(bag, spec, 2, 0)[2]


def test_words_of_phrases_need_no_phrases(spark, sf):
    """gibbs_blocked_topics, no_switch_topics: the bag once made every phrase first."""
    from phrasecat.operators import intradoc

    odd = spark.createDataFrame([(1, "The Cat's \u0130x 12, a-b_c the cat"), (2, None), (3, "")], "doc_id long, text string")
    for given in (odd, text.docs(spark, sf)):
        for spec in (intradoc.DelimiterSpec(), intradoc.DelimiterSpec(markers=("cat",), number_policy="break", min_word_len=2)):
            a, b = M.bag(intradoc.candidates(given, spec)).select("doc_id", "word", "n"), M.counted(intradoc.kept_words(given, spec))
            assert a.exceptAll(b).count() == 0 and b.exceptAll(a).count() == 0


@pytest.mark.parametrize("linkage", ["average", "complete"])
def test_nearest_clusters_are_not_measured_twice(monkeypatch, linkage):
    """exp_embedding_categories, exp_document_categories: every merge once measured a known nearest cluster again, in double precision."""
    kind, calls = (hac._Means if linkage == "average" else hac._Extremes), []
    row = kind.row
    monkeypatch.setattr(kind, "row", lambda self, i: calls.append(i) or row(self, i))
    far = np.array([x for k in range(20) for x in (k << 20 | k << 10, k << 20 | k << 10 | 1)])
    assert hac.agglomerate(far[:2], np.ones(2, int), linkage) == [(0, 1, 1 / 32, 2)] and not calls
    merges = hac.agglomerate(far, np.ones(40, int), linkage)
    assert [m[:2] for m in merges[:20]] == [(2 * k, 2 * k + 1) for k in range(20)]
    rng = np.random.default_rng(9)
    codes = np.unique(rng.integers(0, 1 << 11, 500))
    weights, found = rng.integers(1, 2_000, len(codes)), []
    for exact in (hac.EXACT, 0):
        monkeypatch.setattr(hac, "EXACT", exact)
        found.append(hac.agglomerate(codes, weights, linkage, 11))
    assert found[0] == found[1]
