from __future__ import annotations

import itertools
import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from phrasecat.plans import pipeline
from phrasecat.topicmodel import gibbs
from phrasecat.topicmodel import model as M

SPEC = M.TopicSpec(num_topics=2, alpha=0.5, beta=0.5, gamma=1.0, seed=3)
DOCS = [[0, 0, 1], [0, 1, 1], [2, 2]]


def log_joint(z, y, spec=SPEC, v=3):
    """Exact log probability of topics, switches and words, all parameters integrated out."""
    g = math.lgamma
    dirichlet = lambda n, a: g(len(n) * a) - g(len(n) * a + sum(n)) + sum(g(a + x) - g(a) for x in n)
    m = [z.count(k) for k in range(spec.num_topics)]
    c = np.zeros((spec.num_topics, v))
    b, on = np.zeros(v), 0
    for d, k, ys in zip(DOCS, z, y, strict=True):
        for w, s in zip(d, ys, strict=True):
            if s:
                c[k, w] += 1
                on += 1
            else:
                b[w] += 1
    n = sum(map(len, DOCS))
    return dirichlet(m, spec.alpha) + dirichlet([on, n - on], spec.gamma) + sum(dirichlet(list(row), spec.beta) for row in c) + dirichlet(list(b), spec.beta)


@pytest.fixture(scope="module")
def exact():
    """Posterior of label-free quantities by enumeration of all topics and switches."""
    total, same01, same02, tokens = 0.0, 0.0, 0.0, 0.0
    for z in itertools.product(range(2), repeat=3):
        for bits in itertools.product(range(2), repeat=8):
            y = (bits[:3], bits[3:6], bits[6:])
            p = math.exp(log_joint(list(z), y))
            total += p
            same01 += p * (z[0] == z[1])
            same02 += p * (z[0] == z[2])
            tokens += p * sum(bits)
    return same01 / total, same02 / total, tokens / total


def test_collapsed_chain_has_the_exact_marginals(exact):
    chain = gibbs.Chain([np.array(d) for d in DOCS], 3, SPEC, np.random.default_rng(0))
    got = np.zeros(3)
    for t in range(12_000):
        chain.sweep()
        if t >= 500:
            got += (chain.z[0] == chain.z[1], chain.z[0] == chain.z[2], sum(int(y.sum()) for y in chain.y))
    assert got / 11_500 == pytest.approx(exact, abs=0.06)
    assert chain.c.sum() + chain.b.sum() == 8 and chain.m.sum() == 3


def test_blocked_steps_have_the_exact_marginals(exact):
    """The blocked sampler's own keyed draws, run on three documents in memory."""
    n = np.array([np.bincount(d, minlength=3) for d in DOCS])
    rng, got, s = np.random.default_rng(1), np.zeros(3), SPEC
    c, b, z = np.ones((2, 3)), np.ones(3), np.array([0, 1, 0])
    key = lambda t, i: gibbs.spread(np.arange(3, dtype=np.uint64) + np.uint64(1000 * t + 10 * i + 5))
    for t in range(9000):
        phi = np.array([gibbs.keyed_gamma(key(t, k), c[k] + s.beta) for k in range(2)])
        phi /= phi.sum(1, keepdims=True)
        jar = gibbs.keyed_gamma(key(t, 3), b + s.beta)
        jar /= jar.sum()
        tau = rng.dirichlet(np.bincount(z, minlength=2) + s.alpha)
        p1 = rng.beta(s.gamma + c.sum(), s.gamma + b.sum())
        logp = np.log(tau) + n @ np.log(p1 * phi + (1 - p1) * jar).T
        z = (logp + rng.gumbel(size=logp.shape)).argmax(1)
        cells = np.array([n[z == k].sum(0) for k in range(2)])
        c = np.array([gibbs.keyed_binomial(key(t, 5 + k), cells[k], p1 * phi[k] / (p1 * phi[k] + (1 - p1) * jar)) for k in range(2)])
        b = cells.sum(0) - c.sum(0)
        if t >= 500:
            got += (z[0] == z[1], z[0] == z[2], c.sum())
    assert got / 8500 == pytest.approx(exact, abs=0.06)


def test_keyed_draws_have_the_right_moments():
    keys = gibbs.spread(np.arange(60_000, dtype=np.uint64))
    for a in (0.3, 1.0, 4.5, 200.0):
        x = gibbs.keyed_gamma(keys, np.full(len(keys), a))
        assert x.mean() == pytest.approx(a, rel=0.03) and x.var() == pytest.approx(a, rel=0.06)
    for n, p in ((5, 0.3), (40, 0.7), (5000, 0.02), (10**9, 0.5)):
        x = gibbs.keyed_binomial(keys, np.full(len(keys), n), np.full(len(keys), p))
        assert x.mean() == pytest.approx(n * p, rel=0.02) and x.var() == pytest.approx(n * p * (1 - p), rel=0.05) and x.min() >= 0 and x.max() <= n
    assert (gibbs.keyed_gamma(keys[:9], np.full(9, 2.0)) == gibbs.keyed_gamma(keys, np.full(len(keys), 2.0))[:9]).all()


@pytest.fixture(scope="module")
def planted(spark):
    made = gibbs.generate(spark, M.TopicSpec(num_topics=3, seed=11), 120, 150, 80, 0.03)
    return {k: spark.createDataFrame(v.toPandas()) for k, v in made.items()}


def agreement(found, truth, k=3):
    rows = found.join(truth.withColumnRenamed("topic", "true"), "doc_id").groupBy("topic", "true").count().collect()
    n = sum(r["count"] for r in rows)
    cell = {(r.topic, r.true): r["count"] for r in rows}
    return max(sum(cell.get((i, perm[i]), 0) for i in range(k)) for perm in itertools.permutations(range(k))) / n


def test_em_objective_never_falls_and_finds_the_planted_topics(spark, planted):
    spec = M.TopicSpec(num_topics=3, seed=1)
    best = max((M.fit_em(planted["bag"], M.TopicSpec(num_topics=3, seed=seed), 8) for seed in (1, 2)), key=lambda x: x[1][-1])
    s, trace = best
    assert all(b >= a - 1e-6 * abs(a) for a, b in zip(trace, trace[1:], strict=False))
    assert agreement(M.doc_topics(planted["bag"], s, spec, "hard"), planted["topics"]) >= 0.6
    n = planted["bag"].agg(F.sum("n")).first()[0]
    assert sum(s.topic_tokens) + s.jargon_tokens == pytest.approx(n)
    p = M.topic_words(s, spec)
    assert all(r.t == pytest.approx(1) for r in p.groupBy("topic").agg(F.sum("p_topic").alias("t")).collect())
    assert M.perplexity(planted["bag"], s, spec) < 120
    shares = M.doc_topics(planted["bag"], s, spec)
    assert all(r.t == pytest.approx(1) for r in shares.groupBy("doc_id").agg(F.sum("prob").alias("t")).collect())
    words = {r.word for r in p.collect()}
    assert words.isdisjoint({r.word for r in M.jargon(s, spec).collect()})


def test_blocked_is_the_same_under_any_partitioning(spark, planted):
    spec = M.TopicSpec(num_topics=3, seed=5)
    a = gibbs.fit_blocked(planted["bag"].repartition(1), spec, 3, 1)
    b = gibbs.fit_blocked(planted["bag"].repartition(7), spec, 3, 1)
    key = lambda r: {(x.doc_id, x.topic): round(x.prob, 9) for x in r[1].collect()}
    assert key(a) == key(b) and a[2] == pytest.approx(b[2])
    n = planted["bag"].agg(F.sum("n")).first()[0]
    assert sum(a[0].topic_tokens) + a[0].jargon_tokens == n


ENGINES = {
    "blocked": lambda bag, spec: gibbs.fit_blocked(bag, spec, 40, 20),
    "tables": lambda bag, spec: gibbs._blocked_by_tables(bag, spec, 20, 10, None, 3),
    "collapsed": lambda bag, spec: gibbs.fit_collapsed(bag, spec, 20, 10),
    "stale": lambda bag, spec: gibbs.fit_stale(bag, spec, 10, 2, parts=2),
}


@pytest.mark.parametrize("engine", ENGINES)
def test_every_engine_finds_the_planted_topics_and_jargon(spark, planted, engine):
    spec = M.TopicSpec(num_topics=3, seed=2)
    s, shares, _ = ENGINES[engine](planted["bag"], spec)
    assert agreement(pipeline.hardened(shares), planted["topics"]) >= 0.9
    assert all(r.t == pytest.approx(1) for r in shares.groupBy("doc_id").agg(F.sum("prob").alias("t")).collect())
    n = planted["bag"].agg(F.sum("n")).first()[0]
    assert sum(s.topic_tokens) + s.jargon_tokens == pytest.approx(n) and sum(s.docs_in) == pytest.approx(120)
    # the sampler's own counts, averaged: what is jargon in truth is jargon far more often than what is topical, and what is called
    # jargon is (a few topics can explain some jargon as topic words of each, so not all of it is called so)
    tokens = {r.word: r.n for r in planted["bag"].groupBy("word").agg(F.sum("n").alias("n")).collect()}
    share = {r.word: r.b / (r.b + r.c0 + r.c1 + r.c2) for r in s.words.collect()}
    truth = {r.word for r in planted["words"].filter("jargon_share > 0.5").collect() if r.word in tokens}
    mean = lambda words: sum(tokens[w] * share[w] for w in words) / sum(tokens[w] for w in words)
    assert mean(truth) > 0.3 and mean(truth) > 5 * mean(set(tokens) - truth)
    found = {r.word for r in M.jargon(s, spec).collect()}
    assert found and sum(tokens[w] for w in found & truth) >= 0.9 * sum(tokens[w] for w in found)


def test_one_topic_without_switch_is_the_smoothed_unigram(spark, planted):
    spec = M.TopicSpec(num_topics=1, switch=False)
    s, _ = M.fit_em(planted["bag"], spec, 2)
    n = planted["bag"].agg(F.sum("n")).first()[0]
    v = planted["bag"].select("word").distinct().count()
    want = {r.word: (r.n + spec.beta) / (n + v * spec.beta) for r in planted["bag"].groupBy("word").agg(F.sum("n").alias("n")).collect()}
    assert {r.word: r.phi0 for r in M.parameters(s, spec).collect()} == pytest.approx(want)


def test_generated_corpus_does_not_depend_on_partitions(spark):
    spec = M.TopicSpec(num_topics=2, seed=8)
    a, b = (gibbs.generate(spark, spec, 20, 50, 10)["bag"] for _ in range(2))
    assert sorted(map(tuple, a.collect())) == sorted(map(tuple, b.repartition(5).collect())) and a.agg(F.sum("n")).first()[0] == 200
