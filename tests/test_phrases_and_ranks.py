from __future__ import annotations

from collections import Counter, defaultdict

import pytest
from pyspark.sql import functions as F

from phrasecat.functions import sqlfuncs, textprep
from phrasecat.operators import intradoc, phraserank, wordrank
from phrasecat.operators.intradoc import DelimiterSpec


def corpus(spark, *texts):
    return spark.createDataFrame(list(enumerate(texts, 1)), "doc_id long, text string")


GOLD = "alpha beta. alpha gamma delta"


def test_golden_scores(spark):
    c = corpus(spark, GOLD)
    stats = {r.word: (r.freq, r.deg) for r in intradoc.word_stats(intradoc.candidates(c)).collect()}
    assert stats == {"alpha": (2, 5), "beta": (1, 2), "gamma": (1, 3), "delta": (1, 3)}
    for form in (intradoc.scored, intradoc.score_in_row):
        assert {r.phrase: r.s_intra for r in form(c).collect()} == {"alpha beta": 4.5, "alpha gamma delta": 8.5}


@pytest.mark.parametrize("metric", ["ratio", "degree", "frequency"])
def test_row_form_equals_relational_form(spark, sf, metric):
    c = spark.read.parquet(f"{sf}/documents.parquet")
    key = lambda df: {(r.doc_id, r.phrase): (r.n_occ, round(r.s_intra, 4)) for r in df.collect()}
    assert key(intradoc.scored(c, metric=metric)) == key(intradoc.score_in_row(c, metric=metric))


def test_closed_form_degree_is_the_pair_count(spark):
    text = "a1 b1 a1, c1 b1. a1 a1 a1; d1"
    freq, pairs = Counter(), Counter()
    for phrase in ("a1 b1 a1", "c1 b1", "a1 a1 a1", "d1"):
        words = phrase.split()
        freq.update(words)
        for i, w in enumerate(words):
            pairs[w] += sum(1 for j in range(len(words)) if j != i)
    got = {r.word: (r.freq, r.deg) for r in intradoc.word_stats(intradoc.candidates(corpus(spark, text))).collect()}
    assert got == {w: (freq[w], freq[w] + pairs[w]) for w in freq}
    only = {r.word: r.deg for r in intradoc.word_stats(intradoc.candidates(corpus(spark, text)), distinct_only=True).collect()}
    assert only["a1"] == 2 * 2 + 3 and only["b1"] == 3 + 2


def test_delimiters(spark):
    c = corpus(spark, None, "", "...", "the and of", "Word", "pump the valve", "x|y\nz", "load 12 units", "ünïcode straße", "w " * 3000)
    got = defaultdict(list)
    for r in intradoc.candidates(c, DelimiterSpec(languages=("english",))).orderBy("doc_id", "pos").collect():
        got[r.doc_id].append(r.phrase)
    assert {k: v for k, v in got.items() if k < 10} == {5: ["word"], 6: ["pump", "valve"], 7: ["x", "y", "z"], 8: ["load 12 units"], 9: ["ünïcode straße"]}
    assert len(got[10]) == 1 and len(got[10][0].split()) == 3000
    chopped = intradoc.candidates(c.filter("doc_id = 10"), DelimiterSpec(max_phrase_words=100)).collect()
    assert [len(r.words) for r in chopped] == [100] * 30
    numbers = intradoc.candidates(c.filter("doc_id = 8"), DelimiterSpec(number_policy="break")).collect()
    assert [r.phrase for r in numbers] == ["load", "units"]
    marked = intradoc.candidates(corpus(spark, "alpha tag beta"), DelimiterSpec(markers=("tag",))).collect()
    assert [r.phrase for r in marked] == ["alpha", "beta"]


def test_phase_one_runs_without_a_shuffle(spark, sf):
    plan = intradoc.score_in_row(spark.read.parquet(f"{sf}/documents.parquet"))._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "ReadSchema: struct<doc_id:bigint,text:string>" in plan
    plan = intradoc.candidates(spark.read.parquet(f"{sf}/documents.parquet"))._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "Python" not in plan and "Arrow" not in plan


def test_top_and_length_bias(spark):
    s = intradoc.scored(corpus(spark, GOLD))
    assert [r.phrase for r in intradoc.top_candidates(s, n=1).collect()] == ["alpha gamma delta"]
    assert intradoc.top_candidates(s, frac=0.5).count() == 1
    assert {(r.len, r.avg_s) for r in intradoc.length_bias(s).collect()} == {(2, 4.5), (3, 8.5)}


def walk_input(spark):
    bag = spark.createDataFrame([(1, "a", 1), (1, "b", 2), (2, "b", 1), (2, "c", 1)], "doc_id long, word string, n long")
    topics = spark.createDataFrame([(1, 0, 1.0), (2, 0, 1.0)], "doc_id long, topic int, prob double")
    p = spark.createDataFrame([(0, w, 1 / 3) for w in "abc"], "topic int, word string, p_topic double")
    return bag, topics, p


def test_golden_walk(spark):
    def plain(steps):  # a and c give all to b, b gives half to each
        a = b = c = 1 / 3
        for _ in range(steps):
            a, b, c = 0.85 * b / 2 + 0.05, 0.85 * (a + c) + 0.05, 0.85 * b / 2 + 0.05
        return {"a": a, "b": b, "c": c}

    assert plain(300) == pytest.approx({"a": 0.256757, "b": 0.486486, "c": 0.256757}, abs=1e-6)
    args = walk_input(spark)
    trace: list = []
    got = {r.word: r.score for r in wordrank.rank_implicit(*args, iters=12, tol=1e-10, trace=trace).collect()}
    assert got == pytest.approx(plain(12)) and sum(got.values()) == pytest.approx(1)
    assert len(trace) == 12 and trace == sorted(trace, reverse=True)
    assert len(wordrank.rank_implicit(*args, iters=12, tol=0.5).collect()) == 3
    still = {r.word: r.score for r in wordrank.rank_implicit(*args, damping=0.0, iters=3).collect()}
    assert still == pytest.approx({w: 1 / 3 for w in "abc"})


@pytest.mark.parametrize("cooc", ["documents", "product"])
@pytest.mark.parametrize("dangling", ["leak", "redistribute"])
def test_implicit_equals_explicit(spark, cooc, dangling):
    import random

    rng = random.Random(4)
    rows = sorted({(d, f"w{rng.randrange(12)}") for d in range(15) for _ in range(rng.randrange(1, 6))})
    bag = spark.createDataFrame([(d, w, rng.randrange(1, 4)) for d, w in rows] + [(99, "alone", 2)], "doc_id long, word string, n long")
    topics = spark.createDataFrame([(d, k, p) for d in [*range(15), 99] for k, p in ((0, 0.7), (1, 0.3))], "doc_id long, topic int, prob double")
    vocab = [*(f"w{i}" for i in range(11)), "alone"]
    p = spark.createDataFrame([(k, w, 1 / len(vocab)) for k in (0, 1) for w in vocab], "topic int, word string, p_topic double")
    a = {(r.topic, r.word): r.score for r in wordrank.rank_implicit(bag, topics, p, iters=7, cooc=cooc, dangling=dangling).collect()}
    b = {(r.topic, r.word): r.score for r in wordrank.rank_explicit(wordrank.edges(bag, topics, p, cooc), p, iters=7, dangling=dangling).collect()}
    assert a == pytest.approx(b, abs=1e-12)
    total = sum(v for (k, _), v in a.items() if k == 0)
    assert total == pytest.approx(1) if dangling == "redistribute" else total < 1


def test_out_weight_is_the_sum_of_edges(spark):
    args = walk_input(spark)
    sums = {r.src: r.o for r in wordrank.edges(*args).groupBy("src").agg(F.sum("weight").alias("o")).collect()}
    assert {r.word: r.out for r in wordrank.out_weight(wordrank.placed(*args)).collect()} == sums == {"a": 1, "b": 2, "c": 1}


def test_phrase_ranks(spark):
    scores = intradoc.scored(corpus(spark, GOLD, "alpha beta"))
    ranks = spark.createDataFrame([(0, "alpha", 0.5), (0, "beta", 0.25), (1, "alpha", 0.1), (1, "delta", 0.4)], "topic int, word string, score double")
    mixed = spark.createDataFrame([(1, 0, 0.25), (1, 1, 0.75), (2, 0, 1.0)], "doc_id long, topic int, prob double")
    topical = {(r.doc_id, r.phrase, r.topic): r.score for r in phraserank.topical(scores, ranks).collect()}
    assert topical[1, "alpha beta", 0] == pytest.approx(4.5 * 0.75) and topical[1, "alpha gamma delta", 1] == pytest.approx(8.5 * 0.5)
    share = {(r.doc_id, r.topic): r.prob for r in mixed.collect()}
    want = defaultdict(float)
    for (d, p, z), v in topical.items():
        want[d, p] += v * share.get((d, z), 0)
    fused = {(r.doc_id, r.phrase): r.score for r in phraserank.rank(scores, ranks, mixed).collect()}
    assert fused == pytest.approx(dict(want))


def test_sql_surface(spark):
    sqlfuncs.register(spark)
    corpus(spark, GOLD, "the pump-valve, broke!").createOrReplaceTempView("c")
    rows = spark.sql("SELECT doc_id, p.pos, p.phrase FROM c, LATERAL split_phrases(text) p").collect()
    want = intradoc.candidates(corpus(spark, GOLD, "the pump-valve, broke!")).collect()
    assert {tuple(r) for r in rows} == {(r.doc_id, r.pos, r.phrase) for r in want}
    assert spark.sql("SELECT hamming(5, 6) AS d").first().d == 2
    assert spark.sql("SELECT simhash_code(array(1L, 2L), array(5L, 3L)) AS c").first().c == 1


def test_strip_tags(spark):
    html = "<html><script>x<y</script><!-- no --><p>A &amp; B&nbsp;<b>c</b></p><style>p{}</style></html>"
    assert spark.range(1).select(textprep.strip_tags(F.lit(html)).alias("t")).first().t == "A & B c"
