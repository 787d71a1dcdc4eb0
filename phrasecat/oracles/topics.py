"""Queries: topic model, word and phrase ranking, ablations, experiment workloads."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from phrasecat.baselines import ablations
from phrasecat.functions.textprep import words_of
from phrasecat.operators import evaluate, hac, intradoc, phraserank, simhash, wordrank
from phrasecat.oracles import sql as S
from phrasecat.oracles.text import coded, docs, query, r6, seven_digits
from phrasecat.plans import workloads
from phrasecat.sources import corpora
from phrasecat.sources.io import read_table, settle
from phrasecat.topicmodel import gibbs
from phrasecat.topicmodel import model as M

SPEC = M.TopicSpec(num_topics=3)
MIN_DF = 5

# the bag of words over the documents table, all words
BAG = f"""{S.phrases()}, bag AS (SELECT doc_id, word, count(*) AS n FROM (SELECT doc_id, unnest(string_split(phrase, ' ')) AS word FROM phr) GROUP BY doc_id, word)"""


def bag(spark, sf_dir) -> DataFrame:
    return settle(M.counted(intradoc.kept_words(docs(spark, sf_dir))), "bag")


@query(f"WITH {BAG} SELECT doc_id, word, n FROM bag")
def bag_of_words(spark, sf_dir):
    return bag(spark, sf_dir).select("doc_id", "word", "n")


@query(f"WITH {BAG} SELECT doc_id, word, n FROM bag WHERE word IN (SELECT word FROM bag GROUP BY word HAVING count(*) >= {MIN_DF})")
def frequent_words(spark, sf_dir):
    """The option that bounds a vocabulary: words of at least MIN_DF documents."""
    return M.frequent(bag(spark, sf_dir), MIN_DF)


INIT = f"SELECT doc_id, CAST(CAST('0x' || substr(md5(doc_id || ':{SPEC.seed}'), 1, 8) AS BIGINT) % {SPEC.num_topics} AS INTEGER) AS topic FROM (SELECT DISTINCT doc_id FROM bag)"


@query(f"WITH {BAG} {INIT}")
def topic_init(spark, sf_dir):
    return M.init_topics(bag(spark, sf_dir), SPEC)


def em_sql(steps: int) -> str:
    """CTEs init, cnt0 .. cnt{steps}(word, c0.., b), and post1 .. post{steps}(doc_id, r0..)."""
    k = SPEC.num_topics
    a, b, g = SPEC.alpha, SPEC.beta, SPEC.gamma
    r0 = ", ".join(f"CASE WHEN topic = {i} THEN 1.0 ELSE 0.0 END AS r{i}" for i in range(k))
    out = [f"init AS ({INIT})", f"post0 AS (SELECT doc_id, {r0} FROM init)"]
    n = ", ".join(f"sum(n * r{i}) AS n{i}" for i in range(k))
    out.append(f"tot0 AS (SELECT word, {n} FROM bag JOIN post0 USING (doc_id) GROUP BY word)")
    out.append(f"cnt0 AS (SELECT word, {', '.join(f'n{i} * 0.5 AS c{i}' for i in range(k))}, ({' + '.join(f'n{i}' for i in range(k))}) * 0.5 AS b FROM tot0)")
    for t in range(1, steps + 1):
        p = t - 1
        out.append(f"sums{t} AS (SELECT {', '.join(f'sum(c{i}) AS s{i}' for i in range(k))}, sum(b) AS sb, count(*) AS v FROM cnt{p})")
        out.append(f"docs{t} AS (SELECT {', '.join(f'sum(r{i}) AS m{i}' for i in range(k))} FROM post{p})")
        all_c, all_m = " + ".join(f"s{i}" for i in range(k)), " + ".join(f"m{i}" for i in range(k))
        out.append(f"glob{t} AS (SELECT ({all_c} + {g}) / ({all_c} + sb + 2 * {g}) AS p1, {', '.join(f'(m{i} + {a}) / ({all_m} + {k} * {a}) AS t{i}' for i in range(k))} FROM sums{t}, docs{t})")
        out.append(f"phi{t} AS (SELECT word, {', '.join(f'(c{i} + {b}) / (s{i} + v * {b}) AS phi{i}' for i in range(k))}, (b + {b}) / (sb + v * {b}) AS phij FROM cnt{p}, sums{t})")
        out.append(f"joint{t} AS (SELECT doc_id, {', '.join(f'sum(n * ln(phi{i} * p1 + phij * (1 - p1))) + ln(any_value(t{i})) AS l{i}' for i in range(k))} FROM bag JOIN phi{t} USING (word), glob{t} GROUP BY doc_id)")
        top = f"greatest({', '.join(f'l{i}' for i in range(k))})"
        total = " + ".join(f"exp(l{i} - {top})" for i in range(k))
        out.append(f"post{t} AS (SELECT doc_id, {', '.join(f'exp(l{i} - {top}) / ({total}) AS r{i}' for i in range(k))} FROM joint{t})")
        out.append(f"tot{t} AS (SELECT word, {n} FROM bag JOIN post{t} USING (doc_id) GROUP BY word)")
        share = lambda i: f"(phi{i} * p1 / (phi{i} * p1 + phij * (1 - p1)))"
        out.append(f"cnt{t} AS (SELECT word, {', '.join(f'n{i} * {share(i)} AS c{i}' for i in range(k))}, {' + '.join(f'n{i} * (1 - {share(i)})' for i in range(k))} AS b FROM tot{t} JOIN phi{t} USING (word), glob{t})")
    return ", ".join(out)


CELLS = ", ".join(f"round(c{i}, 4) AS c{i}" for i in SPEC.ks)
SHARES = ", ".join(f"round(r{i}, 6) AS r{i}" for i in SPEC.ks)


@query(f"WITH {BAG}, {em_sql(1)} SELECT word, {CELLS}, round(b, 4) AS b FROM cnt1")
def em_step_once(spark, sf_dir):
    words = bag(spark, sf_dir)
    s, _ = M.em_step(words, M.start(words, SPEC), SPEC)
    return s.words.select("word", *[F.round(c, 4).alias(c) for c in (*(f"c{k}" for k in SPEC.ks), "b")])


@query(f"WITH {BAG}, {em_sql(3)} SELECT doc_id, {SHARES} FROM post3")
def em_fit(spark, sf_dir):
    s, _ = M.fit_em(bag(spark, sf_dir), SPEC, 3)
    return s.weights.select("doc_id", *r6(*(f"r{k}" for k in SPEC.ks)))


@query(
    f"WITH {BAG}, {em_sql(1)} SELECT word, {', '.join(f'round(phi{i} * p1 / (phi{i} * p1 + phij * (1 - p1)), 6) AS y{i}' for i in SPEC.ks)} FROM phi1, glob1"
)
def switch_posterior(spark, sf_dir):
    s = M.start(bag(spark, sf_dir), SPEC)
    p1 = M.pi(s, SPEC)
    return M.parameters(s, SPEC).select("word", *[F.round(M.switch_share(p1, k), 6).alias(f"y{k}") for k in SPEC.ks])


@query(
    f"""WITH {BAG}, {em_sql(2)}, sums3 AS (SELECT {', '.join(f'sum(c{i}) AS s{i}' for i in SPEC.ks)}, count(*) AS v FROM cnt2),
kept AS (SELECT word, {', '.join(f'c{i}' for i in SPEC.ks)} FROM cnt2 WHERE {' + '.join(f'c{i}' for i in SPEC.ks)} > b + 1e-9),
long AS ({' UNION ALL '.join(f'SELECT {i} AS topic, word, (c{i} + {SPEC.beta}) / (s{i} + v * {SPEC.beta}) AS phi FROM kept, sums3' for i in SPEC.ks)})
SELECT CAST(topic AS INTEGER) AS topic, word, round(phi / sum(phi) OVER (PARTITION BY topic), 6) AS p_topic FROM long"""
)
def vocab_split(spark, sf_dir):
    s, _ = M.fit_em(bag(spark, sf_dir), SPEC, 2)
    return M.topic_words(s, SPEC).select("topic", "word", *r6("p_topic"))


@query()
def em_trace(spark, sf_dir):
    _, trace = M.fit_em(bag(spark, sf_dir), SPEC, 5)
    return spark.createDataFrame(list(enumerate(trace)), "step int, value double")


@query()
def gibbs_blocked_topics(spark, sf_dir):
    return gibbs.fit_blocked(bag(spark, sf_dir), SPEC, 100, 50)[1]


@query()
def gibbs_collapsed_topics(spark, sf_dir):
    words = settle(M.bag(intradoc.candidates(corpora.tickets(spark, sf_dir))), "bag")
    return gibbs.fit_collapsed(words, SPEC, 20, 10)[1]


@query()
def gibbs_stale_topics(spark, sf_dir):
    return gibbs.fit_stale(settle(M.bag(intradoc.candidates(corpora.tickets(spark, sf_dir))), "bag"), SPEC, 10)[1]


@query()
def generate_corpus(spark, sf_dir):
    """A planted corpus in the shape of the given one: a drawn document for every given one, of as many words."""
    shape = docs(spark, sf_dir).select("doc_id", F.size(words_of(F.coalesce("text", F.lit("")))).alias("n_words"))
    return gibbs.generate(spark, M.TopicSpec(num_topics=4), shape, 500, concentration=0.05)["bag"]


@query()
def topic_fold_in(spark, sf_dir):
    words = bag(spark, sf_dir)
    s, _ = M.fit_em(words, SPEC, 3)
    return M.fold_in(M.bag(intradoc.candidates(corpora.tickets(spark, sf_dir))), s, SPEC)


@query()
def topic_top_words(spark, sf_dir):
    s, _ = M.fit_em(bag(spark, sf_dir), SPEC, 3)
    return M.top_words(M.topic_words(s, SPEC), 10)


# ranking with given topics: the language is the topic, P_z smoothed word shares

GIVEN = f"""{BAG}, langs AS (SELECT lang, CAST(row_number() OVER (ORDER BY lang) - 1 AS INTEGER) AS topic FROM (SELECT DISTINCT lang FROM documents)),
dt AS (SELECT doc_id, topic FROM documents JOIN langs USING (lang)), vocab AS (SELECT DISTINCT word FROM bag),
cw AS (SELECT topic, word, sum(n) AS n FROM bag JOIN dt USING (doc_id) GROUP BY topic, word), v AS (SELECT count(*) AS v FROM vocab), tt AS (SELECT topic, sum(n) AS total FROM cw GROUP BY topic),
p AS (SELECT topic, word, CAST(coalesce(n, 0) + 0.5 AS DOUBLE) / (total + 0.5 * v) AS p FROM tt CROSS JOIN vocab CROSS JOIN v LEFT JOIN cw USING (topic, word))"""


def given(spark, sf_dir) -> tuple[DataFrame, DataFrame, DataFrame]:
    words = bag(spark, sf_dir)
    topics = settle(corpora.given_topics(docs(spark, sf_dir)), "topics")
    vocab = words.select("word").distinct()
    v = vocab.count()
    counts = words.join(topics, "doc_id").groupBy("topic", "word").agg(F.sum("n").alias("n"))
    totals = counts.groupBy("topic").agg(F.sum("n").alias("total"))
    p = vocab.join(F.broadcast(totals)).join(counts, ["topic", "word"], "left").select("topic", "word", ((F.coalesce("n", F.lit(0)) + 0.5) / (F.col("total") + 0.5 * v)).alias("p_topic"))
    return words, topics, settle(p, "given")


@query(f"WITH {GIVEN} SELECT topic, word, round(p, 9) AS p_topic FROM p")
def given_topic_word_shares(spark, sf_dir):
    return given(spark, sf_dir)[2].select("topic", "word", F.round("p_topic", 9).alias("p_topic"))


def walk(steps: int, rows: str = "SELECT doc_id, topic, word FROM bag JOIN dt USING (doc_id)", redistribute: bool = False) -> str:
    """CTEs rows_, o, s0 .. s{steps}: the damped walk, unrolled."""
    out = [
        f"rows_ AS ({rows})", "sz AS (SELECT doc_id, topic, count(*) AS u FROM rows_ GROUP BY doc_id, topic)",
        "o AS (SELECT topic, word, CAST(sum(u - 1) AS DOUBLE) AS o FROM rows_ JOIN sz USING (doc_id, topic) GROUP BY topic, word)", "s0 AS (SELECT topic, word, p AS s FROM p)",
    ]
    for t in range(1, steps + 1):
        out.append(f"e{t} AS (SELECT r.doc_id, r.topic, r.word, s / o AS q FROM rows_ r JOIN s{t - 1} USING (topic, word) JOIN o USING (topic, word) WHERE o > 0)")
        out.append(f"d{t} AS (SELECT doc_id, topic, sum(q) AS d FROM e{t} GROUP BY doc_id, topic)")
        out.append(f"f{t} AS (SELECT e.topic, e.word, sum(d - q) AS f FROM e{t} e JOIN d{t} USING (doc_id, topic) GROUP BY e.topic, e.word)")
        lost = ""
        if redistribute:
            out.append(f"l{t} AS (SELECT topic, sum(s) AS lost FROM s{t - 1} LEFT JOIN o USING (topic, word) WHERE o IS NULL OR o = 0 GROUP BY topic)")
            lost = f" + coalesce((SELECT lost FROM l{t} WHERE l{t}.topic = p.topic), 0) * p"
        out.append(f"s{t} AS (SELECT p.topic, p.word, 0.85 * (coalesce(f, 0){lost}) + 0.15 * p AS s FROM p LEFT JOIN f{t} f USING (topic, word))")
    return ", ".join(out)


@query(f"WITH {GIVEN}, {walk(0)} SELECT topic, word, CAST(o AS BIGINT) AS out FROM o")
def out_weight(spark, sf_dir):
    words, topics, p = given(spark, sf_dir)
    return wordrank.out_weight(wordrank.placed(words, topics, p)).select("topic", "word", F.col("out").cast("long").alias("out"))


@query(f"WITH {GIVEN}, {walk(5)} SELECT topic, word, round(s, 9) AS score FROM s5")
def word_rank_implicit(spark, sf_dir):
    return wordrank.rank_implicit(*given(spark, sf_dir), iters=5).select("topic", "word", F.round("score", 9).alias("score"))


RANKED = f"{GIVEN}, {walk(3)}, {S.STATS.replace('each AS', 'each_ AS').replace('FROM each GROUP', 'FROM each_ GROUP')}, {S.scores('degree')}"


@query(
    f"""WITH {RANKED} SELECT doc_id, phrase, topic, CAST(printf('%.6e', any_value(s_intra) * sum(s)) AS DOUBLE) AS score
FROM (SELECT doc_id, phrase, s_intra, unnest(string_split(phrase, ' ')) AS word FROM ps) JOIN s3 USING (word) GROUP BY doc_id, phrase, topic"""
)
def phrase_rank_topical(spark, sf_dir):
    w = settle(wordrank.rank_implicit(*given(spark, sf_dir), iters=3), "rank")
    return phraserank.topical(intradoc.score_in_row(docs(spark, sf_dir), metric="degree"), w).select("doc_id", "phrase", "topic", seven_digits("score"))


@query(
    f"""WITH {RANKED} SELECT doc_id, phrase, CAST(printf('%.6e', any_value(s_intra) * sum(coalesce(s, 0))) AS DOUBLE) AS score
FROM (SELECT doc_id, phrase, s_intra, unnest(string_split(phrase, ' ')) AS word FROM ps) JOIN dt USING (doc_id) LEFT JOIN s3 USING (topic, word) GROUP BY doc_id, phrase"""
)
def phrase_rank_final(spark, sf_dir):
    w = given(spark, sf_dir)
    ranked = settle(wordrank.rank_implicit(*w, iters=3), "rank")
    return phraserank.rank(intradoc.score_in_row(docs(spark, sf_dir), metric="degree"), ranked, w[1]).select("doc_id", "phrase", seven_digits("score"))


# the explicit graph over the benchmark's items, two topics by id

SMALL = f"""{S.phrases("benchmark", key="item_id")}, bag AS (SELECT doc_id, word, count(*) AS n FROM (SELECT doc_id, unnest(string_split(phrase, ' ')) AS word FROM phr) GROUP BY doc_id, word),
dt AS (SELECT item_id AS doc_id, CAST(item_id % 2 AS INTEGER) AS topic FROM benchmark), cw AS (SELECT topic, word, sum(n) AS n FROM bag JOIN dt USING (doc_id) GROUP BY topic, word),
p AS (SELECT topic, word, CAST(n AS DOUBLE) / sum(n) OVER (PARTITION BY topic) AS p FROM cw)"""


def small(spark, sf_dir) -> tuple[DataFrame, DataFrame, DataFrame]:
    items = read_table(spark, sf_dir, "benchmark").select(F.col("item_id").alias("doc_id"), "text")
    words = settle(M.bag(intradoc.candidates(items)), "bag")
    topics = items.select("doc_id", (F.col("doc_id") % 2).cast("int").alias("topic"), F.lit(1.0).alias("prob"))
    c = words.join(topics, "doc_id").groupBy("topic", "word").agg(F.sum("n").alias("n"))
    p = c.join(c.groupBy("topic").agg(F.sum("n").alias("all")), "topic").select("topic", "word", (F.col("n") / F.col("all")).alias("p_topic"))
    return words, topics, settle(p, "given")


@query(
    f"WITH {SMALL}, x AS (SELECT doc_id, topic, word FROM bag JOIN dt USING (doc_id)) SELECT a.topic, a.word AS src, b.word AS dst, CAST(count(*) AS DOUBLE) AS weight FROM x a JOIN x b ON a.doc_id = b.doc_id AND a.word <> b.word GROUP BY ALL"
)
def cooc_edges(spark, sf_dir):
    return wordrank.edges(*small(spark, sf_dir))


@query(f"WITH {SMALL}, {walk(5)} SELECT topic, word, round(s, 9) AS score FROM s5")
def word_rank_explicit(spark, sf_dir):
    s = small(spark, sf_dir)
    return wordrank.rank_explicit(settle(wordrank.edges(*s), "edges"), s[2], iters=5).select("topic", "word", F.round("score", 9).alias("score"))


@query(f"WITH {SMALL}, {walk(4, redistribute=True)} SELECT topic, word, round(s, 9) AS score FROM s4")
def word_rank_dangling(spark, sf_dir):
    return wordrank.rank_implicit(*small(spark, sf_dir), iters=4, dangling="redistribute").select("topic", "word", F.round("score", 9).alias("score"))


@query()
def word_graph_rank(spark, sf_dir):
    items = read_table(spark, sf_dir, "benchmark").select(F.col("item_id").alias("doc_id"), "text")
    return ablations.word_graph(items)


@query()
def graph_phrase_scores(spark, sf_dir):
    items = read_table(spark, sf_dir, "benchmark").select(F.col("item_id").alias("doc_id"), "text")
    return ablations.graph_phrases(intradoc.candidates(items), settle(ablations.word_graph(items), "word-graph"))


@query()
def no_switch_topics(spark, sf_dir):
    """Ablation: the mixture without jargon, by the same sampler at the published sweeps."""
    return gibbs.fit_blocked(bag(spark, sf_dir), ablations.no_switch(SPEC), 100, 50)[1]


@query()
def lda_topics(spark, sf_dir):
    return ablations.lda(bag(spark, sf_dir), 4, 3)[1]


@query()
def kmeans_codes(spark, sf_dir):
    return ablations.kmeans_codes(settle(coded(spark, sf_dir), "codes"), 5)


@query()
def exact_cosine(spark, sf_dir):
    return ablations.exact_cosine(ablations.intradoc_only(intradoc.score_in_row(corpora.tickets(spark, sf_dir))))


@query()
def simhash_locality(spark, sf_dir):
    f = settle(ablations.intradoc_only(intradoc.score_in_row(docs(spark, sf_dir))), "features")
    return simhash.locality(f, simhash.codes(f), 1.0)


# dendrograms of distinct codes (numpy tests hold them)


def hist(spark, sf_dir) -> DataFrame:
    return settle(simhash.histogram(coded(spark, sf_dir)), "codes")


@query()
def dendrogram(spark, sf_dir):
    return hac.dendrogram(hist(spark, sf_dir))


@query()
def hac_average(spark, sf_dir):
    h = hist(spark, sf_dir)
    return hac.cut_distance(h, settle(hac.dendrogram(h), "dendrogram"), 0.37)


@query()
def hac_complete(spark, sf_dir):
    h = hist(spark, sf_dir)
    return hac.cut_distance(h, settle(hac.dendrogram(h, "complete"), "dendrogram"), 0.37)


@query()
def hac_cut_k(spark, sf_dir):
    h = hist(spark, sf_dir)
    return hac.cut_k(h, settle(hac.dendrogram(h), "dendrogram"), 8)


@query()
def hac_sampled(spark, sf_dir):
    return hac.sampled_clusters(hist(spark, sf_dir), 0.2, sample=400)


@query()
def cophenetic_heights(spark, sf_dir):
    h = hist(spark, sf_dir)
    return hac.cophenetic(h, settle(hac.dendrogram(h), "dendrogram"))


@query()
def dendrogram_leaves(spark, sf_dir):
    h = hist(spark, sf_dir)
    tree = settle(hac.dendrogram(h), "dendrogram")
    return hac.leaf_colours(h, tree, hac.cut_distance(h, tree, 0.37))


# workloads


def _workload(name, f):
    def run(spark, sf_dir):
        return f(spark, sf_dir)

    run.__name__ = name
    query()(run)


for _name, _f in (
    ("exp_log_accuracy", lambda s, d: workloads.log_accuracy(s, d, "keyword").unionByName(workloads.log_accuracy(s, d, "masked"))),
    ("exp_log_group_table", workloads.log_group_table),
    ("exp_log_rare_class", workloads.log_rare_class),
    ("exp_cut_sweep", workloads.cut_sweep),
    ("exp_ticket_silhouettes", workloads.scored),
    ("exp_page_silhouettes", lambda s, d: workloads.scored(s, d, "pages")),
    ("exp_document_categories", workloads.document_categories),
    ("exp_order_ticket_priorities", workloads.order_ticket_priorities),
    ("exp_near_copies", workloads.near_copies),
    ("exp_embedding_categories", workloads.embedding_categories),
    ("exp_convergence", workloads.convergence),
    ("exp_sampled_agreement", workloads.sampled_agreement),
    ("exp_stage_costs", workloads.stage_costs),
    ("improvement_ratio", lambda s, d: workloads.gains(workloads.scored(s, d))),
    ("best_k", lambda s, d: evaluate.best_k(workloads.scored(s, d), "pipeline", "bow_domain")),
    ("pipeline_annotation", lambda s, d: workloads.fitted(s, d, "logs-masked", workloads.PUBLISHED.with_(cut=workloads.LOG_CUT))[1].annotation),
):
    _workload(_name, _f)
