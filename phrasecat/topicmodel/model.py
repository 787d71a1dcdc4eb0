"""One topic per document, with a corpus-wide switch between topic words and jargon.

Words carry their K topic values in one row (columns c0..c{K-1}, jargon b), so no step multiplies rows by K: a sweep is
one join of the bag with the word table, one sum per document, one sum per word.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from phrasecat.sources.io import settle


@dataclass(frozen=True)
class TopicSpec:
    num_topics: int = 10
    alpha: float = 0.05
    beta: float = 0.5
    gamma: float = 1.0
    switch: bool = True  # False: every word is a topic word (mixture without jargon)
    seed: int = 42

    @property
    def ks(self) -> range:
        return range(self.num_topics)


@dataclass
class State:
    """Counts of a fit: words (word, c0.., b), documents per topic, totals; documents' weights (doc_id, r0..)."""

    words: DataFrame
    weights: DataFrame
    docs_in: list[float]
    topic_tokens: list[float]
    jargon_tokens: float
    vocabulary: int


def bag(phrases: DataFrame) -> DataFrame:
    """(doc_id, word, n) over candidate phrases (doc_id, words)."""
    return counted(phrases.select("doc_id", F.explode("words").alias("word")))


def counted(words: DataFrame) -> DataFrame:
    """(doc_id, word, n) over words (doc_id, word)."""
    return words.groupBy("doc_id", "word").agg(F.count("*").alias("n"))


def frequent(words: DataFrame, min_df: int) -> DataFrame:
    """The bag without words of fewer than ``min_df`` documents: bounds the vocabulary of huge corpora."""
    df = words.groupBy("word").agg(F.count("*").alias("df")).filter(F.col("df") >= min_df).select("word")
    return words.join(df, "word")


def hashed(*parts: Column) -> Column:
    """32 bits of md5 over the parts, the same in every engine."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", *[p.cast("string") for p in parts])), 1, 8), 16, 10).cast("long")


def init_topics(words: DataFrame, spec: TopicSpec) -> DataFrame:
    """(doc_id, topic): a hash of id and seed."""
    return words.select("doc_id").distinct().withColumn("topic", F.pmod(hashed(F.col("doc_id"), F.lit(spec.seed)), F.lit(spec.num_topics)).cast("int"))


def one_hot(topics: DataFrame, spec: TopicSpec) -> DataFrame:
    return topics.select("doc_id", *[(F.col("topic") == k).cast("double").alias(f"r{k}") for k in spec.ks])


def word_totals(words: DataFrame, weights: DataFrame, spec: TopicSpec) -> DataFrame:
    """(word, n0..): tokens of each word in the documents of each topic, by weight."""
    return words.join(weights, "doc_id").groupBy("word").agg(*[F.sum(F.col("n") * F.col(f"r{k}")).alias(f"n{k}") for k in spec.ks])


def summed(words: DataFrame, weights: DataFrame, spec: TopicSpec) -> State:
    """Totals of settled count tables: K + 2 numbers to the driver, whatever the data."""
    row = words.agg(*[F.sum(f"c{k}").alias(f"c{k}") for k in spec.ks], F.sum("b").alias("b"), F.count("*").alias("v")).first()
    docs = weights.agg(*[F.sum(f"r{k}").alias(f"r{k}") for k in spec.ks]).first()
    return State(words, weights, [float(docs[k] or 0) for k in spec.ks], [float(row[k] or 0) for k in spec.ks], float(row["b"] or 0), row["v"])


def start(words: DataFrame, spec: TopicSpec, topics: DataFrame | None = None) -> State:
    """Counts of the first assignment: half of each token is topic word (all of it without the switch)."""
    weights = settle(one_hot(topics if topics is not None else init_topics(words, spec), spec))
    part = 0.5 if spec.switch else 1.0
    n = word_totals(words, weights, spec)
    counts = n.select("word", *[(F.col(f"n{k}") * part).alias(f"c{k}") for k in spec.ks], (reduce(Column.__add__, [F.col(f"n{k}") for k in spec.ks]) * (1 - part)).alias("b"))
    return summed(settle(counts), weights, spec)


def tau(s: State, spec: TopicSpec) -> list[float]:
    total = sum(s.docs_in) + spec.num_topics * spec.alpha
    return [(m + spec.alpha) / total for m in s.docs_in]


def pi(s: State, spec: TopicSpec) -> float:
    if not spec.switch:
        return 1.0
    c = sum(s.topic_tokens)
    return (c + spec.gamma) / (c + s.jargon_tokens + 2 * spec.gamma)


def parameters(s: State, spec: TopicSpec) -> DataFrame:
    """(word, phi0.., phij): smoothed means given the counts."""
    v = s.vocabulary * spec.beta
    topic = [((F.col(f"c{k}") + spec.beta) / (s.topic_tokens[k] + v)).alias(f"phi{k}") for k in spec.ks]
    return s.words.select("word", *topic, ((F.col("b") + spec.beta) / (s.jargon_tokens + v)).alias("phij"))


def log_joint(words: DataFrame, phi: DataFrame, p1: float, spec: TopicSpec) -> DataFrame:
    """(doc_id, l0..): log probability of each document's words under each topic, the switch summed out."""
    mix = [F.sum(F.col("n") * F.log(F.col(f"phi{k}") * p1 + F.col("phij") * (1 - p1))).alias(f"l{k}") for k in spec.ks]
    return words.join(phi, "word").groupBy("doc_id").agg(*mix)


def posterior(joint: DataFrame, t: list[float], spec: TopicSpec) -> DataFrame:
    """(doc_id, r0.., ll): topic probabilities, and the document's log likelihood."""
    scored = joint.select("doc_id", *[(F.col(f"l{k}") + F.log(F.lit(t[k]))).alias(f"l{k}") for k in spec.ks])
    top = F.greatest(*[F.col(f"l{k}") for k in spec.ks]) if spec.num_topics > 1 else F.col("l0")
    scored = scored.withColumn("top", top)
    parts = [F.exp(F.col(f"l{k}") - F.col("top")) for k in spec.ks]
    scored = scored.withColumn("total", reduce(Column.__add__, parts))
    return scored.select("doc_id", *[(p / F.col("total")).alias(f"r{k}") for k, p in zip(spec.ks, parts, strict=True)], (F.col("top") + F.log("total")).alias("ll"))


def switch_share(p1: float, k: int) -> Column:
    """Probability that a token of a word in a document of topic k is a topic word."""
    return F.col(f"phi{k}") * p1 / (F.col(f"phi{k}") * p1 + F.col("phij") * (1 - p1))


def em_step(words: DataFrame, s: State, spec: TopicSpec) -> tuple[State, float]:
    """One step; also the log likelihood with the pseudo-count terms before it, which never falls."""
    phi, p1, t = settle(parameters(s, spec)), pi(s, spec), tau(s, spec)
    weights = settle(posterior(log_joint(words, phi, p1, spec), t, spec))
    prior = phi.agg(*[F.sum(F.log(f"phi{k}")).alias(f"p{k}") for k in spec.ks], F.sum(F.log("phij")).alias("pj")).first()
    import math

    value = (weights.agg(F.sum("ll")).first()[0] or 0.0) + spec.alpha * sum(map(math.log, t)) + spec.beta * sum(prior[k] or 0 for k in spec.ks)
    if spec.switch:
        value += spec.beta * (prior["pj"] or 0) + spec.gamma * (math.log(p1) + math.log(1 - p1))
    n = word_totals(words, weights, spec).join(phi, "word")
    counts = n.select(
        "word", *[(F.col(f"n{k}") * switch_share(p1, k)).alias(f"c{k}") for k in spec.ks], reduce(Column.__add__, [F.col(f"n{k}") * (1 - switch_share(p1, k)) for k in spec.ks]).alias("b")
    )
    return summed(settle(counts), weights.drop("ll"), spec), value


def fit_em(words: DataFrame, spec: TopicSpec, iters: int = 20, topics: DataFrame | None = None) -> tuple[State, list[float]]:
    words = settle(words)
    s, trace = start(words, spec, topics), []
    for _ in range(iters):
        s, value = em_step(words, s, spec)
        trace.append(value)
    return s, trace


def topic_words(s: State, spec: TopicSpec, rule: str = "majority") -> DataFrame:
    """(topic, word, n, phi, p_topic): topic words by expected counts, P_z summing to 1 over each topic's vocabulary.

    ``majority``: a word belongs to the vocabulary if more of its tokens are topic words than jargon; ``any``: if any is.
    """
    phi = parameters(s, spec).join(s.words, "word")
    total = reduce(Column.__add__, [F.col(f"c{k}") for k in spec.ks])
    kept = phi.filter(total > F.col("b") if rule == "majority" else total > 0)
    cells = F.explode(F.array(*[F.struct(F.lit(k).alias("topic"), F.col(f"c{k}").alias("n"), F.col(f"phi{k}").alias("phi")) for k in spec.ks])).alias("x")
    long = kept.select("word", cells).select("x.topic", "word", "x.n", "x.phi")
    sums = long.groupBy("topic").agg(F.sum("phi").alias("all"))
    return long.join(F.broadcast(sums), "topic").select("topic", "word", "n", "phi", (F.col("phi") / F.col("all")).alias("p_topic"))


def jargon(s: State, spec: TopicSpec) -> DataFrame:
    """(word, n, phi): the words that are mostly jargon."""
    total = reduce(Column.__add__, [F.col(f"c{k}") for k in spec.ks])
    return parameters(s, spec).join(s.words, "word").filter(total <= F.col("b")).select("word", F.col("b").alias("n"), F.col("phij").alias("phi"))


def doc_topics(words: DataFrame, s: State, spec: TopicSpec, mode: str = "posterior") -> DataFrame:
    """(doc_id, topic, prob): posterior under the point estimates, or its mode as a hard topic."""
    post = posterior(log_joint(words, parameters(s, spec), pi(s, spec), spec), tau(s, spec), spec)
    return long_topics(post, spec, mode)


def long_topics(post: DataFrame, spec: TopicSpec, mode: str) -> DataFrame:
    cells = F.array(*[F.struct(F.col(f"r{k}").alias("prob"), (-F.lit(k)).alias("neg")) for k in spec.ks])
    if mode == "hard":
        return post.select("doc_id", (-F.array_max(cells)["neg"]).alias("topic"), F.lit(1.0).alias("prob"))
    return post.select("doc_id", F.explode(cells).alias("x")).select("doc_id", (-F.col("x.neg")).alias("topic"), F.col("x.prob").alias("prob"))


def wide_topics(shares: DataFrame, spec: TopicSpec) -> DataFrame:
    """(doc_id, r0..) of (doc_id, topic, prob)."""
    return shares.groupBy("doc_id").agg(*[F.sum(F.when(F.col("topic") == k, F.col("prob")).otherwise(0.0)).alias(f"r{k}") for k in spec.ks])


def fold_in(new_words: DataFrame, s: State, spec: TopicSpec, mode: str = "posterior") -> DataFrame:
    """Topics of unseen documents under frozen parameters; words never seen say nothing."""
    return doc_topics(new_words, s, spec, mode)


def perplexity(words: DataFrame, s: State, spec: TopicSpec) -> float:
    """exp of minus the mean log likelihood a token, over words of the vocabulary."""
    import math

    post = posterior(log_joint(words, parameters(s, spec), pi(s, spec), spec), tau(s, spec), spec)
    n = words.join(s.words.select("word"), "word").agg(F.sum("n")).first()[0] or 0
    return math.exp(-(post.agg(F.sum("ll")).first()[0] or 0.0) / max(1, n))


def top_words(table: DataFrame, n: int = 10) -> DataFrame:
    """Each topic's words of greatest weight, ties by word."""
    by = Window.partitionBy("topic").orderBy(F.desc("n"), "word")
    return table.withColumn("rank", F.row_number().over(by)).filter(F.col("rank") <= n)
