"""Baselines and ablations around the pipeline's stages."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from phrasecat.functions.textprep import stopwords, words_of
from phrasecat.operators import pairs, simhash, wordrank
from phrasecat.topicmodel.model import TopicSpec


def intradoc_only(phrase_scores: DataFrame) -> DataFrame:
    """Features without topics: S(p) itself, as (doc_id, phrase, score, n_occ)."""
    return phrase_scores.select("doc_id", "phrase", F.col("s_intra").alias("score"), "n_occ")


def word_graph(corpus: DataFrame, window: int = 2, damping: float = 0.85, iters: int = 20) -> DataFrame:
    """(word, score): one corpus-wide graph of words at most ``window`` apart, uniform restart."""
    tokens = corpus.select("doc_id", F.filter(words_of(F.col("text")), lambda w: ~w.isin(*stopwords())).alias("tokens"))
    vocab = tokens.select(F.explode("tokens").alias("word")).distinct()
    n = vocab.count()
    p = vocab.select(F.lit(0).alias("topic"), "word", F.lit(1.0 / max(1, n)).alias("p_topic"))
    one = tokens.select("doc_id", F.lit(0).alias("topic"), F.lit(1.0).alias("prob"))
    graph = wordrank.edges(None, one, p, "window", window, tokens)
    return wordrank.rank_explicit(graph, p, damping, iters).select("word", "score")


def graph_phrases(phrases: DataFrame, words: DataFrame) -> DataFrame:
    """(doc_id, phrase, score): a phrase's score is the sum of its words' graph scores."""
    each = phrases.select("doc_id", "phrase", F.explode(F.split("phrase", " ")).alias("word")).join(words, "word", "left")
    return each.groupBy("doc_id", "phrase").agg(F.sum(F.coalesce("score", F.lit(0.0))).alias("score"))


def lda(bag: DataFrame, k: int = 10, iters: int = 20, seed: int = 42, optimizer: str = "online", vocab_size: int = 1 << 18) -> tuple[DataFrame, DataFrame]:
    """Many topics a document: (topic, word, p_topic) and (doc_id, topic, prob) of Spark's own LDA."""
    from pyspark.ml.clustering import LDA
    from pyspark.ml.feature import CountVectorizer
    from pyspark.ml.functions import vector_to_array

    docs = bag.groupBy("doc_id").agg(F.flatten(F.collect_list(F.array_repeat("word", F.col("n").cast("int")))).alias("tokens"))
    counts = CountVectorizer(inputCol="tokens", outputCol="features", vocabSize=vocab_size).fit(docs)
    model = LDA(k=k, maxIter=iters, seed=seed, optimizer=optimizer).fit(counts.transform(docs))
    vocab = bag.sparkSession.createDataFrame(list(enumerate(counts.vocabulary)), "id int, word string")
    described = model.describeTopics(len(counts.vocabulary)).select("topic", F.explode(F.arrays_zip("termIndices", "termWeights")).alias("x"))
    p = described.select("topic", F.col("x.termIndices").alias("id"), F.col("x.termWeights").alias("p_topic")).join(vocab, "id").select("topic", "word", "p_topic")
    shares = model.transform(counts.transform(docs)).select("doc_id", F.posexplode(vector_to_array("topicDistribution")).alias("topic", "prob"))
    return p, shares


def no_switch(spec: TopicSpec) -> TopicSpec:
    """The mixture without jargon."""
    return TopicSpec(spec.num_topics, spec.alpha, spec.beta, spec.gamma, False, spec.seed)


def exact_cosine(features: DataFrame) -> DataFrame:
    """(a, b, cosine) of documents a < b that share a phrase: what the codes approximate."""
    norm = features.groupBy("doc_id").agg(F.sqrt(F.sum(F.col("score") * F.col("score"))).alias("norm"))
    f = features.join(norm.filter("norm > 0"), "doc_id").select("doc_id", "phrase", (F.col("score") / F.col("norm")).alias("x"))
    return pairs.dots(f, "phrase", "x").withColumnRenamed("dot", "cosine")


def kmeans_codes(coded: DataFrame, k: int, n_bits: int = 32, bisecting: bool = False, seed: int = 42) -> DataFrame:
    """(doc_id, code, cluster): k-means on the bits of the codes."""
    from pyspark.ml.clustering import BisectingKMeans, KMeans
    from pyspark.ml.functions import array_to_vector

    bits = F.array(*[F.shiftright("code", b).bitwiseAND(F.lit(1)).cast("double") for b in range(n_bits)])
    rows = coded.select("doc_id", "code", array_to_vector(bits).alias("features"))
    model = (BisectingKMeans if bisecting else KMeans)(k=k, seed=seed).fit(rows)
    return model.transform(rows).select("doc_id", "code", (F.col("prediction") + 1).alias("cluster"))


def word_codes(bag: DataFrame, n_bits: int = 32, kind: str = "xxhash64") -> DataFrame:
    """Codes from single words instead of phrases."""
    return simhash.codes(bag.select("doc_id", F.col("word").alias("phrase"), F.col("n").cast("double").alias("score")), n_bits, kind)
