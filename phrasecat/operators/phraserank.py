"""Phase 3: topical phrase scores, final phrase scores, and the feature table."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: Rows of (topic, word) scores up to which they are sent to every task; above, they meet the phrases by a shuffle.
BROADCAST_ROWS = 2_000_000
#: Rows of (topic, word) scores up to which topical phrase scores are found inside their rows.
IN_ROW = 4_000_000


def _small(df: DataFrame, most: int = BROADCAST_ROWS) -> DataFrame:
    return F.broadcast(df) if df.limit(most + 1).count() <= most else df


def topical(phrase_scores: DataFrame, word_rank: DataFrame) -> DataFrame:
    """(doc_id, phrase, topic, score): S(p) times the sum of its words' scores, for each topic that has any of them.

    ``phrase_scores`` has a row per document and phrase, so with word scores that fit every task nothing is exchanged: the row's own
    words are looked up.
    """
    if word_rank.limit(IN_ROW + 1).count() <= IN_ROW:
        return _topical_in_row(phrase_scores, word_rank)
    each = phrase_scores.select("doc_id", "phrase", "s_intra", F.explode("words").alias("word"))
    sums = each.join(word_rank, "word").groupBy("doc_id", "phrase", "topic").agg(F.first("s_intra").alias("s"), F.sum("score").alias("w"))
    return sums.select("doc_id", "phrase", "topic", (F.col("s") * F.col("w")).alias("score"))


def _topical_in_row(phrase_scores: DataFrame, word_rank: DataFrame) -> DataFrame:
    ranks = word_rank.select("topic", "word", F.col("score").cast("double").alias("score")).filter("topic IS NOT NULL AND word IS NOT NULL").toArrow()  # at most IN_ROW rows
    topics = pc.unique(ranks["topic"]).sort() if ranks.num_rows else ranks["topic"].combine_chunks()
    words = pc.unique(ranks["word"])
    w, t = pc.index_in(ranks["word"], words).to_numpy(), pc.index_in(ranks["topic"], topics).to_numpy()
    # a last word that no topic has stands for all others
    score, has = np.zeros((len(words) + 1, len(topics))), np.zeros((len(words) + 1, len(topics)), bool)
    np.add.at(score, (w, t), ranks["score"].fill_null(0.0).to_numpy())
    has[w, t] = True
    sent = phrase_scores.sparkSession.sparkContext.broadcast((dict(zip(words.to_pylist(), range(len(words)), strict=True)), score, has, topics))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        place, score, has, topics = sent.value
        for batch in batches:
            lists = batch.column(3)
            n = pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False).astype(np.int64)
            rows = np.flatnonzero(n)
            if not len(rows) or not len(topics):
                continue
            coded = lists.flatten().dictionary_encode()
            known = np.array([place.get(x, len(place)) for x in coded.dictionary.to_pylist()], np.int64)
            ids = known[coded.indices.to_numpy(zero_copy_only=False)]
            at = np.cumsum(n[rows]) - n[rows]
            total, some = np.add.reduceat(score[ids], at, axis=0), np.logical_or.reduceat(has[ids], at, axis=0)
            r, t = np.nonzero(some)
            value = batch.column(2).to_numpy(zero_copy_only=False)[rows[r]] * total[r, t]
            pick = pa.array(rows[r])
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pick), batch.column(1).take(pick), topics.take(pa.array(t)), pa.array(value)], names=["doc_id", "phrase", "topic", "score"])

    kinds = dict(phrase_scores.dtypes) | {"topic": dict(word_rank.dtypes)["topic"]}
    given = phrase_scores.select("doc_id", "phrase", F.col("s_intra").cast("double").alias("s_intra"), "words")
    return given.mapInArrow(run, f"doc_id {kinds['doc_id']}, phrase string, topic {kinds['topic']}, score double")


def rank(phrase_scores: DataFrame, word_rank: DataFrame, doc_topic: DataFrame, tf_weight: bool = False) -> DataFrame:
    """(doc_id, phrase, score): topics summed out inside each word, so with hard topics no row is multiplied.

    Every phrase stays; one without topic words scores 0.
    """
    each = phrase_scores.select("doc_id", "phrase", "s_intra", "n_occ", F.explode("words").alias("word"))
    inside = each.join(doc_topic, "doc_id").join(_small(word_rank), ["topic", "word"], "left")
    w = inside.groupBy("doc_id", "phrase").agg(F.first("s_intra").alias("s"), F.first("n_occ").alias("n_occ"), F.sum(F.coalesce("score", F.lit(0.0)) * F.col("prob")).alias("w"))
    value = F.col("s") * F.col("w") * (F.col("n_occ") if tf_weight else 1)
    return w.select("doc_id", "phrase", value.alias("score"), "n_occ")


def top(phrase_rank: DataFrame, n: int) -> DataFrame:
    by = Window.partitionBy("doc_id").orderBy(F.desc("score"), "phrase")
    return phrase_rank.withColumn("rank", F.row_number().over(by)).filter(F.col("rank") <= n)


def corpus_top(phrase_rank: DataFrame, n: int) -> DataFrame:
    """Key phrases of the corpus: total and mean score, document frequency."""
    g = phrase_rank.groupBy("phrase").agg(F.sum("score").alias("total"), F.avg("score").alias("mean"), F.count("*").alias("df"))
    return g.orderBy(F.desc("total"), "phrase").limit(n)


def feature_stats(phrase_rank: DataFrame) -> DataFrame:
    """One row: documents, distinct phrases, stored values, mean stored values a document, density."""
    g = phrase_rank.agg(F.count_distinct("doc_id").alias("documents"), F.count_distinct("phrase").alias("phrases"), F.count("*").alias("nnz"))
    return g.withColumn("mean_nnz", F.col("nnz") / F.col("documents")).withColumn("density", F.col("nnz") / (F.col("documents") * F.col("phrases")))


def as_map(phrase_rank: DataFrame) -> DataFrame:
    """(doc_id, features MAP<phrase, score>)."""
    return phrase_rank.groupBy("doc_id").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("phrase", "score")))).alias("features"))


def hashed_vector(phrase_rank: DataFrame, dims: int = 1 << 18) -> DataFrame:
    """(doc_id, idx, value): phrases folded into a fixed number of dimensions, no dictionary."""
    return phrase_rank.groupBy("doc_id", F.pmod(F.xxhash64("phrase"), F.lit(dims)).cast("int").alias("idx")).agg(F.sum("score").alias("value"))


def dictionary(phrase_rank: DataFrame) -> DataFrame:
    """(phrase, idx): every phrase's number from 0, in the order of (first three hex digits of its md5, phrase).

    Numbers come from counts per digit group and a rank inside each, so no task sorts all phrases.
    """
    phrases = phrase_rank.select("phrase").distinct().withColumn("part", F.substring(F.md5("phrase"), 1, 3))
    upto = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # over at most 4,096 rows
    before = phrases.groupBy("part").agg(F.count("*").alias("n")).select("part", F.coalesce(F.sum("n").over(upto), F.lit(0)).alias("before"))
    inside = F.row_number().over(Window.partitionBy("part").orderBy("phrase"))
    return phrases.withColumn("inside", inside).join(F.broadcast(before), "part").select("phrase", (F.col("before") + F.col("inside") - 1).alias("idx"))


def dictionary_vector(phrase_rank: DataFrame, phrases: DataFrame) -> DataFrame:
    """(doc_id, idx, value): documents as sparse vectors over a dictionary; phrases it lacks are left out."""
    return phrase_rank.join(phrases, "phrase").select("doc_id", "idx", F.col("score").alias("value"))


def sparse_vectors(vectors: DataFrame, dims: int) -> DataFrame:
    """(doc_id, features): Spark ML sparse vectors of rows (doc_id, idx, value), for its estimators."""
    from pyspark.ml.linalg import SparseVector, VectorUDT

    build = F.udf(lambda cells: SparseVector(dims, [(int(c.idx), float(c.value)) for c in cells]), VectorUDT())
    return vectors.groupBy("doc_id").agg(build(F.array_sort(F.collect_list(F.struct("idx", "value")))).alias("features"))
