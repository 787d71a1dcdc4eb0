"""Phase 2b: a damped random walk over words of each topic.

The co-appearance graph is B'B without its diagonal, where B is the bag of words: a step is a sum per document and a sum per
word, linear in the bag, and no edge is ever made.  The explicit graph exists for small corpora and as a check.

The bag is packed once, a row per document; a step sends the scores (one number per topic and word, of a checked number) to the
tasks, which sum inside their documents and return one partial sum per word: the bag never moves.  Vocabularies beyond the
bound take the same steps as joins and sums of tables.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from phrasecat.sources.io import drop_settled, settle

#: Scores (topics x words) that the driver holds and every task gets, 8 bytes each.
MAX_SCORES = 8_000_000
#: Entries of packed documents up to which the driver holds them and takes the steps itself: some 100 MB.
HERE_ENTRIES = 4_000_000


def placed(bag: DataFrame, doc_topic: DataFrame, p_topic: DataFrame, cooc: str = "documents") -> DataFrame:
    """(doc_id, topic, word, x, m): bag rows inside their topics' vocabularies; x: 1 or the count, m: the membership weight."""
    x = F.col("n").cast("double") if cooc == "product" else F.lit(1.0)
    rows = bag.join(doc_topic, "doc_id").select("doc_id", "topic", "word", x.alias("x"), F.col("prob").alias("m"))
    return rows.join(p_topic.select("topic", "word"), ["topic", "word"])


def edges(bag: DataFrame, doc_topic: DataFrame, p_topic: DataFrame, cooc: str = "documents", window: int = 5, corpus_words: DataFrame | None = None) -> DataFrame:
    """(topic, src, dst, weight): explicit graph, both directions; ``window`` counts pairs at most that many words apart."""
    if cooc == "window":
        pos = corpus_words.select("doc_id", F.posexplode("tokens").alias("pos", "word")).join(doc_topic, "doc_id").join(p_topic.select("topic", "word"), ["topic", "word"])
        near = pos.select("doc_id", "topic", F.col("word").alias("src"), "prob", F.col("pos").alias("at"), F.explode(F.sequence(F.lit(1), F.lit(window))).alias("d")).withColumn("pos", F.col("at") + F.col("d"))
        pairs = near.join(pos.select("doc_id", "topic", "pos", F.col("word").alias("dst")), ["doc_id", "topic", "pos"]).filter("src != dst")
        one = pairs.groupBy("topic", "src", "dst").agg(F.sum("prob").alias("weight"))
        both = one.union(one.select("topic", F.col("dst").alias("src"), F.col("src").alias("dst"), "weight"))
        return both.groupBy("topic", "src", "dst").agg(F.sum("weight").alias("weight"))
    a = placed(bag, doc_topic, p_topic, cooc)
    b = a.select("doc_id", "topic", F.col("word").alias("dst"), F.col("x").alias("y"))
    pairs = a.withColumnRenamed("word", "src").join(b, ["doc_id", "topic"]).filter("src != dst")
    return pairs.groupBy("topic", "src", "dst").agg(F.sum(F.col("x") * F.col("y") * F.col("m")).alias("weight"))


def out_weight(rows: DataFrame) -> DataFrame:
    """(topic, word, out): sum of a word's edge weights, from the bag alone."""
    size = rows.groupBy("doc_id", "topic").agg(F.sum("x").alias("all"))
    return rows.join(size, ["doc_id", "topic"]).groupBy("topic", "word").agg(F.sum(F.col("m") * F.col("x") * (F.col("all") - F.col("x"))).alias("out"))


def _restart(p_topic: DataFrame) -> DataFrame:
    return p_topic.select("topic", "word", F.col("p_topic").cast("double").alias("p"))


def _step(flow: DataFrame, p: DataFrame, score: DataFrame, out: DataFrame, damping: float, dangling: str) -> DataFrame:
    """S' = damping * (flow [+ lost mass by P]) + (1 - damping) * P for every word of each vocabulary."""
    got = p.join(flow, ["topic", "word"], "left").select("topic", "word", "p", F.coalesce("got", F.lit(0.0)).alias("got"))
    if dangling == "redistribute":
        lost = score.join(out.filter("out > 0").select("topic", "word"), ["topic", "word"], "left_anti").groupBy("topic").agg(F.sum("s").alias("lost"))
        got = got.join(F.broadcast(lost), "topic", "left").select("topic", "word", "p", (F.col("got") + F.coalesce("lost", F.lit(0.0)) * F.col("p")).alias("got"))
    return got.select("topic", "word", (F.col("got") * damping + F.col("p") * (1 - damping)).alias("s"))


def _iterate(p, out, flow_of, damping, iters, tol, dangling) -> tuple[DataFrame, list[float]]:
    """Each step's scores are settled: a step reads them twice, so an unsettled chain would double with every step."""
    score, trace = p.select("topic", "word", F.col("p").alias("s")), []
    for t in range(iters):
        new = settle(_step(flow_of(score), p, score, out, damping, dangling), "rank")
        if tol is not None:
            moved = new.join(score.withColumnRenamed("s", "old"), ["topic", "word"]).agg(F.sum(F.abs(F.col("s") - F.col("old")))).first()[0] or 0.0
            trace.append(moved)
            if moved < tol:
                return new, trace
        if t:
            drop_settled(score)
        score = new
    return score, trace


def rank_explicit(graph: DataFrame, p_topic: DataFrame, damping: float = 0.85, iters: int = 100, tol: float | None = None, dangling: str = "leak") -> DataFrame:
    """(topic, word, score) over an explicit graph."""
    p = _restart(p_topic)
    out = graph.groupBy("topic", F.col("src").alias("word")).agg(F.sum("weight").alias("out"))

    def flow(score: DataFrame) -> DataFrame:
        sent = score.join(out, ["topic", "word"]).select("topic", F.col("word").alias("src"), (F.col("s") / F.col("out")).alias("q"))
        return graph.join(sent, ["topic", "src"]).groupBy("topic", F.col("dst").alias("word")).agg(F.sum(F.col("q") * F.col("weight")).alias("got"))

    return _iterate(p, out, flow, damping, iters, tol, dangling)[0].withColumnRenamed("s", "score")


def packed(rows: DataFrame, ids: DataFrame) -> DataFrame:
    """(m, ids, xs): the placed bag as one row per document and topic, words by their place in the score vector."""
    each = rows.join(ids, ["topic", "word"]).groupBy("doc_id", "topic").agg(F.first("m").alias("m"), F.array_sort(F.collect_list(F.struct("id", "x"))).alias("c"))
    # documents of the same words are one row: what they add to a step is linear in m
    return each.groupBy(F.col("c.id").alias("ids"), F.col("c.x").alias("xs")).agg(F.sum("m").alias("m")).select("m", "ids", "xs")


def _here(m: np.ndarray, ids: np.ndarray, xs: np.ndarray, many: np.ndarray, q: np.ndarray | None, size: int) -> np.ndarray:
    """What ``_flow`` finds, of packed documents held by the driver."""
    e = xs if q is None else xs * q[ids]
    d = np.repeat(np.add.reduceat(e, np.cumsum(many) - many), many)
    return np.bincount(ids, np.repeat(m, many) * xs * (d - e), size)


def _flow(rows: DataFrame, q: np.ndarray | None, size: int) -> np.ndarray:
    """For every score: the sum over documents of m x (sum of the document's x q, without the word itself); q of ones if None."""
    sent = None if q is None else rows.sparkSession.sparkContext.broadcast(q)
    schema = pa.schema([("id", pa.int32()), ("got", pa.float64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got, some = np.zeros(size), False
        for batch in batches:
            m, ids, xs = batch.column(0).to_numpy(), batch.column(1), batch.column(2)
            at = ids.offsets.to_numpy().astype(np.int64)
            i, x = ids.flatten().to_numpy(), xs.flatten().to_numpy()
            if not len(i):
                continue
            at, n = at[:-1] - at[0], np.diff(at)
            e = x if sent is None else x * sent.value[i]
            d = np.repeat(np.add.reduceat(e, at), n)
            got += np.bincount(i, np.repeat(m, n) * x * (d - e), size)
            some = True
        if some:
            keep = np.flatnonzero(got)
            yield pa.RecordBatch.from_arrays([pa.array(keep.astype(np.int32)), pa.array(got[keep])], schema=schema)

    sums = rows.mapInArrow(run, "id int, got double").groupBy("id").agg(F.sum("got").alias("got")).toArrow()
    out = np.zeros(size)
    out[sums["id"].to_numpy()] = sums["got"].to_numpy()
    if sent is not None:
        sent.destroy()
    return out


def rank_implicit(
    bag: DataFrame, doc_topic: DataFrame, p_topic: DataFrame, damping: float = 0.85, iters: int = 100, tol: float | None = None, cooc: str = "documents", dangling: str = "leak", trace: list | None = None
) -> DataFrame:
    """(topic, word, score): the same walk without edges, two sums a step over the bag."""
    spark = bag.sparkSession
    p = settle(_restart(p_topic), "restart")
    rows = placed(bag, doc_topic, p_topic, cooc)
    if p.limit(MAX_SCORES + 1).count() > MAX_SCORES:
        return _rank_by_tables(rows, p, damping, iters, tol, dangling, trace)
    table = p.orderBy("topic", "word").toArrow()  # at most MAX_SCORES rows
    topic, start = table["topic"].to_numpy(), table["p"].to_numpy()
    size = len(start)
    if not size:
        return p.select("topic", "word", F.col("p").alias("score"))
    ids = spark.createDataFrame(pa.table({"topic": table["topic"], "word": table["word"], "id": pa.array(np.arange(size, dtype=np.int32))}))
    docs = settle(packed(rows, ids), "packed-bag")
    if 0 < (docs.agg(F.sum(F.size("ids"))).first()[0] or 0) <= HERE_ENTRIES:
        got = docs.toArrow().combine_chunks()  # at most HERE_ENTRIES entries
        lists = [got[c].combine_chunks() for c in ("ids", "xs")]
        m, held, many = got["m"].to_numpy(), [x.flatten().to_numpy() for x in lists], np.diff(lists[0].offsets.to_numpy())
        flow = lambda q: _here(m, *held, many, q, size)
    else:
        flow = lambda q: _flow(docs, q, size)
    out = flow(None)
    which, score = np.unique(topic, return_inverse=True)[1], start.copy()
    for _ in range(iters):
        got = flow(np.divide(score, out, out=np.zeros(size), where=out > 0))
        if dangling == "redistribute":
            got += np.bincount(which, np.where(out > 0, 0, score))[which] * start
        new = damping * got + (1 - damping) * start
        moved, score = float(np.abs(new - score).sum()), new
        if tol is not None:
            if trace is not None:
                trace.append(moved)
            if moved < tol:
                break
    drop_settled(docs)
    return settle(spark.createDataFrame(pa.table({"topic": table["topic"], "word": table["word"], "score": pa.array(score)})), "word-rank")


def _rank_by_tables(rows: DataFrame, p: DataFrame, damping: float, iters: int, tol: float | None, dangling: str, trace: list | None) -> DataFrame:
    """The same steps as joins, for vocabularies of any size."""
    rows = settle(rows, "bag")
    out = settle(out_weight(rows), "out")

    def flow(score: DataFrame) -> DataFrame:
        q = score.join(out.filter("out > 0"), ["topic", "word"]).select("topic", "word", (F.col("s") / F.col("out")).alias("q"))
        each = rows.join(q, ["topic", "word"])
        docs = each.groupBy("doc_id", "topic").agg(F.sum(F.col("x") * F.col("q")).alias("d"))
        back = each.join(docs, ["doc_id", "topic"])
        return back.groupBy("topic", "word").agg(F.sum(F.col("m") * F.col("x") * (F.col("d") - F.col("x") * F.col("q"))).alias("got"))

    score, moved = _iterate(p, out, flow, damping, iters, tol, dangling)
    if trace is not None:
        trace += moved
    return score.withColumnRenamed("s", "score")


def top(word_rank: DataFrame, n: int = 10) -> DataFrame:
    by = Window.partitionBy("topic").orderBy(F.desc("score"), "word")
    return word_rank.withColumn("rank", F.row_number().over(by)).filter(F.col("rank") <= n)
