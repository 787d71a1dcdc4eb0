"""The blocked sampler for large bags: documents stand in blocks, a block is one row, and words of one document never leave it.

More than half of the words of a large corpus are of one document only.  Their parameters meet no other document, so the task of
their block draws them: gamma variables divided by their sum do not depend on that sum, so the driver draws a block's sum from its
counts and the block draws the parts.  Parameters of the other words are drawn by the driver and sent.  A sweep is one job that
reads the blocks and returns counts; what passes from sweep to sweep (a topic a document, a count a word of one document) goes by the
driver.  Posteriors, a number by topic of every document, do not: sweeps that keep them write them.  Blocks are functions of the documents' ids, and draws of (seed, sweep, block or document).
"""

from __future__ import annotations

import os
from collections.abc import Callable, Iterator
from concurrent.futures import ThreadPoolExecutor
from contextlib import contextmanager
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from phrasecat.sources.io import drop_settled, settle
from phrasecat.topicmodel import model as M
from phrasecat.topicmodel.draws import spread, uniform

#: Entries of one block of documents, about; and blocks at least, for tasks.
BLOCK, LEAST_BLOCKS = 2_000_000, 16
#: Parameters of words of several documents (words x topics and jargon) that the driver holds and every task gets, 8 bytes each.
MOST_CELLS = 32_000_000
#: Numbers by topic that the driver keeps of documents, and of words of one document.
MOST_OWN = 64_000_000
#: Words of one step of a thread of the driver.
STRIP = 1 << 18
#: Tables of posteriors that stand at a time, 8 bytes a document and topic each, before their sum takes their place.
TABLES = 4


def _ints(x: pa.Scalar) -> np.ndarray:
    return np.frombuffer(x.as_buffer(), np.int32)


def _short(x: np.ndarray) -> bytes:
    """Numbers, whole ones up from 0 in the shortest type, after the letter of their type."""
    x = x if x.dtype.kind == "f" else x.astype(np.min_scalar_type(int(x.max(initial=0))))
    return x.dtype.char.encode() + x.tobytes()


def _numbers(x: pa.Scalar) -> np.ndarray:
    x = x.as_buffer()
    return np.frombuffer(x, chr(x[0]), offset=1)


def _totals(x: np.ndarray, many: np.ndarray) -> np.ndarray:
    """Sums of stretches of the given lengths, which may be 0."""
    out, some = np.zeros(len(many)), many > 0
    if some.any():
        out[some] = np.add.reduceat(x, (np.cumsum(many) - many)[some])
    return out


def _dealt(words: DataFrame, entries: int) -> DataFrame:
    """(block, doc_ids, keys, many, ids, ns, vocab, df): the bag in blocks; documents by key, their words by number in the block's vocabulary."""
    kind = dict(words.dtypes)["doc_id"]
    rows = words.select("doc_id", F.xxhash64("doc_id").alias("key"), "word", F.col("n").cast("int").alias("n")).repartition(max(LEAST_BLOCKS, -(-entries // BLOCK)), "doc_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        got = [x for x in batches if x.num_rows]
        if not got:
            return
        t = pa.Table.from_batches(got).combine_chunks()
        words_, names = (pc.dictionary_encode(t[c].combine_chunks(), null_encoding="encode") for c in ("word", "doc_id"))
        by_word = pc.sort_indices(words_.dictionary).to_numpy()
        w = np.argsort(by_word)[words_.indices.to_numpy()]
        d, key = names.indices.to_numpy(), np.empty(len(names.dictionary), np.int64)
        key[d] = t["key"].to_numpy()
        by_doc = np.lexsort((np.argsort(pc.sort_indices(names.dictionary).to_numpy()), key))
        d = np.argsort(by_doc)[d]
        order = np.argsort(d * len(by_word) + w)
        w, n = w[order].astype(np.int32), t["n"].to_numpy()[order].astype(np.int32)
        blob = lambda x: pa.array([x.tobytes()], pa.binary())
        lists = lambda x: pa.array([0, len(x)], pa.int32())
        docs, vocab = names.dictionary.take(pa.array(by_doc)), words_.dictionary.take(pa.array(by_word))
        df = pa.array(np.bincount(w, minlength=len(vocab)).astype(np.int32))
        columns = {
            "block": pa.array([TaskContext.get().partitionId()], pa.int32()), "doc_ids": pa.ListArray.from_arrays(lists(docs), docs), "keys": blob(key[by_doc]), "many": blob(np.bincount(d, minlength=len(docs)).astype(np.int32)),
            "ids": blob(w), "ns": blob(n), "vocab": pa.ListArray.from_arrays(lists(vocab), vocab), "df": pa.ListArray.from_arrays(lists(df), df),
        }
        yield pa.RecordBatch.from_pydict(columns)

    return rows.mapInArrow(run, f"block int, doc_ids array<{kind}>, keys binary, many binary, ids binary, ns binary, vocab array<string>, df array<int>")


def _parted(dealt: DataFrame, shared: pa.Array) -> DataFrame:
    """(block, doc_ids, keys, many, ids, ns, place, own_many, own_ns, own_words): entries of shared words, with the block's words' places among those, and of words of one document."""
    kind = dict(dealt.dtypes)["doc_ids"]
    sent = dealt.sparkSession.sparkContext.broadcast(shared)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in range(batch.num_rows):
                row = batch.slice(r, 1)
                many, ids, ns = (_ints(row[c][0]) for c in ("many", "ids", "ns"))
                vocab = row["vocab"].flatten()
                place = pc.index_in(vocab, value_set=sent.value).fill_null(-1).to_numpy().astype(np.int32)
                own = place[ids] < 0
                of = np.repeat(np.arange(len(many)), many)
                count = lambda x, of=of, many=many: np.bincount(of[x], minlength=len(many)).astype(np.int32)
                blob, short = (lambda x: pa.array([x.tobytes()], pa.binary())), (lambda x: pa.array([_short(x)], pa.binary()))
                words = vocab.take(pa.array(ids[own]))
                new = (np.cumsum(place >= 0) - 1).astype(np.int32)
                columns = {
                    "block": row["block"], "doc_ids": row["doc_ids"], "keys": row["keys"], "many": blob(count(~own)), "ids": blob(new[ids[~own]]), "ns": short(ns[~own]), "place": blob(place[place >= 0]),
                    "own_many": blob(count(own)), "own_ns": short(ns[own]), "own_words": pa.ListArray.from_arrays(pa.array([0, len(words)], pa.int32()), words),
                }
                yield pa.RecordBatch.from_pydict(columns)

    out = settle(dealt.mapInArrow(run, f"block int, doc_ids {kind}, keys binary, many binary, ids binary, ns binary, place binary, own_many binary, own_ns binary, own_words array<string>"), "blocks", compression="none")
    sent.destroy()
    return out


def _drawn(row: dict, sent: tuple, spec: M.TopicSpec, sweep: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, float]:
    """Topics of a block's documents, counts of its own words as topic words, posteriors, and the log likelihood."""
    mix, t, p1, shares, z, c = sent
    K, rng = spec.num_topics, np.random.default_rng([spec.seed, sweep, row["block"]])
    share, z, c = shares[row["block"]], z[row["block"]], c[row["block"]]
    of = np.repeat(np.arange(len(z)), row["own_many"])
    phi = np.empty((K, len(of)))
    for k in range(K):
        g = rng.standard_gamma(np.where(z[of] == k, c, 0) + spec.beta).clip(1e-300)
        phi[k] = g * (share[k] / max(g.sum(), 1e-300))
    g = rng.standard_gamma(row["own_ns"] - c + spec.beta).clip(1e-300)
    jargon = g * (share[K] / max(g.sum(), 1e-300)) * (1 - p1)
    joint = np.empty((len(z), K))
    for k in range(K):
        joint[:, k] = _totals(mix[k][row["place"]][row["ids"]] * row["ns"], row["many"]) + _totals(np.log(phi[k] * p1 + jargon) * row["own_ns"], row["own_many"]) + t[k]
    top = joint.max(1)
    r = np.exp(joint - top[:, None])
    total = r.sum(1)
    with np.errstate(over="ignore"):
        key = spread(row["keys"] + np.uint64(spec.seed) * np.uint64(1_000_003) + np.uint64(sweep) * np.uint64(8191))
    z = (joint - np.log(-np.log(np.column_stack([uniform(key, k) for k in range(K)])))).argmax(1)
    topic = phi[z[of], np.arange(len(of))] * p1
    c = rng.binomial(row["own_ns"].astype(np.int64), np.clip(topic / np.maximum(topic + jargon, 1e-300), 0, 1)) if spec.switch else row["own_ns"]
    return z, c, r / total[:, None], float((top + np.log(total)).sum())


class _Blocks:
    """Blocks of documents, what the driver knows of them, and the job of a sweep."""

    def __init__(self, parted: DataFrame, shared: int, spec: M.TopicSpec, first: DataFrame | Callable[[DataFrame], DataFrame]):
        self.v, self.spec = shared, spec
        self.rows = parted.select("block", "keys", "many", "ids", "ns", "place", "own_many", "own_ns").persist()  # every sweep reads it; what memory does not hold goes to disk
        self.many = {r["block"]: np.frombuffer(r["own_many"], np.int32) for r in parted.select("block", "own_many").toLocalIterator()}  # a number a document
        self.of = {b: np.repeat(np.arange(len(x)), x) for b, x in self.many.items()}
        each = parted.select("block", F.posexplode("doc_ids").alias("at", "doc_id"))
        got = (first(each) if callable(first) else each.join(first.withColumnRenamed("doc_id", "id"), F.col("doc_id").eqNullSafe(F.col("id")))).select("block", "at", "topic").toArrow()  # a row a document
        block, at, topic = (got[c].to_numpy() for c in ("block", "at", "topic"))
        self.z = {b: np.zeros(len(x), np.int32) for b, x in self.many.items()}
        for b in self.z:
            mine = block == b
            self.z[b][at[mine]] = topic[mine]
        self.c: dict = {}

    def step(self, sent: tuple | None, sweep: int, keep: bool) -> tuple[np.ndarray, np.ndarray, float, DataFrame | None]:
        """Tokens of shared words by topic, documents by topic, log likelihood, and if asked for the settled table that has posteriors as ``r`` of its blocks; ``sent`` is None for the first assignment."""
        spec, K, V = self.spec, self.spec.num_topics, self.v
        given = self.rows.sparkSession.sparkContext.broadcast((*(sent or (None,) * 4), self.z, self.c))

        def run(batches: Iterator[pa.RecordBatch], first=sent is None) -> Iterator[pa.RecordBatch]:
            names = ["block", "z", "c", "r", "cells", "ns"]
            kinds = [pa.int32(), *[pa.binary()] * 5]
            schema, got, ll = pa.schema(list(zip(names, kinds, strict=True))), None, 0.0
            made = lambda *x: pa.RecordBatch.from_arrays([pa.array([v], k) for v, k in zip(x, kinds, strict=True)], schema=schema)
            for batch in batches:
                for i in range(batch.num_rows):
                    row = {c: _ints(batch[c][i]) for c in ("many", "ids", "place", "own_many")} | {c: _numbers(batch[c][i]) for c in ("ns", "own_ns")}
                    row |= {"block": batch["block"][i].as_py(), "keys": np.frombuffer(batch["keys"][i].as_buffer(), np.uint64)}
                    if first:
                        z, c, r = given.value[4][row["block"]], (row["own_ns"] * (0.5 if spec.switch else 1.0)), None
                    else:
                        z, c, r, one = _drawn(row, given.value, spec, sweep)
                        ll += one
                    if got is None:
                        got = np.zeros((K, V), np.int32)
                    v = len(row["place"])
                    got[:, row["place"]] += np.bincount(np.repeat(z, row["many"]) * v + row["ids"], row["ns"], K * v).reshape(K, v).astype(np.int32)
                    yield made(row["block"], _short(z), _short(c), r.tobytes() if keep else None, None, None)
            if got is not None:
                at = np.flatnonzero(got).astype(np.int32)
                yield made(-1, None, None, np.array([ll]).tobytes(), at.tobytes(), got.ravel()[at].tobytes())

        rows, held = self.rows.mapInArrow(run, "block int, z binary, c binary, r binary, cells binary, ns binary"), None
        with _one_a_batch(self.rows.sparkSession):
            if keep:
                rows = held = settle(rows, "posteriors", compression="zstd")
            found = rows.withColumn("r", F.when(F.col("block") < 0, F.col("r"))).toArrow()
        given.destroy()
        N, ll = np.zeros(K * V, np.int64), []
        for batch in found.to_batches():
            for i in range(batch.num_rows):
                b, r = batch["block"][i].as_py(), batch["r"][i]
                if b < 0:
                    N[_ints(batch["cells"][i])] += _ints(batch["ns"][i])
                    ll.append(np.frombuffer(r.as_buffer())[0])
                    continue
                self.z[b], self.c[b] = _numbers(batch["z"][i]).astype(np.int32), _numbers(batch["c"][i])
        m = sum((np.bincount(z, minlength=K) for z in self.z.values()), np.zeros(K, np.int64))
        return N.reshape(K, V), m.astype(float), float(sum(sorted(ll))), held

    def own_counts(self, own_tokens: dict) -> dict:
        """Of each block: tokens of its own words by topic, and as jargon."""
        K = self.spec.num_topics
        c = {b: np.bincount(self.z[b][self.of[b]], self.c[b], K) for b in self.z}
        return {b: np.r_[x, own_tokens[b] - x.sum()] for b, x in c.items()}


@contextmanager
def _one_a_batch(spark: SparkSession) -> Iterator[None]:
    """Rows that are blocks go to Python one by one: it works on one while the next is read, and holds no more."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    spark.conf.set(name, "1")
    try:
        yield
    finally:
        spark.conf.set(name, before)


def _strips(V: int, f: Callable[[int, int], None]) -> None:
    with ThreadPoolExecutor(os.cpu_count() or 1) as pool:
        list(pool.map(lambda s: f(s, min(V, s + STRIP)), range(0, V, STRIP)))


def fit(words: DataFrame, entries: int, spec: M.TopicSpec, sweeps: int, burn_in: int, topics: DataFrame | None, thin: int) -> tuple[M.State, DataFrame, list[float]] | None:
    """``gibbs.fit_blocked`` over blocks of a settled bag, or None if what the driver would hold is too much."""
    spark, K = words.sparkSession, spec.num_topics
    dealt = settle(_dealt(words, entries), "dealt")
    df = dealt.select(F.explode(F.arrays_zip("vocab", "df")).alias("x")).groupBy(F.col("x.vocab").alias("word")).agg(F.sum("x.df").alias("df"))
    df = settle(df, "df")
    size = df.agg(F.count("*").alias("v"), F.count_if(F.col("df") > 1).alias("shared")).first()
    documents = dealt.agg(F.sum(F.size("doc_ids"))).first()[0] or 0
    V, owned = size["shared"], size["v"] - size["shared"]
    if V * (K + 1) > MOST_CELLS or (documents + owned) * K > MOST_OWN:
        drop_settled(dealt, df)
        return None
    vocab = df.filter("df > 1").select("word").toArrow()["word"].combine_chunks()  # at most MOST_CELLS / (K + 1) words
    vocab = vocab.take(pc.sort_indices(vocab))
    parted = _parted(dealt, vocab)
    drop_settled(dealt, df)
    start = topics.select("doc_id", "topic") if topics is not None else (lambda each: each.withColumn("topic", F.pmod(M.hashed(F.col("doc_id"), F.lit(spec.seed)), F.lit(K)).cast("int")))
    held, rng = _Blocks(parted, V, spec, start), np.random.default_rng(spec.seed)
    N, m, _, _ = held.step(None, -1, False)
    part = 0.5 if spec.switch else 1.0
    counts = np.empty((K + 1, V))
    counts[:K] = N * part
    counts[K] = N.sum(0) * (1 - part)
    # the first assignment takes the same part of every token, so it tells how many there are
    tokens = {b: float(c.sum()) / part for b, c in held.c.items()}
    own = held.own_counts(tokens)
    trace, kept = [], 0
    totals, ms = np.zeros((K + 1, V)), np.zeros(K)
    own_sums = {b: np.zeros((K, len(of)), np.int32) for b, of in held.of.items()}
    posteriors, times = [], 0
    phi, mix = np.empty((K + 1, V)), np.empty((K, V))
    for sweep in range(sweeps):

        def parameters(s: int, e: int, sweep=sweep) -> None:
            draws = np.random.default_rng([spec.seed, sweep, s, 1])
            phi[:, s:e] = draws.standard_gamma(counts[:, s:e] + spec.beta).clip(1e-300)

        _strips(V, parameters)
        # a block's own words: their gamma variables sum to one of the summed shape
        lots = {b: rng.standard_gamma(own[b] + len(held.of[b]) * spec.beta) for b in sorted(own)}
        whole = phi.sum(1) + sum(lots.values())
        part_of = {b: x / whole for b, x in lots.items()}
        t = np.log(rng.dirichlet(m + spec.alpha).clip(1e-300))
        on, off = counts[:K].sum() + sum(x[:K].sum() for x in own.values()), counts[K].sum() + sum(x[K] for x in own.values())
        p1 = float(rng.beta(spec.gamma + on, spec.gamma + off)) if spec.switch else 1.0

        def mixed(s: int, e: int, p1=p1, whole=whole) -> None:
            phi[:, s:e] /= whole[:, None]
            mix[:, s:e] = np.log(phi[:K, s:e] * p1 + phi[K, s:e] * (1 - p1))

        _strips(V, mixed)
        late = sweep >= min(burn_in, sweeps - 1)
        keep = late and (kept + 1) % thin == (1 if thin > 1 else 0)
        N, m, ll, found = held.step((mix, t, p1, part_of), sweep, keep)
        trace.append(ll)

        def switched(s: int, e: int, sweep=sweep, p1=p1, N=N) -> None:
            n = N[:, s:e]
            if spec.switch:
                at, draws = np.nonzero(n), np.random.default_rng([spec.seed, sweep, s, 2])
                topic = phi[:K, s:e][at] * p1
                c = np.zeros(n.shape)
                c[at] = draws.binomial(n[at], np.clip(topic / (topic + phi[K, s:e][at[1]] * (1 - p1)), 0, 1))
            else:
                c = n
            counts[:K, s:e] = c
            counts[K, s:e] = n.sum(0) - c.sum(0)

        _strips(V, switched)
        own = held.own_counts(tokens)
        if late:
            kept += 1
            totals += counts
            ms += m
            for b, x in own_sums.items():
                x[held.z[b][held.of[b]], np.arange(x.shape[1])] += held.c[b].astype(np.int32)
        if keep:
            times += 1
            posteriors.append(found)
            if len(posteriors) == TABLES:
                posteriors = [_summed(posteriors)]
    held.rows.unpersist()
    averaged = _averaged(parted, _summed(posteriors), times, spec)
    columns = [*(f"c{k}" for k in spec.ks), "b"]
    ours = _spread_out(parted, "own_words", "word string, " + ", ".join(f"{c} double" for c in columns), {b: x / kept for b, x in own_sums.items()}, "own_ns")
    totals /= kept
    table = settle(spark.createDataFrame(pa.table({"word": vocab, **{c: pa.array(x) for c, x in zip(columns, totals, strict=True)}})).unionByName(ours), "counts")
    drop_settled(parted)
    by_topic = totals.sum(1) + sum((np.r_[x.sum(1) / kept, tokens[b] - x.sum() / kept] for b, x in own_sums.items()), np.zeros(K + 1))
    s = M.State(table, averaged, [float(x) for x in ms / kept], [float(x) for x in by_topic[:K]], float(by_topic[K]), V + owned)
    return s, M.long_topics(averaged, spec, "posterior"), trace


def _by_block(rows: DataFrame, run: Callable, ddl: str, label: str) -> DataFrame:
    with _one_a_batch(rows.sparkSession):
        return settle(rows.repartition("block").sortWithinPartitions("block", "sweep").mapInArrow(run, ddl), label, compression="zstd")


def _summed(posteriors: list[DataFrame]) -> DataFrame:
    """(block, r): posteriors of all these sweeps added up in order; their tables are dropped."""
    rows = [x.filter("block >= 0").select("block", F.lit(t).alias("sweep"), "r") for t, x in enumerate(posteriors)]
    last, schema = len(rows) - 1, pa.schema([("block", pa.int32()), ("r", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = None
        for batch in batches:
            for block, sweep, r in zip(*(batch[c] for c in ("block", "sweep", "r")), strict=True):
                r = np.frombuffer(r.as_buffer())
                total = r if sweep.as_py() == 0 else total + r
                if sweep.as_py() == last:
                    yield pa.RecordBatch.from_arrays([pa.array([block.as_py()], pa.int32()), pa.array([total.tobytes()], pa.binary())], schema=schema)

    out = _by_block(reduce(DataFrame.unionByName, rows), run, "block int, r binary", "posteriors")
    drop_settled(*posteriors)
    return out


def _averaged(parted: DataFrame, total: DataFrame, times: int, spec: M.TopicSpec) -> DataFrame:
    """(doc_id, r0..): the mean of the kept posteriors, block by block; the table of their sums is dropped."""
    kind, K = dict(parted.dtypes)["doc_ids"].removeprefix("array<")[:-1], spec.num_topics
    names = ["doc_id", *(f"r{k}" for k in spec.ks)]
    rows = parted.select("block", F.lit(0).alias("sweep"), "doc_ids").unionByName(total.withColumn("sweep", F.lit(1)), allowMissingColumns=True)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        docs = None
        for batch in batches:
            for i in range(batch.num_rows):
                if batch["sweep"][i].as_py() == 0:  # a block's documents come before their posteriors
                    docs = batch.slice(i, 1)["doc_ids"].flatten()
                    continue
                mean = np.frombuffer(batch["r"][i].as_buffer()).reshape(-1, K) / times
                yield pa.RecordBatch.from_arrays([docs, *(pa.array(x) for x in mean.T)], names=names)

    out = _by_block(rows, run, f"doc_id {kind}, " + ", ".join(f"{c} double" for c in names[1:]), "topics")
    drop_settled(total)
    return out


def _spread_out(parted: DataFrame, names: str, ddl: str, numbers: dict, all_of: str | None = None) -> DataFrame:
    """A row for each name that the blocks hold, with its numbers; ``all_of``: counts of which a last column is the rest."""
    sent = parted.sparkSession.sparkContext.broadcast(numbers)
    labels = [x.split()[0] for x in ddl.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                x = sent.value[batch["block"][i].as_py()]
                if all_of:
                    x = np.vstack([x, _numbers(batch[all_of][i]) - x.sum(0)])
                yield pa.RecordBatch.from_arrays([batch.slice(i, 1)[names].flatten(), *map(pa.array, x)], names=labels)

    return parted.select("block", names, *([all_of] if all_of else [])).mapInArrow(run, ddl)
