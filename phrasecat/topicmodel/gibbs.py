"""Gibbs sampling of the topic model: blocked (scalable), collapsed (sequential reference), stale-count (approximate).

All draws are functions of (seed, sweep, key), so results do not depend on partitioning and a retried task draws the same
values again.  Every sampler returns the counts its own chain ended with or averaged, Pr(z|d), and its trace.
"""

from __future__ import annotations

import os
from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor
from functools import reduce

import zlib

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from phrasecat.sources.io import drop_settled, settle
from phrasecat.topicmodel import blocks
from phrasecat.topicmodel import model as M
from phrasecat.topicmodel.draws import spread, uniform

#: Greatest number of tokens that one task may hold for the sequential sampler.
MAX_LOCAL_TOKENS = 5_000_000
#: Documents, and entries of their distinct bags, up to which the blocked sampler keeps them on the driver: some 100 MB.
HERE_DOCS, HERE_ENTRIES = 1_000_000, 4_000_000
#: Entries of a bag beyond which documents stand in blocks, each a row.
IN_BLOCKS = HERE_ENTRIES
#: Entries of one step of a thread of the driver.
STRIP = 1 << 18
#: Equal bags are one row for each of so many parts of their documents, so that no row holds all documents of a common text.
PARTS = 16
#: Parameters (words x topics and jargon) that the driver holds and every task gets, 8 bytes each.
MAX_CELLS = 8_000_000


def keyed_gamma(keys: np.ndarray, shape: np.ndarray) -> np.ndarray:
    """Gamma(shape, 1), one draw a key: squeeze by a cubed normal, redrawn until accepted; shapes below 1 by boosting."""
    shape = np.asarray(shape, float)
    small = shape < 1
    d = np.where(small, shape + 1, shape) - 1 / 3
    c = 1 / np.sqrt(9 * d)
    out, open_, n = np.empty(len(keys)), np.arange(len(keys)), 1
    while len(open_):
        k = keys[open_]
        normal = np.sqrt(-2 * np.log(uniform(k, n))) * np.cos(2 * np.pi * uniform(k, n + 1))
        v = (1 + c[open_] * normal) ** 3
        with np.errstate(invalid="ignore", divide="ignore"):
            ok = (v > 0) & (np.log(uniform(k, n + 2)) < 0.5 * normal**2 + d[open_] * (1 - v + np.log(np.where(v > 0, v, 1))))
        out[open_[ok]] = d[open_[ok]] * v[ok]
        open_, n = open_[~ok], n + 3
    return np.where(small, out * uniform(keys, 0) ** (1 / np.maximum(shape, 1e-12)), out)


def keyed_binomial(keys: np.ndarray, n: np.ndarray, p: np.ndarray) -> np.ndarray:
    """Binomial(n, p), one draw a key: halve by the median of n uniforms (a beta variable) until few are left, then toss those."""
    n, p, out = np.asarray(n, np.int64).copy(), np.clip(np.asarray(p, float), 0, 1).copy(), np.zeros(len(keys), np.int64)
    step = 0
    while (big := np.flatnonzero(n > 16)).size:
        half = (n[big] + 1) // 2
        with np.errstate(over="ignore"):
            k = spread(keys[big] + np.uint64(7919 * (step + 1)))
        a, b = keyed_gamma(k, half), keyed_gamma(spread(k ^ np.uint64(0xABCDEF)), n[big] + 1 - half)
        cut = a / (a + b)
        low = cut <= p[big]
        out[big[low]] += half[low]
        n[big[low]] -= half[low]
        p[big[low]] = np.clip((p[big[low]] - cut[low]) / (1 - cut[low]), 0, 1)
        n[big[~low]] = half[~low] - 1
        p[big[~low]] = np.clip(p[big[~low]] / cut[~low], 0, 1)
        step += 1
    for t in range(16):
        live = n > t
        out[live] += uniform(keys[live], 1_000_000 + t) < p[live]
    return out


def _keys(words: pa.Array, seed: int, sweep: int, purpose: int) -> np.ndarray:
    base = pd.util.hash_array(words.to_numpy(zero_copy_only=False).astype(object), categorize=False)
    with np.errstate(over="ignore"):
        return spread(base + np.uint64(seed) * np.uint64(1_000_003) + np.uint64(sweep) * np.uint64(8191) + np.uint64(purpose) * np.uint64(131))


def _draw_phi(words: DataFrame, spec: M.TopicSpec, sweep: int) -> DataFrame:
    """(word, phi0.., phij) unnormalised: Gamma draws at counts + beta."""
    names = [*(f"c{k}" for k in spec.ks), "b"]
    out = [*(f"phi{k}" for k in spec.ks), "phij"]
    schema = pa.schema([("word", pa.string()), *((c, pa.float64()) for c in out)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cols = [np.maximum(keyed_gamma(_keys(batch.column(0), spec.seed, sweep, i), batch.column(i + 1).to_numpy() + spec.beta), 1e-300) for i in range(len(names))]
            yield pa.RecordBatch.from_arrays([batch.column(0), *map(pa.array, cols)], schema=schema)

    return words.select("word", *names).mapInArrow(run, "word string, " + ", ".join(f"{c} double" for c in out))


def _draw_counts(cells: DataFrame, p1: float, spec: M.TopicSpec, sweep: int) -> DataFrame:
    """(word, c0.., b): Binomial draws of topic tokens per (topic, word)."""
    out = [*(f"c{k}" for k in spec.ks), "b"]
    schema = pa.schema([("word", pa.string()), *((c, pa.float64()) for c in out)])
    given = ["word", *(f"n{k}" for k in spec.ks), *(f"phi{k}" for k in spec.ks), "phij"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        K = spec.num_topics
        for batch in batches:
            jargon = batch.column(2 * K + 1).to_numpy() * (1 - p1)
            cols, rest = [], np.zeros(batch.num_rows)
            for k in spec.ks:
                n, topic = batch.column(1 + k).to_numpy(), batch.column(1 + K + k).to_numpy() * p1
                c = keyed_binomial(_keys(batch.column(0), spec.seed, sweep, 100 + k), n, topic / (topic + jargon)) if spec.switch else n
                cols.append(c.astype(float))
                rest += n - c
            yield pa.RecordBatch.from_arrays([batch.column(0), *map(pa.array, cols), pa.array(rest)], schema=schema)

    return cells.select(*given).mapInArrow(run, "word string, " + ", ".join(f"{c} double" for c in out))


def packed(words: DataFrame, ids: DataFrame) -> DataFrame:
    """(doc_id, key, ids, ns): the bag as one row per document, with words by number and a hash of the id for its draws."""
    each = words.join(ids, "word").groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("id", "n"))).alias("c"))
    return each.select("doc_id", F.xxhash64("doc_id").alias("key"), F.col("c.id").alias("ids"), F.transform("c", lambda x: x["n"].cast("double")).alias("ns"))


def numbered(words: DataFrame) -> tuple[pa.Array, DataFrame]:
    """The vocabulary in order, and (word, id); the caller has checked its size."""
    vocab = words.select("word").distinct().orderBy("word").toArrow()["word"].combine_chunks()
    table = pa.table({"word": vocab, "id": pa.array(np.arange(len(vocab), dtype=np.int32))})
    return vocab, words.sparkSession.createDataFrame(table, "word string, id int")


def state_of(spark: SparkSession, vocab: pa.Array, c: np.ndarray, b: np.ndarray, docs_in: np.ndarray, weights: DataFrame) -> M.State:
    """Counts held by the driver as a State."""
    words = spark.createDataFrame(pa.table({"word": vocab, **{f"c{k}": pa.array(x) for k, x in enumerate(c)}, "b": pa.array(b)}))
    return M.State(settle(words, "counts"), weights, list(map(float, docs_in)), list(map(float, c.sum(1))), float(b.sum()), len(vocab))


def _documents(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Word ids and counts of a batch of packed documents, end to end, where each begins, and how many it has."""
    ids, ns = batch.column("ids"), batch.column("ns")
    at = ids.offsets.to_numpy().astype(np.int64)
    return ids.flatten().to_numpy(), ns.flatten().to_numpy(), at[:-1] - at[0], np.diff(at)


def _log_posterior(batch: pa.RecordBatch, mix: np.ndarray, t: np.ndarray) -> np.ndarray:
    """(documents, topics): log tau + log probability of the words, the switch summed out."""
    i, n, at, _ = _documents(batch)
    return np.column_stack([np.add.reduceat(n * column[i], at) for column in mix]) + t


class _Here:
    """Distinct bags held by the driver, with the keys of their documents: a sweep without a Spark job, with the draws that the tasks would make."""

    def __init__(self, groups: DataFrame, spec: M.TopicSpec, vocabulary: int):
        got = groups.select("gid", "keys", "ids", "ns").toArrow().combine_chunks()  # at most HERE_DOCS keys and HERE_ENTRIES entries
        self.groups, self.spec, self.v = groups, spec, vocabulary
        lists = [got[c].combine_chunks() for c in ("keys", "ids", "ns")]
        self.gid, (keys, self.i, self.n) = got["gid"], (x.flatten().to_numpy() for x in lists)
        copies, many = (np.diff(x.offsets.to_numpy()) for x in lists[:2])
        self.at = np.cumsum(many) - many
        self.many, self.of = many.astype(np.int64), np.repeat(np.arange(len(copies)), copies)
        cuts = np.searchsorted(self.at, np.arange(0, len(self.i), STRIP)).tolist()
        self.strips = [(s, e) for s, e in zip(cuts, [*cuts[1:], len(many)], strict=True) if s < e]
        self.keys = keys.astype(np.uint64)
        self.shares, self.times = np.zeros((len(many), spec.num_topics)), 0

    def _joint(self, mix: np.ndarray, t: np.ndarray) -> np.ndarray:
        out = np.empty((len(self.many), len(mix)))

        def summed(strip: tuple[int, int]) -> None:
            s, e = strip
            at = self.at[s:e] - self.at[s]
            i, n = (x[self.at[s] : self.at[e - 1] + self.many[e - 1]] for x in (self.i, self.n))
            for k, column in enumerate(mix):
                out[s:e, k] = np.add.reduceat(n * column[i], at)

        with ThreadPoolExecutor(os.cpu_count() or 1) as pool:
            list(pool.map(summed, self.strips))
        return out + t

    def draw(self, mix: np.ndarray, t: np.ndarray, sweep: int) -> tuple[np.ndarray, np.ndarray, float]:
        """Tokens per (topic, word), documents per topic, log likelihood."""
        K = self.spec.num_topics
        joint = self._joint(mix, t)
        top = joint.max(1)
        ll = top + np.log(np.exp(joint - top[:, None]).sum(1))
        with np.errstate(over="ignore"):
            key = spread(self.keys + np.uint64(self.spec.seed) * np.uint64(1_000_003) + np.uint64(sweep) * np.uint64(8191))
        best, z = np.full(len(key), -np.inf), np.zeros(len(key), np.int64)
        for k in range(K):
            noisy = joint[self.of, k] - np.log(-np.log(uniform(key, k)))
            z[noisy > best] = k
            np.maximum(best, noisy, out=best)
        each = np.bincount(z * len(joint) + self.of, minlength=K * len(joint)).reshape(K, -1)
        N = np.zeros((K, self.v))
        for k in range(K):
            mine = np.flatnonzero(each[k])
            many = self.many[mine]
            where = np.arange(many.sum()) + np.repeat(self.at[mine] - (np.cumsum(many) - many), many)
            N[k] = np.bincount(self.i[where], self.n[where] * np.repeat(each[k][mine], many), self.v)
        return N, each.sum(1).astype(float), float(ll @ each.sum(0))

    def keep(self, mix: np.ndarray, t: np.ndarray) -> None:
        joint = self._joint(mix, t)
        r = np.exp(joint - joint.max(1, keepdims=True))
        self.shares += r / r.sum(1, keepdims=True)
        self.times += 1

    def averaged(self) -> DataFrame:
        """(doc_id, r0..): the mean of the kept posteriors."""
        found = pa.table({"gid": self.gid, **{f"r{k}": pa.array(x) for k, x in enumerate((self.shares / self.times).T)}})
        return self.groups.select("gid", F.explode("doc_ids").alias("doc_id")).join(self.groups.sparkSession.createDataFrame(found), "gid").drop("gid")


def _held_here(docs: DataFrame, spec: M.TopicSpec, vocabulary: int) -> _Here | None:
    """The packed documents on the driver, if they and their distinct bags are few."""
    if not 0 < docs.limit(HERE_DOCS + 1).count() <= HERE_DOCS:
        return None
    same = docs.groupBy("ids", "ns", F.pmod("key", F.lit(PARTS))).agg(F.collect_list("doc_id").alias("doc_ids"), F.collect_list("key").alias("keys"))
    groups = settle(same.select(F.monotonically_increasing_id().alias("gid"), "doc_ids", "keys", "ids", "ns"), "bags")
    if groups.agg(F.sum(F.size("ids"))).first()[0] <= HERE_ENTRIES:
        return _Here(groups, spec, vocabulary)
    drop_settled(groups)
    return None


def fit_blocked(words: DataFrame, spec: M.TopicSpec, sweeps: int = 100, burn_in: int = 50, topics: DataFrame | None = None, thin: int = 5) -> tuple[M.State, DataFrame, list[float]]:
    """Exact MCMC in which documents are independent given the drawn parameters.

    The bag is packed once; a sweep sends the drawn parameters to the tasks, which draw each document's topic and return token
    counts per (topic, word); few documents are drawn by the driver, with the same draws.  Returns counts averaged over the sweeps after burn-in, Pr(z|d) averaged over every ``thin``-th of
    them (doc_id, topic, prob), and the log likelihood of every sweep.  Bags of more than IN_BLOCKS entries go in blocks of
    documents that draw the words of one document themselves (``blocks``); parameters beyond its bounds or MAX_CELLS take the same
    steps as joins and sums of tables.
    """
    spark, K = words.sparkSession, spec.num_topics
    words = words if getattr(words, "_settled_at", None) else settle(words.select("doc_id", "word", "n"), "bag")
    if sweeps > 0 and (entries := words.count()) > IN_BLOCKS and (found := blocks.fit(words, entries, spec, sweeps, burn_in, topics, thin)):
        return found
    if words.select("word").distinct().limit(MAX_CELLS // (K + 1) + 1).count() * (K + 1) > MAX_CELLS:
        return _blocked_by_tables(words, spec, sweeps, burn_in, topics, thin)
    vocab, ids = numbered(words)
    V, rng = len(vocab), np.random.default_rng(spec.seed)
    docs = settle(packed(words, ids), "packed-bag")
    kind = dict(words.dtypes)["doc_id"]
    first = (topics if topics is not None else M.init_topics(words, spec)).select("doc_id", "topic")
    cells = words.join(first, "doc_id").join(ids, "word").groupBy("topic", "id").agg(F.sum("n").alias("n")).toArrow()
    N = np.zeros((K, V))
    N[cells["topic"].to_numpy(), cells["id"].to_numpy()] = cells["n"].to_numpy()
    m = np.zeros(K)
    for row in first.groupBy("topic").count().collect():  # at most K rows
        m[row["topic"]] = row["count"]
    c = N * (0.5 if spec.switch else 1.0)
    b = (N - c).sum(0)
    trace, kept, sums, shares = [], 0, [np.zeros((K, V)), np.zeros(V), np.zeros(K)], None
    here = _held_here(docs, spec, V)
    schema, out_ddl = pa.schema([("cell", pa.int64()), ("n", pa.float64())]), f"doc_id {kind}, " + ", ".join(f"r{k} double" for k in spec.ks)
    for sweep in range(sweeps):
        phi = rng.standard_gamma(c + spec.beta).clip(1e-300)
        phi /= phi.sum(1, keepdims=True)
        background = rng.standard_gamma(b + spec.beta).clip(1e-300)
        background /= background.sum()
        t = np.log(rng.dirichlet(m + spec.alpha).clip(1e-300))
        p1 = float(rng.beta(spec.gamma + c.sum(), spec.gamma + b.sum())) if spec.switch else 1.0
        mix = np.log(phi * p1 + background * (1 - p1))
        if here is not None:
            N, m, ll = here.draw(mix, t, sweep)
        else:
            sent = spark.sparkContext.broadcast((mix, t))

            def draw(batches: Iterator[pa.RecordBatch], sent=sent, sweep=sweep) -> Iterator[pa.RecordBatch]:
                mix, t = sent.value
                got, some, extra = np.zeros(K * V), False, np.zeros(K + 1)
                for batch in batches:
                    if not batch.num_rows:
                        continue
                    joint = _log_posterior(batch, mix, t)
                    top = joint.max(1)
                    extra[K] += float((top + np.log(np.exp(joint - top[:, None]).sum(1))).sum())
                    with np.errstate(over="ignore"):
                        key = spread(batch.column("key").to_numpy().astype(np.uint64) + np.uint64(spec.seed) * np.uint64(1_000_003) + np.uint64(sweep) * np.uint64(8191))
                    z = (joint - np.log(-np.log(np.column_stack([uniform(key, k) for k in range(K)])))).argmax(1)
                    i, n, _, many = _documents(batch)
                    got += np.bincount(np.repeat(z, many) * V + i, n, K * V)
                    extra[:K] += np.bincount(z, minlength=K)
                    some = True
                if some:
                    full = np.r_[got, extra]
                    at = np.flatnonzero(full)
                    yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(full[at])], schema=schema)

            summed = docs.mapInArrow(draw, "cell long, n double").groupBy("cell").agg(F.sum("n").alias("n")).toArrow()
            full = np.zeros(K * V + K + 1)
            full[summed["cell"].to_numpy()] = summed["n"].to_numpy()
            N, m = full[: K * V].reshape(K, V), full[K * V : K * V + K]
            ll = float(full[-1])
        trace.append(ll)
        if spec.switch:
            at = np.nonzero(N)  # a draw from no tokens takes no random number
            topic = phi[at] * p1
            c = np.zeros_like(N)
            c[at] = rng.binomial(np.rint(N[at]).astype(np.int64), np.clip(topic / (topic + background[at[1]] * (1 - p1)), 0, 1))
            b = (N - c).sum(0)
        else:
            c = N
        if sweep >= min(burn_in, sweeps - 1):
            kept += 1
            for total, x in zip(sums, (c, b, m), strict=True):
                total += x
            if here is not None and (kept % thin == 1 or thin == 1):
                here.keep(mix, t)
            elif kept % thin == 1 or thin == 1:

                def posterior(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
                    mix, t = sent.value
                    for batch in batches:
                        if batch.num_rows:
                            joint = _log_posterior(batch, mix, t)
                            r = np.exp(joint - joint.max(1, keepdims=True))
                            r /= r.sum(1, keepdims=True)
                            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *map(pa.array, r.T.copy())], names=["doc_id", *(f"r{k}" for k in range(K))])

                now = settle(docs.mapInArrow(posterior, out_ddl), "kept")
                shares = now if shares is None else shares.unionByName(now)
        if here is None:
            sent.destroy()
    if here is not None and here.times:
        shares = here.averaged()
    elif shares is None:
        shares = M.one_hot(first, spec)
        sums, kept = [c, b, m], 1
    averaged = settle(shares.groupBy("doc_id").agg(*[F.avg(f"r{k}").alias(f"r{k}") for k in spec.ks]), "topics")
    drop_settled(docs, here.groups if here is not None else None)
    s = state_of(spark, vocab, *[x / kept for x in sums], averaged)
    return s, M.long_topics(averaged, spec, "posterior"), trace


def _blocked_by_tables(words: DataFrame, spec: M.TopicSpec, sweeps: int, burn_in: int, topics: DataFrame | None, thin: int) -> tuple[M.State, DataFrame, list[float]]:
    """The same chain with parameters and counts as tables, for vocabularies of any size."""
    rng = np.random.default_rng(spec.seed)
    s, trace, kept, totals = M.start(words, spec, topics), [], None, None
    cells = [*(f"c{k}" for k in spec.ks), "b"]
    for sweep in range(sweeps):
        drawn = settle(_draw_phi(s.words, spec, sweep))
        sums = drawn.agg(*[F.sum(c).alias(c) for c in drawn.columns[1:]]).first()
        phi = drawn.select("word", *[(F.col(c) / float(sums[c])).alias(c) for c in drawn.columns[1:]])
        t = rng.dirichlet([m + spec.alpha for m in s.docs_in]).clip(1e-300)
        p1 = float(rng.beta(spec.gamma + sum(s.topic_tokens), spec.gamma + s.jargon_tokens)) if spec.switch else 1.0
        post = M.posterior(M.log_joint(words, phi, p1, spec), list(map(float, t)), spec)
        chosen = F.array_max(F.array(*[F.struct((F.log(f"r{k}") + _gumbel(spec.seed, sweep, k)).alias("v"), F.lit(k).alias("k")) for k in spec.ks]))["k"]
        post = settle(post.withColumn("topic", chosen), "topics")
        trace.append(float(post.agg(F.sum("ll")).first()[0] or 0.0))
        weights = M.one_hot(post, spec)
        old = s.words
        s = M.summed(settle(_draw_counts(M.word_totals(words, weights, spec).join(phi, "word"), p1, spec, sweep)), weights, spec)
        if sweep >= min(burn_in, sweeps - 1):
            counted = s.words if totals is None else totals.unionByName(s.words).groupBy("word").agg(*[F.sum(c).alias(c) for c in cells])
            before, totals = totals, settle(counted, "kept-counts")
            drop_settled(before)
            if (sweep - min(burn_in, sweeps - 1)) % thin == 0:
                now = post.select("doc_id", *[F.col(f"r{k}") for k in spec.ks], F.lit(1).alias("times"))
                both = now if kept is None else kept.unionByName(now).groupBy("doc_id").agg(*[F.sum(f"r{k}").alias(f"r{k}") for k in spec.ks], F.sum("times").alias("times"))
                before, kept = kept, settle(both, "kept")
                drop_settled(before)
        drop_settled(drawn, old)
    if kept is None:
        return s, M.long_topics(s.weights, spec, "posterior"), trace
    averaged = settle(kept.select("doc_id", *[(F.col(f"r{k}") / F.col("times")).alias(f"r{k}") for k in spec.ks]), "topics")
    times = sweeps - min(burn_in, sweeps - 1)
    means = settle(totals.select("word", *[(F.col(c) / times).alias(c) for c in cells]), "counts")
    return M.summed(means, averaged, spec), M.long_topics(averaged, spec, "posterior"), trace


def _gumbel(seed: int, sweep: int, k: int) -> Column:
    """Standard Gumbel noise of (document, sweep, topic): the largest noisy log probability is a draw."""
    u = (F.shiftrightunsigned(F.xxhash64(F.lit(seed), F.lit(sweep), F.lit(k), F.col("doc_id")), 12).cast("double") + 0.5) / F.lit(2.0**52)
    return -F.log(-F.log(u))


class Chain:
    """Collapsed sampler over documents in memory: token switches and document topics, counts kept up to date."""

    def __init__(self, docs: list[np.ndarray], vocabulary: int, spec: M.TopicSpec, rng: np.random.Generator, base: tuple | None = None, z: list[int] | None = None, y: list[np.ndarray] | None = None):
        self.docs, self.v, self.s, self.rng = docs, vocabulary, spec, rng
        k = spec.num_topics
        self.z = rng.integers(k, size=len(docs)) if z is None else np.array(z)
        self.y = [x.copy() for x in y] if y is not None else [rng.integers(2, size=len(d)) if spec.switch else np.ones(len(d), int) for d in docs]
        # counts of other partitions, held fixed during a round
        self.m, self.c, self.b = (x.astype(float).copy() for x in base) if base else (np.zeros(k), np.zeros((k, vocabulary)), np.zeros(vocabulary))
        for i in range(len(docs)):
            self._add(i, 1)

    def _add(self, i: int, sign: int) -> None:
        d, y, z = self.docs[i], self.y[i], self.z[i]
        self.m[z] += sign
        np.add.at(self.c[z], d[y == 1], sign)
        np.add.at(self.b, d[y == 0], sign)

    def sweep(self) -> None:
        """One pass over all documents.  Totals are kept, whole numbers and so exact; a document's counts are plain lists while its tokens are drawn."""
        s, beta, vbeta = self.s, self.s.beta, self.v * self.s.beta
        totals, ball = self.c.sum(1), float(self.b.sum())
        for i, d in enumerate(self.docs):
            on = self.y[i] == 1
            many = int(on.sum())
            totals[self.z[i]] -= many
            ball -= len(d) - many
            self._add(i, -1)
            ids, n = np.unique(d[on], return_counts=True)
            # the terms in a fixed order, one after the other: prior, every token of every word, then the lengths
            before = np.arange(many) - np.repeat(np.cumsum(n) - n, n)
            terms = [np.log(self.m + s.alpha)[:, None], np.log(self.c[:, np.repeat(ids, n)] + beta + before), -np.log((totals + vbeta)[:, None] + np.arange(many))]
            logp = np.cumsum(np.concatenate(terms, axis=1), axis=1)[:, -1]
            p = np.exp(logp - logp.max())
            z = self.z[i] = np.searchsorted(np.cumsum(p / p.sum()), self.rng.random())
            self._add(i, 1)
            totals[z] += many
            ball += len(d) - many
            if s.switch and len(d):
                words, place = np.unique(d, return_inverse=True)
                cz, bz, y = self.c[z, words].tolist(), self.b[words].tolist(), self.y[i].tolist()
                czs, call, gamma = float(totals[z]), float(totals.sum()), s.gamma
                for j, (w, u) in enumerate(zip(place.tolist(), self.rng.random(len(d)).tolist(), strict=True)):
                    if y[j]:
                        cz[w] -= 1
                        czs -= 1
                        call -= 1
                    else:
                        bz[w] -= 1
                        ball -= 1
                    on = (call + gamma) * (cz[w] + beta) / (czs + vbeta)
                    off = (ball + gamma) * (bz[w] + beta) / (ball + vbeta)
                    if u * (on + off) < on:
                        y[j] = 1
                        cz[w] += 1
                        czs += 1
                        call += 1
                    else:
                        y[j] = 0
                        bz[w] += 1
                        ball += 1
                self.c[z, words], self.b[words], self.y[i][:] = cz, bz, y
                totals[z] = czs


def _local(pdf: pd.DataFrame) -> tuple[list, list[str], list[np.ndarray]]:
    pdf = pdf.sort_values(["doc_id", "word"])
    vocab = sorted(pdf.word.unique())
    at = {w: i for i, w in enumerate(vocab)}
    docs = pdf.groupby("doc_id", sort=True)
    return list(docs.groups), vocab, [np.repeat(g.word.map(at).to_numpy(), g.n.to_numpy()) for _, g in docs]


def fit_collapsed(words: DataFrame, spec: M.TopicSpec, sweeps: int = 100, burn_in: int = 50) -> tuple[M.State, DataFrame, list[float]]:
    """The sequential sampler in one task, for corpora of at most MAX_LOCAL_TOKENS tokens: counts averaged after burn-in, Pr(z|d), no trace."""
    tokens = words.agg(F.sum("n")).first()[0] or 0
    if tokens > MAX_LOCAL_TOKENS:
        raise ValueError(f"{tokens} tokens are too many for one task; use fit_blocked")

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        frames = [p for p in parts if len(p)]
        if not frames:
            return
        ids, vocab, docs = _local(pd.concat(frames))
        chain, K = Chain(docs, len(vocab), spec, np.random.default_rng(spec.seed)), spec.num_topics
        seen, c, b, kept = np.zeros((len(docs), K)), np.zeros((K, len(vocab))), np.zeros(len(vocab)), 0
        for t in range(sweeps):
            chain.sweep()
            if t >= min(burn_in, sweeps - 1):
                seen[np.arange(len(docs)), chain.z] += 1
                c, b, kept = c + chain.c, b + chain.b, kept + 1
        topics = np.tile(np.arange(K), len(ids)).astype("int32")
        yield pd.DataFrame({"doc_id": np.repeat(ids, K), "word": None, "topic": topics, "value": (seen / kept).ravel()})
        counts = np.vstack([c, b]) / kept
        yield pd.DataFrame({"doc_id": None, "word": np.tile(vocab, K + 1), "topic": np.repeat(np.arange(K + 1), len(vocab)).astype("int32"), "value": counts.ravel()})

    kind = dict(words.dtypes)["doc_id"]
    out = settle(words.select("doc_id", "word", "n").coalesce(1).mapInPandas(run, f"doc_id {kind}, word string, topic int, value double"), "collapsed")
    shares = out.filter("word IS NULL").select("doc_id", "topic", F.col("value").alias("prob"))
    cell = lambda k: F.sum(F.when(F.col("topic") == k, F.col("value")).otherwise(0.0))
    counts = out.filter("word IS NOT NULL").groupBy("word").agg(*[cell(k).alias(f"c{k}") for k in spec.ks], cell(spec.num_topics).alias("b"))
    return M.summed(settle(counts, "counts"), M.wide_topics(shares, spec), spec), shares, []


def fit_stale(words: DataFrame, spec: M.TopicSpec, rounds: int = 50, local_sweeps: int = 2, parts: int = 8) -> tuple[M.State, DataFrame, list[float]]:
    """Partitions sweep on their own against the counts of the last round, which are then merged.  Approximate.

    A document carries its topic and, for each word, how many of its tokens are topic words, so switches are learnt from round to
    round; the merged counts per (topic, word) and of jargon are exact sums of those.  They are sent to the tasks, so
    their number is checked against MAX_CELLS.  Returns counts and Pr(z|d) averaged over the second half of the rounds.
    """
    spark, K = words.sparkSession, spec.num_topics
    kind = dict(words.dtypes)["doc_id"]
    if words.select("word").distinct().limit(MAX_CELLS // (K + 1) + 1).count() * (K + 1) > MAX_CELLS:
        raise ValueError("the counts are too large to send to every task; use fit_blocked")
    vocab, ids = numbered(words)
    V = len(vocab)
    half = F.expr("transform(ns, (n, i) -> cast(pmod(xxhash64(key, i), cast(n AS bigint) + 1) AS double))") if spec.switch else F.col("ns")
    docs = packed(words, ids).join(M.init_topics(words, spec), "doc_id").select("doc_id", "key", "topic", "ids", "ns", half.alias("ys"))
    docs = settle(docs.repartition(parts, "doc_id"), "stale")

    def counts_of(docs: DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        each = docs.select("topic", F.explode(F.arrays_zip("ids", "ns", "ys")).alias("x"))
        cells = each.groupBy("topic", "x.ids").agg(F.sum("x.ys").alias("c"), F.sum(F.col("x.ns") - F.col("x.ys")).alias("b")).toArrow()
        c, b, m = np.zeros((K, V)), np.zeros(V), np.zeros(K)
        c[cells["topic"].to_numpy(), cells["ids"].to_numpy()] = cells["c"].to_numpy()
        np.add.at(b, cells["ids"].to_numpy(), cells["b"].to_numpy())
        for row in docs.groupBy("topic").count().collect():  # at most K rows
            m[row["topic"]] = row["count"]
        return m, c, b

    out_schema = pa.schema([("doc_id", pa.null()), ("key", pa.int64()), ("topic", pa.int32()), ("ids", pa.list_(pa.int32())), ("ns", pa.list_(pa.float64())), ("ys", pa.list_(pa.float64()))])
    now = counts_of(docs)
    sums, kept, shares = [np.zeros(K), np.zeros((K, V)), np.zeros(V)], 0, None
    for round_ in range(rounds):
        sent = spark.sparkContext.broadcast(now)

        def run(batches: Iterator[pa.RecordBatch], sent=sent, round_=round_) -> Iterator[pa.RecordBatch]:
            got = [x for x in batches if x.num_rows]
            if not got:
                return
            table = pa.Table.from_batches(got).combine_chunks().sort_by("key")
            held, z, y = [], table["topic"].to_numpy().copy(), []
            for i, n, on in zip(table["ids"].to_pylist(), table["ns"].to_pylist(), table["ys"].to_pylist(), strict=True):
                n = np.array(n, np.int64)
                held.append(np.repeat(np.array(i, np.int64), n))
                y.append(np.concatenate([np.arange(k) < o for k, o in zip(n, on, strict=True)]).astype(int))
            # the base is what the other partitions hold: all counts less our own
            m, c, b = (x.copy() for x in sent.value)
            for d, k, on in zip(held, z, y, strict=True):
                m[k] -= 1
                np.subtract.at(c[k], d[on == 1], 1)
                np.subtract.at(b, d[on == 0], 1)
            seed = [spec.seed, round_, zlib.crc32(table["key"].to_numpy().tobytes())]
            chain = Chain(held, V, spec, np.random.default_rng(seed), (m, c, b), list(z), y)
            for _ in range(local_sweeps):
                chain.sweep()
            ys = [np.add.reduceat(on, np.flatnonzero(np.r_[True, d[1:] != d[:-1]])).astype(float) for d, on in zip(held, chain.y, strict=True)]
            schema = out_schema.set(0, pa.field("doc_id", table["doc_id"].type))
            columns = [table["doc_id"], table["key"], pa.array(chain.z, pa.int32()), table["ids"], table["ns"], pa.array([list(v) for v in ys], pa.list_(pa.float64()))]
            yield from pa.Table.from_arrays(columns, schema=schema).combine_chunks().to_batches()

        new = settle(docs.mapInArrow(run, f"doc_id {kind}, key long, topic int, ids array<int>, ns array<double>, ys array<double>"), "stale")
        if round_ < rounds // 2:
            drop_settled(docs)
        docs, now = new, counts_of(new)
        sent.destroy()
        if round_ >= rounds // 2:
            kept += 1
            for total, x in zip(sums, now, strict=True):
                total += x
            one = new.select("doc_id", "topic")
            shares = one if shares is None else shares.union(one)
    if shares is None:
        shares, sums, kept = docs.select("doc_id", "topic"), list(now), 1
    prob = settle(shares.groupBy("doc_id", "topic").agg((F.count("*") / F.lit(kept)).alias("prob")), "topics")
    m, c, b = (x / kept for x in sums)
    return state_of(spark, vocab, c, b, m, M.wide_topics(prob, spec)), prob, []


def generate(spark: SparkSession, spec: M.TopicSpec, documents: int | DataFrame, vocabulary: int, words_per_doc: int = 0, concentration: float | None = None) -> dict[str, DataFrame]:
    """A corpus drawn from the generative story, with its truth: bag, topics, and each word's share of jargon.

    ``documents``: how many, of ``words_per_doc`` words each, or rows (doc_id, n_words) to be drawn for.  Every document is drawn
    from a generator keyed by (seed, doc_id), so any partitioning gives the same corpus.
    """
    rng = np.random.default_rng(spec.seed)
    b = concentration or spec.beta
    t = rng.dirichlet([max(spec.alpha, 0.5)] * spec.num_topics)
    p1 = float(rng.beta(5, 3)) if spec.switch else 1.0
    phi, phid = rng.dirichlet([b] * vocabulary, spec.num_topics), rng.dirichlet([b] * vocabulary)

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in parts:
            rows = []
            for i, many in zip(part.doc_id, part.n_words, strict=True):
                own = np.random.default_rng([spec.seed, int(i) & (1 << 64) - 1])
                z = int(own.choice(spec.num_topics, p=t))
                on = own.random(many) < p1
                w = np.where(on, own.choice(vocabulary, many, p=phi[z]), own.choice(vocabulary, many, p=phid))
                ids, n = np.unique(w, return_counts=True)
                rows.append(pd.DataFrame({"doc_id": int(i), "topic": np.int32(z), "word": [f"w{x:05d}" for x in ids], "n": n.astype("int64")}))
            if rows:
                yield pd.concat(rows)

    asked = documents if isinstance(documents, DataFrame) else spark.range(documents).select(F.col("id").alias("doc_id"), F.lit(words_per_doc).alias("n_words"))
    drawn = asked.select("doc_id", F.col("n_words").cast("int").alias("n_words")).mapInPandas(run, "doc_id long, topic int, word string, n long")
    share = (1 - p1) * phid / ((1 - p1) * phid + p1 * (t @ phi))  # expected share of a word's tokens that are jargon
    words = spark.createDataFrame(pa.table({"word": [f"w{x:05d}" for x in range(vocabulary)], "jargon_share": share}))
    return {"bag": drawn.select("doc_id", "word", "n"), "topics": drawn.select("doc_id", "topic").distinct(), "words": words}
