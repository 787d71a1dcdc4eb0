"""Quality classifier: a byte-level convolutional network in numpy.

A document is cut into overlapping chunks that cover all of it.  Every byte has a learned vector, learned
filters slide over each chunk, their responses are max-pooled in the chunk; over a document's chunks the
pooled responses are combined by maximum, mean and minimum, and a small layer turns them into one probability.

Defined results: null or empty text -> the score of one blank chunk; texts are read whole, in pieces of
bounded size; repeated rows give repeated scores; without labelled rows of both classes the score is 0.5; an
empty table gives an empty table; labels, lang, source and doc_id are never inputs of a score.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from phrasecat.llm.labelled import remainder, texts_for_fitting
from phrasecat.llm.shared import Sent, arrow_schema, from_columns, pieces, texts_of

FOLDS, HELD_OUT = 5, 0
#: Bounds of the fitting sample: documents per class, and bytes of their whole texts per class; no text is left out for its length.
TRAIN_ROWS = {0: 1200, 1: 2400}
TRAIN_TOTAL = {0: 6 << 20, 1: 12 << 20}

CHUNK, OVERLAP = 256, 64
WIDTH, STRIDE, DIM, FILTERS, HIDDEN = 8, 2, 4, 16, 12
PLACES = (CHUNK - WIDTH) // STRIDE + 1
STEP = CHUNK - OVERLAP


def chunk_starts(size: int) -> range:
    """Starts of the chunks that together cover ``size`` bytes."""
    return range(0, max(1, size - OVERLAP), STEP)


def chunks_of(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """(chunks, CHUNK) bytes, short ones filled with 0, and the number of chunks of each text."""
    starts = [chunk_starts(len(t)) for t in texts]
    counts = np.array([len(s) for s in starts], np.int64)
    out = np.zeros((int(counts.sum()), CHUNK), np.uint8)
    k = 0
    for t, s in zip(texts, starts, strict=True):
        raw = np.frombuffer(t, np.uint8)
        whole = max(0, (len(raw) - CHUNK) // STEP + 1) if len(raw) >= CHUNK else 0
        if whole:
            out[k : k + whole] = np.lib.stride_tricks.sliding_window_view(raw, CHUNK)[::STEP][:whole]
        for j in range(whole, len(s)):
            piece = raw[s[j] : s[j] + CHUNK]
            out[k + j, : len(piece)] = piece
        k += len(s)
    return out, counts


@dataclass
class Net:
    embed: np.ndarray  # 256 x DIM
    filters: np.ndarray  # WIDTH*DIM x FILTERS
    shift: np.ndarray
    inner: np.ndarray  # 3*FILTERS x HIDDEN
    inner_shift: np.ndarray
    outer: np.ndarray
    outer_shift: np.ndarray

    def parameters(self) -> list[np.ndarray]:
        return list(self.__dict__.values())

    def windows(self, chunks: np.ndarray) -> np.ndarray:
        v = self.embed[chunks].reshape(len(chunks), CHUNK * DIM)
        return np.lib.stride_tricks.sliding_window_view(v, WIDTH * DIM, axis=1)[:, :: STRIDE * DIM]

    def strongest(self, chunks: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(chunks, FILTERS) twice: every filter's strongest response in each chunk, and its place; a few chunks at a time."""
        out, place = np.empty((len(chunks), FILTERS), np.float32), np.empty((len(chunks), FILTERS), np.int16)
        for a in range(0, len(chunks), 64):
            part = self.windows(chunks[a : a + 64])
            raw = (np.ascontiguousarray(part).reshape(-1, WIDTH * DIM) @ self.filters).reshape(len(part), PLACES, FILTERS)
            place[a : a + 64] = raw.argmax(1)
            out[a : a + 64] = np.take_along_axis(raw, place[a : a + 64, None].astype(np.int64), 1)[:, 0]
        return np.tanh(out + self.shift), place

    def responses(self, chunks: np.ndarray) -> np.ndarray:
        out = np.empty((len(chunks), FILTERS), np.float32)
        for a in range(0, len(chunks), 64):
            part = self.windows(chunks[a : a + 64])
            out[a : a + 64] = (np.ascontiguousarray(part).reshape(-1, WIDTH * DIM) @ self.filters).reshape(len(part), PLACES, FILTERS).max(1)
        return np.tanh(out + self.shift)

    def head(self, pooled: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        hidden = np.tanh(pooled @ self.inner + self.inner_shift)
        return 1 / (1 + np.exp(-(hidden @ self.outer + self.outer_shift[0]))), hidden

    def scores(self, texts: list[bytes]) -> np.ndarray:
        chunks, counts = chunks_of(texts)
        return self.head(combine(self.responses(chunks), counts))[0]


def combine(r: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Maximum, mean and minimum of the chunk responses of each document."""
    at = np.r_[0, np.cumsum(counts)[:-1]]
    return np.hstack([np.maximum.reduceat(r, at), np.add.reduceat(r, at) / counts[:, None], np.minimum.reduceat(r, at)]).astype(np.float32)


def fit(chunks: np.ndarray, counts: np.ndarray, y: np.ndarray, *, steps: int = 600, batch: int = 48, rate: float = 0.004, seed: int = 7) -> Net | None:
    """Adam on the log loss, gradients by hand; None without both classes."""
    if len(np.unique(y)) < 2:
        return None
    rng = np.random.default_rng(seed)
    normal = lambda *shape, s: rng.normal(0, s, shape).astype(np.float32)
    net = Net(normal(256, DIM, s=0.6), normal(WIDTH * DIM, FILTERS, s=0.25), np.zeros(FILTERS, np.float32), normal(3 * FILTERS, HIDDEN, s=0.2), np.zeros(HIDDEN, np.float32), normal(HIDDEN, s=0.3), np.zeros(1, np.float32))
    first, second, t = [np.zeros_like(p) for p in net.parameters()], [np.zeros_like(p) for p in net.parameters()], 0
    at = np.r_[0, np.cumsum(counts)]
    while t < steps:
        order = rng.permutation(len(y))
        for b in range(0, len(y), batch):
            docs = order[b : b + batch]
            mine = np.concatenate([chunks[at[d] : at[d + 1]] for d in docs])
            grads = gradients(net, mine, counts[docs], y[docs])
            t += 1
            lr = rate * (0.5 if t > steps // 2 else 1) * np.sqrt(1 - 0.999**t) / (1 - 0.9**t)
            for p, g, m, v in zip(net.parameters(), grads, first, second, strict=True):
                m += 0.1 * (g - m)
                v += 0.001 * (g * g - v)
                p -= (lr * m / (np.sqrt(v) + 1e-8)).astype(np.float32)
    return net


def gradients(net: Net, chunks: np.ndarray, counts: np.ndarray, y: np.ndarray) -> list[np.ndarray]:
    """Gradients of the mean log loss: through the maxima only the winning window of a filter learns."""
    n, f = len(chunks), FILTERS
    r, best = net.strongest(chunks)
    r = r.astype(np.float32)  # as pooled: winners are found by equality
    pooled = combine(r, counts)
    p, hidden = net.head(pooled)
    d = ((p - y) / len(y)).astype(np.float32)
    g_outer, g_outer_shift = hidden.T @ d, np.array([d.sum()], np.float32)
    dh = np.outer(d, net.outer) * (1 - hidden**2)
    g_inner, g_inner_shift = pooled.T @ dh, dh.sum(0)
    dp = dh @ net.inner.T
    owner = np.repeat(np.arange(len(y)), counts)
    top, mean, low = dp[:, :f][owner], (dp[:, f : 2 * f] / counts[:, None])[owner], dp[:, 2 * f :][owner]
    dr = top * (r == pooled[owner, :f]) + mean + low * (r == pooled[owner, 2 * f :])
    dr = (dr * (1 - r**2)).astype(np.float32)
    places = best[:, :, None].astype(np.int64) * STRIDE + np.arange(WIDTH)[None, None]
    byte = chunks[np.arange(n)[:, None, None], places]
    winners = net.embed[byte].reshape(n, f, WIDTH * DIM)
    g_filters = np.einsum("nfw,nf->wf", winners, dr, optimize=True)
    dwin = (dr[:, :, None] * net.filters.T[None]).reshape(n, f, WIDTH, DIM)
    g_embed = np.stack([np.bincount(byte.ravel(), dwin[..., k].ravel(), 256) for k in range(DIM)], 1)
    return [g_embed.astype(np.float32), g_filters, dr.sum(0), g_inner, g_inner_shift, g_outer, g_outer_shift]


def fitted(docs: DataFrame, labels: DataFrame) -> Net | None:
    """Fit on whole texts of the bounded sample of the learning folds, in the driver."""
    texts, y = texts_for_fitting(docs, labels, "quality", remainder(F.col("doc_id"), FOLDS) != HELD_OUT, TRAIN_ROWS, TRAIN_TOTAL)
    return fit(*chunks_of(texts), y.astype(np.float32))


def score_texts(net: Net | None, texts: list[bytes]) -> np.ndarray:
    """Scores in groups of bounded size; a text longer than that is pooled piece by piece."""
    if net is None:
        return np.full(len(texts), 0.5)
    out = np.empty(len(texts))
    group, size = [], 0
    for i, t in enumerate(texts):
        group.append(i)
        size += len(t)
        if size > 1 << 20 or i == len(texts) - 1:
            out[group] = net.scores([texts[j] for j in group])
            group, size = [], 0
    return out


def quality(docs: DataFrame, labels: DataFrame, threshold: float = 0.3) -> DataFrame:
    """doc_id, held_out, score, predicted of every whole text."""
    sent = Sent(docs.sparkSession, fitted(docs, labels))
    ddl = f"doc_id {dict(docs.dtypes)['doc_id']}, score double, predicted int"
    schema = arrow_schema(docs.sparkSession, ddl)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        net = sent.value
        for batch in pieces(batches):
            score = score_texts(net, [t.encode("utf-8", "surrogatepass") for t in batch.column(1).to_pylist()])
            yield from_columns([batch.column(0), score, (score >= threshold).astype(np.int32)], schema)

    scored = texts_of(docs).mapInArrow(run, ddl)
    return scored.select("doc_id", (remainder(F.col("doc_id"), FOLDS) == HELD_OUT).alias("held_out"), "score", "predicted")


def kept_by_quality(docs: DataFrame, labels: DataFrame, threshold: float = 0.3) -> DataFrame:
    """The documents (all their columns) that the classifier does not reject, decided row by row in one pass."""
    sent = Sent(docs.sparkSession, fitted(docs, labels))
    where = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        net = sent.value
        for batch in pieces(batches):
            texts = [(t or "").encode("utf-8", "surrogatepass") for t in batch.column(where).to_pylist()]
            yield batch.filter(pa.array(score_texts(net, texts) >= threshold))

    return docs.mapInArrow(run, docs.schema)
