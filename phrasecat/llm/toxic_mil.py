"""Toxicity by multiple-instance learning: sentence scores under noisy-or, learnt from document labels.

A sentence's probability is a logistic function of its hashed words; a document is toxic if any sentence
is: P = 1 - prod(1 - p).  The gradient of the document loss flows to each sentence in proportion to its
share, so sentence scores are learnt though only documents are labelled, and ``offending`` names them.
In a document's score the many sentences of low probability together add a bounded amount, so that long
clean texts do not add up to toxic ones.

Defined results: null or empty text -> the score of a document without sentences (0); texts are read whole;
repeated rows give repeated scores; without labelled rows every score is 0; an empty table gives an empty
table; labels, lang, source and doc_id are never inputs of a score.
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
from phrasecat.llm.textbytes import grouped, mix, run_hashes

FOLDS, HELD_OUT = 4, 2
#: Bounds of the fitting sample: documents per class, and bytes of their texts per class; no text is left out for its length.
TRAIN_ROWS = {0: 3000, 1: 1500}
TRAIN_TOTAL = {0: 16 << 20, 1: 8 << 20}
#: Sentences less likely than this are weak; those of a document, however many, count as one of 1 - exp(-LEAK).
WEAK, LEAK = 0.1, 0.1
BITS = 20
PREFIXES = (4, 6)  # bytes

_LETTER = np.zeros(256, bool)
_LETTER[[*range(ord("0"), ord("9") + 1), *range(ord("A"), ord("Z") + 1), *range(ord("a"), ord("z") + 1), *range(128, 256)]] = True
_STOP = np.zeros(256, bool)
_STOP[[ord(c) for c in ".!?\n\r"]] = True


@dataclass
class Bags:
    """Words of a batch: feature of each, its sentence, the document of each sentence, where each sentence begins."""

    feature: np.ndarray
    sentence: np.ndarray
    document: np.ndarray
    start: np.ndarray
    n_documents: int


def bags(texts: list[bytes]) -> Bags:
    raw = np.frombuffer(b"\n".join([*texts, b""]), np.uint8)
    if not len(raw):
        return Bags(*(np.zeros(0, np.int64) for _ in range(4)), len(texts))
    edge = np.flatnonzero(np.diff(np.r_[False, _LETTER[raw], False].astype(np.int8)))
    starts, ends = edge[::2], edge[1::2]
    # a word by itself and by how it begins, so that forms of a word seen in learning are known too
    kinds = [run_hashes(raw, starts, ends), *(run_hashes(raw, starts, np.minimum(starts + n, ends)) + np.uint64(n) for n in PREFIXES)]
    stops = np.cumsum(_STOP[raw])[starts] if len(starts) else np.zeros(0, np.int64)
    first = np.r_[True, stops[1:] != stops[:-1]] if len(starts) else np.zeros(0, bool)
    bounds = np.cumsum([len(t) + 1 for t in texts])
    sentence = np.cumsum(first) - 1
    feature = np.concatenate([(mix(k) >> np.uint64(64 - BITS)).astype(np.int64) for k in kinds])
    return Bags(feature, np.tile(sentence, len(kinds)), np.searchsorted(bounds, starts[first], side="right"), starts[first], len(texts))


def logistic(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -60, 60)))


@dataclass
class Model:
    weight: np.ndarray
    bias: float

    def sentences(self, b: Bags) -> np.ndarray:
        z = np.bincount(b.sentence, self.weight[b.feature], len(b.document)) + self.bias
        return logistic(z)

    def documents(self, b: Bags) -> np.ndarray:
        p = np.minimum(self.sentences(b), 1 - 1e-9)
        miss, weak = -np.log1p(-p), p < WEAK
        strong = np.bincount(b.document, miss * ~weak, b.n_documents)
        # length alone never makes a text toxic: what weak sentences add levels off
        return -np.expm1(LEAK * np.expm1(-np.bincount(b.document, miss * weak, b.n_documents) / LEAK) - strong)


def fit(texts: list[bytes], y: np.ndarray, *, rounds: int = 140, rate: float = 2.0, lasso: float = 0.7, calm: float = 25.0, least: int = 5) -> Model:
    """Full-batch Adagrad on the document loss, with a soft threshold that keeps words of weak evidence at zero.

    Words can only add to a sentence's score: harmless words never excuse an offending one.

    ``lasso``: evidence (in documents) a word must exceed; ``calm``: damping of the first steps, so that rare
    words do not move as far as frequent ones; words in fewer than ``least`` sentences stay without weight.
    """
    b = bags(texts)
    weight = np.zeros(1 << BITS)
    if not len(b.document) or not y.any():
        return Model(weight.astype(np.float32), -30.0)
    common = np.bincount(b.feature, minlength=1 << BITS) >= least
    keep = common[b.feature]
    feature, sentence = b.feature[keep], b.sentence[keep]
    ids, local = np.unique(feature, return_inverse=True)
    w, bias = np.zeros(len(ids)), -4.0
    gw, gb = np.full(len(ids), calm), calm
    yd = y[b.document]
    for _ in range(rounds):
        p = np.minimum(logistic(np.bincount(sentence, w[local], len(b.document)) + bias), 1 - 1e-9)
        clean = np.exp(np.bincount(b.document, np.log1p(-p), b.n_documents))[b.document]
        slope = np.where(yd == 1, -p * clean / np.maximum(1 - clean, 1e-9), p)
        grad = np.bincount(local, slope[sentence], len(ids))
        gw += grad**2
        gb += (s := slope.sum()) ** 2
        step = rate / np.sqrt(gw)
        w -= step * grad
        w = np.maximum(w - step * lasso, 0)
        bias -= rate * s / np.sqrt(gb)
    weight[ids] = w
    return Model(weight.astype(np.float32), float(bias))


def fitted(docs: DataFrame, labels: DataFrame) -> Model:
    """Fit on the bounded sample of the learning folds, in the driver."""
    return fit(*texts_for_fitting(docs, labels, "toxic", remainder(F.col("doc_id"), FOLDS) != HELD_OUT, TRAIN_ROWS, TRAIN_TOTAL))


def toxicity(docs: DataFrame, labels: DataFrame, threshold: float = 0.3) -> DataFrame:
    """doc_id, held_out, score, predicted, n_sentences, worst_sentence (index of the likeliest offending one, null without any)."""
    sent = Sent(docs.sparkSession, fitted(docs, labels))
    kind = dict(docs.dtypes)["doc_id"]
    ddl = f"doc_id {kind}, score double, predicted int, n_sentences long, worst_sentence long"
    schema = arrow_schema(docs.sparkSession, ddl)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = sent.value
        for batch in pieces(batches):
            texts = [t.encode("utf-8", "surrogatepass") for t in batch.column(1).to_pylist()]
            for a, z in grouped([len(t) for t in texts], 1 << 21):
                b = bags(texts[a:z])
                score = model.documents(b)
                n, worst = worst_sentences(model, b)
                yield from_columns([batch.column(0).slice(a, z - a), score, (score >= threshold).astype(np.int32), n, pa.array(worst, pa.int64(), mask=worst < 0)], schema)

    scored = texts_of(docs).mapInArrow(run, ddl)
    return scored.select("doc_id", (remainder(F.col("doc_id"), FOLDS) == HELD_OUT).alias("held_out"), "score", "predicted", "n_sentences", "worst_sentence")


def worst_sentences(model: Model, b: Bags) -> tuple[np.ndarray, np.ndarray]:
    """Sentences of each document, and the index of its likeliest offending one (-1: no sentence)."""
    n = np.bincount(b.document, minlength=b.n_documents)
    worst = np.full(b.n_documents, -1, np.int64)
    if len(b.document):
        p = model.sentences(b)
        begin = np.r_[0, np.cumsum(n)[:-1]]
        order = np.lexsort((np.arange(len(p)), -p, b.document))
        head = np.r_[True, np.diff(b.document[order]) > 0]
        worst[b.document[order][head]] = order[head] - begin[b.document[order][head]]
    return n, worst


def offending(model: Model, text: str, least: float = 0.3) -> list[tuple[int, int, float]]:
    """Stretches (UTF-8 offsets) of the sentences whose own probability reaches ``least``."""
    raw = text.encode("utf-8", "surrogatepass")
    b = bags([raw])
    if not len(b.document):
        return []
    p = model.sentences(b)
    ends = [*b.start[1:], len(raw)]
    return [(int(s), int(e), float(x)) for s, e, x in zip(b.start, ends, p, strict=True) if x >= least]
