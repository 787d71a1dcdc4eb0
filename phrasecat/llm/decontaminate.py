"""Benchmark decontamination: n-gram seeds, then Smith-Waterman alignment of words.

Every n-gram of an item is a seed, however often the corpus holds it, so a decision depends on the document and the
item alone.  A pass meets the seeds with the documents and collects the stretches around seeds of one item, single
ones too; a stretch that holds too few of the item's words for the threshold is left (no alignment could reach it),
with all others the item is aligned.  An alignment's score is divided by that of a perfect copy; substitutions,
insertions and deletions of words only lower it.  A copy without ``SEED`` unchanged words in a row is not found.

The benchmark is sent to the tasks in blocks of at most ``BLOCK_WORDS`` words, each block over the whole corpus.

Defined results: null or empty documents and items match nothing; items of fewer than ``SEED`` words match
nothing, those of fewer than ``SHORT`` words only as perfect copies; repeated document rows give repeated
rows, repeated items are one; the best stretch is reported, ties to the first; empty tables give an empty table.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from phrasecat.llm.shared import Sent, arrow_schema, from_columns, pieces, texts_of
from phrasecat.llm.textbytes import grouped, mix, run_hashes

SEED, SHORT, LEAST_SCORE = 3, 8, 0.55
BLOCK_WORDS = 2_000_000
MATCH, MISMATCH, GAP = 2, -1, -1

_WORD = np.zeros(256, bool)
_WORD[[*range(ord("0"), ord("9") + 1), *range(ord("A"), ord("Z") + 1), *range(ord("a"), ord("z") + 1), *range(128, 256)]] = True


class Words:
    """Words of a batch of texts: hash, byte stretch, text of each; grams[p] starts at word p (0 where none does)."""

    def __init__(self, texts: list[bytes]):
        raw = np.frombuffer(b"\n".join([*texts, b""]), np.uint8)
        edge = np.flatnonzero(np.diff(np.r_[False, _WORD[raw], False].astype(np.int8)))
        self.start, self.end = edge[::2], edge[1::2]
        bounds = np.cumsum([0, *(len(t) + 1 for t in texts)])
        self.text = np.searchsorted(bounds[1:], self.start, side="right")
        self.start_in_text, self.end_in_text = self.start - bounds[self.text], self.end - bounds[self.text]
        self.hash = run_hashes(raw, self.start, self.end) if len(self.start) else np.zeros(0, np.uint64)
        n = max(0, len(self.hash) - SEED + 1)
        with np.errstate(over="ignore"):
            gram = np.zeros(n, np.uint64)
            for k in range(SEED):
                gram = mix(gram + self.hash[k : n + k] * np.uint64(2 * k + 1))
        self.grams = np.where(self.text[:n] == self.text[SEED - 1 : n + SEED - 1], gram | np.uint64(1), np.uint64(0))
        self.first = np.searchsorted(self.text, np.arange(len(texts) + 1))


class Lookup:
    """Places of grams in a sorted table; a bit table of their leading bits answers most questions."""

    def __init__(self, grams: np.ndarray):
        self.grams = grams
        self.bits = np.zeros(1 << 20, bool)
        self.bits[grams >> np.uint64(44)] = True

    def find(self, grams: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Positions in ``grams`` that are in the table, and where in the table."""
        at = np.flatnonzero(self.bits[grams >> np.uint64(44)])
        if not len(self.grams) or not len(at):
            return at[:0], at[:0]
        row = np.minimum(np.searchsorted(self.grams, grams[at]), len(self.grams) - 1)
        same = self.grams[row] == grams[at]
        return at[same], row[same]


class Items:
    """A block of the benchmark: the words of each item, and seeds with the items and places they come from."""

    def __init__(self, ids: list[int], texts: list[bytes]):
        w = Words(texts)
        self.ids = np.array(ids)
        self.words = [w.hash[w.first[k] : w.first[k + 1]] for k in range(len(ids))]
        p = np.flatnonzero(w.grams)
        self.gram, self.item = w.grams[p], w.text[p]
        self.place = p - w.first[self.item]
        by = np.argsort(self.gram, kind="stable")
        self.gram, self.item, self.place = self.gram[by], self.item[by], self.place[by]
        self.seeds, self.begin = np.unique(self.gram, return_index=True)
        self.count = np.diff(np.r_[self.begin, len(self.gram)])
        self.vocabulary = np.unique(w.hash)
        # for each item, which words of the vocabulary it has, and how often
        self.known = [np.unique(np.searchsorted(self.vocabulary, x), return_counts=True) for x in self.words]

    @property
    def table(self) -> np.ndarray:
        return self.seeds

    def seed(self, seen: np.ndarray) -> Items:
        """Every gram is a seed, in however many documents (``seen``) it occurs."""
        return self


def hopeless(items: Items, k: int, window: np.ndarray) -> bool:
    """Whether so few of item k's words are in ``window`` (vocabulary places, -1: other words) that no alignment can reach the threshold.

    An alignment matches each word of the window once at most, and nothing but a match adds to its score.
    """
    m, (ids, n) = len(items.words[k]), items.known[k]
    have = np.bincount(window + 1, minlength=len(items.vocabulary) + 1)[ids + 1] if len(window) > len(items.vocabulary) else _counts(window, ids)
    return MATCH * np.minimum(have, n).sum() < (1.0 if m < SHORT else LEAST_SCORE) * MATCH * m


def _counts(window: np.ndarray, ids: np.ndarray) -> np.ndarray:
    row = np.sort(window)
    return np.searchsorted(row, ids, side="right") - np.searchsorted(row, ids)


def smith_waterman(item: np.ndarray, words: np.ndarray) -> tuple[int, int]:
    """Best local alignment score and the end (exclusive) of its stretch in ``words``.

    Row by row over the item; gaps along a row come from one running maximum.
    """
    col = np.arange(len(words) + 1)
    row, best, end = np.zeros(len(words) + 1, np.int64), 0, 0
    for w in item:
        new = np.zeros_like(row)
        new[1:] = np.maximum(row[:-1] + np.where(words == w, MATCH, MISMATCH), row[1:] + GAP)
        new = np.maximum(new, 0)
        row = np.maximum(np.maximum.accumulate(new - GAP * col) + GAP * col, 0)
        k = int(row.argmax())
        if row[k] > best:
            best, end = int(row[k]), k
    return best, end


def aligned(items: Items, k: int, words: np.ndarray, known: np.ndarray, at: list[int]) -> tuple[float, int, int] | None:
    """Best score of item k near the seed hits ``at`` (sorted places in ``words``), with its stretch; None below the threshold.

    ``known``: the place of each word in the vocabulary of the items.
    """
    item = items.words[k]
    m = len(item)
    least = 1.0 if m < SHORT else LEAST_SCORE
    best: tuple[float, int, int] | None = None
    a = 0
    for b in range(1, len(at) + 1):
        if b < len(at) and at[b] - at[b - 1] <= m:
            continue
        # a copy at the threshold has fewer than m inserted words
        lo, hi = max(0, at[a] - 2 * m), min(len(words), at[b - 1] + SEED + 2 * m)
        a = b
        if hopeless(items, k, known[lo:hi]):
            continue
        score, end = smith_waterman(item, words[lo:hi])
        if score >= least * MATCH * m and (best is None or score / (MATCH * m) > best[0]):
            _, back = smith_waterman(item[::-1], words[lo : lo + end][::-1])
            best = (score / (MATCH * m), lo + end - back, lo + end)
    return best


def matches(items: Items, texts: list[bytes]) -> list[tuple[int, int, float, int, int]]:
    """(text, item, score, start, end in UTF-8 bytes) of every item found in each text."""
    w = Words(texts)
    p, row = Lookup(items.seeds).find(w.grams)
    if not len(p):
        return []
    n = items.count[row]
    entry = np.repeat(items.begin[row], n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
    p, item = np.repeat(p, n), items.item[entry]
    order = np.lexsort((p, item, w.text[p]))
    p, item = p[order], item[order]
    once = np.r_[True, (p[1:] != p[:-1]) | (item[1:] != item[:-1])]  # a gram that an item repeats counts once a place
    p, item = p[once], item[once]
    text = w.text[p]
    place = np.minimum(np.searchsorted(items.vocabulary, w.hash), len(items.vocabulary) - 1)
    known = np.where(items.vocabulary[place] == w.hash, place, -1)
    at = np.flatnonzero(np.r_[True, (text[1:] != text[:-1]) | (item[1:] != item[:-1])])
    out = []
    for s, e in zip(at.tolist(), [*at[1:].tolist(), len(p)], strict=True):
        t, k = int(text[s]), int(item[s])
        first, last = w.first[t], w.first[t + 1]
        found = aligned(items, k, w.hash[first:last], known[first:last], (p[s:e] - first).tolist())
        if found:
            out.append((t, k, found[0], int(w.start_in_text[first + found[1]]), int(w.end_in_text[first + found[2] - 1])))
    return out


def _encoded(column: pa.Array) -> list[bytes]:
    return [(t or "").encode("utf-8", "surrogatepass") for t in column.to_pylist()]


def seeded_blocks(docs: DataFrame, benchmark: DataFrame) -> Iterator[Sent]:
    """Blocks of the benchmark, each of bounded size."""
    spark = docs.sparkSession
    items = benchmark.filter("item_id IS NOT NULL AND text IS NOT NULL").groupBy("item_id", "text").agg(F.lit(1).alias("one")).select("item_id", "text")
    size = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    blocks = max(1, -(-size // (6 * BLOCK_WORDS)))
    for b in range(blocks):
        rows = items.filter(F.pmod(F.xxhash64("item_id"), F.lit(blocks)) == b).toArrow().sort_by([("item_id", "ascending"), ("text", "ascending")])
        yield Sent(spark, Items(rows["item_id"].to_pylist(), _encoded(rows["text"])))


def contaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """doc_id, item_id, score, start, end (UTF-8 bytes): every document and benchmark item that it holds a copy of."""
    kind, item_kind = dict(docs.dtypes)["doc_id"], dict(benchmark.dtypes)["item_id"]
    ddl = f"doc_id {kind}, item_id {item_kind}, score double, start long, end long"
    schema = arrow_schema(docs.sparkSession, ddl)
    out = None
    for sent in seeded_blocks(docs, benchmark):

        def run(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            items = sent.value
            for batch in pieces(batches):
                ids, texts = batch.column(0).to_pylist(), _encoded(batch.column(1))
                for a, z in grouped([len(t) for t in texts], 1 << 21):
                    if found := matches(items, texts[a:z]):
                        yield from_columns(list(zip(*((ids[a + t], items.ids[k].item(), score, s, e) for t, k, score, s, e in found), strict=True)), schema)

        part = texts_of(docs).mapInArrow(run, ddl)
        out = part if out is None else out.union(part)
    return out


def without_contaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The documents (all their columns) that hold no benchmark item, decided row by row."""
    where = docs.columns.index("text")
    clean = docs
    for sent in seeded_blocks(docs, benchmark):

        def run(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            items = sent.value
            for batch in pieces(batches):
                texts = _encoded(batch.column(where))
                keep = np.ones(len(texts), bool)
                for a, z in grouped([len(t) for t in texts], 1 << 21):
                    keep[[a + t for t, *_ in matches(items, texts[a:z])]] = False
                yield batch.filter(pa.array(keep))

        clean = clean.mapInArrow(run, docs.schema)
    return clean
