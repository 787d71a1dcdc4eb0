"""Token counts by rank-synchronous array merging.

Pre-tokens are held as one ragged numpy array of symbol ids.  In each round every sequence applies its
own lowest-rank pair, at all its places at once, left to right; sequences without a pair drop out.  What
survives is counted.  Texts are cut at white space first: no pre-token crosses it, so a text's count is
the sum over its pieces and equal pieces are merged once a task.

Serves byte-level BPE vocabularies (JSON with ``vocab`` and ``merges``) with or without a word-end
suffix, as the published library counts them: special strings in a text are one token each, what lies
between is normalised (NFC, white space, lower case as the file says).

Defined results: null or empty text -> 0 tokens; texts of any length are held once by their task;
repeated rows give repeated results; an empty table gives an empty table.
"""

from __future__ import annotations

import json
import unicodedata
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from phrasecat.llm.shared import Sent, arrow_schema, from_columns, pieces, texts_of

#: Pieces remembered by a task, then forgotten: memory only, never results.
MEMO = 400_000
NO_RANK = np.int64(1 << 40)


def byte_symbols() -> list[str]:
    """The printable stand-in of each byte in byte-level vocabularies: itself if printable, else the next from 256 on."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    spare = iter(range(256, 512))
    return [chr(b) if b in own else chr(next(spare)) for b in range(256)]


class Merger:
    """Vocabulary as arrays: first symbols, sorted pair keys with ranks and results."""

    def __init__(self, spec: dict):
        model = spec["model"]
        vocab: dict[str, int] = model["vocab"]
        self.suffix = model.get("end_of_word_suffix") or ""
        self.size = max(vocab.values()) + 1
        shown = byte_symbols()
        self.first = np.array([vocab[s] for s in shown], np.int64)
        self.last = np.array([vocab[s + self.suffix] for s in shown], np.int64)
        pairs = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]]
        keys = np.array([vocab[a] * self.size + vocab[b] for a, b in pairs], np.int64)
        order = np.argsort(keys, kind="stable")
        self.keys, self.ranks = keys[order], order.astype(np.int64)
        self.made = np.array([vocab[a + b] for a, b in pairs], np.int64)  # by rank
        kinds = spec["normalizer"]["normalizers"] if spec.get("normalizer") else []
        self.nfc = any(n["type"] == "NFC" for n in kinds)
        self.lower = any(n["type"] == "Lowercase" for n in kinds)
        self.pattern = next(p["pattern"]["Regex"] for p in spec["pre_tokenizer"]["pretokenizers"] if p["type"] == "Split")
        self.special = [t["content"] for t in spec["added_tokens"] if t["special"]]

    def ranks_of(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        key = left * self.size + right
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where(self.keys[at] == key, self.ranks[at], NO_RANK)

    def counts(self, words: list[bytes]) -> np.ndarray:
        """Symbols that survive for each pre-token (none empty)."""
        sizes = np.array([len(w) for w in words], np.int64)
        total = np.zeros(len(words), np.int64)
        raw = np.frombuffer(b"".join(words), np.uint8)
        symbols = self.first[raw]
        ends = np.cumsum(sizes)
        symbols[ends - 1] = self.last[raw[ends - 1]]
        owner = np.repeat(np.arange(len(words)), sizes)
        rank = self._pair_ranks(symbols, owner)
        while len(symbols):
            starts = np.flatnonzero(np.r_[True, owner[1:] != owner[:-1]])
            lowest = np.minimum.reduceat(rank, starts)
            n = np.diff(np.r_[starts, len(symbols)])
            over = lowest == NO_RANK
            total[owner[starts[over]]] = n[over]
            here = rank == np.repeat(lowest, n)
            keep = np.repeat(~over, n)
            symbols, owner, rank, here = symbols[keep], owner[keep], rank[keep], here[keep]
            if not len(symbols):
                break
            # of overlapping places (a pair of equal symbols in a run) every second one counts, from the left
            at = np.flatnonzero(here)
            head = np.r_[True, at[1:] != at[:-1] + 1]
            run = np.maximum.accumulate(np.where(head, np.arange(len(at)), 0))
            at = at[(np.arange(len(at)) - run) % 2 == 0]
            symbols[at] = self.made[rank[at]]
            gone = np.zeros(len(symbols), bool)
            gone[at + 1] = True
            fresh = np.zeros(len(symbols), bool)
            fresh[at] = True
            fresh[np.maximum(at - 1, 0)] = True
            kept = np.flatnonzero(~gone)
            before_merged = np.r_[gone[kept[1:] - 1], False]  # its right neighbour was put together further on
            symbols, owner, rank, fresh = symbols[kept], owner[kept], rank[kept], fresh[kept] | before_merged
            fresh |= np.r_[fresh[1:], False]
            i = np.flatnonzero(fresh)
            j = np.minimum(i + 1, len(symbols) - 1)
            rank[i] = np.where((owner[i] == owner[j]) & (i != j), self.ranks_of(symbols[i], symbols[j]), NO_RANK)
        return total

    def _pair_ranks(self, symbols: np.ndarray, owner: np.ndarray) -> np.ndarray:
        rank = np.full(len(symbols), NO_RANK, np.int64)
        same = np.flatnonzero(owner[1:] == owner[:-1])
        rank[same] = self.ranks_of(symbols[same], symbols[same + 1])
        return rank


class Counter:
    """Counts whole texts, batch by batch, with a memory of pieces seen by this task."""

    #: white space of the vocabulary's own splitter; str.split() also cuts at four control characters
    SPACE = regex.compile(r"\s+")

    def __init__(self, merger: Merger):
        self.m = merger
        self.words = regex.compile(merger.pattern)
        self.special = regex.compile("|".join(map(regex.escape, merger.special))) if merger.special else None
        self.memo: dict[str, int] = {}

    def pieces(self, text: str) -> tuple[list[str], int]:
        """White-space-separated pieces of what lies between special strings, and the number of those strings."""
        n = 0
        if self.special is not None and "<|" in text:
            parts = self.special.split(text)
            n = len(parts) - 1
            if n:
                out: list[str] = []
                for p in parts:
                    out += self.pieces_plain(p)
                return out, n
        return self.pieces_plain(text), n

    def pieces_plain(self, text: str) -> list[str]:
        if any(c in text for c in "\x1c\x1d\x1e\x1f"):
            return [p for p in self.SPACE.split(text) if p]
        return text.split()

    def learn(self, fresh: list[str]) -> None:
        words: list[bytes] = []
        bounds = [0]
        for piece in fresh:
            if not piece.isascii():
                if self.m.nfc:
                    piece = unicodedata.normalize("NFC", piece)
                if self.m.lower:  # letter by letter, as the library does: no rule for a final sigma
                    piece = "".join(c.lower() for c in piece) if "Σ" in piece else piece.lower()
            elif self.m.lower:
                piece = piece.lower()
            if piece.isascii() and piece.isalpha():
                words.append(piece.encode())
            else:
                words += [w.encode("utf-8", "replace") for w in self.words.findall(piece)]
            bounds.append(len(words))
        n = np.r_[0, np.cumsum(self.m.counts(words))] if words else np.zeros(1, np.int64)
        at = np.array(bounds)
        self.memo.update(zip(fresh, (n[at[1:]] - n[at[:-1]]).tolist(), strict=True))

    def __call__(self, texts: list[str]) -> list[int]:
        if len(self.memo) > MEMO:
            self.memo = {}
        out, waiting, size = [], [], 0
        for text in texts:  # in groups of bounded size, whatever the batch holds
            waiting.append(text)
            size += len(text)
            if size > 1 << 22:
                out += self._group(waiting)
                waiting, size = [], 0
        return out + self._group(waiting)

    def _group(self, texts: list[str]) -> list[int]:
        cut = [self.pieces(t) for t in texts]
        fresh = [p for p in set().union(*(p for p, _ in cut)) if p not in self.memo] if cut else []
        if fresh:
            self.learn(fresh)
        get = self.memo.__getitem__
        return [sum(map(get, p)) + n for p, n in cut]


def load_merger(path: str) -> Merger:
    with open(path, encoding="utf-8") as f:
        return Merger(json.load(f))


def token_counts(docs: DataFrame, vocabulary: str, limit: int) -> DataFrame:
    """One row per document: UTF-8 bytes, tokens, whether over ``limit``.

    The vocabulary file is read once by the driver and sent as arrays (a fixed size, about 2 MB).
    """
    sent = Sent(docs.sparkSession, load_merger(vocabulary))
    ddl = f"doc_id {dict(docs.dtypes)['doc_id']}, n_bytes long, n_tokens long, over_limit boolean"
    schema = arrow_schema(docs.sparkSession, ddl)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = Counter(sent.value)
        for batch in pieces(batches, 4096):
            texts = batch.column(1).to_pylist()
            n = count(texts)
            yield from_columns([batch.column(0), [len(t.encode("utf-8", "surrogatepass")) for t in texts], n, [x > limit for x in n]], schema)

    return texts_of(docs).mapInArrow(run, ddl)
