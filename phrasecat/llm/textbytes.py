"""Words and five-word shingles of a batch of texts as flat numpy arrays, 64-bit hashes instead of strings."""

from __future__ import annotations

import numpy as np

_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[ord("A") : ord("Z") + 1] += 32
_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_BASE = np.uint64(0x9E3779B97F4A7C15)
_INVERSE = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))


def mix(x: np.ndarray) -> np.ndarray:
    """A fixed 64-bit permutation that spreads all bits (the finaliser of splitmix64)."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


_CODE = mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(0xD1342543DE82EF95))


def _powers(base: np.uint64, n: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        out = np.full(n, base, np.uint64)
        out[0] = 1
        return np.cumprod(out, dtype=np.uint64)


def run_hashes(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Hash of each stretch of bytes, A-Z as a-z: a polynomial over mixed byte codes, taken from one running sum."""
    with np.errstate(over="ignore"):
        run = np.empty(len(raw) + 1, np.uint64)
        run[0] = 0
        np.cumsum(_CODE[_LOWER[raw]] * _powers(_BASE, len(raw)), out=run[1:], dtype=np.uint64)
        return mix((run[ends] - run[starts]) * _powers(_INVERSE, len(raw))[starts] + (ends - starts).astype(np.uint64))


def word_hashes(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Hash of each word of all texts in turn, and the number of words of each text.

    Words are maximal runs of bytes other than 0x20 and 0x09-0x0D; A-Z count as a-z.
    """
    raw = np.frombuffer(b"\n".join([*texts, b""]), np.uint8)
    if not len(raw):
        return np.zeros(0, np.uint64), np.zeros(len(texts), np.int64)
    blank = _SPACE[raw]
    edge = np.flatnonzero(np.diff(np.r_[True, blank, True].astype(np.int8)))
    starts, ends = edge[::2], edge[1::2]
    bounds = np.cumsum([len(t) + 1 for t in texts])
    upto = np.searchsorted(starts, bounds)
    return run_hashes(raw, starts, ends), np.diff(np.r_[0, upto])


def shingle_sets(texts: list[bytes], width: int = 5) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each text; fewer words than ``width``: the whole sequence as one; none: empty."""
    words, counts = word_hashes(texts)
    out, at = [], 0
    with np.errstate(over="ignore"):
        weights = mix(np.arange(11, 11 + width, dtype=np.uint64)) | np.uint64(1)
        for n in counts.tolist():
            mine = words[at : at + n]
            at += n
            if not n:
                out.append(np.zeros(0, np.uint64))
                continue
            k = min(n, width)
            acc = mine[: n - k + 1] * weights[0]
            for j in range(1, k):
                acc = acc + mine[j : n - k + 1 + j] * weights[j]
            out.append(np.unique(mix(acc + np.uint64(k))))
    return out


def grouped(sizes: list[int], most: int) -> list[tuple[int, int]]:
    """Ranges of consecutive items whose sizes add up to about ``most`` (one item at least)."""
    out, at, held = [], 0, 0
    for i, n in enumerate(sizes):
        if held and held + n > most:
            out.append((at, i))
            at, held = i, 0
        held += n
    return [*out, (at, len(sizes))] if len(sizes) else []
