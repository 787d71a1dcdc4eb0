"""Exact average linkage of many binary codes: all tasks look for nearest clusters, and those that are each other's nearest merge at once.

Pairs of clusters are ordered by (mean distance, place of the first, of the second), a cluster standing at the place of its least code.
A merged cluster never comes before the earlier of its parts in that order, so clusters that are each other's first belong to the
dendrogram whatever else merges, and sorting all merges by that order gives the steps one after the other.

A look at all clusters gives a list of the nearest few and a bound that no other is below.  What is merged is measured again from its bit
counts, and the bound of a merged cluster is the mean of its parts', so the list tells the nearest until that passes the bound.  No matrix
of distances is kept: the driver holds bit counts and lists, the tasks get bit counts by broadcast.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import SparkSession

#: Rows and columns of a block of distances, some 2 MB in single precision.
ROWS, COLUMNS = 256, 2_048
#: Clusters on a list.
LISTED = 24
#: Distances above which tasks share the work of a round, and codes above which they meet by equal bands first.
SHARED, BANDED = 1 << 26, 1 << 14
#: Most of the clusters whose lists are made in one round, those that may merge next.
SHARE = 0.25
#: Exact distances made at a time.
EXACT = 1 << 16


def _true(mask: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Rows and columns of what is true in a matrix where little is, eight cells at a time."""
    flat, width = mask.ravel(), mask.shape[1]
    if len(flat) % 8:
        return np.divmod(np.flatnonzero(flat), width)
    some = np.flatnonzero(flat.view(np.uint64))
    at, k = np.nonzero(flat.reshape(-1, 8)[some])
    return np.divmod(some[at] * 8 + k, width)


class Clusters:
    """Bit counts of clusters in the order of their least codes; ``dead`` places have merged into others."""

    def __init__(self, ones: np.ndarray, size: np.ndarray, dead: np.ndarray, codes: np.ndarray | None = None, n_bits: int = 32):
        self.ones, self.size, self.dead, self.codes, self.n_bits = ones, size, dead, codes, n_bits  # codes: while every cluster is one code

    @classmethod
    def of_codes(cls, codes: np.ndarray, size: np.ndarray, n_bits: int) -> Clusters:
        ones = np.empty((len(codes), n_bits), np.int32 if size.sum() <= np.iinfo(np.int32).max else np.int64)
        for b in range(n_bits):
            ones[:, b] = (codes >> codes.dtype.type(b) & codes.dtype.type(1)) * size
        return cls(ones, size, np.empty(0, np.int64), codes, n_bits)

    def exact(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """Mean distances in bits of clusters i and j: whole numbers up to the division, so ties are exact."""
        out = np.empty(len(i))
        for s in range(0, len(i), EXACT):
            p, q = i[s : s + EXACT], j[s : s + EXACT]
            a, b, m, n = self.ones[p].astype(np.int64), self.ones[q].astype(np.int64), self.size[p], self.size[q]
            out[s : s + EXACT] = (n * a.sum(1) + np.einsum("ij,ij->i", b, m[:, None] - 2 * a)) / (m * n)
        return out

    def listed(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Of each row: the nearest others (nearest first, ties by place, -1 where the list is shorter), the first one's distance, a lower bound of all not listed."""
        out, low, bound = np.full((len(rows), LISTED), -1, np.int32), np.empty(len(rows)), np.empty(len(rows))
        rest = np.arange(len(rows))
        if self.codes is not None and len(self.codes) > BANDED:
            out, low, bound = self._banded(rows)
            rest = np.flatnonzero(out[:, 0] < 0)
        for s in range(0, len(rest), ROWS):
            part = rest[s : s + ROWS]
            out[part], low[part], bound[part] = self._measured(rows[part])
        return out, low, bound

    @staticmethod
    def _best(n: int, r: np.ndarray, c: np.ndarray, d: np.ndarray, bound: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The lists of n rows from (row, column, distance)."""
        out, low = np.full((n, LISTED), -1, np.int32), np.full(n, np.inf)
        order = np.lexsort((c, d, r))
        r, c, d = r[order], c[order], d[order]
        place = np.arange(len(r)) - np.searchsorted(r, r)
        bound = bound.copy()
        over = place == LISTED
        bound[r[over]] = np.minimum(bound[r[over]], d[over])
        keep = place < LISTED
        out[r[keep], place[keep]] = c[keep]
        low[r[place == 0]] = d[place == 0]
        return out, low, bound

    def _banded(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Codes within t bits agree in one of t + 1 bands; t as large as lists have room for, on the average of some codes."""
        n, kind = len(self.codes), self.codes.dtype.type
        if not hasattr(self, "bands"):
            some = self.codes[:: max(1, n // 64)]
            upto = np.cumsum(sum(np.bincount(np.bitwise_count(self.codes ^ c), minlength=self.n_bits + 1) for c in some)) / len(some)
            self.bands = int(np.searchsorted(upto[:8], LISTED * 4 // 3 + 1, side="right"))
        t = max(0, self.bands - 1)
        cut = [round(i * self.n_bits / (t + 1)) for i in range(t + 2)]
        bound, found, step = np.full(len(rows), t + 1.0), [], max(8, (ROWS * COLUMNS) >> 13)
        for k in range(t + 1):
            band = (self.codes >> kind(cut[k])) & kind((1 << (cut[k + 1] - cut[k])) - 1)
            order = np.argsort(band, kind="stable")
            mine = np.argsort(band[rows], kind="stable")
            values, starts = np.unique(band[rows[mine]], return_index=True)
            for v, s, e in zip(values, starts, [*starts[1:], len(mine)], strict=True):
                place = order[np.searchsorted(band, v, sorter=order) : np.searchsorted(band, v, side="right", sorter=order)]
                codes = self.codes[place]
                for at in range(s, e, step):
                    here, got = mine[at : min(at + step, e)], []
                    for o in range(0, len(place), 4 * COLUMNS):
                        apart = np.bitwise_count(self.codes[rows[here], None] ^ codes[o : o + 4 * COLUMNS])
                        r, c = _true(apart <= t)
                        got.append((r, place[c + o], apart[r, c]))
                    r, c, d = (np.concatenate(x) for x in zip(*got, strict=True))
                    other = c != rows[here[r]]
                    r, c, d = r[other], c[other], d[other]
                    if len(r) > LISTED * len(here):
                        lists, _, bound[here] = self._best(len(here), r, c, d.astype(float), bound[here])
                        r, at_ = np.nonzero(lists >= 0)
                        c = lists[r, at_].astype(np.int64)
                        d = np.bitwise_count(self.codes[rows[here[r]]] ^ self.codes[c])
                    found.append((here[r], c, d))
        r, c, d = (np.concatenate(x) for x in zip(*found, strict=True))
        _, once = np.unique(r * n + c, return_index=True)
        return self._best(len(rows), r[once], c[once], d[once].astype(float), bound)

    def _measured(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Single precision tells all but those that come close to the least of some, which are then measured in whole numbers."""
        n, bits = self.ones.shape
        if not hasattr(self, "share"):
            live = np.ones(n, bool)
            live[self.dead] = False
            self.mixed = np.random.default_rng(0).permutation(np.flatnonzero(live))  # a random part tells how near the nearest may be
            self.place = np.full(n, -1)
            self.place[self.mixed] = np.arange(len(self.mixed))
            self.share = np.ascontiguousarray((self.ones[self.mixed] / self.size[self.mixed][:, None]).astype(np.float32).T)
        n = len(self.mixed)
        # the error of a sum of so many products of numbers up to 1, several times over
        margin = np.float32(4 * (bits + 4) * bits * np.finfo(np.float32).eps)
        own = self.place[rows]
        side, low = 1 - 2 * self.share[:, own].T, np.full(len(rows), np.inf, np.float32)
        cells, near = np.empty((len(rows), COLUMNS), np.float32), np.empty((len(rows), COLUMNS), bool)

        def block(s: int, e: int) -> np.ndarray:
            part = cells[:, : e - s] if e - s == COLUMNS else np.empty((len(rows), e - s), np.float32)
            np.matmul(side, self.share[:, s:e], out=part)
            inside = np.flatnonzero((own >= s) & (own < e))
            part[inside, own[inside] - s] = np.inf
            return part

        some = min(n, max(64, n // 16))
        for s in range(0, some, COLUMNS):
            np.minimum(low, block(s, min(s + COLUMNS, some)).min(1), out=low)
        low += margin
        kept = []
        for s in range(0, n, COLUMNS):
            part = block(s, min(s + COLUMNS, n))
            mask = near if part.shape[1] == COLUMNS else np.empty(part.shape, bool)
            r, c = _true(np.less_equal(part, low[:, None], out=mask))
            kept.append((r, c + s))
        r, c = (np.concatenate(x) for x in zip(*kept, strict=True))
        c = self.mixed[c]
        every = np.bincount(r, minlength=len(rows)) == n - 1
        bound = np.where(every, np.inf, self.ones[rows].sum(1, dtype=np.int64) / self.size[rows] + low - margin)
        return self._best(len(rows), r, c, self.exact(rows[r], c), bound)


def _looked_for(spark: SparkSession, clusters: Clusters, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    if len(rows) * len(clusters.size) <= SHARED:
        return clusters.listed(rows)
    sc, n = spark.sparkContext, len(rows)
    tasks = min(8 * sc.defaultParallelism, -(-n // ROWS))
    cuts = [n * t // tasks for t in range(tasks + 1)]
    if clusters.codes is None:
        most = int(clusters.size.max())
        kind = next(t for t in (np.uint8, np.uint16, np.uint32, np.int64) if most <= np.iinfo(t).max)
        sent = sc.broadcast((clusters.ones.astype(kind), clusters.size, clusters.dead, None, clusters.n_bits, rows))
    else:
        sent = sc.broadcast((None, clusters.size, clusters.dead, clusters.codes, clusters.n_bits, rows))

    def run(parts: Iterator[int]) -> Iterator[tuple]:
        ones, size, dead, codes, n_bits, rows = sent.value
        mine = Clusters(ones, size, dead, None, n_bits) if codes is None else Clusters.of_codes(codes, size, n_bits)
        for p in parts:
            yield p, *mine.listed(rows[cuts[p] : cuts[p + 1]])

    lists, low, bound = np.empty((n, LISTED), np.int32), np.empty(n), np.empty(n)
    for p, *x in sc.parallelize(range(tasks), tasks).mapPartitions(run).collect():
        lists[cuts[p] : cuts[p + 1]], low[cuts[p] : cuts[p + 1]], bound[cuts[p] : cuts[p + 1]] = x
    sent.destroy()
    return lists, low, bound


class _State:
    """Clusters, their lists (by the least codes of what was listed), and each one's nearest where the list tells, else -1."""

    def __init__(self, clusters: Clusters):
        n = len(clusters.size)
        self.ones, self.size, self.codes, self.n_bits = clusters.ones, clusters.size, clusters.codes, clusters.n_bits
        self.first, self.alive, self.near, self.low = np.arange(n), np.ones(n, bool), np.full(n, -1), np.zeros(n)
        self.lists, self.bound = np.full((n, LISTED), -1, np.int32), np.zeros(n)
        self.root, self.where = np.arange(n), np.arange(n)  # of a least code: that of its cluster now; of that: its place
        self.left = n

    def clusters(self) -> Clusters:
        return Clusters(self.ones, self.size, np.flatnonzero(~self.alive), self.codes, self.n_bits)

    def close_up(self) -> None:
        alive = self.alive
        self.near = np.where(self.near >= 0, (np.cumsum(alive) - 1)[self.near], -1)[alive]
        for name in ("ones", "size", "first", "low", "lists", "bound", "alive"):
            setattr(self, name, getattr(self, name)[alive])
        self.where[self.first] = np.arange(len(self.first))

    def put(self, rows: np.ndarray, lists: np.ndarray, low: np.ndarray, bound: np.ndarray) -> None:
        self.near[rows], self.low[rows], self.bound[rows] = lists[:, 0], low, bound
        self.lists[rows] = np.where(lists >= 0, self.first[lists], -1)

    def merge(self, i: np.ndarray, j: np.ndarray) -> None:
        """Each j becomes a part of its i."""
        known, changed = self.near >= 0, np.zeros(len(self.near), bool)
        m, n = self.size[i], self.size[j]
        names = np.concatenate([self.lists[i], self.lists[j]], axis=1)
        self.bound[i] = (m * self.bound[i] + n * self.bound[j]) / (m + n)
        self.codes = None
        self.ones[i] += self.ones[j]
        self.size[i] += n
        self.alive[j] = False
        changed[i] = changed[j] = True
        self.root[self.first[j]] = self.first[i]
        self.root = self.root[self.root]
        self.left -= len(i)
        self.near[i] = self.near[j] = -1
        lost = np.flatnonzero(known & ~changed)
        lost = lost[changed[self.near[lost]]]
        self.near[lost] = -1
        for rows, listed in ((i, names), (lost, self.lists[lost])):
            for s in range(0, len(rows), EXACT // 16):
                self._again(rows[s : s + EXACT // 16], listed[s : s + EXACT // 16])

    def _again(self, rows: np.ndarray, names: np.ndarray) -> None:
        """Lists measured again, and the nearest of those that tell it."""
        place = np.where(names >= 0, self.where[self.root[names]], -1)
        place[place == rows[:, None]] = -1
        place.sort(1)
        place[:, 1:][place[:, 1:] == place[:, :-1]] = -1
        r, k = np.nonzero(place >= 0)
        d = Clusters(self.ones, self.size, np.empty(0, np.int64)).exact(rows[r], place[r, k])
        lists, low, bound = Clusters._best(len(rows), r, place[r, k], d, self.bound[rows])
        self.put(rows, lists, low, bound)
        unsure = ~((low < bound - 1e-9) & (lists[:, 0] >= 0))  # bounds are rounded
        self.near[rows[unsure]], self.low[rows[unsure]] = -1, np.minimum(low, bound)[unsure]


def average(spark: SparkSession, codes: np.ndarray, weights: np.ndarray, n_bits: int) -> tuple[np.ndarray, ...]:
    """(left, right, height, size) of the merges in order; leaves are 0..U-1 in code order, merge t makes U + t."""
    order = np.argsort(codes, kind="stable")
    plain = codes[order].astype(np.uint64) & np.uint64((1 << n_bits) - 1)
    u, made = len(codes), []
    state = _State(Clusters.of_codes(plain.astype(np.uint32 if n_bits <= 32 else np.uint64), weights[order].astype(np.int64), n_bits))
    while state.left > 1:
        known = np.flatnonzero(state.near >= 0)
        i = known[(state.near[state.near[known]] == known) & (known < state.near[known])]
        if len(i):
            j = state.near[i]
            height = state.low[i]
            state.merge(i, j)
            made.append((state.first[i], state.first[j], height, state.size[i]))
            if state.left < 0.875 * len(state.alive):
                state.close_up()
            continue
        todo = np.flatnonzero(state.alive & (state.near < 0))
        most = max(int(SHARE * state.left), SHARED // 4 // len(state.alive)) if made else len(todo)
        if len(todo) > most:
            todo = np.sort(todo[np.argpartition(state.low[todo], most)[:most]])
        state.put(todo, *_looked_for(spark, state.clusters(), todo))
    if not made:
        return tuple(np.empty(0, t) for t in (np.int64, np.int64, np.float64, np.int64))
    a, b, height, size = (np.concatenate(x) for x in zip(*made, strict=True))
    order = np.lexsort((b, a, height))
    sides, label = np.empty((u - 1, 2), np.int64), list(range(u))
    for t, (i, j) in enumerate(zip(a[order].tolist(), b[order].tolist(), strict=True)):
        sides[t] = label[i], label[j]
        label[i] = u + t
    return sides[:, 0], sides[:, 1], height[order] / n_bits, size[order]
