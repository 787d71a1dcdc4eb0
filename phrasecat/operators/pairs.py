"""Dot products of all documents that share a key, as blocks of sparse rows that meet in the tasks.

A row per shared key never exists: two blocks of documents meet in one task, their products are summed there in strips of a dense
matrix, and what leaves is a row per pair (``dots``) or a row per two blocks (``angles``).
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from phrasecat.sources.io import settle

#: Documents of a block: LEAST, more beyond BLOCKS blocks, MOST at most; a task holds two blocks.
LEAST, BLOCKS, MOST = 1_024, 16, 16_384
#: Cells of a strip of dot products, and products summed into it at a time.
CELLS = 1 << 22
#: Keys that one in so many documents of a block has are multiplied as columns of a dense matrix, so many columns at a time.
OFTEN, COLUMNS = 40, 256


class _Rows:
    """A block: ids and numbers of its documents, and its entries (row, key, x)."""

    def __init__(self, batches: list[pa.RecordBatch]):
        self.ids, self.extra = (np.concatenate([b.column(c).to_numpy() for b in batches]) for c in ("doc_id", "extra"))
        many = np.concatenate([np.diff(b.column("keys").offsets.to_numpy()) for b in batches])
        self.row = np.repeat(np.arange(len(many)), many)
        self.key, self.x = (np.concatenate([b.column(c).flatten().to_numpy() for b in batches]) for c in ("keys", "xs"))


def _strips(left: _Rows, right: _Rows) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(rows of left, rows of right, dot) of the documents that share a key."""
    order = np.argsort(right.key, kind="stable")
    keys, start, many = np.unique(right.key[order], return_index=True, return_counts=True)
    if not len(keys):
        return
    doc, y = right.row[order], right.x[order]
    place = np.minimum(np.searchsorted(keys, left.key), len(keys) - 1)
    met = keys[place] == left.key
    row, place, x = left.row[met], place[met], left.x[met]
    often = many >= max(16, len(right.ids) // OFTEN)
    column = np.cumsum(often) - 1
    # a positive product shows that a key is shared; with other weights the keys are counted besides
    positive = bool((x > 0).all() and (y > 0).all())
    width, step = len(right.ids), max(1, CELLS // len(right.ids))

    def summed(rows: slice, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        n = rows.stop - rows.start
        s, e = np.searchsorted(row, (rows.start, rows.stop))
        r, p, v = row[s:e] - rows.start, place[s:e], x[s:e]
        out = np.zeros((n, width))
        dense = often[p]
        for first in range(0, int(often.sum()), COLUMNS):
            size = min(COLUMNS, int(often.sum()) - first)
            mine = dense & (column[p] >= first) & (column[p] < first + size)
            if mine.any():
                a, b = np.zeros((n, size)), np.zeros((size, width))
                a[r[mine], column[p[mine]] - first] = v[mine]
                for k in np.flatnonzero(often)[first : first + size]:
                    at = slice(start[k], start[k] + many[k])
                    b[column[k] - first, doc[at]] = y[at]
                out += a @ b
        r, p, v = r[~dense], p[~dense], v[~dense]
        ends = np.cumsum(many[p])
        at = 0
        while at < len(p):
            to = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + CELLS, side="right")))
            n_each = many[p[at:to]]
            where = np.arange(n_each.sum()) + np.repeat(start[p[at:to]] - (np.cumsum(n_each) - n_each), n_each)
            out += np.bincount(np.repeat(r[at:to], n_each) * width + doc[where], np.repeat(v[at:to], n_each) * y[where], n * width).reshape(n, width)
            at = to
        return out

    for first in range(0, len(left.ids), step):
        rows = slice(first, min(first + step, len(left.ids)))
        dot = summed(rows, x, y)
        r, c = np.nonzero(dot > 0 if positive else summed(rows, np.ones(len(x)), np.ones(len(y))) > 0)
        yield r + first, c, dot[r, c]


def _meet(weights: DataFrame, key: str, value: str, finish: Callable, ddl: str, extra: DataFrame | None = None) -> DataFrame:
    """Rows of ``finish`` over (left, right, strips) of every two blocks, strips as (rows of left, rows of right, dot), each pair once.

    ``weights``: a row (doc_id, key, value) per document and key; ``extra``: (doc_id, extra), a number for each document.
    """
    rows = settle(weights.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(key).alias("key"), F.col(value).cast("double").alias("x")).filter("key IS NOT NULL AND x IS NOT NULL"), "weights")
    # a key of one document meets nothing
    keys = settle(rows.groupBy("key").agg(F.count("*").alias("n")).filter("n > 1").select("key", F.monotonically_increasing_id().alias("id")), "keys")
    docs = rows.join(keys, "key").groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("id", "x"))).alias("c"))
    docs = docs.select("doc_id", F.lit(0).cast("long").alias("extra"), "c") if extra is None else docs.join(extra.select("doc_id", F.col("extra").cast("long").alias("extra")), "doc_id")
    docs = settle(docs.select("doc_id", "extra", F.col("c.id").alias("keys"), F.col("c.x").alias("xs")), "packed")
    n = docs.count()
    blocks = max(-(-n // MOST), min(BLOCKS, -(-n // LEAST)), 1)
    own, other = F.pmod(F.xxhash64("doc_id"), F.lit(blocks)), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long")))
    filed = docs.withColumn("own", own).withColumn("other", other)
    i, j = F.least("own", "other"), F.greatest("own", "other")
    filed = filed.select(i.alias("i"), j.alias("j"), F.when(F.col("own") == i, 0).otherwise(1).cast("long").alias("side"), "doc_id", "extra", "keys", "xs")

    def pairs(left: _Rows, right: _Rows, same: bool) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        for r, c, dot in _strips(left, right):
            if same:
                once = left.ids[r] < right.ids[c]
                r, c, dot = r[once], c[once], dot[once]
            yield r, c, dot

    def close(key: tuple | None, held: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sides = [[b for b in held if b.column("side")[0].as_py() == s] for s in (0, 1)]
        if key and key[0] == key[1]:
            sides[1] = sides[0]
        if sides[0] and sides[1]:
            left, right = _Rows(sides[0]), _Rows(sides[1])
            yield from finish(left, right, pairs(left, right, key[0] == key[1]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, now = [], None
        for batch in batches:
            if not batch.num_rows:
                continue
            at = np.column_stack([batch.column(c).to_numpy() for c in range(3)])
            cuts = [0, *(np.flatnonzero((at[1:] != at[:-1]).any(1)) + 1).tolist(), len(at)]
            for s, e in zip(cuts[:-1], cuts[1:], strict=True):
                if (key := tuple(at[s, :2].tolist())) != now:
                    yield from close(now, held)
                    held, now = [], key
                held.append(batch.slice(s, e - s))
        yield from close(now, held)

    order = ["i", "j", "side"]
    # one group a task where there are that many: groups are costly, their rows are few
    groups = blocks * (blocks + 1) // 2
    return filed.repartition(max(1, groups), "i", "j").sortWithinPartitions(*order).mapInArrow(run, ddl)


def dots(weights: DataFrame, key: str, value: str) -> DataFrame:
    """(a, b, dot) of all documents a < b that share a key."""
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("dot", pa.float64())])

    def finish(left: _Rows, right: _Rows, strips: Iterator) -> Iterator[pa.RecordBatch]:
        for r, c, dot in strips:
            for at in range(0, len(r), 1 << 18):
                x, y = left.ids[r[at : at + (1 << 18)]], right.ids[c[at : at + (1 << 18)]]
                yield pa.RecordBatch.from_arrays([pa.array(np.minimum(x, y)), pa.array(np.maximum(x, y)), pa.array(dot[at : at + (1 << 18)])], schema=schema)

    return _meet(weights, key, value, finish, "a long, b long, dot double")


def angles(weights: DataFrame, key: str, value: str, coded: DataFrame) -> DataFrame:
    """One row over all documents that share a key: the correlation of the Hamming distance of their codes with the angle of their weights, and the pairs."""
    schema = pa.schema([(c, pa.float64()) for c in ("pairs", "n", "h", "t", "hh", "tt", "ht")])
    norm = weights.groupBy("doc_id").agg(F.sqrt(F.sum(F.col(value) * F.col(value))).alias("norm"))
    unit = weights.join(norm, "doc_id").select("doc_id", key, F.when(F.col("norm") > 0, F.col(value) / F.col("norm")).otherwise(float("nan")).alias(value))

    def finish(left: _Rows, right: _Rows, strips: Iterator) -> Iterator[pa.RecordBatch]:
        got = np.zeros(len(schema))
        for r, c, dot in strips:
            got[0] += len(r)
            r, c, dot = (v[~np.isnan(dot)] for v in (r, c, dot))  # without weight there is no angle
            h = np.bitwise_count(left.extra[r].astype(np.uint64) ^ right.extra[c].astype(np.uint64)).astype(float)
            t = np.arccos(np.clip(dot, -1.0, 1.0))
            got[1:] += [len(h), h.sum(), t.sum(), h @ h, t @ t, h @ t]
        yield pa.RecordBatch.from_arrays([pa.array([x]) for x in got], schema=schema)

    sums = _meet(unit, key, value, finish, ", ".join(f"{c} double" for c in schema.names), coded.select("doc_id", F.col("code").alias("extra")))
    one = sums.agg(*[F.sum(c).alias(c) for c in schema.names])
    h, t, hh, tt, ht = (F.col(c) for c in schema.names[2:])
    n = F.nullif("n", F.lit(0.0))
    spread = F.sqrt((hh - h * h / n) * (tt - t * t / n))
    return one.select(F.when(spread > 0, (ht - h * t / n) / spread).alias("correlation"), F.coalesce(F.col("pairs").cast("long"), F.lit(0).cast("long")).alias("pairs"))
