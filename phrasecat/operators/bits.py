"""Distances of binary codes to clusters, from the clusters' bit counts, as matrix products per Arrow batch.

A cluster is its size and how many of its members have each bit; the summed Hamming distance of a code to all members is
linear in those.  Counts of at most CLUSTERS clusters go to a task at a time (a block), so rows are never multiplied by
clusters; more clusters take more blocks, whose answers meet in one aggregate.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Clusters of one block: their counts are CLUSTERS x (bits + 2) numbers, some 6 MB for 32 bits.
CLUSTERS = 20_000
#: Cells of a distance matrix made at a time.
CELLS = 1 << 22


def bit_counts(coded: DataFrame, n_bits: int = 32, weight: str | None = None) -> DataFrame:
    """(cluster, n, p0..): members of each cluster and how many have each bit, in one aggregate; ``weight``: rows stand for so many."""
    w = F.col(weight) if weight else F.lit(1)
    return coded.groupBy("cluster").agg(F.sum(w).cast("long").alias("n"), *[F.sum(F.shiftright("code", b).bitwiseAND(F.lit(1)) * w).cast("long").alias(f"p{b}") for b in range(n_bits)])


def unpacked(codes: np.ndarray, n_bits: int) -> np.ndarray:
    """(codes, bits) of 0 and 1."""
    return ((codes[:, None].astype(np.uint64) >> np.arange(n_bits, dtype=np.uint64)) & np.uint64(1)).astype(np.float64)


def _blocks(counts: DataFrame, n_bits: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(clusters, sizes, ones) of the clusters in order, a block at a time."""
    last = None
    while True:
        part = counts if last is None else counts.filter(F.col("cluster") > last)
        got = part.orderBy("cluster").limit(CLUSTERS).toArrow()
        if not got.num_rows:
            return
        ids = got["cluster"].to_numpy()
        yield ids, got["n"].to_numpy().astype(np.float64), np.column_stack([got[f"p{b}"].to_numpy() for b in range(n_bits)]).astype(np.float64)
        if got.num_rows < CLUSTERS:
            return
        last = ids[-1].item()


def to_clusters(codes: DataFrame, counts: DataFrame, n_bits: int = 32) -> DataFrame:
    """For rows (code, cluster): (code, cluster, n, own, near, distance).

    ``own``: summed distance to the members of the row's cluster, of size ``n`` (null without one); ``near``, ``distance``: the
    other cluster of the smallest mean distance (ties: the smaller number), and that mean.  A null cluster has no own one.
    ``counts`` should be settled: it is read a block at a time.
    """
    ddl = "code long, cluster long, n long, own double, near long, distance double"
    schema = pa.schema([("code", pa.int64()), ("cluster", pa.int64()), ("n", pa.int64()), ("own", pa.float64()), ("near", pa.int64()), ("distance", pa.float64())])
    rows = codes.select("code", F.col("cluster").cast("long").alias("cluster"))

    def against(ids: np.ndarray, sizes: np.ndarray, ones: np.ndarray):
        ids = ids.astype(np.int64)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            step = max(1, CELLS // len(ids))
            for batch in batches:
                for at in range(0, batch.num_rows, step):
                    part = batch.slice(at, step)
                    bits = unpacked(part.column(0).to_numpy(), n_bits)
                    total = bits @ (sizes[:, None] - ones).T + (1 - bits) @ ones.T
                    mine = part.column(1).fill_null(np.iinfo(np.int64).min).to_numpy()
                    place = np.minimum(np.searchsorted(ids, mine), len(ids) - 1)
                    has = ids[place] == mine
                    line = np.arange(len(mine))
                    own, n = total[line, place], sizes[place].astype(np.int64)
                    mean = total / sizes
                    mean[line[has], place[has]] = np.inf
                    near = mean.argmin(1)
                    far = mean[line, near]
                    none = ~np.isfinite(far)
                    yield pa.RecordBatch.from_arrays(
                        [part.column(0), part.column(1), pa.array(n, mask=~has), pa.array(own, mask=~has), pa.array(ids[near], mask=none), pa.array(far, mask=none)], schema=schema
                    )

        return run

    parts = [rows.mapInArrow(against(*block), ddl) for block in _blocks(counts, n_bits)]
    if not parts:
        return rows.select("code", "cluster", *[F.lit(None).cast(t).alias(c) for c, t in (("n", "long"), ("own", "double"), ("near", "long"), ("distance", "double"))])
    if len(parts) == 1:
        return parts[0]
    best = F.min(F.when(F.col("near").isNotNull(), F.struct("distance", "near")))
    g = reduce(DataFrame.unionByName, parts).groupBy("code", "cluster").agg(F.max("n").alias("n"), F.max("own").alias("own"), best.alias("m"))
    return g.select("code", "cluster", "n", "own", F.col("m.near").alias("near"), F.col("m.distance").alias("distance"))
