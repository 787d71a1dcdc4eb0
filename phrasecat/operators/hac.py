"""Agglomerative clustering of binary codes under Hamming distance.

Equal codes are collapsed first (merges at distance 0 come first in any linkage).  A dendrogram over distinct codes keeps no
distances: it is exact for any number of codes, in time that grows with their square, shared by all tasks for average linkage
(``operators/linkage.py``), in one task for the others.  Single linkage at a
cut is connected components, distributed, for any number of codes.  ``sampled_clusters`` is the approximate way for any number and
any linkage; which one runs is chosen by name, never by size.
"""

from __future__ import annotations

from collections.abc import Iterator
from fractions import Fraction

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from phrasecat.operators import linkage as L
from phrasecat.operators.bits import bit_counts, to_clusters, unpacked
from phrasecat.sources.io import settle

#: Rows of distances that least and greatest linkage keep, a byte a code each.
ROWS = 1_024
#: Whole numbers below it are exact in single precision, and so are their sums.
EXACT = 1 << 24
#: Codes of the sample that ``sampled_clusters`` makes a dendrogram of.
SAMPLE = 6_000
#: Codes of one block of the distributed single linkage; a task holds two blocks.
BLOCK = 8_192
LINKAGES = ("average", "single", "complete")


def _plain(codes: np.ndarray, n_bits: int) -> np.ndarray:
    """Codes of ``n_bits`` as unsigned numbers, the shortest that hold them."""
    return (codes.astype(np.uint64) & np.uint64((1 << n_bits) - 1)).astype(np.uint32 if n_bits <= 32 else np.uint64)


class _Means:
    """Mean distances between clusters from their bit counts: no distance is kept, a cluster's distances are one matrix-vector product."""

    def __init__(self, codes: np.ndarray, weights: np.ndarray, n_bits: int, linkage: str):
        self.size = weights.astype(np.float64)
        self.ones = unpacked(codes, n_bits) * self.size[:, None]
        # the same in half the bytes, for sums that single precision holds
        self.short, self.largest, self.n_bits = self.ones.astype(np.float32), self.size.max(), n_bits

    def row(self, i: int) -> np.ndarray:
        p, n = self.ones[i], self.size[i]
        if self.n_bits * n * self.largest < EXACT:
            each = (self.short @ (n - 2 * p).astype(np.float32)).astype(np.float64)
        else:
            each = self.ones @ (n - 2 * p)
        return (self.size * p.sum() + each) / (n * self.size)  # whole numbers up to the division, so ties are exact

    def join(self, i: int, j: int) -> None:
        self.ones[i] += self.ones[j]
        self.short[i] = self.ones[i]
        self.size[i] += self.size[j]
        self.largest = max(self.largest, self.size[i])

    def keep(self, alive: np.ndarray) -> None:
        self.ones, self.short, self.size = self.ones[alive], self.short[alive], self.size[alive]


class _Extremes:
    """Least or greatest distances between clusters, found from their members' codes; rows of clusters of many codes are kept, some ROWS at most."""

    def __init__(self, codes: np.ndarray, weights: np.ndarray, n_bits: int, linkage: str):
        self.best, self.worst = (np.minimum, 255) if linkage == "single" else (np.maximum, 0)
        self.codes = _plain(codes, n_bits)
        self.many = max(64, len(codes) // ROWS)
        self.members = {i: self.codes[i : i + 1] for i in range(len(codes))}
        self.kept = {}  # position -> row of a large cluster
        self.label = np.arange(len(codes))
        self.keep(np.ones(len(codes), bool))

    def keep(self, alive: np.ndarray) -> None:
        place = np.cumsum(alive) - 1
        if hasattr(self, "root"):
            self.label = self.root[self.label]
        self.label = place[self.label]
        order = np.argsort(self.label, kind="stable")
        self.sorted, self.starts = self.codes[order], np.searchsorted(self.label[order], np.arange(alive.sum()))
        self.members = {int(place[i]): c for i, c in self.members.items()}
        self.kept = {int(place[i]): r[alive] for i, r in self.kept.items()}
        self.root, self.dead = np.arange(alive.sum()), []

    def row(self, i: int) -> np.ndarray:
        if i in self.kept:
            return self.kept[i].astype(np.float64)
        return self._found(self.members[i]).astype(np.float64)

    def _found(self, members: np.ndarray) -> np.ndarray:
        each = np.full(len(self.sorted), self.worst, np.uint8)
        for c in members:
            self.best(each, np.bitwise_count(self.sorted ^ c), out=each)
        out = self.best.reduceat(each, self.starts)
        if self.dead:
            self.best.at(out, self.root[self.dead], out[self.dead])
        return out

    def join(self, i: int, j: int) -> None:
        both = [self.members.pop(x, None) for x in (i, j)]
        if all(m is not None for m in both) and len(both[0]) + len(both[1]) <= self.many:
            self.members[i] = np.concatenate(both)
        else:
            rows = [self._found(m) if m is not None else self.kept.pop(x) for x, m in zip((i, j), both, strict=True)]
            self.kept[i] = self.best(*rows)
        for r in self.kept.values():
            r[i] = self.best(r[i], r[j])
        self.root[self.root == j] = i
        self.dead.append(j)


def agglomerate(codes: np.ndarray, weights: np.ndarray, linkage: str = "average", n_bits: int = 32) -> list[tuple[int, int, float, int]]:
    """Merges (left, right, height as a fraction of bits, size); leaves are 0..U-1 in code order, merge t makes U + t.

    Ties go to the smallest height, then the pair with the smallest first, then second, least code of its members.  A merged
    cluster is never nearer to a third than the nearer of its parts, so a cluster's least distance of an earlier step bounds the
    present one from below: the cluster of the least bound is measured again, and merged once its bound is its distance.  It is not
    measured twice while its nearest cluster stays as it was: others only move away, and come to be as near only if both their
    parts were (single linkage is left out: one part is enough there, which decides ties).
    """
    order = np.argsort(codes, kind="stable")
    codes, weights = codes[order], weights[order]
    u = len(codes)
    if u < 2:
        return []
    plain, low, near = _plain(codes, n_bits), np.empty(u), np.full(u, -1)
    for i in range(0, u, 256):
        part = np.bitwise_count(plain[i : i + 256, None] ^ plain)
        part[np.arange(len(part)), np.arange(i, i + len(part))] = 255
        low[i : i + 256] = part.min(1)
        if linkage != "single":
            near[i : i + 256] = part.argmin(1)
    between = (_Means if linkage == "average" else _Extremes)(codes, weights, n_bits, linkage)
    # clusters stand at the place of their least code, so the first minimum is the canonical one
    alive, label, size, out = np.ones(u, bool), np.arange(u), weights.astype(np.int64), []
    gone, asked, changed = 0, np.zeros(u, np.int64), np.zeros(u, np.int64)  # merges before a cluster's nearest was found, and before it became as it is
    while len(out) < u - 1:
        i = int(np.argmin(low))
        j = int(near[i])
        if j >= 0 and alive[j] and changed[j] <= asked[i]:
            least = low[i]
        else:
            row = between.row(i)
            row[~alive] = np.inf
            row[i] = np.inf
            least = row.min()
            j = int(np.flatnonzero(row <= least + 1e-12 * max(1.0, least))[0])
            if least > low[i] + 1e-12:
                low[i] = least
                if linkage != "single":
                    near[i], asked[i] = j, len(out)
                continue
        i, j = min(i, j), max(i, j)
        size[i] += size[j]
        out.append((int(label[i]), int(label[j]), least / n_bits, int(size[i])))
        between.join(i, j)
        label[i], low[i] = u + len(out) - 1, least
        alive[j], low[j] = False, np.inf
        near[i], changed[i] = -1, len(out)
        gone += 1
        if gone > max(64, len(alive) // 8):
            between.keep(alive)
            near = np.where((near >= 0) & alive[near], (np.cumsum(alive) - 1)[near], -1)[alive]
            low, label, size, asked, changed, alive, gone = low[alive], label[alive], size[alive], asked[alive], changed[alive], alive[alive], 0
    return out


def dendrogram(hist: DataFrame, linkage: str = "average", n_bits: int = 32, max_codes: int | None = None) -> DataFrame:
    """(step, left_id, right_id, height, size) of the distinct codes (code, weight), any number of them; refuses more than ``max_codes``, if given."""
    if max_codes is not None and hist.limit(max_codes + 1).count() > max_codes:
        raise ValueError(f"more than {max_codes} distinct codes: choose a sampled linkage, or single linkage at a cut")
    spark, ddl = hist.sparkSession, "step int, left_id long, right_id long, height double, size long"
    if linkage == "average":
        got = hist.select("code", F.col("weight").cast("long").alias("weight")).toArrow()  # a row per distinct code
        made = L.average(spark, got["code"].to_numpy(), got["weight"].to_numpy(), n_bits)
        return spark.createDataFrame(pa.table([pa.array(np.arange(len(made[0]), dtype=np.int32)), *map(pa.array, made)], names=["step", "left_id", "right_id", "height", "size"]), ddl)

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        got = [p for p in parts if len(p)]
        if got:
            pdf = pd.concat(got)
            m = agglomerate(pdf.code.to_numpy(), pdf.weight.to_numpy(), linkage, n_bits)
            yield pd.DataFrame([(t, *x) for t, x in enumerate(m)], columns=["step", "left_id", "right_id", "height", "size"])

    return hist.coalesce(1).mapInPandas(run, ddl)


def _cut(hist: DataFrame, dendro: DataFrame, keep) -> DataFrame:
    """(code, cluster): clusters numbered from 1 by their least code, after applying the merges that ``keep`` picks."""
    merges = dendro.orderBy("step").toArrow()  # a row per merge of distinct codes
    left, right = (merges[c].to_pylist() for c in ("left_id", "right_id"))
    codes = np.sort(hist.select("code").toArrow()["code"].to_numpy())
    parent = list(range(len(codes) + len(left)))

    def root(x: int) -> int:
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for t in keep(merges["height"].to_numpy()).tolist():
        parent[root(left[t])] = len(codes) + t
        parent[root(right[t])] = len(codes) + t
    roots = [root(i) for i in range(len(codes))]
    number = {r: k + 1 for k, r in enumerate(dict.fromkeys(roots))}
    return hist.sparkSession.createDataFrame(pd.DataFrame({"code": codes.astype("int64"), "cluster": [number[r] for r in roots]}), "code long, cluster int")


def cut_distance(hist: DataFrame, dendro: DataFrame, cut: float) -> DataFrame:
    return _cut(hist, dendro, lambda height: np.flatnonzero(height <= cut + 1e-12))


def cut_k(hist: DataFrame, dendro: DataFrame, k: int) -> DataFrame:
    """Exactly k clusters (fewer only if there are fewer codes): the k - 1 highest merges are left out."""
    return _cut(hist, dendro, lambda height: np.sort(np.argsort(height, kind="stable")[: max(0, len(height) + 1 - k)]))


def spanning(codes: np.ndarray, bits: int) -> list[tuple[int, int]]:
    """Edges of a spanning forest of the codes within ``bits`` of each other: every code looks only at those not reached yet."""
    out, rest = [], codes
    while len(rest):
        todo, rest = [rest[0]], rest[1:]
        while todo and len(rest):
            one = todo.pop()
            near = np.bitwise_count(rest ^ one) <= bits
            if near.any():
                found = rest[near]
                out += [(int(one), int(x)) for x in found]
                todo += list(found)
                rest = rest[~near]
    return out


def _forest(bits: int):
    """Rows (bucket, i, j, code), sorted by the first three -> forest edges of each group."""
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])

    def close(codes: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        edges = spanning(np.concatenate(codes), bits) if codes else []
        if edges:
            yield pa.RecordBatch.from_arrays([pa.array([a for a, _ in edges], pa.int64()), pa.array([b for _, b in edges], pa.int64())], schema=schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, key = [], None
        for batch in batches:
            keys = np.column_stack([batch.column(i).to_numpy() for i in range(3)])
            codes = batch.column(3).to_numpy()
            cuts = [0, *(np.flatnonzero((keys[1:] != keys[:-1]).any(1)) + 1).tolist(), len(codes)] if len(codes) else [0]
            for s, e in zip(cuts[:-1], cuts[1:], strict=True):
                if (now := tuple(keys[s].tolist())) != key:
                    yield from close(held)
                    held, key = [], now
                held.append(codes[s:e])
        yield from close(held)

    return run


def forest_edges(hist: DataFrame, bits: int, n_bits: int = 32) -> DataFrame:
    """(a, b): edges that connect all codes within ``bits`` of each other, few of them redundant, no list of pairs.

    Codes meet in the buckets of an equal band where the bands prune (bits + 1 of them, up to 3 bits), else in one bucket;
    a bucket of more than BLOCK codes is split in blocks by hash, and every two blocks meet in one task.
    """
    code = F.col("code")
    if bits <= 3:
        cut = [round(i * n_bits / (bits + 1)) for i in range(bits + 2)]
        band = lambda i: F.shiftrightunsigned(code, cut[i]).bitwiseAND(F.lit((1 << (cut[i + 1] - cut[i])) - 1))
        filed = hist.select("code", F.explode(F.array(*[F.xxhash64(F.lit(i), band(i)) for i in range(bits + 1)])).alias("bucket"))
    else:
        filed = hist.select("code", F.lit(0).cast("long").alias("bucket"))
    sizes = filed.groupBy("bucket").agg(F.ceil(F.count("*") / BLOCK).cast("long").alias("blocks"), F.count("*").alias("n")).filter("n > 1").drop("n")
    met = filed.join(F.broadcast(sizes) if bits > 3 else sizes, "bucket")
    own, other = F.pmod(F.xxhash64("code"), F.col("blocks")), F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1))
    rows = met.withColumn("own", own).withColumn("other", other).select("bucket", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "code")
    return rows.repartition("bucket", "i", "j").sortWithinPartitions("bucket", "i", "j").mapInArrow(_forest(bits), "a long, b long")


def single_link_components(hist: DataFrame, cut: float, n_bits: int = 32, most_rounds: int = 50) -> DataFrame:
    """(code, cluster): single linkage at a cut; cluster is the least code reached, by min-label rounds with pointer jumps."""
    bits = int(Fraction(str(cut)) * n_bits)
    near = forest_edges(hist, bits, n_bits)
    near = settle(near.union(near.select("b", "a")), "near")
    state = settle(hist.select("code", F.col("code").alias("cluster")), "components")
    for _ in range(most_rounds):
        offer = near.join(state, near.b == state.code).groupBy("a").agg(F.min("cluster").alias("low"))
        new = state.join(offer, state.code == offer.a, "left").select("code", F.least("cluster", F.coalesce("low", "cluster")).alias("next"), "cluster")
        jump = new.select(F.col("code").alias("next"), F.col("next").alias("far"))
        step = settle(new.join(jump, "next").select("code", F.least("next", "far").alias("cluster"), F.col("cluster").alias("old")), "components")
        state = step.select("code", "cluster")
        if step.filter("cluster != old").isEmpty():
            return state
    raise RuntimeError(f"single linkage did not settle in {most_rounds} rounds")


def sampled_clusters(hist: DataFrame, cut: float, linkage: str = "average", n_bits: int = 32, sample: int = SAMPLE, seed: int = 42) -> DataFrame:
    """(code, cluster) for any number of codes, approximate: a dendrogram of ``sample`` codes picked by hash is cut, every code
    goes to the cluster of least mean distance (bit-frequency prototypes, ties to the smaller number) if that is within the cut,
    and the codes that are left start again, until none is.  Each round opens at least one cluster."""
    left, first, out = settle(hist.select("code", "weight"), "codes"), 0, None
    while True:
        few = settle(left.orderBy(F.xxhash64(F.lit(seed), "code"), "code").limit(sample), "sample")
        mine = few.join(cut_distance(few, settle(dendrogram(few, linkage, n_bits, sample), "dendrogram"), cut), "code").withColumn("cluster", F.col("cluster") + first)
        mine = settle(mine.select("code", "weight", "cluster"), "sampled")
        far = to_clusters(left.withColumn("cluster", F.lit(None).cast("long")), settle(bit_counts(mine, n_bits, "weight"), "bits"), n_bits)
        own = mine.select("code", F.col("cluster").alias("mine"))
        found = far.join(own, "code", "left").select("code", F.coalesce("mine", F.when(F.col("distance") <= cut * n_bits + 1e-9, F.col("near"))).cast("int").alias("cluster"))
        found = settle(found, "found")
        done = found.filter("cluster IS NOT NULL")
        out = done if out is None else out.unionByName(done)
        left = settle(left.join(found.filter("cluster IS NULL").select("code"), "code"), "left")
        if left.isEmpty():
            return out
        first = done.agg(F.max("cluster")).first()[0]


def assign(coded: DataFrame, clusters: DataFrame) -> DataFrame:
    """(doc_id, code, cluster)."""
    return coded.select("doc_id", "code").join(clusters, "code")


def cophenetic(hist: DataFrame, dendro: DataFrame) -> DataFrame:
    """(code, step, height): for each distinct code the first merge it takes part in, with its height."""
    codes = np.sort(hist.select("code").distinct().toArrow()["code"].to_numpy())
    merges = dendro.orderBy("step").toArrow()
    sides = np.column_stack([merges[c].to_numpy() for c in ("left_id", "right_id")])
    at, side = np.nonzero(sides < len(codes))
    rows = {"code": codes[sides[at, side]].astype(np.int64), "step": merges["step"].to_numpy()[at], "height": merges["height"].to_numpy()[at]}
    return hist.sparkSession.createDataFrame(pa.table(rows), "code long, step int, height double")


def cophenetic_matrix(hist: DataFrame, dendro: DataFrame) -> DataFrame:
    """(a, b, height) of codes a < b: the height of the merge that first joins them.  All pairs: for small histograms."""
    codes = np.sort(hist.select("code").toPandas().code.to_numpy())
    members, rows = {i: [int(c)] for i, c in enumerate(codes)}, []
    for t, m in enumerate(dendro.orderBy("step").toPandas().itertuples()):
        left, right = members.pop(m.left_id), members.pop(m.right_id)
        rows += [(min(a, b), max(a, b), float(m.height)) for a in left for b in right]
        members[len(codes) + t] = left + right
    return hist.sparkSession.createDataFrame(rows, "a long, b long, height double")


def newick(hist: DataFrame, dendro: DataFrame) -> str:
    """The dendrogram as a tree string with branch lengths, for plotting tools; leaves are codes."""
    codes = np.sort(hist.select("code").toPandas().code.to_numpy())
    nodes = {i: (str(int(c)), 0.0) for i, c in enumerate(codes)}
    for t, m in enumerate(dendro.orderBy("step").toPandas().itertuples()):
        (a, ha), (b, hb) = nodes.pop(m.left_id), nodes.pop(m.right_id)
        nodes[len(codes) + t] = (f"({a}:{m.height - ha:.6f},{b}:{m.height - hb:.6f})", float(m.height))
    return "(" + ",".join(x for x, _ in nodes.values()) + ");" if len(nodes) != 1 else next(iter(nodes.values()))[0] + ";"


def leaf_colours(hist: DataFrame, dendro: DataFrame, clusters: DataFrame) -> DataFrame:
    """(place, code, cluster, height): leaves in the order a drawn tree shows them, with the cluster that colours them."""
    codes = np.sort(hist.select("code").toArrow()["code"].to_numpy())
    merges = dendro.orderBy("step").toArrow()
    left, right, high = (merges[c].to_numpy() for c in ("left_id", "right_id", "height"))
    u = len(codes)
    height, head, after = np.full(u, np.nan), list(range(u)), [-1] * u  # leaves of a node are a chain
    for side in (left, right):
        height[side[side < u]] = high[side < u]
    last, apart = list(range(u)), set(range(u))
    for t, (a, b) in enumerate(zip(left.tolist(), right.tolist(), strict=True)):
        after[last[a]] = head[b]
        head.append(head[a])
        last.append(last[b])
        apart -= {a, b}
        apart.add(u + t)
    leaves = []
    for node in sorted(apart):
        x = head[node]
        while x >= 0:
            leaves.append(x)
            x = after[x]
    rows = pa.table({"place": pa.array(np.arange(u, dtype=np.int32)), "code": codes[leaves].astype(np.int64), "height": pa.array(height[leaves], mask=np.isnan(height[leaves]))})
    drawn = hist.sparkSession.createDataFrame(rows, "place int, code long, height double")
    return drawn.join(clusters, "code").select("place", "code", "cluster", "height")
