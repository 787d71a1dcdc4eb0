"""Binary codes of weighted phrases, their distances, histograms, near pairs and locality."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from phrasecat.operators import pairs

SCALE = 1_000_000  # weights are rounded to millionths, so votes are exact and their order is irrelevant
#: Codes of one block of a search for near pairs; a task holds two blocks.
BLOCK = 16_384
#: Cells of a distance matrix made at a time.
CELLS = 1 << 22


def feature_bit(phrase_hash: str, kind: str, b: int) -> Column:
    """Bit b of a phrase's hash: of one 64-bit number, or of the 32-bit halves h0, h1 of an md5."""
    if kind == "xxhash64":
        return F.shiftright(phrase_hash, b).bitwiseAND(F.lit(1))
    return F.shiftright(f"{phrase_hash}{b // 32}", b % 32).bitwiseAND(F.lit(1))


def codes(features: DataFrame, n_bits: int = 32, kind: str = "xxhash64", weight: str = "score") -> DataFrame:
    """(doc_id, code): bit b is set iff the weights of phrases with bit b outweigh the others; B sums in one aggregate.

    ``xxhash64`` is the production hash; ``md5`` gives the same codes in other engines.
    """
    w = F.round(F.col(weight) * SCALE).cast("decimal(20,0)").cast("long").alias("w")
    if kind == "xxhash64":
        hashes = [F.xxhash64("phrase").alias("h")]
    else:
        hashes = [F.conv(F.substring(F.md5("phrase"), 8 * i + 1, 8), 16, 10).cast("long").alias(f"h{i}") for i in range(-(-n_bits // 32))]
    votes = features.select("doc_id", *hashes, w).groupBy("doc_id").agg(
        *[F.sum(F.when(feature_bit("h", kind, b) == 1, F.col("w")).otherwise(-F.col("w"))).alias(f"v{b}") for b in range(n_bits)]
    )
    bits = [F.when(F.col(f"v{b}") > 0, F.shiftleft(F.lit(1).cast("long"), b)).otherwise(F.lit(0).cast("long")) for b in range(n_bits)]
    return votes.select("doc_id", reduce(lambda x, y: x.bitwiseOR(y), bits).alias("code"))


def dense_codes(vectors: DataFrame, column: str, n_bits: int = 32, id_col: str = "doc_id") -> DataFrame:
    """(doc_id, code) of dense vectors: bit b is the sign of a sum with signs drawn per (bit, dimension) by hash."""
    x = F.transform(F.coalesce(column, F.array().cast("array<float>")), lambda v: v.cast("double"))

    def total(b: int) -> Column:
        signed = F.transform("x", lambda v, i: F.when(F.xxhash64(F.lit(b), i).bitwiseAND(F.lit(1)) == 1, v).otherwise(-v))
        return F.aggregate(signed, F.lit(0.0), lambda s, v: s + v)

    bits = [F.when(total(b) > 0, F.shiftleft(F.lit(1).cast("long"), b)).otherwise(F.lit(0).cast("long")) for b in range(n_bits)]
    return vectors.select(F.col(id_col).alias("doc_id"), x.alias("x")).select("doc_id", reduce(lambda p, q: p.bitwiseOR(q), bits).alias("code"))


def with_empty(coded: DataFrame, corpus: DataFrame) -> DataFrame:
    """All documents of the corpus: those without phrases get code 0 and are flagged."""
    return corpus.select("doc_id").join(coded, "doc_id", "left").select("doc_id", F.coalesce("code", F.lit(0).cast("long")).alias("code"), F.col("code").isNull().alias("is_empty"))


def hamming(a: Column, b: Column) -> Column:
    return F.bit_count(a.bitwiseXOR(b))


def histogram(coded: DataFrame) -> DataFrame:
    """(code, weight): distinct codes; clustering needs no more."""
    return coded.groupBy("code").agg(F.count("*").alias("weight"))


def _pairs(bits: int, n_bits: int, cut: list[int]):
    """Rows (band, value, i, j, side, code), sorted by the first four -> pairs within ``bits`` of each group's two blocks.

    A pair is given by the first band that it agrees in, so none comes twice.
    """
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("distance", pa.int32())])
    short = np.uint32 if n_bits <= 32 else np.uint64

    def close(key: tuple, held: list[tuple[np.ndarray, np.ndarray]]) -> Iterator[pa.RecordBatch]:
        if not held:
            return
        side, codes = (np.concatenate(x) for x in zip(*held, strict=True))
        left, right = codes[side == 0], codes[side == 1] if key[2] != key[3] else codes
        x, y = left.astype(np.uint64).astype(short), right.astype(np.uint64).astype(short)
        step = max(1, CELLS // max(1, len(y)))
        for at in range(0, len(x), step):
            apart = np.bitwise_count(x[at : at + step, None] ^ y)
            r, c = np.nonzero(apart <= bits)
            one, two, d = left[r + at], right[c], apart[r, c]
            keep = one < two if key[2] == key[3] else one != two
            differ = (one ^ two).astype(np.uint64)
            for t in range(key[0]):
                keep &= (differ >> np.uint64(cut[t])) & np.uint64((1 << (cut[t + 1] - cut[t])) - 1) != 0
            if keep.any():
                one, two = one[keep], two[keep]
                yield pa.RecordBatch.from_arrays([pa.array(np.minimum(one, two)), pa.array(np.maximum(one, two)), pa.array(d[keep].astype(np.int32))], schema=schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, key = [], None
        for batch in batches:
            keys = np.column_stack([batch.column(i).to_numpy() for i in range(4)])
            side, codes = batch.column(4).to_numpy(), batch.column(5).to_numpy()
            cuts = [0, *(np.flatnonzero((keys[1:] != keys[:-1]).any(1)) + 1).tolist(), len(codes)] if len(codes) else [0]
            for s, e in zip(cuts[:-1], cuts[1:], strict=True):
                if (now := tuple(keys[s].tolist())) != key:
                    yield from close(key, held)
                    held, key = [], now
                held.append((side[s:e], codes[s:e]))
        yield from close(key, held)

    return run


def near_pairs(hist: DataFrame, bits: int, n_bits: int = 32, method: str = "bands") -> DataFrame:
    """(a, b, distance) of distinct codes within ``bits``.

    ``bands``: codes that differ in t bits agree in one of t + 1 bands, so pairs meet by an equal band; it prunes only when
    t is far below the code length.  ``all``: every pair.  Either way codes that are to meet are split in blocks of some BLOCK by
    hash, every two blocks meet in one task as arrays, and only the pairs found leave it.
    """
    n = bits + 1 if method == "bands" else 1
    cut = [round(i * n_bits / n) for i in range(n + 1)]
    # equal bits: compared as they stand in place, so bands of any width fit a long
    held = lambda i: F.lit(((1 << cut[i + 1]) - (1 << cut[i])) - (1 << 64) * (cut[i + 1] > 63)).cast("long")
    value = lambda i: F.col("code").bitwiseAND(held(i)) if method == "bands" else F.lit(0).cast("long")
    filed = hist.select("code", F.explode(F.array(*[F.struct(F.lit(i).cast("long").alias("band"), value(i).alias("value")) for i in range(n)])).alias("x")).select("x.band", "x.value", "code")
    sizes = filed.groupBy("band", "value").agg(F.ceil(F.count("*") / BLOCK).cast("long").alias("blocks"), F.count("*").alias("n")).filter("n > 1").drop("n")
    few = sum(1 << min(40, cut[i + 1] - cut[i]) for i in range(n)) <= 10_000 or method != "bands"
    met = filed.join(F.broadcast(sizes) if few else sizes, ["band", "value"])
    own, other = F.pmod(F.xxhash64("code"), F.col("blocks")), F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1))
    rows = met.withColumn("own", own).withColumn("other", other)
    i, j = F.least("own", "other"), F.greatest("own", "other")
    rows = rows.select("band", "value", i.alias("i"), j.alias("j"), F.when(F.col("own") == i, 0).otherwise(1).cast("long").alias("side"), "code")
    order = ["band", "value", "i", "j"]
    return rows.repartition(*order).sortWithinPartitions(*order).mapInArrow(_pairs(bits, n_bits, cut), "a long, b long, distance int")


def locality(features: DataFrame, coded: DataFrame, share: float = 0.05, seed: int = 42) -> DataFrame:
    """One row: correlation of code distance with the angle between feature vectors, over sampled documents' pairs that share a phrase."""
    ids = coded.filter(F.pmod(F.xxhash64(F.lit(seed), F.col("doc_id")), F.lit(10_000)) < int(share * 10_000))
    f = features.join(ids.select("doc_id"), "doc_id").select("doc_id", "phrase", F.col("score").alias("x"))
    return pairs.angles(f, "phrase", "x", ids)
