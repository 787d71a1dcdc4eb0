"""MinHash near-duplicates by a multi-index Hamming join.

1. A document's set of five-word shingles gives a MinHash signature of ``SYMBOLS`` symbols of 16 bits;
   equal sets are one node.
2. Two sets of Jaccard similarity 0.85 differ in about 15 % of the symbols; signatures within ``DISTANCE``
   symbols are candidates.  The signature is split into ``CHUNKS`` parts; by the pigeonhole principle two such
   signatures differ in at most ``DISTANCE // CHUNKS`` symbols of some part, so every part is filed under all its
   variants with that many symbols left out, and *every* pair within the distance meets in some bucket.
3. Within a bucket a spanning forest of the pairs within the distance is found: no bucket's pairs are ever
   written out.  A bucket beyond ``BLOCK`` members is cut into blocks and each pair of blocks is a task of its own.
4. The forests' components hold all candidates; inside each, full shingle sets are compared (again in blocks)
   and a spanning forest of the confirmed links gives the final components.

Defined results: null text counts as empty; an empty set has no links, n_shingles 0, its own doc_id as component;
a null doc_id is never linked (component null, kept true); rows that repeat a doc_id are one document of several
texts and share its component; ties go to the smaller doc_id; an empty table gives an empty table.  doc_id is an
integer or a string of one; other ids are to be numbered first.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from phrasecat.llm.shared import arrow_schema, components, from_columns, pieces, stored, texts_of
from phrasecat.llm.textbytes import grouped, mix, shingle_sets

SYMBOLS, DISTANCE, CHUNKS = 32, 15, 8
LINK = (100, 85)  # 100 * intersection >= 85 * union
BLOCK = 4096  # members of a block
BLOCK_SHINGLES = 400_000  # shingles of a block, where full sets are compared

_A = (mix(np.arange(1, SYMBOLS + 1, dtype=np.uint64) * np.uint64(0x5851F42D4C957F2D)) >> np.uint64(32)).astype(np.uint32) | np.uint32(1)
_B = (mix(np.arange(101, SYMBOLS + 101, dtype=np.uint64)) >> np.uint64(32)).astype(np.uint32)


def signatures(sets: list[np.ndarray]) -> np.ndarray:
    """(sets, SYMBOLS) 16-bit symbols; each set has at least one member."""
    flat = (np.concatenate(sets) >> np.uint64(32)).astype(np.uint32)
    at = np.cumsum([0, *(len(s) for s in sets[:-1])])
    out = np.empty((len(sets), SYMBOLS), np.uint16)
    with np.errstate(over="ignore"):
        for j in range(SYMBOLS):
            low = np.minimum.reduceat(flat * _A[j] + _B[j], at)
            out[:, j] = (low * np.uint32(0x9E3779B1)) >> np.uint32(16)
    return out


def set_digest(shingles: np.ndarray) -> bytes:
    return hashlib.blake2b(shingles.tobytes(), digest_size=16).digest()


def signed(docs: DataFrame) -> DataFrame:
    """doc_id, node (digest of the set, null if empty), n_shingles, sig."""
    ddl = f"doc_id {dict(docs.dtypes)['doc_id']}, node binary, n_shingles long, sig binary"
    schema = arrow_schema(docs.sparkSession, ddl)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            texts = [t.encode("utf-8", "surrogatepass") for t in batch.column(1).to_pylist()]
            for a, z in grouped([len(t) for t in texts], 1 << 21):
                sets = shingle_sets(texts[a:z])
                full = [s for s in sets if len(s)]
                sig = iter(signatures(full).astype("<u2") if full else ())
                yield from_columns(
                    [batch.column(0).slice(a, z - a), [set_digest(s) if len(s) else None for s in sets], [len(s) for s in sets], [next(sig).tobytes() if len(s) else None for s in sets]],
                    schema,
                )

    return texts_of(docs).mapInArrow(run, ddl)


def bucket_keys(sig: Column, symbols: int = SYMBOLS, distance: int = DISTANCE, chunks: int = CHUNKS) -> Column:
    """All keys a signature is filed under: each chunk with every choice of its allowed errors left out."""
    size, errors, keys = symbols // chunks, distance // chunks, []
    for c in range(chunks):
        for kept in combinations(range(c * size, (c + 1) * size), size - errors):
            parts = [F.substring(sig, 2 * k + 1, 2) for k in kept]
            keys.append(F.xxhash64(F.lit(len(keys)), F.concat(*parts)))
    return F.array(*keys)


def spanning_forest(n: int, near: Callable[[int, np.ndarray], np.ndarray]) -> list[tuple[int, int]]:
    """Edges of a spanning forest of the graph whose neighbours among ``rest`` are ``near(i, rest)``.

    Each item is expanded once against what is still unreached, so edges number less than n.
    """
    edges: list[tuple[int, int]] = []
    rest = np.arange(n)
    while len(rest) > 1:
        queue, rest = [int(rest[0])], rest[1:]
        while queue and len(rest):
            i = queue.pop()
            hit = near(i, rest)
            found = rest[hit].tolist()
            edges += [(i, f) for f in found]
            queue += found
            rest = rest[~hit]
    return edges


def sorted_groups(batches: Iterator[pa.RecordBatch], keys: int) -> Iterator[tuple[pa.Table, np.ndarray]]:
    """Complete groups of rows sorted by the first ``keys`` columns: a table of several, and where each begins (and the end)."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        if held and _last(held[-1], keys) == _last(batch, keys):  # the whole batch may continue the group: wait
            held.append(batch)
            continue
        table = pa.Table.from_batches([*held, batch])
        at = _starts(table, keys)
        yield table.slice(0, at[-1]), at
        held = table.slice(at[-1]).combine_chunks().to_batches()
    if held:
        table = pa.Table.from_batches(held)
        yield table, np.r_[_starts(table, keys), table.num_rows]


def _last(batch: pa.RecordBatch, keys: int) -> tuple:
    return tuple(batch.column(k)[batch.num_rows - 1].as_py() for k in range(keys))


def _starts(table: pa.Table, keys: int) -> np.ndarray:
    new = np.zeros(table.num_rows, bool)
    new[0] = True
    for k in range(keys):
        v = table.column(k).to_numpy()
        new[1:] |= v[1:] != v[:-1]
    return np.flatnonzero(new)


def near_by_signature(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (key, i, j, rep, sig) sorted by bucket and block pair -> forest edges (a, b) of pairs within DISTANCE."""
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])
    for table, at in sorted_groups(batches, 3):
        if not table.num_rows:
            continue
        rep = table.column("rep").to_numpy()
        sig = np.frombuffer(b"".join(table.column("sig").to_pylist()), "<u2").reshape(-1, SYMBOLS)
        n, at = np.diff(at), at[:-1]
        two = at[n == 2]
        two = two[(sig[two] != sig[two + 1]).sum(1) <= DISTANCE]
        edges = [np.stack([rep[two], rep[two + 1]], 1)]
        for s, size in zip(at[n > 2].tolist(), n[n > 2].tolist(), strict=True):
            mine = sig[s : s + size]
            found = spanning_forest(size, lambda i, rest, mine=mine: (mine[rest] != mine[i]).sum(1) <= DISTANCE)
            if found:
                edges.append(rep[s : s + size][np.array(found)])
        out = np.concatenate(edges)
        out = np.unique(np.sort(out[out[:, 0] != out[:, 1]], axis=1), axis=0)
        yield from_columns([out[:, 0], out[:, 1]], schema)


class Overlaps:
    """Exact links of one set to others: members are marked, and marks counted over the others' flat members."""

    def __init__(self, sets: list[np.ndarray]):
        self.sizes = np.array([len(s) for s in sets], np.int64)
        _, flat = np.unique(np.concatenate(sets), return_inverse=True)
        self.sets = np.split(flat.astype(np.int32), np.cumsum(self.sizes)[:-1])
        self.mark = np.zeros(int(flat.max()) + 1, np.uint8)
        self.held: np.ndarray | None = None

    def near(self, i: int, rest: np.ndarray) -> np.ndarray:
        if self.held is None or len(rest) * 2 < len(self.held) or not len(self.held):
            self.held, self.flat = rest, np.concatenate([self.sets[k] for k in rest])
            self.at = np.r_[0, np.cumsum(self.sizes[rest])[:-1]]
        self.mark[self.sets[i]] = 1
        both = np.add.reduceat(self.mark[self.flat], self.at, dtype=np.int64)[np.searchsorted(self.held, rest)]
        self.mark[self.sets[i]] = 0
        return LINK[0] * both >= LINK[1] * (self.sizes[i] + self.sizes[rest] - both)


def near_by_sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (root, i, j, rep, members) sorted by candidate group and block pair -> forest edges (a, b) of confirmed links."""
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])
    for table, at in sorted_groups(batches, 3):
        rep = table.column("rep").to_numpy() if table.num_rows else None
        for s, e in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
            if e - s < 2:
                continue
            sets = [np.frombuffer(m, "<u8") for m in table.column("members").slice(s, e - s).to_pylist()]
            found = spanning_forest(e - s, Overlaps(sets).near)
            if found:
                pairs = np.sort(rep[s:e][np.array(found)], axis=1)
                yield from_columns([pairs[:, 0], pairs[:, 1]], schema)


def _block_pairs(df: DataFrame, blocks: str) -> DataFrame:
    """Each row once for every pair of blocks that holds its own (once if its group is one block), as columns i, j."""
    own = F.when(F.col(blocks) > 1, F.pmod(F.xxhash64("rep"), F.col(blocks))).otherwise(F.lit(0).cast("long"))
    other = F.explode(F.sequence(F.lit(0).cast("long"), F.col(blocks) - 1))
    return df.withColumn("own", own).withColumn("other", other).withColumn("i", F.least("own", "other")).withColumn("j", F.greatest("own", "other"))


def candidate_groups(reps: DataFrame) -> DataFrame:
    """(node, root): components of the graph of signatures within the distance."""
    filed = reps.select("rep", F.explode(bucket_keys(F.col("sig"))).alias("key"))
    shared = filed.groupBy("key").agg(F.count("*").alias("n")).filter("n > 1")
    met = filed.join(shared, "key").withColumn("blocks", F.ceil(F.col("n") / BLOCK).cast("long"))
    rows = _block_pairs(met.join(reps.select("rep", "sig"), "rep"), "blocks").select("key", "i", "j", "rep", "sig")
    edges = rows.repartition("key", "i", "j").sortWithinPartitions("key", "i", "j").mapInArrow(near_by_signature, "a long, b long")
    return components(edges, "near-candidates")


def confirmed(docs: DataFrame, reps: DataFrame, groups: DataFrame) -> DataFrame:
    """(node, root): components of the links confirmed on full sets inside the candidate groups."""
    members = groups.withColumnRenamed("node", "rep").join(reps.select("rep", "n_shingles"), "rep")
    weight = members.groupBy("root").agg(F.sum("n_shingles").alias("w"), F.count("*").alias("c"))
    weight = weight.select("root", F.greatest(F.ceil(F.col("w") / BLOCK_SHINGLES), F.ceil(F.col("c") / BLOCK)).cast("long").alias("blocks"))
    placed = members.select("rep", "root").distinct().join(weight, "root")
    texts = texts_of(docs).join(placed, F.col("doc_id") == F.col("rep")).select("root", "blocks", "rep", "text")

    def sets_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("root", pa.int64()), ("blocks", pa.int64()), ("rep", pa.int64()), ("members", pa.binary())])
        for batch in pieces(batches):
            raw = [t.encode("utf-8", "surrogatepass") for t in batch.column(3).to_pylist()]
            for a, z in grouped([len(t) for t in raw], 1 << 21):
                sets = [s.astype("<u8").tobytes() for s in shingle_sets(raw[a:z])]
                yield from_columns([*(batch.column(k).slice(a, z - a) for k in range(3)), sets], schema)

    sets = texts.mapInArrow(sets_of, "root long, blocks long, rep long, members binary").filter(F.octet_length("members") > 0)
    rows = _block_pairs(sets, "blocks").select("root", "i", "j", "rep", "members")
    edges = rows.repartition("root", "i", "j").sortWithinPartitions("root", "i", "j").mapInArrow(near_by_sets, "a long, b long")
    return components(edges, "near-links")


def near_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id, kept: one row per row of ``docs``."""
    rows = stored(signed(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")), "near-signatures")
    reps = rows.filter("node IS NOT NULL").groupBy("node").agg(F.min("doc_id").alias("rep"), F.max("n_shingles").alias("n_shingles"), F.max("sig").alias("sig")).filter("rep IS NOT NULL")
    reps = stored(reps, "near-nodes")
    links = confirmed(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), reps, candidate_groups(reps))
    named = reps.join(links.withColumnRenamed("node", "rep"), "rep", "left").select("node", F.coalesce("root", "rep").alias("root"))
    out = rows.select("doc_id", "node", "n_shingles").join(named, "node", "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("root", "doc_id")).alias("component_id")
    return out.select("doc_id", "n_shingles", component).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def without_near_duplicates(docs: DataFrame) -> DataFrame:
    """The documents (all their columns) that are kept: one of each component."""
    gone = near_duplicates(docs).filter("NOT kept").select(F.col("doc_id").alias("gone_id")).distinct()
    return docs.join(gone, docs["doc_id"].cast("long") == gone["gone_id"], "left_anti")
