from __future__ import annotations

import random
import re
import string

import numpy as np
import pytest
from pyspark.sql import functions as F

from phrasecat.llm import near_dup as N
from phrasecat.llm import shared, textbytes

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOW = str.maketrans(string.ascii_uppercase, string.ascii_lowercase)


def shingles(text):
    w = WORD.findall((text or "").translate(LOW))
    return frozenset(tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))) if w else frozenset()


def brute(rows):
    """component and set size of each (doc_id, text): all pairs, rows without id left out."""
    sets = [(i, shingles(t)) for i, t in rows if i is not None]
    parent = {i: i for i, _ in sets}

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for n, (i, a) in enumerate(sets):
        for j, b in sets[:n]:
            if a and b and 100 * len(a & b) >= 85 * len(a | b):
                x, y = sorted((root(i), root(j)))
                parent[y] = x
    return {i: root(i) for i, _ in sets}


def family(rng, base, n, most):
    out = []
    for _ in range(n):
        words = base[:]
        for _ in range(rng.randrange(most)):
            words[rng.randrange(len(words))] = f"e{rng.random()}"
        out.append(" ".join(words))
    return out


@pytest.fixture(scope="module")
def crowd():
    rng = random.Random(5)
    common = [f"c{i}" for i in range(40)]
    texts = [" ".join(f"u{rng.randrange(400)}" for _ in range(rng.randrange(1, 120))) for _ in range(60)]
    for size, most in ((120, 8), (60, 4)):
        texts += family(rng, [f"b{rng.randrange(10**6)}" for _ in range(140)] + common, size, most)
    texts += texts[60:100] + ["", None, "  ", "One Two", "one two", "ONE two three", texts[70].upper()]
    rng.shuffle(texts)
    return list(enumerate(texts))


def check(spark, rows, want=None):
    got = N.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    want = want or brute(rows)
    assert len(got) == len(rows)
    assert {r.doc_id: r.component_id for r in got} == want
    sizes = {i: len(shingles(t)) for i, t in rows}
    assert all(r.n_shingles == sizes[r.doc_id] and r.kept == (r.doc_id == r.component_id) for r in got)


def test_equals_all_pairs(spark, crowd):
    check(spark, crowd)


def test_equals_all_pairs_in_small_blocks(spark, crowd, monkeypatch):
    monkeypatch.setattr(N, "BLOCK", 16)
    monkeypatch.setattr(N, "BLOCK_SHINGLES", 3000)
    check(spark, crowd)


def test_given_tables(spark, sf):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    check(spark, rows)


def test_every_pair_within_the_distance_shares_a_key(spark):
    rng = np.random.default_rng(3)
    a = rng.integers(0, 65536, (300, N.SYMBOLS)).astype("<u2")
    b = a.copy()
    for k, row in enumerate(b):
        at = rng.choice(N.SYMBOLS, k % (N.DISTANCE + 1), replace=False)
        row[at] ^= 1
    df = spark.createDataFrame([(i, x.tobytes(), y.tobytes()) for i, (x, y) in enumerate(zip(a, b, strict=True))], "i long, a binary, b binary")
    met = df.select("i", F.size(F.array_intersect(N.bucket_keys(F.col("a")), N.bucket_keys(F.col("b")))).alias("n"))
    assert met.filter("n = 0").count() == 0
    assert N.SYMBOLS % N.CHUNKS == 0 and N.DISTANCE // N.CHUNKS < N.SYMBOLS // N.CHUNKS


def test_odd_tables(spark, odd_docs, no_docs):
    got = {(r.doc_id, r.n_shingles, r.component_id, r.kept) for r in N.near_duplicates(odd_docs).collect()}
    assert {(1, 0, 1, True), (2, 0, 2, True), (3, 0, 3, True), (4, 1, 4, True), (None, 3, None, True)} <= got
    assert {(i, c, k) for i, _, c, k in got if i in (5, 6)} == {(5, 5, True), (6, 5, False)}
    assert N.near_duplicates(no_docs).count() == 0
    kept = N.without_near_duplicates(odd_docs)
    assert kept.columns == odd_docs.columns and kept.filter("doc_id = 6").count() == 0 and kept.count() == 7


def test_shingle_sets_and_forest():
    texts = [b"", b" \t\n", b"One two", b"one TWO", b"a b c d e f", b"a\x0bb c d e", b"x\x1fy"]
    s = textbytes.shingle_sets(texts)
    assert [len(x) for x in s] == [0, 0, 1, 1, 2, 1, 1] and (s[2] == s[3]).all()
    assert N.spanning_forest(5, lambda i, rest: np.abs(rest - i) == 2) in ([(0, 2), (2, 4), (1, 3)],)


def test_components(spark):
    rng = random.Random(2)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(200)] + [(i, i + 1) for i in range(1000, 1040)]
    parent = {}

    def root(i):
        parent.setdefault(i, i)
        while parent[i] != i:
            i = parent[i]
        return i

    for a, b in edges:
        if a != b:
            x, y = sorted((root(a), root(b)))
            parent[y] = x
    got = {(r.node, r.root) for r in shared.components(spark.createDataFrame(edges, "a long, b long"), "test").collect()}
    assert got == {(i, root(i)) for i in list(parent)}
    assert shared.components(spark.createDataFrame([], "a long, b long"), "test").count() == 0
