from __future__ import annotations

import random

import numpy as np

from phrasecat.llm import decontaminate as D


def slow_alignment(item, words):
    h = np.zeros((len(item) + 1, len(words) + 1), int)
    for i in range(1, len(item) + 1):
        for j in range(1, len(words) + 1):
            h[i, j] = max(0, h[i - 1, j - 1] + (D.MATCH if item[i - 1] == words[j - 1] else D.MISMATCH), h[i - 1, j] + D.GAP, h[i, j - 1] + D.GAP)
    return int(h.max())


def test_alignment_equals_the_full_table():
    rng = np.random.default_rng(0)
    for _ in range(60):
        a, b = rng.integers(0, 4, rng.integers(1, 15)).astype(np.uint64), rng.integers(0, 4, rng.integers(0, 30)).astype(np.uint64)
        assert D.smith_waterman(a, b)[0] == slow_alignment(a, b)


def edited(rng, words, share):
    out = []
    for w in words:
        x = rng.random()
        if x < share / 3:
            continue
        out.append(f"q{rng.randrange(999)}" if x < 2 * share / 3 else w)
        if x > 1 - share / 3:
            out.append(f"z{rng.randrange(999)}")
    return out


def planted(seed=1):
    rng = random.Random(seed)
    words = [f"v{i}" for i in range(300)]
    items = [[rng.choice(words) for _ in range(rng.randrange(15, 60))] for _ in range(30)]
    docs, want = [], set()
    for i in range(120):
        text = [rng.choice(words) for _ in range(rng.randrange(0, 300))]
        if i % 3 == 0:
            k = rng.randrange(30)
            at = rng.randrange(len(text) + 1)
            text[at:at] = edited(rng, items[k], 0.0 if i % 2 else 0.15)
            want.add((i, k))
        docs.append((i, " ".join(text).title() if i % 5 == 0 else " ".join(text)))
    return docs, [(k, " ".join(x)) for k, x in enumerate(items)], want


def test_planted_copies_and_brute_force(spark):
    docs, items, want = planted()
    df, bench = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    rows = D.contaminated(df, bench).collect()
    assert {(r.doc_id, r.item_id) for r in rows} == want
    text = dict(docs)
    exact = [r for r in rows if r.doc_id % 2]
    assert exact and all(r.score == 1.0 and text[r.doc_id].encode()[r.start : r.end].decode().lower() == dict(items)[r.item_id] for r in exact)
    brute = {
        (i, k) for i, t in docs for k, x in items if slow_alignment(x.split(), t.lower().split()) >= D.LEAST_SCORE * D.MATCH * len(x.split())
    }
    assert brute == want
    clean = D.without_contaminated(df, bench)
    assert {r.doc_id for r in clean.collect()} == {i for i, _ in docs} - {i for i, _ in want} and clean.columns == df.columns


def test_blocks_of_the_benchmark(spark, monkeypatch):
    docs, items, want = planted(2)
    monkeypatch.setattr(D, "BLOCK_WORDS", 150)
    df, bench = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    assert len(list(D.seeded_blocks(df, bench))) > 3
    assert {(r.doc_id, r.item_id) for r in D.contaminated(df, bench).collect()} == want


def test_an_item_that_leaked_everywhere_is_found_everywhere(spark):
    item = " ".join(f"k{i}" for i in range(20))
    df = spark.createDataFrame([(i, f"x{i} {item} y{i}") for i in range(200)], "doc_id long, text string")
    assert D.contaminated(df, spark.createDataFrame([(1, item)], "item_id long, text string")).count() == 200


def test_odd_tables(spark, odd_docs, no_docs):
    bench = spark.createDataFrame([(1, "one two three"), (2, None), (3, ""), (4, "a b"), (5, "d e f"), (5, "d e f"), (None, "one two")], "item_id long, text string")
    rows = D.contaminated(odd_docs, bench).collect()
    assert {(r.doc_id, r.item_id) for r in rows} == {(None, 5)} and len(rows) == 1
    assert D.contaminated(no_docs, bench).count() == 0 and D.contaminated(odd_docs, bench.filter("false")).count() == 0
    assert D.without_contaminated(odd_docs, bench).count() == 7


def test_an_edited_copy_with_one_seed_is_found_at_any_number_of_copies(spark):
    item = [f"k{i}" for i in range(15)]
    copy = " ".join(f"r{i}" if i in (2, 5, 8, 11) else w for i, w in enumerate(item))
    bench = spark.createDataFrame([(1, " ".join(item))], "item_id long, text string")
    for n in (1, 6, 100, 1000):
        docs = [(i, f"x{i} y {copy} z") for i in range(n)] + [(n, " ".join(item)), (n + 1, "k12 k13 k14 and nothing more of it")]
        df = spark.createDataFrame(docs, "doc_id long, text string")
        got = {r.doc_id: round(r.score, 2) for r in D.contaminated(df, bench).collect()}
        assert got == {**dict.fromkeys(range(n), 0.6), n: 1.0}
        assert [r.doc_id for r in D.without_contaminated(df, bench).collect()] == [n + 1]


def test_stretches_left_out_have_no_alignment():
    rng = np.random.default_rng(3)
    for _ in range(300):
        words = [f"w{i}" for i in rng.integers(0, 12, 40)]
        items = D.Items([1], [" ".join(f"w{i}" for i in rng.integers(0, 12, rng.integers(8, 20))).encode()])
        w = D.Words([" ".join(words).encode()])
        at = np.minimum(np.searchsorted(items.vocabulary, w.hash), len(items.vocabulary) - 1)
        if D.hopeless(items, 0, np.where(items.vocabulary[at] == w.hash, at, -1)):
            assert D.smith_waterman(items.words[0], w.hash)[0] < D.LEAST_SCORE * D.MATCH * len(items.words[0])
