from __future__ import annotations

import hashlib
from collections import Counter, defaultdict

from pyspark.sql import functions as F

from phrasecat.llm import pfair_mix as P
from phrasecat.llm import quote_threads as T


def mail(spark, rows):
    return spark.createDataFrame(rows, "scope long, sent long, role string, body string")


def test_passages_and_levels(spark):
    row = mail(spark, [(1, 0, "u", "hi\n> one\n> two\n>> deep\n> > deeper too\nbye\n")]).select(T.passages(F.col("body")).alias("p")).first()
    assert [(x.level, x.passage) for x in row.p] == [(0, "hi"), (1, "one\ntwo"), (2, "deep\ndeeper too"), (0, "bye\n")]


def test_links_roots_and_depths(spark):
    rows = [
        (1, 0, "a", "First   point\nSecond point"), (1, 1, "b", "> first point\n> second POINT\nAgreed"), (1, 2, "c", "> Agreed\n>> First point\nWhy?"), (1, 3, "a", "> Second point\nOnly this line"),
        (1, 4, "d", "> never said\nOdd"), (1, 5, "d", "Fresh start"), (1, 6, "e", "> Later words\nEarly"), (1, 7, "f", "Later words"), (2, 0, "a", "> Agreed\nelsewhere"), (None, 1, "x", "> Agreed"),
    ]
    got = {(r.scope, r.sent): r for r in T.threads(mail(spark, rows)).collect()}
    assert len(got) == len(rows)
    assert {k: (r.parent, r.root, r.depth) for k, r in got.items()} == {
        (1, 0): (None, 0, 0), (1, 1): (0, 0, 1), (1, 2): (1, 0, 2), (1, 3): (0, 0, 1), (1, 4): (None, 4, 0), (1, 5): (None, 5, 0),
        (1, 6): (None, 6, 0), (1, 7): (None, 7, 0), (2, 0): (None, 0, 0), (None, 1): (None, 1, 0),
    }
    assert got[1, 2].clean == "Why?" and (got[1, 2].n_quotes, got[1, 2].n_linked) == (2, 2) and (got[1, 4].n_quotes, got[1, 4].n_linked) == (1, 0)
    segments = T.chat_segments(T.threads(mail(spark, rows)), 2).filter("scope = 1 AND root = 0").orderBy("segment").collect()
    assert [[t.sent for t in s.turns] for s in segments] == [[0, 1], [3, 2]]  # at most two messages a record


def test_a_long_chain(spark):
    rows = [(1, i, "a", f"message {i}" + (f"\n> message {i - 1}" if i else "")) for i in range(70)]
    got = {r.sent: (r.root, r.depth) for r in T.threads(mail(spark, rows)).collect()}
    assert got == {i: (0, i) for i in range(70)}


def way(scope, sent):
    return int(hashlib.md5(f"{scope}:{sent}".encode()).hexdigest()[:8], 16) % 6


def test_conversations_are_rebuilt_from_quotes(spark):
    """Every manner of quoting, texts all different: parents, branches, lone messages and chats by plain loops."""
    said = {(c, t): f"Line one of {c}-{t}\nline  TWO of {c}-{t}" for c in range(6) for t in range(12)}
    rows = spark.createDataFrame([(c, t, "ua"[t % 2], x) for (c, t), x in said.items()], "conv_id long, turn long, role string, text string")
    parent = {}
    for c, t in said:
        back = {0: 1, 1: 1, 2: 2, 3: 1, 4: 1, 5: 0}[way(c, t)]
        parent[c, t] = t - back if back and t >= back else None
    assert {way(*k) for k in said} == set(range(6))
    got = {(r.conv_id, r.turn): r.parent_turn for r in T.conversation_threads(rows).collect()}
    assert got == parent

    def root(c, t):
        return (t, 0) if parent[c, t] is None else (lambda r: (r[0], r[1] + 1))(root(c, parent[c, t]))

    want = defaultdict(list)
    for c, t in said:
        r, depth = root(c, t)
        want[c, r].append((depth, t))
    chats = T.conversations(rows, turns=5).collect()
    for (c, r), turns in want.items():
        mine = sorted((x for x in chats if (x.conv_id, x.root_turn) == (c, r)), key=lambda x: x.segment)
        assert ",".join(x.turn_order for x in mine) == ",".join(str(t) for _, t in sorted(turns)) and all(x.n_messages <= 5 for x in mine)
        text = "\n".join(x.chat for x in mine)
        assert text == "\n".join(f"<|{'ua'[t % 2]}|>\n" + f"line one of {c}-{t} line two of {c}-{t}" for _, t in sorted(turns))
    assert any(x.n_linked < x.n_quotes for x in chats)


def test_odd_conversations(spark):
    c = spark.createDataFrame(
        [(1, 0, "u", None, 1), (1, 1, "a", "x", 1), (1, 1, "a", "x", 1), (1, 1, "b", "y", 1), (1, 2, "u", "z", 2), (None, 0, "u", "q", 2), (2, None, None, "r", 2)], "conv_id long, turn long, role string, text string, scope int"
    )
    got = {(r.conv_id, r.turn): (r.role, r.parent_turn) for r in T.conversation_threads(c).collect()}
    assert got == {(1, 0): ("u", None), (1, 1): ("a", None), (1, 2): ("u", 1 if way(1, 2) in (0, 1, 3, 4) else None), (None, 0): ("u", None), (2, None): (None, None)}
    assert T.conversation_threads(c.filter("false")).count() == 0 and T.conversations(c.filter("false")).count() == 0
    assert sum(r.n_messages for r in T.conversations(c).collect()) == 5


def earliest_deadline_first(shares, slots):
    """Plain simulation of one processor."""
    p, done, out = sum(shares.values()), Counter(), []
    for t in range(slots):
        ready = [(-(-(done[s] + 1) * p // a), s) for s, a in shares.items() if done[s] * p // a <= t]
        s = min(ready)[1]
        out.append(s)
        done[s] += 1
    return out


def slots_of(plan):
    """The sources of a period's slots in order, and the shares."""
    rows = plan.collect()
    at = {t: r.source for r in rows for t in r.slots}
    return [at[t] for t in range(len(at))], {r.source: r.a for r in rows}


def test_period_is_the_simulated_schedule_with_lag_below_one(spark):
    given = {"a": 64, "b": 64, "c": 10, "d": 1, "e": 37}, {"a": 3000, "b": 3}, {"hot": 1732, "s": 10, "t": 31, "u": 7, "v": 211}, {"only": 12}, {"a": 6, "b": 10, "c": 14}
    for weights in given:
        order, shares = slots_of(P.period(spark.createDataFrame(list(weights.items()), "source string, weight long")))
        p = sum(shares.values())
        assert len(order) == p and all(shares[s] * sum(weights.values()) == w * p for s, w in weights.items())  # exact shares
        assert order == earliest_deadline_first(shares, p)
        done, total = Counter(), sum(weights.values())
        for t, s in enumerate(order, 1):
            done[s] += 1
            assert all(abs(t * w / total - done[x]) < 1 for x, w in weights.items())


def test_too_long_a_period_is_an_error(spark):
    import pytest

    with pytest.raises(Exception, match="too long"):
        P.period(spark.createDataFrame([("a", 1), ("b", P.MAX_PERIOD)], "source string, weight long")).collect()


def test_no_document_is_lost_whatever_the_weights(spark):
    docs = spark.createDataFrame([(i, "abcde"[i % 5] if i % 6 else None) for i in range(60)], "doc_id long, source string")
    weights = spark.createDataFrame([("a", 2), ("a", 1), ("b", 0), ("c", -4), ("d", None), (None, 3)], "source string, weight long")
    rows = P.mixed(docs, weights).collect()
    assert sorted(r.doc_id for r in rows) == list(range(60))
    placed = [r for r in rows if r.mix_position is not None]
    assert {r.source for r in placed} == {"a", None} and all((r.mix_slot is None) == (r.source not in ("a", None)) for r in rows)
    assert len({r.mix_position for r in placed}) == len(placed)
    assert all(r.mix_position is None for r in P.mixed(docs, weights.filter("false")).collect())


def test_every_block_runs_in_its_window(spark):
    docs = spark.range(3000).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 3 == 0, "hot").otherwise(F.concat(F.lit("s"), (F.col("id") % 7).cast("string"))).alias("source"), F.lit("x").alias("p"))
    rows = P.mixed(docs).collect()
    assert len(rows) == 3000 and len({r.mix_position for r in rows}) == 3000
    assert all(r.mix_release <= r.mix_slot < r.mix_deadline and r.mix_position // P.BLOCK_DOCS == r.mix_slot for r in rows)
    by = defaultdict(set)
    for r in rows:
        by[r.mix_slot].add(r.source)
    assert all(len(s) == 1 for s in by.values())
    assert [*rows[0].asDict()][:3] == ["doc_id", "source", "p"]


def test_ranges_do_not_change_numbers(spark, monkeypatch):
    docs = spark.range(500).select(F.col("id").alias("doc_id"), F.lit("s").alias("source"))
    want = {r.row.doc_id: r.mix_number for r in P.numbered(docs).collect()}
    monkeypatch.setattr(P, "RANGE_ROWS", 10)
    assert {r.row.doc_id: r.mix_number for r in P.numbered(docs).collect()} == want and sorted(want.values()) == list(range(500))


def test_mixing_odd_tables(spark, odd_docs, no_docs):
    assert P.mixed(odd_docs).count() == 8 and P.mixed(no_docs).count() == 0
    assert P.mixed(odd_docs).columns[: len(odd_docs.columns)] == odd_docs.columns
